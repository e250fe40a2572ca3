"""Stand-in ontologies over the given tables, each one SQL text that Spark and DuckDB both read.

`master_catalog`: the curated side. `external_catalog`: another institution's view of the same things, with changed
labels, new knowledge and planted conflicts; an entity x-ID there stands for ID here, which gives the reference alignment.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from ontomerge.model import Ontology

TABLES = ("region", "nation", "customer", "supplier", "part", "orders", "lineitem", "events", "documents", "pages", "benchmark", "labels", "conversations", "embeddings")


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


MASTER = """
SELECT DISTINCT 'class:' || split_part(p_name, ' ', 2) AS s, 'sub_class_of' AS p, 'class:Part' AS o FROM {part}
UNION ALL SELECT DISTINCT 'class:' || p_name, 'sub_class_of', 'class:' || split_part(p_name, ' ', 2) FROM {part}
UNION ALL SELECT DISTINCT 'type:' || p_type, 'sub_class_of', 'class:Part' FROM {part}
UNION ALL SELECT DISTINCT 'segment:' || c_mktsegment, 'sub_class_of', 'class:Customer' FROM {customer}
UNION ALL SELECT 'type:' || a.t, 'disjoint_with', 'type:' || b.t FROM (SELECT DISTINCT p_type AS t FROM {part}) a JOIN (SELECT DISTINCT p_type AS t FROM {part}) b ON a.t < b.t
UNION ALL SELECT 'segment:' || a.t, 'disjoint_with', 'segment:' || b.t FROM (SELECT DISTINCT c_mktsegment AS t FROM {customer}) a JOIN (SELECT DISTINCT c_mktsegment AS t FROM {customer}) b ON a.t < b.t
UNION ALL SELECT * FROM (VALUES
    ('class:Region', 'sub_class_of', 'class:Place'), ('class:Nation', 'sub_class_of', 'class:Place'),
    ('class:Outlet', 'sub_class_of', 'class:Supplier'), ('class:Outlet', 'disjoint_with', 'class:Supplier'),
    ('prop:placed_by', 'domain', 'class:Order'), ('prop:placed_by', 'range', 'class:Customer'),
    ('prop:located_in', 'domain', 'class:Customer'), ('prop:located_in', 'range', 'class:Nation'),
    ('prop:based_in', 'domain', 'class:Supplier'), ('prop:based_in', 'range', 'class:Nation'),
    ('prop:in_region', 'domain', 'class:Nation'), ('prop:in_region', 'range', 'class:Region'),
    ('prop:contains_part', 'domain', 'class:Order'), ('prop:contains_part', 'range', 'class:Part'),
    ('prop:shipped_by', 'domain', 'class:Part'), ('prop:shipped_by', 'range', 'class:Supplier')) AS fixed(s, p, o)
UNION ALL SELECT 'part:' || CAST(p_partkey AS STRING), 'instance_of', 'type:' || p_type FROM {part}
UNION ALL SELECT 'part:' || CAST(p_partkey AS STRING), 'instance_of', 'class:' || p_name FROM {part}
UNION ALL SELECT 'customer:' || CAST(c_custkey AS STRING), 'instance_of', 'segment:' || c_mktsegment FROM {customer}
UNION ALL SELECT 'supplier:' || CAST(s_suppkey AS STRING), 'instance_of', 'class:Supplier' FROM {supplier}
UNION ALL SELECT 'nation:' || CAST(n_nationkey AS STRING), 'instance_of', 'class:Nation' FROM {nation}
UNION ALL SELECT 'region:' || CAST(r_regionkey AS STRING), 'instance_of', 'class:Region' FROM {region}
UNION ALL SELECT 'order:' || CAST(o_orderkey AS STRING), 'instance_of', 'class:Order' FROM {orders}
UNION ALL SELECT 'order:' || CAST(o_orderkey AS STRING), 'prop:placed_by', 'customer:' || CAST(o_custkey AS STRING) FROM {orders}
UNION ALL SELECT 'customer:' || CAST(c_custkey AS STRING), 'prop:located_in', 'nation:' || CAST(c_nationkey AS STRING) FROM {customer}
UNION ALL SELECT 'supplier:' || CAST(s_suppkey AS STRING), 'prop:based_in', 'nation:' || CAST(s_nationkey AS STRING) FROM {supplier}
UNION ALL SELECT 'nation:' || CAST(n_nationkey AS STRING), 'prop:in_region', 'region:' || CAST(n_regionkey AS STRING) FROM {nation}
UNION ALL SELECT DISTINCT 'order:' || CAST(l_orderkey AS STRING), 'prop:contains_part', 'part:' || CAST(l_partkey AS STRING) FROM {lineitem}
UNION ALL SELECT DISTINCT 'part:' || CAST(l_partkey AS STRING), 'prop:shipped_by', 'supplier:' || CAST(l_suppkey AS STRING) FROM {lineitem}
"""

#: Only what integration touches: terms, and parts with their types. Facts on orders stay in the master.
TERMS = "p IN ('sub_class_of', 'disjoint_with', 'domain', 'range')"

EXTERNAL = """
WITH noun AS (SELECT n, row_number() OVER (ORDER BY n) - 1 AS i FROM (SELECT DISTINCT split_part(p_name, ' ', 2) AS n FROM {part}) q),
typ AS (SELECT t, row_number() OVER (ORDER BY t) - 1 AS i, count(*) OVER () AS c FROM (SELECT DISTINCT p_type AS t FROM {part}) q),
raw AS (
    SELECT 'x-' || s AS s, p, 'x-' || o AS o, (length(s) * 37 + length(o) * 11) % 100 AS c FROM {master} WHERE p = 'sub_class_of' AND o <> 'class:Supplier'
    UNION ALL SELECT 'x-part:' || CAST(p_partkey AS STRING), 'instance_of', 'x-type:' || p_type, p_partkey * 37 % 100 FROM {part}
    UNION ALL SELECT 'x-part:' || CAST(p_partkey AS STRING), 'instance_of', 'x-class:' || p_name, p_partkey * 41 % 100 FROM {part}
    UNION ALL SELECT 'x-class:' || n, 'sub_class_of', 'x-class:blue ' || n, 30 + i FROM noun WHERE i IN (0, 5)
    UNION ALL SELECT 'x-part:' || CAST(p_partkey AS STRING), 'instance_of', 'x-type:' || b.t, p_partkey * 37 % 100 FROM {part} JOIN typ a ON a.t = p_type JOIN typ b ON b.i = (a.i + 1) % a.c WHERE p_partkey % 7 = 0
    UNION ALL SELECT 'x-type:' || a.t, 'sub_class_of', 'x-type:' || b.t, 50 + a.i FROM typ a JOIN typ b ON b.i = a.i + 1 WHERE a.i % 3 = 0
    UNION ALL SELECT 'x-class:titanium ' || n, 'sub_class_of', 'x-class:' || n, 60 + i FROM noun
    UNION ALL SELECT 'x-class:titanium ' || n, 'x-prop:shipped_by', 'x-class:Carrier', 45 + i FROM noun
    UNION ALL SELECT 'x-sample:' || n, 'instance_of', 'x-class:Part', 20 + i FROM noun
    UNION ALL SELECT 'x-sample:' || n, 'x-prop:quickly_shipped_by', 'x-supplier:1', 35 + i FROM noun
    UNION ALL SELECT 'x-gadget:' || CAST(p_partkey AS STRING), 'x-prop:shipped_by', 'x-supplier:' || CAST(p_partkey % 10 + 1 AS STRING), p_partkey % 100 FROM {part} WHERE p_partkey % 40 = 3
)
SELECT s, p, o, max(c) / 100.0D AS confidence FROM raw GROUP BY s, p, o
"""

ENTITIES = """
SELECT DISTINCT id, CASE WHEN id LIKE 'prop:%' THEN 'property' WHEN id LIKE 'class:%' OR id LIKE 'type:%' OR id LIKE 'segment:%' THEN 'class' ELSE 'individual' END AS kind,
       CASE WHEN id LIKE 'prop:%' OR id LIKE 'class:%' OR id LIKE 'type:%' OR id LIKE 'segment:%' THEN substr(id, strpos(id, ':') + 1) ELSE replace(id, ':', ' ') END AS label
FROM (SELECT s AS id FROM {master} UNION SELECT o FROM {master} UNION SELECT p FROM {master} WHERE p LIKE 'prop:%') q
"""

EXTERNAL_ENTITIES = """
SELECT id, kind, CASE WHEN kind = 'property' THEN replace(replace(label, '_by', 'By'), '_in', 'In') WHEN kind = 'individual' OR label = 'Part' THEN label
       WHEN (length(label) + ascii(label)) % 4 = 0 THEN upper(label) WHEN (length(label) + ascii(label)) % 4 = 1 THEN replace(label, ' ', '-')
       WHEN (length(label) + ascii(label)) % 4 = 2 THEN label || 's' ELSE substr(label, 1, 2) || substr(label, 2) END AS label
FROM (
    SELECT DISTINCT id, CASE WHEN id LIKE 'x-prop:%' THEN 'property' WHEN id LIKE 'x-class:%' OR id LIKE 'x-type:%' OR id LIKE 'x-segment:%' THEN 'class' ELSE 'individual' END AS kind,
           CASE WHEN id LIKE 'x-prop:%' OR id LIKE 'x-class:%' OR id LIKE 'x-type:%' OR id LIKE 'x-segment:%' THEN substr(id, strpos(id, ':') + 1) ELSE replace(substr(id, 3), ':', ' ') END AS label
    FROM (SELECT s AS id FROM {external} UNION SELECT o FROM {external} UNION SELECT p FROM {external} WHERE p LIKE 'x-prop:%') q
) z
"""


def _spark(sql: str) -> str:
    """The one word in which the two engines differ."""
    return sql.replace("strpos(id, ':')", "instr(id, ':')")


def duck(sql: str, **names: str) -> str:
    """The same text for DuckDB, with table names put in."""
    for t in (*TABLES, *names):
        sql = sql.replace("{" + t + "}", names.get(t, t))
    return sql.replace("100.0D", "100.0::DOUBLE")


def _run(spark: SparkSession, sf_dir: str, sql: str, **frames: DataFrame) -> DataFrame:
    used = {t: table(spark, sf_dir, t) for t in TABLES if "{" + t + "}" in sql}
    return spark.sql(_spark(sql), **used, **{k: v for k, v in frames.items() if "{" + k + "}" in sql})


def _only(*marks: str) -> str:
    """The parts of the master's text that hold one of these, so that tables which are not asked for are not read."""
    parts = MASTER.strip().split("\nUNION ALL ")
    return "\nUNION ALL ".join(p for p in parts if any(m in p for m in marks))


TERM_MARKS = ("'sub_class_of'", "'disjoint_with'")
PART_MARKS = ("SELECT 'part:'", "SELECT DISTINCT 'part:'", "'instance_of', 'class:Supplier'")


def entities_of(spark: SparkSession, triples: DataFrame, external: bool = False) -> DataFrame:
    """(id, kind, label) of all that the triples name."""
    return _run(spark, "", EXTERNAL_ENTITIES, external=triples) if external else _run(spark, "", ENTITIES, master=triples)


def master_triples(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _run(spark, sf_dir, MASTER)


def master_catalog(spark: SparkSession, sf_dir: str, terms_only: bool = False) -> Ontology:
    """The curated side; `terms_only` leaves out facts on orders and customers."""
    triples = _run(spark, sf_dir, _only(*TERM_MARKS, *PART_MARKS) if terms_only else MASTER)
    entities = _run(spark, sf_dir, ENTITIES, master=triples)
    return Ontology(triples.selectExpr("s", "p", "o", "'master' as origin", "cast(null as double) as confidence"), entities)


def external_catalog(spark: SparkSession, sf_dir: str) -> Ontology:
    master = _run(spark, sf_dir, _only(*TERM_MARKS))
    triples = _run(spark, sf_dir, EXTERNAL, master=master)
    entities = _run(spark, sf_dir, EXTERNAL_ENTITIES, external=triples)
    return Ontology(triples.selectExpr("s", "p", "o", "'learned' as origin", "confidence"), entities)
