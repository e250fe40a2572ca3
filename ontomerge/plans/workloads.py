"""Application workloads on the given tables, streams, and the operators around the methods, each with its SQL."""

from __future__ import annotations

import uuid

from pyspark.sql import Window
from pyspark.sql import functions as F

from ontomerge.model import INSTANCE, SCHEMA_PREDICATES, SUB_CLASS, Ontology
from ontomerge.operators import align, learn, metrics, reason
from ontomerge.plans import integration
from ontomerge.plans.integration import Options
from ontomerge.plans.queries import HALF, catalogs, query, snapshots, sql
from ontomerge.sources import datasets as D
from ontomerge.sources import formats, versions
from ontomerge.sources.datasets import table
from ontomerge.store import scratch_root, stored
from ontomerge.streaming import streams as S

# application domains


@query("""SELECT c_custkey, count(o_orderkey) AS n_orders, round(coalesce(sum(o_totalprice), 0), 2) AS spent, coalesce(max(e.n), 0)::BIGINT AS n_events, min(o_orderdate)::DATE AS first_order
  FROM customer LEFT JOIN orders ON o_custkey = c_custkey LEFT JOIN (SELECT user_id, count(*) AS n FROM events GROUP BY user_id) e ON e.user_id = c_custkey GROUP BY c_custkey""")
def q_w7_record(spark, sf_dir):
    """One long-term record per individual from three institutions that write names differently: individuals are aligned by
    their labels, take one name, and each side is summed before the sides meet."""
    number = lambda c: F.lpad(F.col(c).cast("string"), 9, "0")
    person = F.lit("individual")
    c, o, e = (table(spark, sf_dir, t) for t in ("customer", "orders", "events"))
    register = c.select("c_custkey", F.concat(F.lit("a:"), "c_custkey").alias("id"), person.alias("kind"), F.concat(F.lit("Registry#"), number("c_custkey")).alias("label"))
    orders = o.groupBy("o_custkey").agg(F.count("*").alias("n"), F.sum("o_totalprice").alias("total"), F.min("o_orderdate").alias("first")).select("*", F.concat(F.lit("b:"), "o_custkey").alias("id"), person.alias("kind"), F.concat(F.lit("clients/"), number("o_custkey")).alias("label"))
    events = e.where("user_id is not null").groupBy("user_id").agg(F.count("*").alias("e")).select("*", F.concat(F.lit("c:"), "user_id").alias("id"), person.alias("kind"), F.concat(F.lit("visitors#"), number("user_id")).alias("label"))
    same = lambda side: align.lexical_equal(side.select("id", "kind", "label"), register.select("id", "kind", "label")).select(F.col("e_l").alias("id"), "e_m")
    out = register.select("c_custkey", F.col("id").alias("e_m"))
    for side in (orders, events):
        out = out.join(side.drop("kind", "label").join(same(side), "id").drop("id"), "e_m", "left")
    return out.select("c_custkey", F.coalesce("n", F.lit(0)).alias("n_orders"), F.round(F.coalesce("total", F.lit(0.0)), 2).alias("spent"), F.coalesce("e", F.lit(0)).alias("n_events"), F.to_date("first").alias("first_order"))


REGISTRY = "FROM orders JOIN customer ON c_custkey = o_custkey JOIN nation ON n_nationkey = c_nationkey JOIN region ON r_regionkey = n_regionkey"


def _registry(spark, sf_dir):
    o, c, n, r = (table(spark, sf_dir, t) for t in ("orders", "customer", "nation", "region"))
    return o.join(c, o.o_custkey == c.c_custkey).join(n, c.c_nationkey == n.n_nationkey).join(r, n.n_regionkey == r.r_regionkey)


@query(f"SELECT r_name, n_name, c_mktsegment, count(*) AS n, round(sum(o_totalprice), 2) AS total {REGISTRY} GROUP BY ROLLUP (r_name, n_name, c_mktsegment)")
def q_w8_registry(spark, sf_dir):
    return _registry(spark, sf_dir).rollup("r_name", "n_name", "c_mktsegment").agg(F.count("*").alias("n"), F.round(F.sum("o_totalprice"), 2).alias("total"))


@query(f"SELECT r_name, c_mktsegment, o_orderstatus, count(*) AS n {REGISTRY} GROUP BY CUBE (r_name, c_mktsegment, o_orderstatus)")
def q_w8_cube(spark, sf_dir):
    return _registry(spark, sf_dir).cube("r_name", "c_mktsegment", "o_orderstatus").agg(F.count("*").alias("n"))


@query(sql("SELECT c.b AS class, count(DISTINCT f.s) AS orders FROM master f JOIN master t ON t.s = f.o AND t.p = 'instance_of' JOIN (SELECT a, b FROM mup UNION SELECT o, o FROM mcat WHERE p = 'instance_of') c ON c.a = t.o WHERE f.p = 'prop:contains_part' GROUP BY 1", "mup"))
def q_w8_by_class(spark, sf_dir):
    """Orders that hold something of a class, for every class of the hierarchy."""
    t = D.master_triples(spark, sf_dir)
    m = catalogs(spark, sf_dir)[0]
    types = stored(reason.realise(m.where(INSTANCE), reason.closure(m.where(SUB_CLASS))), "types")
    facts = t.where("p = 'prop:contains_part'").select(F.col("s").alias("ord"), F.col("o").alias("part"))
    return facts.join(types, facts.part == types.s).select(F.col("o").alias("class"), "ord").distinct().groupBy("class").agg(F.count("*").alias("orders"))


HOURS = "SELECT date_trunc('hour', ts) AS hour, event_type, count(*) AS n FROM events GROUP BY 1, 2"


@query(f"""SELECT strftime(hour, '%Y-%m-%d %H:%M') AS hour, event_type, n, round(mean, 6) AS mean, round(sd, 6) AS sd FROM (SELECT *, count(*) OVER w AS k, avg(n) OVER w AS mean, stddev_pop(n) OVER w AS sd
  FROM ({HOURS}) h WINDOW w AS (PARTITION BY event_type ORDER BY hour ROWS BETWEEN 24 PRECEDING AND 1 PRECEDING)) q WHERE k >= 24 AND n > mean + 2 * sd""")
def q_w9_surveillance(spark, sf_dir):
    hours = table(spark, sf_dir, "events").groupBy(F.date_trunc("hour", "ts").alias("hour"), "event_type").agg(F.count("*").alias("n"))
    return S.outbreaks(hours, 24, 2.0).withColumn("hour", F.date_format("hour", "yyyy-MM-dd HH:mm"))


@query()
def q_w9_surveillance_stream(spark, sf_dir):
    """The same as a stream with state, over five arrivals: what closed hours show."""
    found = S.drained(S.watched(arrived_events(spark, sf_dir), 24, 2.0), "append", spark)
    return found.select(F.date_format("hour", "yyyy-MM-dd HH:mm").alias("hour"), "event_type", "n", "mean", "sd")


@query(sql("SELECT DISTINCT t.s AS part FROM merged t WHERE t.p = 'instance_of' AND (t.o = 'class:ring' OR t.o IN (SELECT a FROM up WHERE b = 'class:ring'))", "up"))
def q_w10_unified(spark, sf_dir):
    """One question over two vocabularies: what is a ring, by either institution's classes?"""
    from ontomerge.plans.queries import merged_catalog

    return reason.instances_of(merged_catalog(spark, sf_dir)[1], "class:ring").withColumnRenamed("s", "part")


@query()
def q_w11_pages(spark, sf_dir):
    """Loosely structured pages through the whole step: learnt, aligned with the master vocabulary, merged, repaired,
    compared, and ranked by a user's words."""
    axioms = stored(learn.from_pages(table(spark, sf_dir, "pages")), "pages")
    kind = F.when(F.startswith("id", F.lit("page:")), "individual").when(F.startswith("id", F.lit("prop:")), "property").otherwise("class")
    ids = axioms.select(F.explode(F.array("s", "p", "o")).alias("id")).distinct().where(~F.col("id").isin(*SCHEMA_PREDICATES))
    learned = Ontology(axioms, stored(ids.select("id", kind.alias("kind"), F.expr("substr(id, instr(id, ':') + 1)").alias("label")), "entities"))
    opts = Options(methods=("equal", "edit"), strategy="identity", preferred=("news", "mentions"), unwanted=("spam",))
    return integration.integrate(vocabulary(spark, sf_dir), learned, opts).ranked.select("s", "p", "o", "score", "rnk")


@query(sql("SELECT p, count(*) AS n FROM master GROUP BY p", "master"))
def q_w3_profile(spark, sf_dir):
    return D.master_triples(spark, sf_dir).groupBy("p").agg(F.count("*").alias("n"))


ARRIVALS = 5


def arrived_events(spark, sf_dir):
    """Events as a stream of five files, in the order of their numbers."""
    e = table(spark, sf_dir, "events")
    n = e.agg(F.max("event_id")).first()[0] or 0
    part = F.least(F.floor(F.col("event_id") * ARRIVALS / (n + 1)), F.lit(ARRIVALS - 1))
    return S.folder_stream(spark, S.arrivals(e, f"{scratch_root(spark)}/events-{uuid.uuid4().hex}", [part == k for k in range(ARRIVALS)]))


def arrived_documents(spark, sf_dir):
    docs = table(spark, sf_dir, "documents")
    return S.folder_stream(spark, S.arrivals(docs, f"{scratch_root(spark)}/documents-{uuid.uuid4().hex}", [F.pmod("doc_id", F.lit(ARRIVALS)) == k for k in range(ARRIVALS)]))


def vocabulary(spark, sf_dir):
    """A master learnt from the curated texts: benchmark items and conversations."""
    b = table(spark, sf_dir, "benchmark").select(F.concat(F.lit("b"), "item_id").alias("doc_id"), "text")
    c = table(spark, sf_dir, "conversations").select(F.concat(F.lit("c"), "conv_id", F.lit("-"), "turn").alias("doc_id"), "text")
    o = learn.from_supports(learn.supports(b.unionByName(c)))
    own = lambda d, *names: d.select(*[F.concat(F.lit("m:"), n).alias(n) if n in names else F.col(n) for n in d.columns])
    axioms = own(o.axioms, "s", "o").withColumn("p", F.when(F.startswith("p", F.lit("link:")), F.concat(F.lit("m:"), "p")).otherwise(F.col("p")))
    return Ontology(stored(axioms.withColumn("origin", F.lit("master")).withColumn("confidence", F.lit(None).cast("double")), "axioms"), stored(own(o.entities, "id"), "entities"))


CONTINUOUS = Options(methods=("equal", "edit"), strategy="identity", preferred=("Integration", "Relation", "Station"), unwanted=("Licence", "Licensed"))


@query()
def q_w13_continuous(spark, sf_dir):
    """Documents in five arrivals, each integrated with the master vocabulary: the additions after each of them."""
    return S.integrate_stream(spark, arrived_documents(spark, sf_dir), vocabulary(spark, sf_dir), CONTINUOUS).select("batch", "s", "p", "o", "score", "rnk")


@query()
def q_w13_at_once(spark, sf_dir):
    """The same documents in one batch: what the last arrival ends with."""
    learned = learn.from_supports(learn.supports(table(spark, sf_dir, "documents")))
    return integration.integrate(vocabulary(spark, sf_dir), learned, CONTINUOUS).ranked.select("s", "p", "o", "score", "rnk")


@query()
def q_exchange_actors(spark, sf_dir):
    """Two actors that hold the terms and one part of the facts each, under names of their own: what one suggests to the
    other, both structures speaking for themselves."""
    m = catalogs(spark, sf_dir)[0]
    fact = ~F.col("p").isin(*SCHEMA_PREDICATES) | (F.col("p") == INSTANCE)
    mine = lambda o, k: Ontology(stored(o.axioms.where(~fact | (F.pmod(F.xxhash64(F.regexp_replace("s", "^y-", "")), F.lit(2)) == k)), "axioms"), o.entities)
    a, b = mine(m, 0), mine(variation(m, "recased"), 1)
    known = a.axioms.select(F.explode(F.array("s", "o", "p")).alias("id")).distinct()
    told = b.axioms.select(F.explode(F.array("s", "o", "p")).alias("id")).distinct()
    a, b = Ontology(a.axioms, stored(a.entities.join(known, "id", "left_semi"), "entities")), Ontology(b.axioms, stored(b.entities.join(told, "id", "left_semi"), "entities"))
    return integration.exchange(a, b, Options(mode="external", methods=("equal", "edit", "extensional"))).ranked.select("s", "p", "o", "score", "rnk")


# streams: the files are drained; results equal the batch form


@query("SELECT strftime(time_bucket(INTERVAL 1 DAY, ts), '%Y-%m-%d %H:%M') AS start, event_type, count(*) AS n, round(sum(value), 4) AS total FROM events GROUP BY 1, 2")
def q_stream_tumbling(spark, sf_dir):
    rows = S.drained(S.tumbling(S.events_stream(spark, f"{sf_dir}/events.parquet"), "1 day"), "update", spark)
    return S.latest(rows.select(F.date_format("w.start", "yyyy-MM-dd HH:mm").alias("start"), "event_type", "n", "total", "batch"), "start", "event_type")


@query("SELECT strftime(b - k * INTERVAL 6 HOUR, '%Y-%m-%d %H:%M') AS start, event_type, count(*) AS n FROM (SELECT time_bucket(INTERVAL 6 HOUR, ts, TIMESTAMP '2024-01-01') AS b, event_type, unnest([0, 1]) AS k FROM events) q GROUP BY 1, 2")
def q_stream_sliding(spark, sf_dir):
    rows = S.drained(S.tumbling(S.events_stream(spark, f"{sf_dir}/events.parquet"), "12 hours", "6 hours"), "update", spark)
    return S.latest(rows.select(F.date_format("w.start", "yyyy-MM-dd HH:mm").alias("start"), "event_type", "n", "batch"), "start", "event_type")


@query("""WITH g AS (SELECT user_id, ts, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts) < INTERVAL 6 HOUR THEN 0 ELSE 1 END AS new FROM events),
  s AS (SELECT user_id, ts, sum(new) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS k FROM g) SELECT user_id, strftime(min(ts), '%Y-%m-%d %H:%M') AS start, count(*) AS n FROM s GROUP BY user_id, k""")
def q_batch_sessions(spark, sf_dir):
    out = S.sessions(table(spark, sf_dir, "events"), "6 hours")
    return out.select("user_id", F.date_format("w.start", "yyyy-MM-dd HH:mm").alias("start"), "n")


@query()
def q_stream_sessions(spark, sf_dir):
    return S.drained(S.sessions(S.events_stream(spark, f"{sf_dir}/events.parquet"), "6 hours"), "append", spark).select("user_id", F.date_format("w.start", "yyyy-MM-dd HH:mm").alias("start"), "n")


@query("SELECT count(DISTINCT (user_id, event_type, ts)) AS n FROM events")
def q_stream_dedup(spark, sf_dir):
    rows = S.drained(S.deduplicated(S.events_stream(spark, f"{sf_dir}/events.parquet"), ["user_id", "event_type", "at"]), "append", spark)
    return rows.agg(F.count("*").alias("n"))


@query("SELECT c_mktsegment, event_type, count(*) AS n FROM events LEFT JOIN customer ON c_custkey = user_id GROUP BY 1, 2")
def q_stream_static_join(spark, sf_dir):
    joined = S.with_catalogue(S.events_stream(spark, f"{sf_dir}/events.parquet"), table(spark, sf_dir, "customer"), "user_id", "c_custkey")
    rows = S.drained(joined.groupBy("c_mktsegment", "event_type").agg(F.count("*").alias("n")), "update", spark)
    return S.latest(rows, "c_mktsegment", "event_type")


@query("SELECT (props->>'$.k')::BIGINT AS change_id, count(*) AS cast, count(*) FILTER (WHERE event_type <> 'error') AS pos FROM events WHERE event_type IN ('purchase', 'signup', 'error') GROUP BY 1")
def q_stream_tally(spark, sf_dir):
    return S.latest(S.drained(S.tallied(S.events_stream(spark, f"{sf_dir}/events.parquet")), "update", spark), "change_id")


@query(r"""WITH said AS (SELECT DISTINCT doc_id, trim(s) AS s FROM (SELECT doc_id, unnest(regexp_split_to_array(text, '[.\n]')) AS s FROM documents WHERE text IS NOT NULL) q WHERE trim(s) <> ''),
  tf AS (SELECT doc_id, lower(t) AS term, count(*) AS tf FROM (SELECT doc_id, unnest(regexp_extract_all(s, '\p{L}{5,}')) AS t FROM said) q GROUP BY 1, 2) SELECT term, count(*) AS df, sum(tf)::BIGINT AS tf FROM tf GROUP BY term""")
def q_stream_learn(spark, sf_dir):
    rows = S.learn_stream(spark, f"{sf_dir}/documents.parquet")
    return rows.groupBy("term").agg(F.sum("df").alias("df"), F.sum("tf").alias("tf"))


# joins and predicates over triples


@query(sql("SELECT a.s AS ord, b.o AS nation FROM master a JOIN master b ON b.s = a.o WHERE a.p = 'prop:placed_by' AND b.p = 'prop:located_in'", "master"))
def q_op_pattern_bgp(spark, sf_dir):
    t = D.master_triples(spark, sf_dir)
    a, b = t.where("p = 'prop:placed_by'").select(F.col("s").alias("ord"), "o"), t.where("p = 'prop:located_in'").select(F.col("s").alias("o"), F.col("o").alias("nation"))
    return a.join(b, "o").select("ord", "nation")


@query(sql("SELECT id, label FROM lent WHERE kind IN ('class', 'property') AND regexp_matches(label, '^[A-Z]+$')", "lent"))
def q_op_filter_kind(spark, sf_dir):
    return D.external_catalog(spark, sf_dir).entities.where(F.col("kind").isin("class", "property") & F.col("label").rlike("^[A-Z]+$")).select("id", "label")


@query(sql("SELECT DISTINCT e.s FROM external e WHERE EXISTS (SELECT 1 FROM mcat m WHERE 'x-' || m.s = e.s)", "external"))
def q_op_semi_known(spark, sf_dir):
    m, e = catalogs(spark, sf_dir)
    return e.axioms.select("s").distinct().join(m.axioms.select(F.concat(F.lit("x-"), "s").alias("s")), "s", "left_semi")


@query(sql("SELECT DISTINCT e.s FROM external e WHERE NOT EXISTS (SELECT 1 FROM mcat m WHERE 'x-' || m.s = e.s)", "external"))
def q_op_anti_known(spark, sf_dir):
    m, e = catalogs(spark, sf_dir)
    return e.axioms.select("s").distinct().join(m.axioms.select(F.concat(F.lit("x-"), "s").alias("s")), "s", "left_anti")


@query("SELECT c_custkey, s_suppkey FROM (SELECT min(c_custkey) AS c_custkey, c_nationkey AS k FROM customer GROUP BY 2) c FULL JOIN (SELECT min(s_suppkey) AS s_suppkey, s_nationkey AS k FROM supplier GROUP BY 2) s USING (k)")
def q_op_full_outer(spark, sf_dir):
    c = table(spark, sf_dir, "customer").groupBy(F.col("c_nationkey").alias("k")).agg(F.min("c_custkey").alias("c_custkey"))
    s = table(spark, sf_dir, "supplier").groupBy(F.col("s_nationkey").alias("k")).agg(F.min("s_suppkey").alias("s_suppkey"))
    return c.join(s, "k", "full_outer").select("c_custkey", "s_suppkey")


@query(sql("SELECT m.s, m.p, m.o, v.valid_from FROM master m JOIN (VALUES ('region:', 1), ('nation:', 2)) v(prefix, valid_from) ON starts_with(m.s, v.prefix)", "master"))
def q_op_theta_prefix(spark, sf_dir):
    """A join on a condition other than equality, with a side of fixed size."""
    fixed = spark.createDataFrame([("region:", 1), ("nation:", 2)], "prefix string, valid_from int")
    t = D.master_triples(spark, sf_dir)
    return t.join(F.broadcast(fixed), F.startswith(t.s, fixed.prefix)).select("s", "p", "o", "valid_from")


RELEASES = "SELECT * FROM (VALUES (1, TIMESTAMP '2024-01-01', TIMESTAMP '2024-01-10 12:00:00'), (2, TIMESTAMP '2024-01-10 12:00:00', TIMESTAMP '2024-01-21'), (3, TIMESTAMP '2024-01-21', TIMESTAMP '2024-02-10')) r(version, valid_from, valid_to)"


@query(f"SELECT event_id, version FROM events LEFT JOIN ({RELEASES}) r ON ts >= valid_from AND ts < valid_to")
def q_asof_version(spark, sf_dir):
    """The version in force when each event took place."""
    rel = spark.sql(RELEASES.replace("TIMESTAMP '", "TIMESTAMP_NTZ '").replace(") r(", ") AS r("))
    return versions.as_of(table(spark, sf_dir, "events").select("event_id", "ts"), rel).select("event_id", "version")


@query("SELECT a.user_id, a.event_id, b.event_id AS before FROM events a ASOF LEFT JOIN (SELECT user_id, ts, event_id FROM events WHERE event_type = 'purchase') b ON a.user_id = b.user_id AND a.ts > b.ts WHERE a.event_type = 'error'")
def q_op_asof(spark, sf_dir):
    """For each error the user's last purchase before it, by carrying the last one forward in time order."""
    e = table(spark, sf_dir, "events").where(F.col("event_type").isin("error", "purchase"))
    w = Window.partitionBy("user_id").orderBy("ts").rangeBetween(Window.unboundedPreceding, Window.currentRow)
    before = Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(Window.unboundedPreceding, -1)
    out = e.withColumn("before", F.last(F.when(F.col("event_type") == "purchase", F.col("event_id")), ignorenulls=True).over(before))
    return out.where("event_type = 'error'").select("user_id", "event_id", "before")


# aggregations, windows, sets, functions


@query(sql("SELECT origin, p, count(*) AS n FROM merged GROUP BY GROUPING SETS ((origin), (p), (origin, p))", "merged"))
def q_op_grouping_sets(spark, sf_dir):
    from ontomerge.plans.queries import merged_catalog

    g = merged_catalog(spark, sf_dir)[1].axioms
    return g.groupingSets([["origin"], ["p"], ["origin", "p"]], "origin", "p").agg(F.count("*").alias("n"))


@query("SELECT event_type, count(*) FILTER (WHERE user_id % 3 = 0) AS a, count(*) FILTER (WHERE user_id % 3 = 1) AS b, count(*) FILTER (WHERE user_id % 3 = 2) AS c FROM events GROUP BY event_type")
def q_op_pivot(spark, sf_dir):
    side = F.element_at(F.array(F.lit("a"), F.lit("b"), F.lit("c")), (F.col("user_id") % 3 + 1).cast("int"))
    return table(spark, sf_dir, "events").withColumn("side", side).groupBy("event_type").pivot("side", ["a", "b", "c"]).agg(F.count(F.lit(1))).fillna(0)


@query("SELECT l_returnflag, count(DISTINCT l_partkey) AS parts, count(DISTINCT l_suppkey) AS suppliers FROM lineitem GROUP BY l_returnflag")
def q_op_distinct_counts(spark, sf_dir):
    return table(spark, sf_dir, "lineitem").groupBy("l_returnflag").agg(F.countDistinct("l_partkey").alias("parts"), F.countDistinct("l_suppkey").alias("suppliers"))


@query()
def q_op_sketch_counts(spark, sf_dir):
    """Sketches per day merge to the distinct users of all days without keeping them."""
    days = table(spark, sf_dir, "events").groupBy(F.to_date("ts").alias("day")).agg(F.hll_sketch_agg("user_id").alias("sketch"))
    return days.agg(F.hll_sketch_estimate(F.hll_union_agg("sketch")).alias("users"))


@query("SELECT p_type, round(quantile_cont(p_retailprice, 0.5), 4) AS median, round(quantile_cont(p_retailprice, 0.9), 4) AS p90 FROM part GROUP BY p_type")
def q_op_percentiles(spark, sf_dir):
    return table(spark, sf_dir, "part").groupBy("p_type").agg(F.round(F.percentile("p_retailprice", F.lit(0.5)), 4).alias("median"), F.round(F.percentile("p_retailprice", F.lit(0.9)), 4).alias("p90"))


@query("SELECT p_partkey, p_type, row_number() OVER w AS rn, rank() OVER w AS r, dense_rank() OVER w AS d FROM (SELECT *, p_size AS z FROM part) q WINDOW w AS (PARTITION BY p_type ORDER BY z, p_partkey)")
def q_op_rank_family(spark, sf_dir):
    w = Window.partitionBy("p_type").orderBy("p_size", "p_partkey")
    return table(spark, sf_dir, "part").select("p_partkey", "p_type", F.row_number().over(w).alias("rn"), F.rank().over(w).alias("r"), F.dense_rank().over(w).alias("d"))


@query("SELECT p_partkey, ntile(4) OVER (PARTITION BY p_brand ORDER BY p_retailprice, p_partkey) AS bucket FROM part")
def q_op_ntile(spark, sf_dir):
    return table(spark, sf_dir, "part").select("p_partkey", F.ntile(4).over(Window.partitionBy("p_brand").orderBy("p_retailprice", "p_partkey")).alias("bucket"))


@query("SELECT o_custkey, o_orderkey, o_orderkey - lag(o_orderkey) OVER (PARTITION BY o_custkey ORDER BY o_orderkey) AS gap FROM orders")
def q_op_lag(spark, sf_dir):
    w = Window.partitionBy("o_custkey").orderBy("o_orderkey")
    return table(spark, sf_dir, "orders").select("o_custkey", "o_orderkey", (F.col("o_orderkey") - F.lag("o_orderkey").over(w)).alias("gap"))


@query("SELECT event_id, round(avg(value) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN 3 PRECEDING AND CURRENT ROW), 6) AS mean4 FROM events")
def q_op_trailing_frame(spark, sf_dir):
    w = Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(-3, 0)
    return table(spark, sf_dir, "events").select("event_id", F.round(F.avg("value").over(w), 6).alias("mean4"))


@query("SELECT p_type, p_partkey FROM part QUALIFY row_number() OVER (PARTITION BY p_type ORDER BY p_retailprice DESC, p_partkey) <= 3")
def q_op_topk_per_group(spark, sf_dir):
    w = Window.partitionBy("p_type").orderBy(F.desc("p_retailprice"), "p_partkey")
    return table(spark, sf_dir, "part").withColumn("r", F.row_number().over(w)).where("r <= 3").select("p_type", "p_partkey")


def _two(spark, sf_dir):
    a, b = snapshots(spark, sf_dir)
    return a.select("s", "p", "o"), b.select("s", "p", "o")


@query(sql("SELECT s, p, o FROM half INTERSECT SELECT s, p, o FROM master", "master", half=HALF))
def q_op_intersect(spark, sf_dir):
    a, b = _two(spark, sf_dir)
    return a.intersect(b)


@query(sql("SELECT s, p, o FROM master EXCEPT SELECT s, p, o FROM half", "master", half=HALF))
def q_op_except(spark, sf_dir):
    a, b = _two(spark, sf_dir)
    return b.subtract(a)


@query(sql("SELECT s, p, o FROM master UNION SELECT s, p, o FROM half", "master", half=HALF))
def q_op_union(spark, sf_dir):
    a, b = _two(spark, sf_dir)
    return b.union(a).distinct()


@query("SELECT p_partkey, upper(p_name) AS u, replace(p_name, ' ', '_') AS r, split_part(p_name, ' ', 1) AS first, contains(p_name, 'bolt') AS has, length(p_brand) AS n, regexp_extract(p_brand, '#([0-9]+)', 1) AS num, lpad(p_size::VARCHAR, 3, '0') AS padded FROM part")
def q_op_strings(spark, sf_dir):
    return table(spark, sf_dir, "part").select("p_partkey", F.upper("p_name").alias("u"), F.replace("p_name", F.lit(" "), F.lit("_")).alias("r"), F.substring_index("p_name", " ", 1).alias("first"), F.contains("p_name", F.lit("bolt")).alias("has"), F.length("p_brand").alias("n"), F.regexp_extract("p_brand", "#([0-9]+)", 1).alias("num"), F.lpad(F.col("p_size").cast("string"), 3, "0").alias("padded"))


@query("SELECT o_orderkey, year(o_orderdate) AS y, month(o_orderdate) AS m, strftime(date_trunc('month', o_orderdate), '%Y-%m-%d') AS month, datediff('day', DATE '1992-01-01', o_orderdate::DATE) AS days FROM orders")
def q_op_dates(spark, sf_dir):
    d = F.col("o_orderdate")
    return table(spark, sf_dir, "orders").select("o_orderkey", F.year(d).alias("y"), F.month(d).alias("m"), F.date_format(F.date_trunc("month", d), "yyyy-MM-dd").alias("month"), F.datediff(d, F.lit("1992-01-01")).alias("days"))


@query("SELECT p_partkey, round(sqrt(p_retailprice), 4) AS r, round(ln(p_retailprice), 6) AS l, greatest(p_size, 25) AS g, p_partkey % 7 AS m, round(p_retailprice / nullif(p_size, 0), 4) AS q FROM part")
def q_op_math(spark, sf_dir):
    return table(spark, sf_dir, "part").select("p_partkey", F.round(F.sqrt("p_retailprice"), 4).alias("r"), F.round(F.log("p_retailprice"), 6).alias("l"), F.greatest("p_size", F.lit(25)).alias("g"), (F.col("p_partkey") % 7).alias("m"), F.round(F.try_divide("p_retailprice", "p_size"), 4).alias("q"))


@query("SELECT vec_id, len(embedding) AS n, round(list_max(embedding)::DOUBLE, 5) AS hi, round(list_sum(list_transform(embedding, lambda x: x::DOUBLE * x::DOUBLE)), 4) AS sq FROM embeddings")
def q_op_arrays(spark, sf_dir):
    return table(spark, sf_dir, "embeddings").select("vec_id", F.size("embedding").alias("n"), F.round(F.array_max("embedding").cast("double"), 5).alias("hi"), F.round(F.aggregate("embedding", F.lit(0.0), lambda s, x: s + x.cast("double") * x.cast("double")), 4).alias("sq"))


@query("SELECT event_id, (props->>'$.k')::BIGINT AS k, event_type = 'view' AS seen FROM events WHERE (props->>'$.k')::BIGINT >= 50")
def q_op_json(spark, sf_dir):
    e = table(spark, sf_dir, "events").withColumn("k", F.from_json("props", "k bigint")["k"])
    return e.where("k >= 50").select("event_id", "k", (F.col("event_type") == "view").alias("seen"))


@query("SELECT n_nationkey, CASE n_regionkey WHEN 0 THEN 'T' WHEN 1 THEN 'E' ELSE 'other' END AS ground FROM nation")
def q_op_maps(spark, sf_dir):
    m = F.create_map(F.lit(0), F.lit("T"), F.lit(1), F.lit("E"))
    return table(spark, sf_dir, "nation").select("n_nationkey", F.coalesce(F.try_element_at(m, F.col("n_regionkey")), F.lit("other")).alias("ground"))


@query(sql("SELECT s, p, o FROM mcat", "mcat"))
def q_op_ntriples_roundtrip(spark, sf_dir):
    path = f"{scratch_root(spark)}/nt-{uuid.uuid4().hex}"
    formats.write_ntriples(catalogs(spark, sf_dir)[0].axioms, path)
    return formats.read_ntriples(spark, path)


@query(sql(f"SELECT DISTINCT s, p, o FROM mcat WHERE p IN ({', '.join(repr(p) for p in formats.ELEMENTS)})", "mcat"))
def q_op_xml_roundtrip(spark, sf_dir):
    path = f"{scratch_root(spark)}/xml-{uuid.uuid4().hex}"
    formats.write_xml(catalogs(spark, sf_dir)[0].axioms, path)
    return formats.read_xml(spark, path)


@query("SELECT p_partkey, unnest(string_split(p_name, ' ')) AS part FROM part")
def q_op_udtf_parts(spark, sf_dir):
    """Word parts by a table function in SQL."""
    register_functions(spark)
    return spark.sql("SELECT p_partkey, w.part FROM {part}, LATERAL word_parts(p_name) AS w", part=table(spark, sf_dir, "part"))


@query("SELECT p_partkey, lower(replace(p_name, ' ', '')) AS squashed FROM part")
def q_op_sql_functions(spark, sf_dir):
    register_functions(spark)
    return spark.sql("SELECT p_partkey, squash_label(p_name) AS squashed FROM {part}", part=table(spark, sf_dir, "part"))


def register_functions(spark) -> None:
    """SQL functions of this engine, with bodies in SQL, so that they inline into a caller's plan."""
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION squash_label(x STRING) RETURNS STRING RETURN replace(trim(lower(regexp_replace(regexp_replace(regexp_replace(x, '^.*[#/]', ''), '([a-z])([A-Z])', '$1 $2'), '[-_ ]+', ' '))), ' ', '')")
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION word_parts(x STRING) RETURNS TABLE (part STRING) RETURN SELECT explode(split(trim(x), ' +'))")
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION edit_rel(a STRING, b STRING, t INT) RETURNS DOUBLE RETURN CASE WHEN contains(a, b) OR contains(b, a) THEN 1 WHEN levenshtein(a, b, t) >= 0 THEN 1 - levenshtein(a, b, t) / t ELSE 0 END")


# alignment suite: systematic variations of the master against itself, and what negotiation changes


VARIATIONS = ("identity", "recased", "hyphenated", "misspelt", "no_hierarchy", "no_individuals", "flattened", "classes_only")


def variation(m, kind: str):
    """The master under other ids (y-ID), changed in one respect; labels are changed by rule, so the reference is known."""
    from ontomerge.model import Ontology

    new = lambda c: F.concat(F.lit("y-"), c)
    label = F.col("label")
    changed = {"recased": F.upper(label), "hyphenated": F.replace(label, F.lit(" "), F.lit("-")), "misspelt": F.when(F.length(label) > 3, F.concat(F.substring(label, 1, 2), F.expr("substr(label, 4)"))).otherwise(label)}.get(kind, label)
    ents = m.entities.select(new("id").alias("id"), "kind", F.when(F.col("kind") == "individual", label).otherwise(changed).alias("label"))
    ax = m.axioms.select(new("s").alias("s"), F.when(F.startswith("p", F.lit("prop:")), new("p")).otherwise(F.col("p")).alias("p"), new("o").alias("o"), F.lit("learned").alias("origin"), F.lit(0.9).alias("confidence"))
    if kind == "no_hierarchy":
        ax = ax.where(F.col("p") != SUB_CLASS)
    elif kind == "no_individuals":
        ents, ax = ents.where("kind <> 'individual'"), ax.where(~F.startswith("s", F.lit("y-part:")) & (F.col("p") != INSTANCE))
    elif kind == "flattened":
        up = reason.closure(m.where(SUB_CLASS))
        roots = up.join(m.where(SUB_CLASS).select(F.col("s").alias("b")), "b", "left_anti")
        ax = ax.where(F.col("p") != SUB_CLASS).unionByName(roots.select(new("a").alias("s"), F.lit(SUB_CLASS).alias("p"), new("b").alias("o"), F.lit("learned").alias("origin"), F.lit(0.9).alias("confidence")))
    elif kind == "classes_only":
        ents = ents.where("kind = 'class'")
    return Ontology(ax, ents)


def suite(spark, sf_dir, kinds=VARIATIONS):
    """(variation, run, precision, recall, f1, ...): each method alone, all of them, and all after argumentation."""
    from ontomerge.operators import align, negotiate

    m, _ = catalogs(spark, sf_dir)
    out = None
    for kind in kinds:
        v, rows = variation(m, kind), None
        ref = v.entities.select(F.col("id").alias("e_l"), F.expr("substr(id, 3)").alias("e_m")).where("e_m not like 'part:%' and e_m not like 'supplier:%'")
        cand = stored(align.discover(v, m, ("equal", "edit", "jaccard", "extensional")).where("relation = 'equiv' and kind <> 'individual'"), "candidates")
        a, b = negotiate.Preferences.terminological("a"), negotiate.Preferences.extensional("b")
        alone = {f"argue, only {n}": negotiate.accepted(stored(negotiate.argue(cand, (x,)), "settled"), "agreeable") for n, x in (("terminological", a), ("extensional", b))}
        settled = stored(negotiate.argue(cand, (a, b)), "settled")
        best = negotiate.one_to_one(stored(negotiate.accepted(settled, "agreeable").select(*negotiate.KEY, "strength", "status"), "agreed"))
        runs = {x: cand.where(F.col("method") == x) for x in ("equal", "edit", "jaccard", "extensional")} | alone | {"identity": cand, "argue": negotiate.accepted(settled, "agreeable"), "argue, one to one": best}
        for run, found in runs.items():
            row = metrics.prf(found, ref).select(F.lit(kind).alias("variation"), F.lit(run).alias("run"), "found", "expected", "right", "precision", "recall", "f1")
            rows = row if rows is None else rows.unionByName(row)
        rows = stored(rows, "suite")
        out = rows if out is None else out.unionByName(rows)
    return out


@query()
def q_w4_suite(spark, sf_dir):
    """Every method and every way to settle, under every variation of the master."""
    return suite(spark, sf_dir)


@query()
def q_w5_argument_effect(spark, sf_dir):
    """What argumentation gains over passing all candidates: difference of precision, recall and F1 per variation."""
    rows = suite(spark, sf_dir).where("run = 'identity' or run like 'argue%'")
    a, b = rows.where("run = 'identity'").drop("run"), rows.where("run <> 'identity'")
    a, b = (x.select("variation", *(["run"] if n else []), *[F.col(c).alias(f"{c}_{n}") for c in ("precision", "recall", "f1")]) for x, n in ((a, 0), (b, 1)))
    return a.join(b, "variation").select("variation", "run", *[F.round(F.col(f"{c}_1") - F.col(f"{c}_0"), 6).alias(f"gain_{c}") for c in ("precision", "recall", "f1")])


@query()
def q_stream_late(spark, sf_dir):
    """Hourly counts over five arrivals with a watermark of an hour: events that were counted, and that came too late."""
    rows = S.drained(S.tumbling(arrived_events(spark, sf_dir), "1 hour", late="1 hour"), "update", spark)
    kept = S.latest(rows.select("w", "event_type", "n", "batch"), "w", "event_type").agg(F.coalesce(F.sum("n"), F.lit(0)).alias("counted"))
    return kept.crossJoin(F.broadcast(table(spark, sf_dir, "events").agg(F.count("*").alias("events")))).select("events", "counted", (F.col("events") - F.col("counted")).alias("late"))


SHOWN = "SELECT (props->>'$.k')::BIGINT AS change_id, user_id, ts, event_type FROM events WHERE (props->>'$.k') IS NOT NULL"


@query(f"""WITH e AS ({SHOWN}), s AS (SELECT change_id, min(ts) AS at FROM e WHERE event_type NOT IN ('purchase', 'signup', 'error') GROUP BY change_id)
  SELECT s.change_id, count(*) AS votes FROM s JOIN e ON e.change_id = s.change_id AND e.event_type IN ('purchase', 'signup', 'error') AND e.ts >= s.at AND e.ts < s.at + INTERVAL 7 DAY GROUP BY s.change_id""")
def q_stream_votes_on_suggestions(spark, sf_dir):
    """Two streams: changes as they are first shown, and the votes that are cast on them within a week."""
    e = table(spark, sf_dir, "events").withColumn("at", F.col("ts").cast("timestamp")).withColumn("change_id", F.get_json_object("props", "$.k").cast("bigint")).where("change_id is not null")
    vote = F.col("event_type").isin("purchase", "signup", "error")
    shown = e.where(~vote).groupBy("change_id").agg(F.min("at").alias("suggested_at"))
    root = f"{scratch_root(spark)}/shown-{uuid.uuid4().hex}"
    halves = lambda d: [F.pmod("change_id", F.lit(2)) == k for k in (0, 1)]
    s = S.folder_stream(spark, S.arrivals(shown, f"{root}/s", halves(shown)))
    v = S.folder_stream(spark, S.arrivals(e.where(vote).select("change_id", "user_id", "at"), f"{root}/v", halves(e)))
    found = S.drained(S.voted(s, v, late="3650 days"), "append", spark)
    return found.groupBy("change_id").agg(F.count("*").alias("votes"))


@query("SELECT strftime(date_trunc('day', ts), '%Y-%m-%d') AS day, count(*) AS n, count(*) FILTER (WHERE late) AS late FROM (SELECT ts, ts < max(ts) OVER (ORDER BY event_id ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING) - INTERVAL 1 HOUR AS late FROM events) q GROUP BY 1")
def q_late_events(spark, sf_dir):
    """Events per day, and those that came more than an hour behind the newest one before them in order of arrival.

    The running maximum is taken within ranges of arrival and then over the ranges' maxima, so no task sees all events.
    """
    e = table(spark, sf_dir, "events").select("event_id", "ts", (F.col("event_id") / 1000).cast("bigint").alias("range"))
    tops = e.groupBy("range").agg(F.max("ts").alias("top"))
    before = tops.select("range", F.max("top").over(Window.orderBy("range").rowsBetween(Window.unboundedPreceding, -1)).alias("before"))
    inner = F.max("ts").over(Window.partitionBy("range").orderBy("event_id").rowsBetween(Window.unboundedPreceding, -1))
    seen = e.withColumn("inner", inner).join(before, "range").withColumn("newest", F.greatest("inner", "before"))
    late = F.coalesce(F.col("ts") < F.col("newest") - F.expr("interval 1 hour"), F.lit(False))
    return seen.groupBy(F.date_format("ts", "yyyy-MM-dd").alias("day")).agg(F.count("*").alias("n"), F.count_if(late).alias("late"))


@query(sql("SELECT id, label FROM lent WHERE kind = 'class'", "lent"))
def q_op_json_vocabulary(spark, sf_dir):
    """A vocabulary written as JSON lines and read back with its schema."""
    path = f"{scratch_root(spark)}/vocabulary-{uuid.uuid4().hex}"
    catalogs(spark, sf_dir)[1].entities.where("kind = 'class'").select("id", "label").write.json(path)
    return spark.read.schema("id string, label string").json(path)


@query(sql("SELECT a.s, count(*) AS pairs FROM mcat a JOIN mcat b ON a.s = b.s AND a.o < b.o WHERE a.p = 'instance_of' AND b.p = 'instance_of' GROUP BY a.s", "mcat"))
def q_op_self_pairs(spark, sf_dir):
    """Pairs of classes of one individual, counted from group sizes rather than made."""
    n = catalogs(spark, sf_dir)[0].where(INSTANCE).distinct().groupBy("s").agg(F.count("*").alias("k"))
    return n.where("k > 1").select("s", (F.col("k") * (F.col("k") - 1) / 2).cast("bigint").alias("pairs"))
