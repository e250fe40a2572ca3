"""The queries of this subpackage: each operator on its whole table with production parameters, and SQL where SQL can say it."""

from __future__ import annotations

import uuid
from collections.abc import Callable

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ontomerge.llm import decontam, linededup, neardup, packing, quality, secretscan, sharding, tokencount, tokenfile, urlfilter
from ontomerge.llm.common import scratch_root, table
from ontomerge.llm.encode import vocabulary_path

SHARDS = tuple(f"shard-{k:02d}" for k in range(32))
TABLE_SIZE = 4099
FETCH_FROM = "2024-01-01"


def op1_sharding(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id")
    return sharding.place(docs, "doc_id", SHARDS, TABLE_SIZE).select("doc_id", "slot", "shard")


def op2_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    return decontam.verdicts(decontam.matches(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark")))


def op3_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = quality.assessed(table(spark, sf_dir, "documents"), labels=table(spark, sf_dir, "labels"))
    return out.select("doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "kept")


def op4_near_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return neardup.groups(table(spark, sf_dir, "documents"))


def op5_line_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return linededup.counted(table(spark, sf_dir, "documents"))


def op6_token_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    """With a cache folder of its own, so that no call is spared work by an earlier one."""
    cache = f"{scratch_root(spark)}/token-counts-{uuid.uuid4().hex}"
    return tokencount.counted(table(spark, sf_dir, "documents"), vocabulary_path("byte_bpe_50k.json"), cache)


def fetched(pages: DataFrame) -> DataFrame:
    """Captures with a fetch time made from the page's number: spread over the days of one year."""
    day = F.pmod(F.col("page_id") * 7919, F.lit(366)).cast("int")
    at = F.to_timestamp(F.date_add(F.lit(FETCH_FROM).cast("date"), day))
    return pages.select("page_id", "url", at.alias("fetched_at"))


def listed(pages: DataFrame) -> DataFrame:
    """A dated list over the hosts that occur: blocks, later clearings, allowed prefixes, blocked domains."""
    hosts = pages.select(urlfilter.host_of(F.col("url")).alias("host")).where("host <> ''").distinct()
    domains = hosts.select(F.substring_index("host", ".", -2).alias("host")).distinct()

    def rows(source: DataFrame, key: Column, action: str, when: str, offset: str) -> DataFrame:
        n = F.conv(F.substring(F.md5("host"), 1, 7), 16, 10).cast("bigint")
        day = F.date_add(F.lit(FETCH_FROM).cast("date"), F.expr(offset).cast("int"))
        return source.withColumn("n", n).where(when).select(key.alias("key"), F.lit(action).alias("action"), day.alias("listed_on"))

    return (
        rows(hosts, F.col("host"), "block", "n % 3 < 2", "n % 200")
        .unionByName(rows(hosts, F.col("host"), "clear", "n % 3 = 0", "n % 200 + 30 + n % 90"))
        .unionByName(rows(hosts, F.concat("host", F.lit("/en")), "allow", "n % 5 < 2", "n % 300"))
        .unionByName(rows(domains, F.col("host"), "block", "true", "n % 250"))
        .unionByName(rows(domains, F.col("host"), "allow", "n % 2 = 0", "n % 250 + 40"))
    )


def op7_url_filter(spark: SparkSession, sf_dir: str) -> DataFrame:
    pages = table(spark, sf_dir, "pages")
    return urlfilter.judged(fetched(pages), listed(pages))


def op8_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return packing.packed_pieces(table(spark, sf_dir, "documents"), vocabulary_path("word_bpe_49k.json"), end_id=2)


def op9_token_files(spark: SparkSession, sf_dir: str) -> DataFrame:
    path = f"{scratch_root(spark)}/tokens-{uuid.uuid4().hex}"
    tokenfile.write(table(spark, sf_dir, "documents"), path, vocabulary_path("byte_bpe_50k.json"), end_id=0)
    return tokenfile.read(spark, path)


def op10_secret_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    return secretscan.digested(table(spark, sf_dir, "documents"))


def pipeline(spark: SparkSession, sf_dir: str) -> DataFrame:
    import corpus_pipeline

    return corpus_pipeline.run(spark, sf_dir)


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    named = (op1_sharding, op2_decontamination, op3_quality, op4_near_dedup, op5_line_dedup, op6_token_counts, op7_url_filter, op8_packing, op9_token_files, op10_secret_scan, pipeline)
    return {f.__name__: f for f in named}


def _number(text: str, digits: int = 8) -> str:
    return f"('0x' || substr(md5({text}), 1, {digits}))::BIGINT"


OP1 = f"""
WITH RECURSIVE walk AS (
    SELECT k, {_number("'shard-' || lpad(k::VARCHAR, 2, '0') || ':offset'")} % {TABLE_SIZE} AS first,
           {_number("'shard-' || lpad(k::VARCHAR, 2, '0') || ':skip'")} % {TABLE_SIZE - 1} + 1 AS stride
    FROM range({len(SHARDS)}) t(k)
), turn(i, taken, walked, slot) AS (
    SELECT -1::BIGINT, repeat('0', {TABLE_SIZE})::BIT, list_transform(range({len(SHARDS)}), lambda x: 0::BIGINT), NULL::BIGINT
    UNION ALL
    SELECT i, set_bit(taken, ((first + j * stride) % {TABLE_SIZE})::INT, 1), list_transform(walked, lambda w, p: CASE WHEN p = k + 1 THEN j + 1 ELSE w END),
           (first + j * stride) % {TABLE_SIZE}
    FROM (SELECT t.i + 1 AS i, t.taken, t.walked, w.k, w.first, w.stride,
                 list_filter(range(t.walked[w.k + 1], {TABLE_SIZE}), lambda j: get_bit(t.taken, ((w.first + j * w.stride) % {TABLE_SIZE})::INT) = 0)[1] AS j
          FROM turn t JOIN walk w ON w.k = (t.i + 1) % {len(SHARDS)} WHERE t.i + 1 < {TABLE_SIZE})
), placed AS (
    SELECT doc_id, {_number("coalesce(doc_id::VARCHAR, chr(0) || 'null')")} % {TABLE_SIZE} AS slot FROM documents
)
SELECT doc_id, p.slot, 'shard-' || lpad((t.i % {len(SHARDS)})::VARCHAR, 2, '0') AS shard FROM placed p JOIN turn t ON t.slot = p.slot
"""

CAPITALS, SMALL = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"

OP2 = rf"""
WITH dw AS (SELECT doc_id, coalesce(regexp_extract_all(translate(text, '{CAPITALS}', '{SMALL}'), '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+'), []) AS w FROM documents),
iw AS (SELECT item_id, coalesce(regexp_extract_all(translate(text, '{CAPITALS}', '{SMALL}'), '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+'), []) AS w FROM benchmark),
cut AS (SELECT item_id, w, least(len(w), 13) AS n, unnest(range(1, greatest(len(w) - 12, 1) + 1)) AS i FROM iw WHERE len(w) > 0),
win AS (SELECT DISTINCT item_id, n, array_to_string(w[i : i + n - 1], ' ') AS win FROM cut),
lens AS (SELECT DISTINCT n FROM win),
dcut AS (SELECT doc_id, w, n, unnest(range(1, len(w) - n + 2)) AS i FROM dw, lens WHERE len(w) >= n),
hit AS (SELECT d.doc_id, d.i, d.n, win.item_id FROM (SELECT doc_id, n, i, array_to_string(w[i : i + n - 1], ' ') AS win FROM dcut) d JOIN win USING (n, win)),
hits AS (SELECT doc_id, count(DISTINCT p) AS n_hit FROM (SELECT doc_id, unnest(range(i, i + n)) AS p FROM hit) GROUP BY doc_id),
items AS (SELECT doc_id, count(*) AS n_items, string_agg(id, ',' ORDER BY id) AS ids FROM (SELECT DISTINCT doc_id, item_id::VARCHAR AS id FROM hit) GROUP BY doc_id)
SELECT dw.doc_id, len(w)::BIGINT AS n_words, coalesce(n_hit, 0)::BIGINT AS n_hit, coalesce(n_items, 0)::BIGINT AS n_items,
       sha256(coalesce(ids, '')) AS items_sha256, coalesce(n_hit, 0) > 0 AND 20 * coalesce(n_hit, 0) >= len(w) AS contaminated
FROM dw LEFT JOIN hits USING (doc_id) LEFT JOIN items USING (doc_id)
"""

OP4 = rf"""
WITH RECURSIVE dw AS (SELECT doc_id, coalesce(regexp_extract_all(translate(text, '{CAPITALS}', '{SMALL}'), '[^\x20\x09-\x0D]+'), []) AS w FROM documents),
cut AS (SELECT doc_id, w, unnest(range(1, greatest(len(w) - 4, 1) + 1)) AS i FROM dw WHERE len(w) > 0),
sh AS (SELECT DISTINCT doc_id, array_to_string(w[i : i + 4], ' ') AS s FROM cut),
size AS (SELECT doc_id, count(*) AS n FROM sh GROUP BY doc_id),
both_ AS (SELECT a.doc_id AS a, b.doc_id AS b, count(*) AS c FROM sh a JOIN sh b ON a.s = b.s AND a.doc_id < b.doc_id GROUP BY 1, 2),
link AS (SELECT a, b FROM both_ JOIN size x ON x.doc_id = a JOIN size y ON y.doc_id = b WHERE 100 * c >= 75 * (x.n + y.n - c)),
both_ways AS (SELECT a, b FROM link UNION ALL SELECT b, a FROM link),
reach(doc_id, other) AS (SELECT doc_id, doc_id FROM documents UNION SELECT r.doc_id, e.b FROM reach r JOIN both_ways e ON e.a = r.other)
SELECT d.doc_id, coalesce(n, 0)::BIGINT AS n_shingles, c.component_id, d.doc_id = c.component_id AS kept
FROM documents d LEFT JOIN size USING (doc_id) JOIN (SELECT doc_id, min(other) AS component_id FROM reach GROUP BY doc_id) c USING (doc_id)
"""

OP5 = """
WITH cut AS (SELECT doc_id, string_split(text, chr(10)) AS ls FROM documents WHERE text IS NOT NULL),
ln AS (SELECT doc_id, unnest(range(0, len(ls))) AS i, unnest(ls) AS l FROM cut),
win AS (SELECT doc_id, i, l, len(list_filter(string_split(l, ' '), lambda x: x <> '')) AS words,
               l || chr(10) || lead(l, 1) OVER w || chr(10) || lead(l, 2) OVER w AS three FROM ln WINDOW w AS (PARTITION BY doc_id ORDER BY i)),
one AS (SELECT doc_id, i FROM (SELECT doc_id, i, words, row_number() OVER (PARTITION BY l ORDER BY doc_id, i) AS r FROM win) WHERE r > 1 AND words >= 8),
run AS (SELECT doc_id, i FROM (SELECT doc_id, i, row_number() OVER (PARTITION BY three ORDER BY doc_id, i) AS r FROM win WHERE three IS NOT NULL) WHERE r > 1),
gone AS (SELECT doc_id, i FROM one UNION SELECT doc_id, i + k FROM run, range(3) t(k)),
rest AS (SELECT ln.doc_id, count(*) AS n, count(g.i) AS g, string_agg(l, chr(10) ORDER BY ln.i) FILTER (WHERE g.i IS NULL) AS t
         FROM ln LEFT JOIN gone g ON g.doc_id = ln.doc_id AND g.i = ln.i GROUP BY ln.doc_id)
SELECT d.doc_id, coalesce(n, 0)::BIGINT AS n_lines, coalesce(g, 0)::BIGINT AS n_removed, sha256(coalesce(t, '')) AS text_sha256
FROM documents d LEFT JOIN rest USING (doc_id)
"""

OP7 = rf"""
WITH p AS (SELECT page_id, url, lower(regexp_extract(coalesce(url, ''), '^[A-Za-z][A-Za-z0-9+.-]*://([^/?#@]*@)?([^/?#:]+)', 2)) AS host,
                  regexp_extract(coalesce(url, ''), '^[A-Za-z][A-Za-z0-9+.-]*://[^/?#]+/([^/?#]+)', 1) AS seg,
                  DATE '{FETCH_FROM}' + (page_id * 7919 % 366)::INT AS day, row_number() OVER () AS row FROM pages),
hosts AS (SELECT DISTINCT host, {_number("host", 7)} AS n FROM p WHERE host <> ''),
doms AS (SELECT host, {_number("host", 7)} AS n FROM (SELECT DISTINCT array_to_string(string_split(host, '.')[-2:], '.') AS host FROM hosts)),
entry AS (
    SELECT host AS key, 'block' AS action, DATE '{FETCH_FROM}' + (n % 200)::INT AS d FROM hosts WHERE n % 3 < 2
    UNION ALL SELECT host, 'clear', DATE '{FETCH_FROM}' + (n % 200 + 30 + n % 90)::INT FROM hosts WHERE n % 3 = 0
    UNION ALL SELECT host || '/en', 'allow', DATE '{FETCH_FROM}' + (n % 300)::INT FROM hosts WHERE n % 5 < 2
    UNION ALL SELECT host, 'block', DATE '{FETCH_FROM}' + (n % 250)::INT FROM doms
    UNION ALL SELECT host, 'allow', DATE '{FETCH_FROM}' + (n % 250 + 40)::INT FROM doms WHERE n % 2 = 0),
daily AS (SELECT key, d, max(action) AS action FROM entry GROUP BY key, d),
spans AS (SELECT key, action, d, coalesce(lead(d) OVER (PARTITION BY key ORDER BY d), DATE '9999-12-31') AS e FROM daily),
labels AS (SELECT row, host, seg, day, page_id, string_split(host, '.') AS l FROM p WHERE host <> ''),
asked AS (
    SELECT row, day, k AS rank, CASE WHEN k = len(l) THEN 'host' ELSE 'domain' END AS scope, array_to_string(l[-k:], '.') AS key
    FROM (SELECT *, unnest(range(2, greatest(len(l), 2) + 1)) AS k FROM labels)
    UNION ALL SELECT row, day, 1000, 'prefix', host || '/' || seg FROM labels WHERE seg <> ''),
met AS (SELECT a.row, a.rank, a.scope, a.key, s.action, s.d FROM asked a JOIN spans s ON s.key = a.key AND s.d <= a.day AND a.day < s.e AND s.action <> 'clear'),
best AS (SELECT * FROM met QUALIFY row_number() OVER (PARTITION BY row ORDER BY rank DESC) = 1)
SELECT p.page_id, nullif(p.host, '') AS host, b.scope, b.key, b.action, strftime(b.d, '%Y-%m-%d') AS listed_on, coalesce(b.action, 'allow') = 'allow' AS allowed
FROM p LEFT JOIN best b USING (row)
"""


def oracle_sql() -> dict[str, str]:
    return {"op1_sharding": OP1, "op2_decontamination": OP2, "op4_near_dedup": OP4, "op5_line_dedup": OP5, "op7_url_filter": OP7}
