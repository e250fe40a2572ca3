"""The registry: a query for each method, variant, baseline, measure and workload, with SQL for a second engine."""

from __future__ import annotations

import uuid
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ontomerge.model import INSTANCE, SUB_CLASS, Ontology
from ontomerge.operators import align, augment, learn, merge, metrics, negotiate, reason, repair, score, suggest
from ontomerge.plans import integration as I
from ontomerge.sources import datasets as D
from ontomerge.sources.datasets import duck, table
from ontomerge.store import scratch_root, stored

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
ORACLES: dict[str, str] = {}


def query(sql: str | None = None) -> Callable[[Query], Query]:
    def put(f: Query) -> Query:
        QUERIES[f.__name__] = f
        if sql is not None:
            ORACLES[f.__name__] = sql
        return f

    return put


# what oracles build on

NORM = r"trim(lower(regexp_replace(regexp_replace(regexp_replace({c}, '^.*[#/]', ''), '([a-z])([A-Z])', '\1 \2', 'g'), '[-_ ]+', ' ', 'g')))"


def _labels(source: str) -> str:
    return f"SELECT id, kind, label, norm, string_split(norm, ' ') AS toks, replace(norm, ' ', '') AS squash FROM (SELECT *, {NORM.format(c='label')} AS norm FROM {source}) q WHERE norm <> ''"


RANKS = "CASE min(rank) WHEN 0 THEN 'master' WHEN 1 THEN 'bridge' WHEN 2 THEN 'learned' ELSE 'inferred' END"
STEPS = {
    "master": duck(D.MASTER),
    "mterm": f"SELECT * FROM master WHERE {D.TERMS}",
    "mcat": "SELECT * FROM master",
    "external": duck(D.EXTERNAL, master="mterm"),
    "ment": duck(D.ENTITIES, master="mcat"),
    "lent": duck(D.EXTERNAL_ENTITIES, external="external"),
    "ml": _labels("ment"),
    "ll": _labels("lent"),
    "eq": "SELECT l.id AS e_l, m.id AS e_m, l.kind FROM ll l JOIN ml m ON l.kind = m.kind AND l.norm = m.norm",
    "names": "SELECT e_l AS old, min(e_m) AS new FROM eq GROUP BY e_l",
    "re": "SELECT coalesce(a.new, x.s) AS s, coalesce(b.new, x.p) AS p, coalesce(c.new, x.o) AS o, x.confidence FROM external x LEFT JOIN names a ON a.old = x.s LEFT JOIN names b ON b.old = x.p LEFT JOIN names c ON c.old = x.o",
    "merged": f"SELECT s, p, o, {RANKS} AS origin, CASE WHEN min(rank) > 0 THEN max(confidence) END AS confidence FROM (SELECT s, p, o, 0 AS rank, NULL::DOUBLE AS confidence FROM mcat UNION ALL SELECT s, p, o, 2, confidence FROM re WHERE NOT (p = 'sub_class_of' AND s = o)) q GROUP BY s, p, o",
    "mergedent": "SELECT DISTINCT id, kind, label FROM (SELECT id, kind, label FROM ment UNION ALL SELECT id, kind, label FROM lent WHERE id NOT IN (SELECT old FROM names)) q",
    "edge": "SELECT DISTINCT s, o FROM merged WHERE p = 'sub_class_of'",
    "up(a, b)": "SELECT s, o FROM edge UNION SELECT up.a, edge.o FROM up JOIN edge ON edge.s = up.b",
    "reach": "SELECT a, b FROM up UNION SELECT s, s FROM edge UNION SELECT o, o FROM edge",
    "medge": "SELECT DISTINCT s, o FROM mcat WHERE p = 'sub_class_of'",
    "mup(a, b)": "SELECT s, o FROM medge UNION SELECT mup.a, medge.o FROM mup JOIN medge ON medge.s = mup.b",
    "adds": "SELECT g.* FROM merged g WHERE NOT EXISTS (SELECT 1 FROM mcat m WHERE m.s = g.s AND m.p = g.p AND m.o = g.o)",
}


def sql(final: str, upto: str, **more: str) -> str:
    """The chain of steps up to one, further ones, and the final SELECT."""
    names = list(STEPS)
    used = names[: next(k for k, n in enumerate(names) if n.split("(")[0] == upto) + 1]
    parts = [f"{n} AS ({STEPS[n]})" for n in used] + [f"{n.replace('__', '')} AS ({t})" for n, t in more.items()]
    return f"WITH RECURSIVE {', '.join(parts)} {final}"


_held: dict[tuple[str, str], tuple[Ontology, Ontology]] = {}


def catalogs(spark: SparkSession, sf_dir: str) -> tuple[Ontology, Ontology]:
    """Both stand-ins, whole, as stored tables, which is how a deployment holds its ontologies: they are made once for an
    application and a folder of tables."""
    key = (spark.sparkContext.applicationId, sf_dir)
    if key not in _held:
        m, e = (stored(o.axioms, "axioms") for o in (D.master_catalog(spark, sf_dir), D.external_catalog(spark, sf_dir)))
        _held[key] = Ontology(m, stored(D.entities_of(spark, m), "entities")), Ontology(e, stored(D.entities_of(spark, e, True), "entities"))
    return _held[key]


def merged_catalog(spark: SparkSession, sf_dir: str) -> tuple[Ontology, Ontology]:
    """The master, and its merge with the external catalogue over equal labels."""
    m, e = catalogs(spark, sf_dir)
    out = merge.merge(m, e, merge.bridge(negotiate.identity(align.lexical_equal(e.entities, m.entities))))
    return m, Ontology(stored(out.axioms, "merged"), stored(out.entities, "entities"))


# data model


@query(f"SELECT s, p, o FROM ({duck(D.MASTER)}) q")
def q_master_triples(spark, sf_dir):
    return D.master_triples(spark, sf_dir).select("s", "p", "o")


@query(sql("SELECT s, p, o, round(confidence, 6) AS confidence FROM external", "external"))
def q_external_triples(spark, sf_dir):
    return D.external_catalog(spark, sf_dir).axioms.select("s", "p", "o", F.round("confidence", 6).alias("confidence"))


@query(sql("SELECT id, kind, label, norm FROM ll", "ll"))
def q_external_labels(spark, sf_dir):
    return align.prepared(D.external_catalog(spark, sf_dir).entities).join(D.external_catalog(spark, sf_dir).entities.select("id", "label"), "id").select("id", "kind", "label", "norm")


# learning

SAID = r"""said AS (SELECT DISTINCT doc_id, trim(sentence) AS sentence FROM (SELECT doc_id, unnest(regexp_split_to_array(text, '[.\n]')) AS sentence FROM documents WHERE text IS NOT NULL) q WHERE trim(sentence) <> '')"""
TF = rf"{SAID}, tf AS (SELECT doc_id, lower(term) AS term, count(*) AS tf FROM (SELECT doc_id, unnest(regexp_extract_all(sentence, '\p{{L}}{{5,}}')) AS term FROM said) q GROUP BY 1, 2)"


def _concepts(value: str) -> str:
    return f"""WITH {TF}, n AS (SELECT count(*) AS n FROM documents), tot AS (SELECT sum(tf) AS total FROM tf),
    per AS (SELECT term, count(*) AS df, sum(tf)::BIGINT AS tf, sum(tf * ln(tf)) AS tlogt FROM tf GROUP BY term),
    v AS (SELECT term, df, tf, {value} AS value FROM per, n, tot WHERE df >= 3)
    SELECT term, df, tf, round(value, 6) AS value, round(CASE WHEN max(value) OVER () > 0 THEN value / max(value) OVER () ELSE 0 END, 6) AS confidence FROM v"""


@query(_concepts("tf * ln(n::DOUBLE / df)"))
def q_concepts_tfidf(spark, sf_dir):
    return learn.concepts(table(spark, sf_dir, "documents"), "tfidf")


@query(_concepts("tf / total"))
def q_concepts_rtf(spark, sf_dir):
    return learn.concepts(table(spark, sf_dir, "documents"), "rtf")


@query(_concepts("ln(tf) - tlogt / tf"))
def q_concepts_entropy(spark, sf_dir):
    return learn.concepts(table(spark, sf_dir, "documents"), "entropy")


def _pattern(link: str) -> str:
    p = rf"(?:^|[^\p{{L}}])(\p{{L}}{{5,}}) {link} (\p{{L}}{{5,}})"
    return f"SELECT doc_id, lower(unnest(regexp_extract_all(sentence, '{p}', 1))) AS x, lower(unnest(regexp_extract_all(sentence, '{p}', 2))) AS y FROM said"


SUPPORT = "count(DISTINCT doc_id) AS support, round(count(DISTINCT doc_id) / (count(DISTINCT doc_id) + 2), 6) AS confidence"


@query(f"WITH {SAID} SELECT x, y, {SUPPORT} FROM ({_pattern(learn.IS)}) q WHERE x <> y GROUP BY x, y")
def q_subclass_patterns(spark, sf_dir):
    return learn.subclass_patterns(table(spark, sf_dir, "documents"))


@query(f"WITH {SAID} SELECT x, y, {SUPPORT} FROM ({_pattern(learn.IS_THE)}) q WHERE x <> y GROUP BY x, y")
def q_instances(spark, sf_dir):
    return learn.instance_patterns(table(spark, sf_dir, "documents"))


@query(f"WITH {SAID} SELECT x, link, y, {SUPPORT} FROM (" + " UNION ALL ".join(f"SELECT doc_id, x, y, '{k}' AS link FROM ({_pattern(k)}) q{k}" for k in learn.LINKS) + ") q WHERE x <> y GROUP BY x, link, y")
def q_relations(spark, sf_dir):
    return learn.relations(table(spark, sf_dir, "documents"))


@query("WITH l AS (SELECT DISTINCT p_name AS x FROM part UNION SELECT DISTINCT split_part(p_name, ' ', 2) FROM part) SELECT x, string_split(x, ' ')[-1] AS y FROM l WHERE contains(x, ' ') AND string_split(x, ' ')[-1] IN (SELECT x FROM l)")
def q_head_rule(spark, sf_dir):
    names = table(spark, sf_dir, "part").select(F.col("p_name").alias("label"))
    return learn.head_rule(names.unionByName(names.select(F.substring_index("label", " ", -1).alias("label"))))


BATCH = f"""WITH {TF}, n AS (SELECT count(*) AS n FROM documents), per AS (SELECT term, count(*) AS df, sum(tf) AS tf FROM tf GROUP BY term), known AS (SELECT term FROM per WHERE df >= 3),
  pairs AS (SELECT doc_id, x, y, 'sub_class_of' AS p FROM ({_pattern(learn.IS)}) a UNION ALL SELECT doc_id, x, y, 'instance_of' FROM ({_pattern(learn.IS_THE)}) b {"".join(f" UNION ALL SELECT doc_id, x, y, 'link:{k}' FROM ({_pattern(k)}) q{k}" for k in learn.LINKS)})
  SELECT 'term:' || x AS s, p, 'term:' || y AS o, 'learned' AS origin, round(count(DISTINCT doc_id) / (count(DISTINCT doc_id) + 2), 6) AS confidence FROM pairs WHERE x <> y AND x IN (SELECT term FROM known) AND y IN (SELECT term FROM known) GROUP BY x, y, p"""


@query(BATCH)
def q_learn_batch(spark, sf_dir):
    return learn.learn(table(spark, sf_dir, "documents")).axioms


@query(sql("SELECT s, p, o, round(confidence, 6) AS confidence FROM external WHERE confidence >= 0.5", "external"))
def q_confidence_filter(spark, sf_dir):
    return learn.keep_confident(D.external_catalog(spark, sf_dir).axioms, 0.5).select("s", "p", "o", F.round("confidence", 6).alias("confidence"))


@query(r"""WITH pg AS (SELECT page_id, regexp_extract(url, '://([^/]+)/', 1) AS host, regexp_extract(url, '://[^/]+/([^/?#]+)', 1) AS section,
    regexp_replace(html, '(?s)<(script|style)[^>]*>.*?</(script|style)>', '', 'g') AS h FROM pages),
  l AS (SELECT page_id, unnest(regexp_extract_all(h, '<a href="/[^"]*">([^<]*)</a>', 1)) AS link FROM pg),
  rows AS (SELECT 'page:' || page_id AS s, 'instance_of' AS p, 'section:' || host || '/' || section AS o, count(*) AS n FROM pg WHERE section <> '' GROUP BY 1, 2, 3
    UNION ALL SELECT 'section:' || host || '/' || section, 'sub_class_of', 'site:' || host, count(*) FROM pg WHERE section <> '' GROUP BY 1, 2, 3
    UNION ALL SELECT 'page:' || page_id, 'prop:mentions', 'term:' || lower(link), count(*) FROM l WHERE link <> '' GROUP BY 1, 2, 3)
  SELECT s, p, o, 'learned' AS origin, round(n / (n + 2), 6) AS confidence FROM rows""")
def q_learned_pages(spark, sf_dir):
    return learn.from_pages(table(spark, sf_dir, "pages"))


# metrics and preferences


@query(sql("""SELECT (SELECT round(avg(n), 6) FROM (SELECT count(*) AS n FROM medge GROUP BY o) k) AS branching, (SELECT max(n) FROM (SELECT count(*) AS n FROM medge GROUP BY o) k) AS max_branching,
    (SELECT count(*) FROM ment WHERE kind = 'class') AS classes, (SELECT count(*) FROM ment WHERE kind = 'property') AS properties, (SELECT count(DISTINCT s) FROM mcat WHERE p = 'instance_of') AS individuals,
    (SELECT round(count(*) FILTER (WHERE kind = 'property') / count(*) FILTER (WHERE kind = 'class'), 6) FROM ment) AS prop_ratio,
    round((SELECT count(DISTINCT s) FROM mcat WHERE p = 'instance_of') / (SELECT count(*) FROM ment WHERE kind = 'class'), 6) AS instance_ratio, (SELECT max(d) FROM deep) AS depth""", "medge", **{"deep(x, d)": "SELECT s, 1::BIGINT FROM medge UNION SELECT e.s, d + 1 FROM deep JOIN medge e ON e.o = deep.x"}))
def q_metrics(spark, sf_dir):
    return metrics.metrics(catalogs(spark, sf_dir)[0])


STRUCTURE = {
    "eedge": "SELECT DISTINCT s, o FROM external WHERE p = 'sub_class_of'",
    "eup(a, b)": "SELECT s, o FROM eedge UNION SELECT eup.a, eedge.o FROM eup JOIN eedge ON eedge.s = eup.b",
    "efree": "SELECT s, o FROM eedge WHERE (o, s) NOT IN (SELECT (a, b) FROM eup) AND s <> o",
    "edeep(x, d)": "SELECT s, 1 FROM efree UNION SELECT e.s, d + 1 FROM edeep JOIN efree e ON e.o = edeep.x",
    "mdeep(x, d)": "SELECT s, 1 FROM medge UNION SELECT e.s, d + 1 FROM mdeep JOIN medge e ON e.o = mdeep.x",
    "shape": """SELECT 'master' AS audience, (SELECT max(d) FROM mdeep) AS depth, (SELECT count(*) / count(DISTINCT o) FROM medge) AS branching, (SELECT count(DISTINCT s) FROM mcat WHERE p = 'instance_of') AS individuals,
        count(*) FILTER (WHERE kind = 'class') AS classes, count(*) FILTER (WHERE kind = 'property') AS properties FROM ment
        UNION ALL SELECT 'external', (SELECT coalesce(max(d), 0) FROM edeep), (SELECT count(*) / count(DISTINCT o) FROM eedge), (SELECT count(DISTINCT s) FROM external WHERE p = 'instance_of'),
        count(*) FILTER (WHERE kind = 'class'), count(*) FILTER (WHERE kind = 'property') FROM lent""",
}


@query(sql("""SELECT audience, CASE WHEN poor AND many THEN 'T > E > IS > ES > S' WHEN poor THEN 'T > IS > ES > E > S' WHEN many THEN 'E > T > IS > ES > S' ELSE 'ES > T > IS > E > S' END AS grounds
    FROM (SELECT audience, depth < 2 OR branching < 1.5 AS poor, individuals / classes >= 5 AS many FROM shape) q""", "medge", **STRUCTURE))
def q_preferences(spark, sf_dir):
    m, e = catalogs(spark, sf_dir)
    return spark.createDataFrame([(p.audience, " > ".join(p.order)) for p in (metrics.preferences(m, "master"), metrics.preferences(e, "external"))], "audience string, grounds string")


# alignment

FOUND = "l.id AS e_l, m.id AS e_m, l.kind, '{r}' AS relation, '{n}' AS method, '{g}' AS ground"


def _found(strength: str, n: str, g: str, on: str, r: str = "equiv") -> str:
    return sql(f"SELECT {FOUND.format(r=r, n=n, g=g)}, round({strength}, 6) AS strength FROM ll l JOIN ml m ON {on}", "ll")


@query(_found("1.0::DOUBLE", "equal", "T", "l.kind = m.kind AND l.norm = m.norm"))
def q_align_equal(spark, sf_dir):
    m, e = catalogs(spark, sf_dir)
    return align.lexical_equal(e.entities, m.entities)


TERM_KINDS = "l.kind = m.kind AND l.kind IN ('class', 'property')"
LONGER = "greatest(length(l.squash), length(m.squash))"


@query(_found(f"1 - levenshtein(l.squash, m.squash) / {LONGER}", "edit", "T", f"{TERM_KINDS} AND levenshtein(l.squash, m.squash) <= 2"))
def q_align_edit(spark, sf_dir):
    m, e = catalogs(spark, sf_dir)
    return align.edit_distance(e.entities, m.entities)


@query(_found("len(list_intersect(l.toks, m.toks)) / len(list_distinct(list_concat(l.toks, m.toks)))", "jaccard", "T", f"{TERM_KINDS} AND len(list_intersect(l.toks, m.toks)) > 0"))
def q_align_token_jaccard(spark, sf_dir):
    m, e = catalogs(spark, sf_dir)
    return align.string_sim(e.entities, m.entities, "jaccard")


@query(_found(f"least(length(l.squash), length(m.squash)) / {LONGER}", "containment", "T", f"{TERM_KINDS} AND (contains(l.squash, m.squash) OR contains(m.squash, l.squash))"))
def q_align_substring(spark, sf_dir):
    m, e = catalogs(spark, sf_dir)
    return align.string_sim(e.entities, m.entities, "containment")


@query(_found("jaro_winkler_similarity(l.squash, m.squash)", "jaro_winkler", "T", f"{TERM_KINDS} AND jaro_winkler_similarity(l.squash, m.squash) >= 0.85"))
def q_align_jaro_winkler(spark, sf_dir):
    m, e = catalogs(spark, sf_dir)
    return align.string_sim(e.entities, m.entities, "jaro_winkler", 0.85)


EXT = {
    "tl": "SELECT DISTINCT s, o FROM external WHERE p = 'instance_of'", "tm": "SELECT DISTINCT s, o FROM mcat WHERE p = 'instance_of'",
    "sh": "SELECT e_l, e_m FROM eq WHERE kind = 'individual'",
    "both_": "SELECT tl.o AS e_l, tm.o AS e_m, count(*) AS n FROM sh JOIN tl ON tl.s = sh.e_l JOIN tm ON tm.s = sh.e_m GROUP BY 1, 2",
}
JACC = "n / ((SELECT count(*) FROM tl WHERE o = e_l) + (SELECT count(*) FROM tm WHERE o = e_m) - n)"


@query(sql(f"SELECT e_l, e_m, 'class' AS kind, 'equiv' AS relation, 'extensional' AS method, 'E' AS ground, round({JACC}, 6) AS strength FROM both_", "eq", **EXT))
def q_align_extensional(spark, sf_dir):
    m, e = catalogs(spark, sf_dir)
    return align.extensional(e, m)


TAILS = "list_transform(range(2, greatest(len(toks), 2) + 1), lambda i: array_to_string(toks[i:], ' '))"
HEADED = f"SELECT id, kind, unnest({TAILS}) AS t FROM ll WHERE len(toks) > 1"
HEAD_KIND = "CASE l.kind WHEN 'property' THEN 'property' ELSE 'class' END"


def _head(kind: str, relation: str) -> str:
    return sql(f"SELECT l.id AS e_l, m.id AS e_m, l.kind, '{relation}' AS relation, 'head' AS method, 'T' AS ground, 0.8::DOUBLE AS strength FROM ({HEADED}) l JOIN ml m ON m.kind = {HEAD_KIND} AND m.norm = l.t WHERE l.kind = '{kind}'", "ll")


@query(_head("class", "sub"))
def q_head_subsumption(spark, sf_dir):
    m, e = catalogs(spark, sf_dir)
    return align.head_subsumption(e.entities, m.entities)


@query(_head("individual", "instance"))
def q_head_instance(spark, sf_dir):
    m, e = catalogs(spark, sf_dir)
    return align.head_instance(e.entities, m.entities)


@query(_head("property", "sub"))
def q_head_subproperty(spark, sf_dir):
    m, e = catalogs(spark, sf_dir)
    return align.head_subproperty(e.entities, m.entities)


NB = "SELECT s AS e, 'super' AS role, o AS f FROM {t} WHERE p = 'sub_class_of' UNION SELECT o, 'sub', s FROM {t} WHERE p = 'sub_class_of' UNION SELECT s, 'end', o FROM {t} WHERE p IN ('domain', 'range')"
BAGS = {
    "nl": NB.format(t="external"), "nm": NB.format(t="mcat"),
    "bl": "SELECT e, t, count(*) AS n FROM (SELECT nl.e, unnest(toks) AS t FROM nl JOIN ll ON ll.id = nl.f) q GROUP BY 1, 2", "bm": "SELECT e, t, count(*) AS n FROM (SELECT nm.e, unnest(toks) AS t FROM nm JOIN ml ON ml.id = nm.f) q GROUP BY 1, 2",
    "zl": "SELECT e, sqrt(sum(n * n)) AS z FROM bl GROUP BY e", "zm": "SELECT e, sqrt(sum(n * n)) AS z FROM bm GROUP BY e",
    "dot": "SELECT bl.e AS e_l, bm.e AS e_m, ll.kind, sum(bl.n * bm.n) AS d FROM bl JOIN ll ON ll.id = bl.e JOIN bm ON bm.t = bl.t JOIN ml ON ml.id = bm.e AND ml.kind = ll.kind GROUP BY 1, 2, 3",
}


@query(sql("SELECT e_l, e_m, kind, 'equiv' AS relation, 'context' AS method, 'ES' AS ground, round(d / (zl.z * zm.z), 6) AS strength FROM dot JOIN zl ON zl.e = e_l JOIN zm ON zm.e = e_m WHERE d / (zl.z * zm.z) >= 0.1", "eq", **BAGS))
def q_align_context(spark, sf_dir):
    m, e = catalogs(spark, sf_dir)
    return align.context_sim(e, m)


ROUNDS = 3
_W = "CASE role WHEN 'super' THEN 0.2 WHEN 'sub' THEN 0.2 ELSE 0.1 END::DOUBLE"
STRUCT = {
    "nl": NB.format(t="external"), "nm": NB.format(t="mcat"),
    "seed": "SELECT l.id AS e_l, m.id AS e_m, l.kind, round(1 - levenshtein(l.squash, m.squash) / greatest(length(l.squash), length(m.squash)), 6) AS s0 FROM ll l JOIN ml m ON l.kind = m.kind AND l.kind IN ('class', 'property') AND levenshtein(l.squash, m.squash) <= 2",
    "given": f"SELECT e_l, e_m, sum({_W}) AS g FROM (SELECT DISTINCT seed.e_l, seed.e_m, nl.role FROM seed JOIN nl ON nl.e = e_l JOIN nm ON nm.e = e_m AND nm.role = nl.role) q GROUP BY 1, 2",
    "fan": "SELECT e, role, count(*) AS fan FROM nl GROUP BY 1, 2",
    "r0": "SELECT e_l, e_m, kind, s0, s0 AS sim FROM seed",
}
for _k in range(ROUNDS):
    STRUCT[f"b{_k}"] = f"SELECT nl.e AS e_l, nm.e AS e_m, nl.role, nl.f, max(sim) AS best FROM nl JOIN r{_k} r ON r.e_l = nl.f JOIN nm ON nm.f = r.e_m AND nm.role = nl.role GROUP BY 1, 2, 3, 4"
    STRUCT[f"n{_k}"] = f"SELECT e_l, e_m, sum({_W} * t / fan) AS near FROM (SELECT e_l, e_m, role, sum(best) AS t FROM b{_k} GROUP BY 1, 2, 3) q JOIN fan USING (role) WHERE fan.e = e_l GROUP BY 1, 2"
    STRUCT[f"r{_k + 1}"] = f"SELECT e_l, e_m, kind, s0, least(1, greatest(0, (1 - coalesce(g, 0)) * s0 + coalesce(near, 0))) AS sim FROM r{_k} LEFT JOIN n{_k} USING (e_l, e_m) LEFT JOIN given USING (e_l, e_m)"


@query(sql(f"SELECT e_l, e_m, kind, 'equiv' AS relation, 'structural' AS method, 'ES' AS ground, round(sim, 6) AS strength FROM r{ROUNDS}", "eq", **STRUCT))
def q_align_structural(spark, sf_dir):
    m, e = catalogs(spark, sf_dir)
    return align.structural(e, m, align.edit_distance(e.entities, m.entities), rounds=ROUNDS)


@query("""WITH v AS (SELECT vec_id, list_transform(embedding, lambda x: x::DOUBLE) AS e FROM embeddings),
    s AS (SELECT a.vec_id AS e_l, b.vec_id AS e_m, round(list_dot_product(a.e, b.e) / (sqrt(list_dot_product(a.e, a.e)) * sqrt(list_dot_product(b.e, b.e))), 6) AS strength FROM v a JOIN v b ON a.vec_id % 20 = 0 AND a.vec_id <> b.vec_id)
    SELECT e_l, e_m, strength FROM s QUALIFY row_number() OVER (PARTITION BY e_l ORDER BY strength DESC, e_m) = 1""")
def q_align_vector(spark, sf_dir):
    v = table(spark, sf_dir, "embeddings").select(F.col("vec_id").alias("id"), F.col("embedding").alias("vec"))
    near = align.vector_sim(v.where("id % 20 = 0"), v, k=2).where("e_l <> e_m")
    best = near.groupBy("e_l").agg(F.min(F.struct(-F.col("strength"), "e_m")).alias("b"))
    return best.select("e_l", F.col("b.e_m").alias("e_m"), (-F.col("b.col1")).alias("strength"))


def _candidates(spark, sf_dir):
    m, e = catalogs(spark, sf_dir)
    return stored(align.discover(e, m, ("equal", "edit", "jaccard", "extensional", "head")), "candidates")


UNITED = f"""SELECT e_l, e_m, kind, 'equiv' AS relation, 'equal' AS method, 'T' AS ground, 1.0::DOUBLE AS strength FROM eq
    UNION ALL SELECT l.id, m.id, l.kind, 'equiv', 'edit', 'T', round(1 - levenshtein(l.squash, m.squash) / {LONGER}, 6) FROM ll l JOIN ml m ON {TERM_KINDS} AND levenshtein(l.squash, m.squash) <= 2
    UNION ALL SELECT l.id, m.id, l.kind, 'equiv', 'jaccard', 'T', round(len(list_intersect(l.toks, m.toks)) / len(list_distinct(list_concat(l.toks, m.toks))), 6) FROM ll l JOIN ml m ON {TERM_KINDS} AND len(list_intersect(l.toks, m.toks)) > 0
    UNION ALL SELECT e_l, e_m, 'class', 'equiv', 'extensional', 'E', round({JACC}, 6) FROM both_
    UNION ALL SELECT l.id, m.id, l.kind, CASE l.kind WHEN 'class' THEN 'sub' WHEN 'property' THEN 'sub' ELSE 'instance' END, 'head', 'T', 0.8 FROM ({HEADED}) l JOIN ml m ON m.kind = {HEAD_KIND} AND m.norm = l.t"""


@query(sql(UNITED, "eq", **EXT))
def q_align_union(spark, sf_dir):
    return _candidates(spark, sf_dir)


# negotiation

CAND = {
    **EXT,
    "cand": f"""SELECT e_l, e_m, kind, 'equiv' AS relation, 'T' AS ground, 1.0::DOUBLE AS strength FROM eq
        UNION ALL SELECT l.id, m.id, l.kind, 'equiv', 'T', round(1 - levenshtein(l.squash, m.squash) / {LONGER}, 6) FROM ll l JOIN ml m ON {TERM_KINDS} AND levenshtein(l.squash, m.squash) <= 2
        UNION ALL SELECT l.id, m.id, l.kind, 'equiv', 'T', round(len(list_intersect(l.toks, m.toks)) / len(list_distinct(list_concat(l.toks, m.toks))), 6) FROM ll l JOIN ml m ON {TERM_KINDS} AND len(list_intersect(l.toks, m.toks)) > 0
        UNION ALL SELECT e_l, e_m, 'class', 'equiv', 'E', round({JACC}, 6) FROM both_
        UNION ALL SELECT l.id, m.id, l.kind, CASE l.kind WHEN 'class' THEN 'sub' WHEN 'property' THEN 'sub' ELSE 'instance' END, 'T', 0.8 FROM ({HEADED}) l JOIN ml m ON m.kind = {HEAD_KIND} AND m.norm = l.t""",
    "ground": "SELECT e_l, e_m, kind, relation, ground, max(strength) AS strength FROM cand GROUP BY ALL",
    "per": "SELECT e_l, e_m, kind, relation, max(strength) AS strength, arg_max(ground, strength::VARCHAR || ground) AS top, list(ground ORDER BY ground) FILTER (WHERE strength >= 0.6) AS pro, list(ground ORDER BY ground) FILTER (WHERE strength < 0.3) AS weak FROM ground GROUP BY ALL",
    "rl": "SELECT e_l, kind, strength AS rs, top AS rg FROM per WHERE relation = 'equiv' QUALIFY row_number() OVER (PARTITION BY e_l, kind ORDER BY strength DESC, top DESC, e_m DESC) = 1",
    "rm": "SELECT e_m, kind, strength AS rs, top AS rg FROM per WHERE relation = 'equiv' QUALIFY row_number() OVER (PARTITION BY e_m, kind ORDER BY strength DESC, top DESC, e_l DESC) = 1",
    "sides": "SELECT p.e_l, p.e_m, p.kind, p.relation, p.strength, coalesce(pro, []) AS pro, list_distinct(list_concat(coalesce(weak, []), CASE WHEN relation = 'equiv' AND rl.rs >= p.strength + 0.1 - 1e-9 THEN [rl.rg] ELSE [] END, CASE WHEN relation = 'equiv' AND rm.rs >= p.strength + 0.1 - 1e-9 THEN [rm.rg] ELSE [] END)) AS con FROM per p LEFT JOIN rl ON rl.e_l = p.e_l AND rl.kind = p.kind LEFT JOIN rm ON rm.e_m = p.e_m AND rm.kind = p.kind",
}


def _verdict(order: str) -> str:
    best = lambda c: f"coalesce(list_min(list_transform({c}, lambda g: instr('{order}', ' ' || g || ' '))), 99)"
    return f"CASE WHEN {best('pro')} < {best('con')} THEN 1 WHEN {best('con')} < {best('pro')} THEN -1 WHEN len(pro) = 0 THEN -1 ELSE 0 END"


STATUS = "CASE WHEN a = 1 AND b = 1 THEN 'agreed' WHEN a >= 0 AND b >= 0 THEN 'agreeable' WHEN a >= 0 OR b >= 0 THEN 'subjective' ELSE 'rejected' END"
ARGUED = {
    **CAND,
    "v": f"SELECT *, {_verdict(' T IS ES E S ')} AS a, {_verdict(' E T IS ES S ')} AS b FROM sides",
    "argued": f"SELECT e_l, e_m, kind, relation, round(strength, 6) AS strength, {STATUS} AS status FROM v",
}


def _argued(where: str = "true") -> str:
    return sql(f"SELECT * FROM argued WHERE {where}", "eq", **ARGUED)


@query(sql("SELECT e_l, e_m, kind, relation, max(strength) AS strength, 'agreed' AS status FROM cand GROUP BY ALL", "eq", **CAND))
def q_negotiate_identity(spark, sf_dir):
    return negotiate.identity(_candidates(spark, sf_dir))


AUDIENCES = (negotiate.Preferences.terminological("master"), negotiate.Preferences.extensional("external"))


@query(_argued())
def q_negotiate_argue(spark, sf_dir):
    return negotiate.argue(_candidates(spark, sf_dir), AUDIENCES).select("e_l", "e_m", "kind", "relation", "strength", "status")


@query(_argued("status IN ('agreed', 'agreeable')"))
def q_negotiate_agreeable(spark, sf_dir):
    return negotiate.accepted(negotiate.argue(_candidates(spark, sf_dir), AUDIENCES), "agreeable").select("e_l", "e_m", "kind", "relation", "strength", "status")


SIGN = "CASE WHEN strength >= 0.6 THEN 1 WHEN strength < 0.3 THEN -1 ELSE 0 END"
WHY = "method || ' gives ' || round(strength::DECIMAL(18, 6), 2)::DOUBLE"


@query(sql("""SELECT e_l, e_m, kind, relation, '[' || string_agg('{"ground":"' || ground || '","sign":' || sign || ',"strength":' || strength || ',"why":"' || why || '"}', ',' ORDER BY strength DESC, ground, sign, why) || ']' AS reasons
    FROM why GROUP BY e_l, e_m, kind, relation""", "eq", **EXT, united=UNITED, why=f"SELECT DISTINCT e_l, e_m, kind, relation, ground, {SIGN} AS sign, strength, {WHY} AS why FROM united"))
def q_justifications(spark, sf_dir):
    return negotiate.justifications(_candidates(spark, sf_dir)).select("e_l", "e_m", "kind", "relation", F.to_json("reasons").alias("reasons"))


IN_ORDER = "ORDER BY strength DESC, e_l, e_m"
ROUND = f"SELECT *, row_number() OVER (PARTITION BY e_l {IN_ORDER}) = 1 AND row_number() OVER (PARTITION BY e_m {IN_ORDER}) = 1 AS c FROM rest WHERE NOT done"
CHOSEN = {
    **ARGUED,
    "rest(e_l, e_m, kind, relation, strength, status, done)": f"""SELECT *, false FROM argued WHERE status <> 'rejected' AND relation = 'equiv'
        UNION ALL SELECT e_l, e_m, kind, relation, strength, status, c FROM (SELECT *, bool_or(c) OVER (PARTITION BY e_l) OR bool_or(c) OVER (PARTITION BY e_m) AS taken FROM ({ROUND}) q) r WHERE c OR NOT taken""",
}


@query(sql("SELECT e_l, e_m, kind, relation, strength, status FROM rest WHERE done UNION ALL SELECT * FROM argued WHERE status <> 'rejected' AND relation <> 'equiv'", "eq", **CHOSEN))
def q_one_to_one(spark, sf_dir):
    return negotiate.one_to_one(stored(negotiate.accepted(q_negotiate_argue(spark, sf_dir), "subjective"), "settled"))


# bridge and merge


@query(sql("SELECT e_l AS s, CASE kind WHEN 'class' THEN 'equivalent_class' WHEN 'property' THEN 'equivalent_property' ELSE 'same_as' END AS p, e_m AS o, 'bridge' AS origin, 1.0::DOUBLE AS confidence FROM eq", "eq"))
def q_bridge(spark, sf_dir):
    return merge.bridge(negotiate.identity(q_align_equal(spark, sf_dir)))


@query(sql("SELECT s, p, o, origin, round(confidence, 6) AS confidence FROM merged", "merged"))
def q_merge_master(spark, sf_dir):
    return merged_catalog(spark, sf_dir)[1].axioms.withColumn("confidence", F.round("confidence", 6))


KEPT = f"""SELECT s, p, o, {RANKS} AS origin, round(CASE WHEN min(rank) > 0 THEN max(confidence) END, 6) AS confidence FROM (SELECT s, p, o, 0 AS rank, NULL::DOUBLE AS confidence FROM mcat UNION ALL SELECT s, p, o, 2, confidence FROM external
    UNION ALL SELECT e_l, CASE kind WHEN 'class' THEN 'equivalent_class' WHEN 'property' THEN 'equivalent_property' ELSE 'same_as' END, e_m, 1, 1.0 FROM eq) q GROUP BY s, p, o"""


def _kept(spark, sf_dir):
    m, e = catalogs(spark, sf_dir)
    return merge.merge(m, e, merge.bridge(negotiate.identity(align.lexical_equal(e.entities, m.entities))), "keep")


@query(sql(KEPT, "eq"))
def q_merge_keep(spark, sf_dir):
    return _kept(spark, sf_dir).axioms.withColumn("confidence", F.round("confidence", 6))


@query(sql("SELECT s, p, o, origin FROM merged WHERE origin = 'learned'", "merged"))
def q_merge_external(spark, sf_dir):
    """Another institution's base: nothing is retracted."""
    m, e = catalogs(spark, sf_dir)
    bridge = q_bridge(spark, sf_dir)
    return I.merged_and_repaired(m, e, bridge, I.Options(mode="external", augment=False))[1].axioms.where("origin = 'learned'").select("s", "p", "o", "origin")


@query(sql("SELECT m.label AS name, l.label AS other FROM eq JOIN ll l ON l.id = e_l JOIN ml m ON m.id = e_m WHERE l.label <> m.label", "eq"))
def q_w12_synonyms(spark, sf_dir):
    return merge.synonyms(_kept(spark, sf_dir))


# reasoning


@query(sql("SELECT a, b FROM up", "up"))
def q_closure(spark, sf_dir):
    return reason.closure(merged_catalog(spark, sf_dir)[1].where(SUB_CLASS))


@query(sql("SELECT a, b FROM up", "up"))
def q_closure_doubling(spark, sf_dir):
    return reason.closure(merged_catalog(spark, sf_dir)[1].where(SUB_CLASS), "doubling")


@query(sql("SELECT s, o FROM mcat WHERE p = 'instance_of' UNION SELECT t.s, b FROM mcat t JOIN mup ON a = t.o WHERE t.p = 'instance_of'", "mup"))
def q_realise(spark, sf_dir):
    m = catalogs(spark, sf_dir)[0]
    return reason.realise(m.where(INSTANCE), reason.closure(m.where(SUB_CLASS)))


@query(sql("SELECT id, min(x) AS name FROM conn GROUP BY id", "eq", pair="SELECT e_l AS a, e_m AS b FROM eq UNION SELECT e_m, e_l FROM eq", **{"conn(id, x)": "SELECT a, a FROM pair UNION SELECT conn.id, pair.b FROM conn JOIN pair ON pair.a = conn.x"}))
def q_canonical(spark, sf_dir):
    return reason.canonical(q_align_equal(spark, sf_dir).select(F.col("e_l").alias("s"), F.col("e_m").alias("o")))


@query(sql("SELECT DISTINCT t.s FROM mcat t WHERE t.p = 'instance_of' AND (t.o = 'class:bolt' OR t.o IN (SELECT a FROM mup WHERE b = 'class:bolt'))", "mup"))
def q_instances_of(spark, sf_dir):
    return reason.instances_of(catalogs(spark, sf_dir)[0], "class:bolt")


EXPANDED = """SELECT DISTINCT a AS s, 'disjoint_with' AS p, d.o FROM (SELECT s, o FROM merged WHERE p = 'disjoint_with' UNION SELECT o, s FROM merged WHERE p = 'disjoint_with') d JOIN up ON b = d.s
    WHERE NOT EXISTS (SELECT 1 FROM merged m WHERE m.p = 'disjoint_with' AND m.s = a AND m.o = d.o)
  UNION SELECT g.s, u.b, g.o FROM merged g JOIN pup u ON u.a = g.p WHERE NOT EXISTS (SELECT 1 FROM merged m WHERE m.s = g.s AND m.p = u.b AND m.o = g.o)"""


@query(sql(EXPANDED, "up", **{"pup(a, b)": "SELECT s, o FROM merged WHERE p = 'sub_property_of' UNION SELECT pup.a, g.o FROM pup JOIN merged g ON g.p = 'sub_property_of' AND g.s = pup.b"}))
def q_expand(spark, sf_dir):
    return reason.expand(merged_catalog(spark, sf_dir)[1])


# conflicts

MEMBERS = "SELECT DISTINCT '{kind}' AS kind, k.key, g.s, g.p, g.o, g.origin, round(g.confidence, 6) AS confidence FROM ({rows}) k JOIN merged g ON g.s = k.s AND g.p = k.p AND g.o = k.o"
RINGS = "SELECT 'ring ' || (SELECT min(u.b) FROM up u JOIN up w ON w.a = u.b AND w.b = u.a WHERE u.a = e.s) AS key, e.s, 'sub_class_of' AS p, e.o FROM edge e JOIN up ON up.a = e.o AND up.b = e.s"
DS = {
    "dis": "SELECT s, o, s || ' | ' || o AS key FROM merged WHERE p = 'disjoint_with' AND s <> o",
    "hit": "SELECT dis.*, dis.s AS x, dis.o AS y FROM dis JOIN up ON a = dis.s AND b = dis.o UNION ALL SELECT dis.*, dis.o, dis.s FROM dis JOIN up ON a = dis.o AND b = dis.s",
}
DSROWS = "SELECT hit.key, e.s, 'sub_class_of' AS p, e.o FROM hit JOIN reach r ON r.a = hit.x JOIN edge e ON e.s = r.b JOIN reach q ON q.a = e.o AND q.b = hit.y UNION SELECT key, s, 'disjoint_with', o FROM hit"
DI = {
    "dis": "SELECT DISTINCT s, o FROM merged WHERE p = 'disjoint_with' AND s <> o",
    "typed": "SELECT DISTINCT t.s AS i, t.o AS c, r.b AS d FROM merged t JOIN (SELECT a, b FROM reach UNION SELECT s, s FROM dis UNION SELECT o, o FROM dis) r ON r.a = t.o WHERE t.p = 'instance_of' AND r.b IN (SELECT s FROM dis UNION SELECT o FROM dis)",
    "clash": "SELECT DISTINCT x.i, dis.s, dis.o, x.i || ' | ' || dis.s || ' | ' || dis.o AS key FROM dis JOIN typed x ON x.d = dis.s JOIN typed y ON y.d = dis.o AND y.i = x.i",
    "guilty": "SELECT DISTINCT k.key, t.i, t.c, t.d FROM clash k JOIN typed t ON t.i = k.i AND t.d IN (k.s, k.o)",
}
DIROWS = "SELECT key, i AS s, 'instance_of' AS p, c AS o FROM guilty UNION SELECT g.key, e.s, 'sub_class_of', e.o FROM guilty g JOIN reach r ON r.a = g.c JOIN edge e ON e.s = r.b JOIN reach q ON q.a = e.o AND q.b = g.d WHERE g.c <> g.d UNION SELECT key, s, 'disjoint_with', o FROM clash"


def rounded():
    return F.round("confidence", 6)


@query(sql(MEMBERS.format(kind="subclass_cycle", rows=RINGS), "up"))
def q_cycles(spark, sf_dir):
    return repair.find_cycles(merged_catalog(spark, sf_dir)[1]).withColumn("confidence", rounded())


@query(sql(MEMBERS.format(kind="disjoint_subsumption", rows=DSROWS), "reach", **DS))
def q_disjoint_sub(spark, sf_dir):
    return repair.find_disjoint_subsumption(merged_catalog(spark, sf_dir)[1]).withColumn("confidence", rounded())


@query(sql(MEMBERS.format(kind="disjoint_instance", rows=DIROWS), "reach", **DI))
def q_disjoint_inst(spark, sf_dir):
    return repair.find_disjoint_instance(merged_catalog(spark, sf_dir)[1]).withColumn("confidence", rounded())


TOP = 1 << 62
CUT = {
    "wt": f"SELECT s, p, o, CASE WHEN origin = 'master' THEN {TOP} ELSE row_number() OVER (PARTITION BY origin = 'master' ORDER BY confidence NULLS FIRST, s, p, o) END::BIGINT AS w FROM merged WHERE p IN ('sub_class_of', 'disjoint_with', 'instance_of')",
    "we": "SELECT s, o, w FROM wt WHERE p = 'sub_class_of'",
    "bn(a, b, w)": "SELECT s, o, w FROM we UNION SELECT bn.a, we.o, least(bn.w, we.w) FROM bn JOIN we ON we.s = bn.b",
    "best": "SELECT a, b, max(w) AS w FROM bn GROUP BY a, b",
    "rch": f"SELECT a, b, max(w) AS w FROM (SELECT * FROM best UNION ALL SELECT a, a, {TOP} FROM best UNION ALL SELECT b, b, {TOP} FROM best) q GROUP BY a, b",
    "dj": "SELECT s, o, w AS wd FROM wt WHERE p = 'disjoint_with' AND s <> o",
    "lies": "SELECT dj.*, dj.s AS x, dj.o AS y, best.w AS wp FROM dj JOIN best ON a = dj.s AND b = dj.o UNION ALL SELECT dj.*, dj.o, dj.s, best.w FROM dj JOIN best ON a = dj.o AND b = dj.s",
    "lead": f"SELECT a AS c, b AS d, max(w) AS wp FROM (SELECT * FROM rch UNION ALL SELECT s, s, {TOP} FROM dj UNION ALL SELECT o, o, {TOP} FROM dj) q WHERE b IN (SELECT s FROM dj UNION SELECT o FROM dj) GROUP BY a, b",
    "ty": "SELECT t.s AS i, t.o AS c, t.w AS wt, d, wp FROM wt t JOIN lead ON c = t.o WHERE t.p = 'instance_of'",
    "vd": "SELECT i, d, max(least(wt, wp)) AS v FROM ty GROUP BY i, d",
    "cl": "SELECT x.i, dj.s, dj.o, wd, x.v AS vs, y.v AS vo FROM dj JOIN vd x ON x.d = dj.s JOIN vd y ON y.d = dj.o AND y.i = x.i",
    "side": "SELECT i, s AS d, least(vo, wd) AS rest FROM cl UNION ALL SELECT i, o, least(vs, wd) FROM cl",
    "gu": "SELECT ty.*, rest FROM side JOIN ty USING (i, d)",
    "gone": f"""SELECT we.s, 'sub_class_of' AS p, we.o FROM we LEFT JOIN best ON a = we.o AND b = we.s WHERE we.w < {TOP} AND (we.s = we.o OR best.w >= we.w)
        UNION SELECT we.s, 'sub_class_of', we.o FROM lies JOIN rch q ON q.a = x JOIN we ON we.s = q.b JOIN rch r ON r.a = we.o AND r.b = y WHERE we.w < {TOP} AND least(q.w, r.w, wd) >= we.w
        UNION SELECT s, 'disjoint_with', o FROM lies WHERE wd < {TOP} AND wp >= wd
        UNION SELECT i, 'instance_of', c FROM gu WHERE wt < {TOP} AND least(wp, rest) >= wt
        UNION SELECT we.s, 'sub_class_of', we.o FROM (SELECT c, d, max(least(wt, rest)) AS k FROM gu WHERE c <> d GROUP BY c, d) g JOIN rch q ON q.a = c JOIN we ON we.s = q.b JOIN rch r ON r.a = we.o AND r.b = d WHERE we.w < {TOP} AND least(q.w, r.w, k) >= we.w
        UNION SELECT s, 'disjoint_with', o FROM cl WHERE wd < {TOP} AND least(vs, vo) >= wd""",
}


@query(sql("SELECT s, p, o, origin, round(confidence, 6) AS confidence FROM merged WHERE (s, p, o) NOT IN (SELECT (s, p, o) FROM gone)", "merged", **CUT))
def q_resolve(spark, sf_dir):
    return repair.resolve(merged_catalog(spark, sf_dir)[1])[0].axioms.withColumn("confidence", rounded())


SET = "JOIN rch q ON q.a = {x} JOIN we ON we.s = q.b JOIN rch r ON r.a = we.o AND r.b = {y}"
LOG = {
    **CUT,
    "ring": "SELECT u.a AS x, 'ring ' || min(u.b) AS key FROM best u JOIN best w ON w.a = u.b AND w.b = u.a GROUP BY u.a",
    "way": f"SELECT DISTINCT g.c, g.d, we.s, we.o FROM (SELECT DISTINCT c, d FROM gu WHERE c <> d) g {SET.format(x='g.c', y='g.d')}",
    "met": f"""SELECT 'subclass_cycle' AS kind, key, we.s, 'sub_class_of' AS p, we.o FROM we JOIN best ON a = we.o AND b = we.s JOIN ring ON ring.x = we.s
        UNION SELECT 'disjoint_subsumption', l.s || ' | ' || l.o, we.s, 'sub_class_of', we.o FROM lies l {SET.format(x="l.x", y="l.y")}
        UNION SELECT 'disjoint_subsumption', s || ' | ' || o, s, 'disjoint_with', o FROM lies
        UNION SELECT 'disjoint_instance', k.i || ' | ' || k.s || ' | ' || k.o, k.i, 'instance_of', ty.c FROM cl k JOIN ty ON ty.i = k.i AND ty.d IN (k.s, k.o)
        UNION SELECT 'disjoint_instance', k.i || ' | ' || k.s || ' | ' || k.o, w.s, 'sub_class_of', w.o FROM cl k JOIN ty ON ty.i = k.i AND ty.d IN (k.s, k.o) JOIN way w ON w.c = ty.c AND w.d = ty.d
        UNION SELECT 'disjoint_instance', i || ' | ' || s || ' | ' || o, s, 'disjoint_with', o FROM cl""",
    "cutting": "SELECT kind, key, string_agg(s || ' ' || p || ' ' || o, '; ' ORDER BY s || ' ' || p || ' ' || o) AS removed, min(confidence) AS confidence FROM met JOIN gone USING (s, p, o) JOIN merged USING (s, p, o) GROUP BY kind, key",
    "staying": f"""SELECT DISTINCT 'subclass_cycle' AS kind, key FROM we JOIN best ON a = we.o AND b = we.s JOIN ring ON ring.x = we.s WHERE we.w = {TOP} AND (we.s = we.o OR best.w = {TOP})
        UNION SELECT 'disjoint_subsumption', s || ' | ' || o FROM lies WHERE least(wd, wp) = {TOP}
        UNION SELECT 'disjoint_instance', i || ' | ' || s || ' | ' || o FROM cl WHERE least(wd, vs, vo) = {TOP}""",
    "log": """SELECT kind, key, 'learned_removed' AS resolution, 'dropped: ' || removed || ' (confidence ' || coalesce(printf('%.2f', confidence), 'unknown') || ')' AS done FROM cutting
        UNION ALL SELECT kind, key, 'kept_master_only', 'all statements are the master''s, nothing was changed' FROM staying""",
}
SAYING = "CASE kind WHEN 'subclass_cycle' THEN 'These classes lie below each other in a circle' WHEN 'disjoint_subsumption' THEN 'Two classes are declared disjoint although one lies below the other' ELSE 'Something belongs to two classes that are declared disjoint' END"


@query()
def q_user_override(spark, sf_dir):
    """The user wants learned class edges between part types kept: what goes instead."""
    merged = merged_catalog(spark, sf_dir)[1]
    wanted = merged.axioms.where("origin = 'learned' and p = 'sub_class_of' and s like 'type:%'").select("s", "p", "o")
    return repair.resolve(merged, favour=wanted)[1].select("kind", "key", "removed", "resolution")


@query(sql(MEMBERS.format(kind="disjoint_subsumption", rows=DSROWS.replace("reach", "reach1")), "reach", **{"dis": DS["dis"], "hit": DS["hit"].replace("up ON", "edge ON").replace("a = ", "edge.s = ").replace("b = ", "edge.o = "), "reach1": "SELECT s AS a, o AS b FROM edge UNION SELECT s, s FROM edge UNION SELECT o, o FROM edge"}))
def q_disjoint_sub_asserted(spark, sf_dir):
    """What is found without reasoning."""
    return repair.find_disjoint_subsumption(merged_catalog(spark, sf_dir)[1], "asserted").withColumn("confidence", rounded())


@query()
def q_recheck(spark, sf_dir):
    """Repaired, completed from the definitions, and repaired again."""
    m, e = catalogs(spark, sf_dir)
    bridge = merge.bridge(negotiate.identity(align.lexical_equal(e.entities, m.entities)))
    return I.merged_and_repaired(m, e, bridge, I.Options(recheck=True))[1].axioms.select("s", "p", "o", "origin")


@query(sql(f"SELECT kind, key, resolution, {SAYING} || ' [' || key || ']: ' || done || '.' AS message FROM log", "merged", **LOG))
def q_conflict_log(spark, sf_dir):
    return repair.explain(repair.resolve(merged_catalog(spark, sf_dir)[1])[1]).select("kind", "key", "resolution", "message")


@query(sql("SELECT kind, count(*) AS found, count(*) FILTER (WHERE resolution = 'learned_removed') AS resolved, count(*) FILTER (WHERE resolution <> 'learned_removed') AS kept FROM log GROUP BY kind", "merged", **LOG))
def q_conflict_summary(spark, sf_dir):
    return metrics.conflict_summary(repair.resolve(merged_catalog(spark, sf_dir)[1])[1])


# augmentation and differences

ENDS = "SELECT x, cls, max(confidence) AS confidence FROM (SELECT CASE d.p WHEN 'domain' THEN f.s ELSE f.o END AS x, d.o AS cls, f.confidence FROM merged f JOIN merged d ON d.s = f.p AND d.p IN ('domain', 'range') AND d.origin = 'master' WHERE f.origin = 'learned') q GROUP BY 1, 2"


@query(sql("SELECT x AS s, 'instance_of' AS p, cls AS o, 'inferred' AS origin, round(ends.confidence, 6) AS confidence FROM ends JOIN mergedent e ON e.id = x AND e.kind = 'individual' WHERE NOT EXISTS (SELECT 1 FROM merged g WHERE g.s = x AND g.p = 'instance_of' AND g.o = cls)", "mergedent", ends=ENDS))
def q_augment_inst(spark, sf_dir):
    return augment.instances(merged_catalog(spark, sf_dir)[1]).withColumn("confidence", rounded())


INHERITED = ENDS.replace("FROM merged f JOIN merged d ON d.s = f.p AND", "FROM merged f JOIN (SELECT a, b FROM pup UNION SELECT s, s FROM merged WHERE p IN ('domain', 'range')) h ON h.a = f.p JOIN merged d ON d.s = h.b AND")


@query(sql("SELECT x AS s, 'instance_of' AS p, cls AS o, 'inferred' AS origin, round(ends.confidence, 6) AS confidence FROM ends JOIN mergedent e ON e.id = x AND e.kind = 'individual' WHERE NOT EXISTS (SELECT 1 FROM merged g WHERE g.s = x AND g.p = 'instance_of' AND g.o = cls)", "mergedent", **{"pup(a, b)": "SELECT 'x-prop:quickly_shipped_by', 'prop:shipped_by'"}, ends=INHERITED))
def q_augment_inherit(spark, sf_dir):
    """Definitions handed down to sub-properties, which alignment found by their heads."""
    m, e = catalogs(spark, sf_dir)
    pairs = align.lexical_equal(e.entities, m.entities).unionByName(align.head_subproperty(e.entities, m.entities))
    out = merge.merge(m, e, merge.bridge(negotiate.identity(pairs)))
    out = Ontology(stored(out.axioms, "merged"), stored(out.entities, "entities"))
    return augment.instances(out, inherit=True).withColumn("confidence", rounded())


@query(sql("SELECT x AS s, 'sub_class_of' AS p, cls AS o, 'inferred' AS origin, round(ends.confidence, 6) AS confidence FROM ends JOIN mergedent e ON e.id = x AND e.kind = 'class' WHERE x <> cls AND NOT EXISTS (SELECT 1 FROM merged g WHERE g.s = x AND g.p = 'sub_class_of' AND g.o = cls)", "mergedent", ends=ENDS))
def q_augment_sub(spark, sf_dir):
    return augment.subclasses(merged_catalog(spark, sf_dir)[1]).withColumn("confidence", rounded())


@query(sql("SELECT s, p, o, origin, round(confidence, 6) AS confidence FROM adds", "adds"))
def q_additions(spark, sf_dir):
    m, g = merged_catalog(spark, sf_dir)
    return augment.additions(g, m).withColumn("confidence", rounded())


@query(sql("SELECT s, p, o FROM adds g WHERE NOT EXISTS (SELECT 1 FROM mup WHERE g.p = 'sub_class_of' AND a = g.s AND b = g.o) AND NOT EXISTS (SELECT 1 FROM mcat t JOIN mup ON a = t.o WHERE g.p = 'instance_of' AND t.p = 'instance_of' AND t.s = g.s AND b = g.o)", "adds"))
def q_additions_semantic(spark, sf_dir):
    m, g = merged_catalog(spark, sf_dir)
    return augment.additions(g, m, semantic=True).select("s", "p", "o")


def _snapshot(cut: int) -> str:
    return f"SELECT s, p, o FROM master WHERE s NOT LIKE 'part:%' OR CAST(substr(s, 6) AS BIGINT) < {cut}"


def snapshots(spark, sf_dir) -> tuple[DataFrame, DataFrame]:
    """Two versions of the master: with half of the parts, and with all."""
    t = D.master_triples(spark, sf_dir)
    half = table(spark, sf_dir, "part").count() // 2
    number = F.substring("s", 6, 20).try_cast("bigint")
    return t.where(~F.col("s").startswith("part:") | (number < half)), t


HALF = "SELECT m.s, m.p, m.o FROM master m WHERE m.s NOT LIKE 'part:%' OR TRY_CAST(substr(m.s, 6) AS BIGINT) < (SELECT count(*) // 2 FROM part)"


@query(sql("SELECT s, p, o, 'added' AS change FROM (SELECT s, p, o FROM m EXCEPT SELECT s, p, o FROM h) x UNION ALL SELECT s, p, o, 'removed' FROM (SELECT s, p, o FROM h EXCEPT SELECT s, p, o FROM m) y", "master", m="SELECT s, p, o FROM master", h=HALF))
def q_changes(spark, sf_dir):
    return augment.changes(*snapshots(spark, sf_dir))


# relevance

PREF, UNWANTED = ("titanium", "bolt", "shipped by"), ("widget", "economy", "blue")


def _near(text: str, against: list[str], t: int = 3) -> str:
    inside = " OR ".join(f"contains('{w}', {text}) OR contains({text}, '{w}')" for w in against)
    d = "least(" + ", ".join(f"levenshtein({text}, '{w}')" for w in against) + ")"
    return f"CASE WHEN {text} = '' THEN 0 WHEN {inside} THEN 1 WHEN {d} <= {t} THEN greatest(0, 1 - {d} / {t}) ELSE 0 END::DOUBLE"


def _rel(given: tuple[str, ...]) -> str:
    w = score.words(given)
    return f"CASE WHEN {_near('squash', w)} > 0 THEN {_near('squash', w)} ELSE greatest(0, 0.5 * list_max(list_transform(toks, lambda k: {_near('k', w)}))) END::DOUBLE"


SCORED = {
    "spoken": f"SELECT id, string_split(norm, ' ') AS toks, replace(norm, ' ', '') AS squash FROM (SELECT id, {NORM.format(c='label')} AS norm FROM (SELECT id, min(label) AS label FROM mergedent GROUP BY id UNION ALL SELECT 'instance_of', 'type' UNION ALL SELECT 'sub_class_of', 'subClassOf') n) q",
    "rel": f"SELECT id, {_rel(PREF)} AS pos, {_rel(UNWANTED)} AS neg FROM spoken",
    "scored": "SELECT g.s, g.p, g.o, round((a.pos + b.pos + c.pos) / 3, 6) AS rel_pos, round((a.neg + b.neg + c.neg) / 3, 6) AS rel_neg, round((a.pos + b.pos + c.pos) / 3 - (a.neg + b.neg + c.neg) / 3, 6) AS score FROM adds g JOIN rel a ON a.id = g.s JOIN rel b ON b.id = g.p JOIN rel c ON c.id = g.o",
}


def scored_additions(spark, sf_dir) -> tuple[DataFrame, Ontology, Ontology]:
    m, g = merged_catalog(spark, sf_dir)
    return score.score(augment.additions(g, m).select("s", "p", "o"), g.entities, PREF, UNWANTED), m, g


@query(sql("SELECT * FROM scored", "adds", **SCORED))
def q_score(spark, sf_dir):
    return scored_additions(spark, sf_dir)[0]


@query(sql("SELECT g.s, g.p, g.o, 0::DOUBLE AS rel_pos, round((a.neg + b.neg + c.neg) / 3, 6) AS rel_neg, round(0 - (a.neg + b.neg + c.neg) / 3, 6) AS score FROM adds g JOIN rel a ON a.id = g.s JOIN rel b ON b.id = g.p JOIN rel c ON c.id = g.o", "adds", spoken=SCORED["spoken"], rel=SCORED["rel"]))
def q_score_no_preferred(spark, sf_dir):
    """A user without preferred words: only what is unwanted counts."""
    m, g = merged_catalog(spark, sf_dir)
    return score.score(augment.additions(g, m).select("s", "p", "o"), g.entities, (), UNWANTED)


RANKED = "SELECT s, p, o, score, row_number() OVER (ORDER BY score DESC, s, p, o) AS rnk FROM scored"


@query(sql(RANKED, "adds", **SCORED))
def q_rank(spark, sf_dir):
    return score.ranked(scored_additions(spark, sf_dir)[0]).select("s", "p", "o", "score", "rnk")


@query(sql("SELECT s, p, o, score FROM scored ORDER BY score DESC, s, p, o LIMIT 25", "adds", **SCORED))
def q_present_topk(spark, sf_dir):
    return score.present(scored_additions(spark, sf_dir)[0], top_k=25).select("s", "p", "o", "score")


@query(sql("SELECT s, p, o, score FROM scored WHERE score >= 0.25", "adds", **SCORED))
def q_present_threshold(spark, sf_dir):
    return score.present(scored_additions(spark, sf_dir)[0], min_score=0.25).select("s", "p", "o", "score")


NAMED = f"SELECT id, upper({NORM.format(c='min(label)')}) AS name FROM mergedent GROUP BY id"
SENTENCE = """CASE WHEN p = 'instance_of' AND new THEN 'A new individual ' || a || ' belongs to the class ' || c || '.' WHEN p = 'instance_of' THEN 'The individual ' || a || ' belongs to the class ' || c || '.'
    WHEN p = 'sub_class_of' AND new THEN 'A new class ' || a || ' lies below the class ' || c || '.' WHEN p = 'sub_class_of' THEN 'The class ' || a || ' lies below the class ' || c || '.' ELSE a || ' ' || lower(b) || ' ' || c || '.' END"""


@query(sql(f"SELECT s, p, o, score, {SENTENCE} AS sentence FROM (SELECT x.*, a.name AS a, b.name AS b, c.name AS c, x.s NOT IN (SELECT id FROM ment) AS new FROM scored x JOIN named a ON a.id = x.s LEFT JOIN named b ON b.id = x.p JOIN named c ON c.id = x.o) q", "adds", **SCORED, named=NAMED))
def q_suggestions(spark, sf_dir):
    scored, m, g = scored_additions(spark, sf_dir)
    return suggest.render(scored, g.entities, m).select("s", "p", "o", "score", "sentence")


@query(sql("SELECT count(*) AS additions, count(*) FILTER (WHERE score < 0.25) AS eliminated, round(count(*) FILTER (WHERE score < 0.25) / count(*), 6) AS share FROM scored", "adds", **SCORED))
def q_burden(spark, sf_dir):
    return metrics.burden(scored_additions(spark, sf_dir)[0], 0.25)


@query(sql("""SELECT (SELECT count(*) FROM scored) AS additions, (SELECT count(*) FROM scored WHERE score < 0.25) AS eliminated, (SELECT round(count(*) FILTER (WHERE score < 0.25) / count(*), 6) FROM scored) AS share,
    (SELECT max(n) FROM sorted WHERE good) AS read_sorted, (SELECT max(k) FROM sorted WHERE good) AS read_unsorted""", "adds", **SCORED, sorted="SELECT s LIKE '%titanium%' AND s NOT LIKE '%widget%' AS good, row_number() OVER (ORDER BY score DESC, s, p, o) AS n, row_number() OVER (ORDER BY s, p, o) AS k FROM scored"))
def q_burden_reading(spark, sf_dir):
    """Suggestions to read before all on titanium but for widgets are seen: sorted by relevance, and unsorted."""
    scored = scored_additions(spark, sf_dir)[0]
    return metrics.burden(scored, 0.25, scored.where("s like '%titanium%' and s not like '%widget%'"))


# life cycle and measures

VOTES = "SELECT (props->>'$.k')::BIGINT AS change_id, user_id, ts, CASE WHEN event_type IN ('purchase', 'signup') THEN 1 WHEN event_type = 'error' THEN -1 ELSE 0 END AS vote FROM events"


@query(f"SELECT change_id, count(*) AS votes, count(*) FILTER (WHERE vote > 0) AS pos, round(count(*) FILTER (WHERE vote > 0) / count(*), 6) AS share, count(*) >= 10 AND count(*) FILTER (WHERE vote > 0) / count(*) >= 0.5 AS accepted FROM (SELECT * FROM ({VOTES}) v WHERE vote <> 0 AND change_id IS NOT NULL QUALIFY row_number() OVER (PARTITION BY change_id, user_id ORDER BY ts DESC, vote DESC) = 1) w GROUP BY change_id")
def q_votes(spark, sf_dir):
    return metrics.tally(metrics.votes_from_events(table(spark, sf_dir, "events")))


@query(sql("SELECT 1 AS version, (SELECT count(*) FROM half) AS n_axioms, (SELECT count(*) FROM half) AS n_added, 0::BIGINT AS n_removed UNION ALL SELECT 2, (SELECT count(*) FROM master), (SELECT count(*) FROM master) - (SELECT count(*) FROM half), 0", "master", half=HALF))
def q_versions(spark, sf_dir):
    from ontomerge.sources.versions import VersionStore

    store = VersionStore(spark, f"{scratch_root(spark)}/versions-{uuid.uuid4().hex}")
    for v in snapshots(spark, sf_dir):
        store.snapshot(v)
    return store.log().select("version", "n_axioms", "n_added", "n_removed")


@query(sql("SELECT 1 AS version, (SELECT count(*) FROM (SELECT DISTINCT s, p, o FROM mcat) q) AS n_axioms, (SELECT count(*) FROM (SELECT DISTINCT s, p, o FROM mcat) q) AS n_added, 0::BIGINT AS n_removed UNION ALL SELECT 2, (SELECT count(*) FROM (SELECT DISTINCT s, p, o FROM mcat) q) + (SELECT count(*) FROM scored WHERE score >= 0.25), (SELECT count(*) FROM scored WHERE score >= 0.25), 0", "adds", **SCORED))
def q_accept_commit(spark, sf_dir):
    """Suggestions from a score on become the master's next version."""
    from ontomerge.sources.versions import VersionStore

    scored, m, _ = scored_additions(spark, sf_dir)
    store = VersionStore(spark, f"{scratch_root(spark)}/versions-{uuid.uuid4().hex}")
    store.snapshot(m.axioms.dropDuplicates(["s", "p", "o"]))
    store.commit(scored.where("score >= 0.25"))
    return store.log().select("version", "n_axioms", "n_added", "n_removed")


@query(sql("""SELECT metric, value::DOUBLE AS value, low::DOUBLE AS low, high::DOUBLE AS high, value BETWEEN low AND high AS passed FROM (
    SELECT 'depth' AS metric, depth::DOUBLE AS value, 1 AS low, 10 AS high FROM shape WHERE audience = 'external' UNION ALL SELECT 'branching', round(branching, 6), 1, 50 FROM shape WHERE audience = 'external'
    UNION ALL SELECT 'prop_ratio', round(properties / classes, 6), 0, 1 FROM shape WHERE audience = 'external') q""", "medge", **STRUCTURE))
def q_gate(spark, sf_dir):
    return metrics.gate(D.external_catalog(spark, sf_dir), {"depth": (1, 10), "branching": (1, 50), "prop_ratio": (0, 1)})


REFERENCE = "SELECT l.id AS e_l, m.id AS e_m FROM lent l JOIN ment m ON l.id = 'x-' || m.id"


def reference(m: Ontology, e: Ontology) -> DataFrame:
    """The alignment that the external catalogue was made with."""
    return e.entities.select(F.col("id").alias("e_l"), F.expr("substr(id, 3)").alias("e_m")).join(m.entities.select(F.col("id").alias("e_m")), "e_m", "left_semi").select("e_l", "e_m")


PRF = """SELECT count(f) AS found, count(r) AS expected, count(*) FILTER (WHERE f = 1 AND r = 1) AS "right", round(count(*) FILTER (WHERE f = 1 AND r = 1) / count(f), 6) AS precision, round(count(*) FILTER (WHERE f = 1 AND r = 1) / count(r), 6) AS recall,
    round(2 * count(*) FILTER (WHERE f = 1 AND r = 1) / (count(f) + count(r)), 6) AS f1 FROM (SELECT DISTINCT e_l, e_m, 1 AS f FROM {found}) a FULL JOIN (SELECT DISTINCT e_l, e_m, 1 AS r FROM reference) b USING (e_l, e_m)"""


@query(sql(PRF.format(found="eq"), "eq", reference=REFERENCE))
def q_prf(spark, sf_dir):
    m, e = catalogs(spark, sf_dir)
    return metrics.prf(align.lexical_equal(e.entities, m.entities), reference(m, e))


@query()
def q_prf_methods(spark, sf_dir):
    """Precision, recall and F1 of each method alone, of their union, and after argumentation with each audience."""
    m, e = catalogs(spark, sf_dir)
    ref = stored(reference(m, e), "reference")
    cand = stored(align.discover(e, m, ("equal", "edit", "jaccard", "containment", "extensional", "context")).where("relation = 'equiv'"), "candidates")
    runs = {f"only {x}": cand.where(F.col("method") == x) for x in ("equal", "edit", "jaccard", "containment", "extensional", "context")} | {"identity": cand}
    for name, audiences in (("terminological", AUDIENCES[:1]), ("extensional", AUDIENCES[1:]), ("both", AUDIENCES)):
        settled = stored(negotiate.argue(cand, audiences), "settled")
        runs[f"argue {name}"] = negotiate.accepted(settled, "agreeable")
    runs["argue both, one to one"] = negotiate.one_to_one(stored(runs["argue both"].select(*negotiate.KEY, "strength", "status"), "agreed"))
    out = None
    for name, found in runs.items():
        row = metrics.prf(found, ref).withColumn("run", F.lit(name))
        out = row if out is None else out.unionByName(row)
    return out


#: A user's words as typed, with slips, and what they meant by them.
TYPED, TYPED_UNWANTED = ("titanum", "bolts", "shipped-by"), ("widgt", "economi", "blu")
MEANT, MEANT_UNWANTED = "titanium|bolt|shipped_by", "widget|economy|blue"


def judged_additions(spark, sf_dir) -> tuple[DataFrame, DataFrame]:
    """Additions with their relevance to the words as typed, and the order of a person who knows what was meant."""
    m, g = merged_catalog(spark, sf_dir)
    scored = stored(score.score(augment.additions(g, m).select("s", "p", "o"), g.entities, TYPED, TYPED_UNWANTED), "scored")
    whole = F.lower(F.concat_ws(" ", "s", "p", "o"))
    level = F.regexp_like(whole, F.lit(MEANT)).cast("int") - F.regexp_like(whole, F.lit(MEANT_UNWANTED)).cast("int")
    rows = scored.select(F.concat_ws(" ", "s", "p", "o").alias("item"), "score", level.alias("level"))
    return rows.select("item", "score"), rows.select("item", "level")


PLACED = """SELECT count(*) AS items, round(avg((s0 < t0 + n AND t0 < s0 + m)::INT), 6) AS rank, round(avg((sign(score) = sign(level))::INT), 6) AS bucket,
    (SELECT round(sum(x.c * y.c) FILTER (WHERE x.level > y.level) / greatest(sum(x.c * y.c) FILTER (WHERE x.level <> y.level), 1), 6) FROM cell x JOIN cell y ON x.score > y.score) AS kendall FROM r"""
JUDGED = {
    **{k: v.replace(_rel(PREF), _rel(TYPED)).replace(_rel(UNWANTED), _rel(TYPED_UNWANTED)) for k, v in SCORED.items()},
    "i": f"SELECT score, regexp_matches(lower(s || ' ' || p || ' ' || o), '{MEANT}')::INT - regexp_matches(lower(s || ' ' || p || ' ' || o), '{MEANT_UNWANTED}')::INT AS level FROM scored",
    "cell": "SELECT score, level, count(*) AS c FROM i GROUP BY score, level",
    "r": "SELECT *, rank() OVER (ORDER BY score DESC) AS s0, rank() OVER (ORDER BY level DESC) AS t0, count(*) OVER (PARTITION BY score) AS m, count(*) OVER (PARTITION BY level) AS n FROM i",
}


@query(sql(PLACED, "adds", **JUDGED))
def q_placement(spark, sf_dir):
    return metrics.placement(*judged_additions(spark, sf_dir)).drop("lis")


@query()
def q_placement_lis(spark, sf_dir):
    return metrics.placement(*judged_additions(spark, sf_dir)).select("items", "lis")


# the whole, and the worked example


def integrated(spark: SparkSession, sf_dir: str, **opts) -> I.IntegrationResult:
    m, e = catalogs(spark, sf_dir)
    return I.integrate(m, e, I.Options(preferred=PREF, unwanted=UNWANTED, **opts))


@query()
def q_integrate(spark, sf_dir):
    return integrated(spark, sf_dir).suggestions.select("rnk", "score", "s", "p", "o", "sentence")


@query()
def q_integrate_no_repair(spark, sf_dir):
    """Without repair and augmentation: the ablation."""
    return integrated(spark, sf_dir, repair=False, augment=False).ranked.select("s", "p", "o", "score", "rnk")


@query()
def q_worked_example(spark, sf_dir):
    m, l, b = I.worked_example(spark)
    _, out, _ = I.merged_and_repaired(m, l, b, I.Options())
    scored = score.score(augment.additions(out, m), out.entities, I.PREFERRED, I.UNWANTED)
    return suggest.render(score.ranked(scored), out.entities, m).select("rnk", "score", "s", "p", "o", "sentence")
