"""Alignment discovery: every method gives correspondences (e_l, e_m, kind, relation, method, ground, strength).

No method compares all pairs of entities. Equality joins on the normal label, similarities on keys that any pair within
reach must share (deletion neighbourhoods, tokens, shared individuals), and the structural method only looks at pairs
that are candidates or lie next to one.
"""

from __future__ import annotations

from collections.abc import Sequence
from functools import reduce

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ontomerge.functions import labels as L
from ontomerge.model import INSTANCE, SUB_CLASS, Ontology
from ontomerge.store import stored

TERMS = ("class", "property")


def prepared(entities: DataFrame) -> DataFrame:
    return entities.select("id", "kind", L.norm(F.col("label")).alias("norm"), L.tokens(F.col("label")).alias("toks"), L.squash(F.col("label")).alias("squash")).where("norm <> ''")


def _sides(left: DataFrame, right: DataFrame, kinds: Sequence[str] | None) -> tuple[DataFrame, DataFrame]:
    l, m = prepared(left), prepared(right)
    if kinds:
        l, m = l.where(F.col("kind").isin(*kinds)), m.where(F.col("kind").isin(*kinds))
    rename = lambda d, x: d.select(F.col("id").alias(f"e_{x}"), "kind", *[F.col(c).alias(f"{c}_{x}") for c in ("norm", "toks", "squash")])
    return rename(l, "l"), rename(m, "m")


def _found(pairs: DataFrame, method: str, ground: str, strength: Column, relation: str = "equiv") -> DataFrame:
    return pairs.select("e_l", "e_m", "kind", F.lit(relation).alias("relation"), F.lit(method).alias("method"), F.lit(ground).alias("ground"), F.round(strength.cast("double"), 6).alias("strength"))


def lexical_equal(left: DataFrame, right: DataFrame, kinds: Sequence[str] | None = None) -> DataFrame:
    """Equal normal labels of one kind."""
    l, m = _sides(left, right, kinds)
    return _found(l.join(m, (l.kind == m.kind) & (l.norm_l == m.norm_m)).drop(m.kind), "equal", "T", F.lit(1.0))


def _share(l: DataFrame, m: DataFrame, key_l: Column, key_m: Column) -> DataFrame:
    """Pairs of one kind that share a key, each once. Only ids and keys meet; the labels join the pairs."""
    a, b = l.select("e_l", "kind", F.explode(key_l).alias("key")), m.select("e_m", "kind", F.explode(key_m).alias("key"))
    pairs = a.join(b, ["kind", "key"]).select("e_l", "e_m").distinct()
    return pairs.join(l, "e_l").join(m.drop("kind"), "e_m")


def edit_distance(left: DataFrame, right: DataFrame, max_dist: int = 2, kinds: Sequence[str] | None = TERMS) -> DataFrame:
    """1 - distance / longer label, up to `max_dist` edits. Sharing a string after deletions loses no such pair. Each distinct label
    is looked at once, and pairs too far apart go where they meet, before anything more is shuffled."""
    l, m = _sides(left, right, kinds)
    keys = lambda d, x: d.select("kind", f"squash_{x}").distinct().select("kind", f"squash_{x}", F.explode(L.deletions(F.col(f"squash_{x}"), max_dist)).alias("key"))
    sim = L.edit_similarity(F.col("squash_l"), F.col("squash_m"), max_dist)
    near = keys(l, "l").join(keys(m, "m"), ["kind", "key"]).where(sim.isNotNull()).select("kind", "squash_l", "squash_m").distinct()
    return _found(near.join(l, ["kind", "squash_l"]).join(m, ["kind", "squash_m"]), "edit", "T", sim)


def _heads(side: DataFrame, x: str, counts: DataFrame, min_sim: float) -> DataFrame:
    """(e, kind, key): of a label's tokens, rare ones first, those of which a label of Jaccard `min_sim` shares one."""
    each = side.select(f"e_{x}", "kind", F.size(F.array_distinct(f"toks_{x}")).alias("n"), F.explode(F.array_distinct(f"toks_{x}")).alias("key")).join(counts, ["kind", "key"], "left")
    place = F.row_number().over(Window.partitionBy(f"e_{x}").orderBy(F.coalesce("rank", F.lit(0)), "key"))
    return each.withColumn("place", place).where(F.col("place") <= F.col("n") - F.ceil(min_sim * F.col("n") - 1e-9) + 1).select(f"e_{x}", "kind", "key")


def _jaccard_pairs(l: DataFrame, m: DataFrame, min_sim: float) -> DataFrame:
    if min_sim <= 0:
        return _share(l, m, F.array_distinct("toks_l"), F.array_distinct("toks_m"))
    counts = m.select("kind", F.explode(F.array_distinct("toks_m")).alias("key")).groupBy("kind", "key").agg(F.count("*").alias("rank"))
    pairs = _heads(l, "l", counts, min_sim).join(_heads(m, "m", counts, min_sim), ["kind", "key"]).select("e_l", "e_m").distinct()
    return pairs.join(l, "e_l").join(m.drop("kind"), "e_m")


def _pieces(text: Column, size: int) -> Column:
    return F.when(F.length(text) >= size, F.array_distinct(F.transform(F.sequence(F.lit(1), F.greatest(F.length(text) - size + 1, F.lit(1))), lambda i: F.substring(text, i, F.lit(size)))))


def _within(short: DataFrame, long: DataFrame, s: str, g: str) -> DataFrame:
    """(e_l, e_m): pairs of one kind in which a label of `short` may lie within one of `long`. What lies within shares
    all its three-letter pieces, so that the rarest of them, among the others' labels, is enough to meet by; labels of one
    or two letters are met as they are."""
    every = long.select(f"e_{g}", "kind", F.explode(_pieces(F.col(f"squash_{g}"), 3)).alias("key"))
    counts = every.groupBy("kind", "key").agg(F.count("*").alias("n"))
    each = short.select(f"e_{s}", "kind", F.size(_pieces(F.col(f"squash_{s}"), 3)).alias("want"), F.explode(_pieces(F.col(f"squash_{s}"), 3)).alias("key")).join(counts, ["kind", "key"])
    rare = each.groupBy(f"e_{s}", "kind", "want").agg(F.count("*").alias("have"), F.min(F.struct("n", "key")).alias("m")).where("have = want")
    out = rare.select(f"e_{s}", "kind", F.col("m.key").alias("key")).join(every, ["kind", "key"]).select("e_l", "e_m")
    for size in (1, 2):
        tiny = short.where(F.length(f"squash_{s}") == size).select(f"e_{s}", "kind", F.col(f"squash_{s}").alias("key"))
        out = out.unionByName(tiny.join(long.select(f"e_{g}", "kind", F.explode(_pieces(F.col(f"squash_{g}"), size)).alias("key")), ["kind", "key"]).select("e_l", "e_m"))
    return out


def _numbered_letters(text: Column) -> Column:
    """Each character with how many of it stand up to there: sets whose common part counts common characters. The second and
    later ones first, which are rarer, so that a prefix of the sorted set is selective."""
    letters = F.split(text, "")
    return F.array_sort(F.transform(letters, lambda c, i: F.concat(F.lpad((100 - F.size(F.filter(F.slice(letters, F.lit(1), i + 1), lambda d: d == c))).cast("string"), 3, "0"), c)))


def _jaro_pairs(l: DataFrame, m: DataFrame, min_sim: float) -> DataFrame:
    """Pairs that may reach `min_sim`. A Jaro-Winkler similarity of s needs a Jaro similarity of (s - 0.4) / 0.6, and with
    labels of a and b characters c common ones, c/a + c/b >= 3j - 1: so many that, in any order, one of them is among the
    first of each. Below s = 0.6 that says nothing, and such thresholds are refused."""
    j = (min_sim - 0.4) / 0.6
    need = 3 * j - 1
    if need <= 0:
        raise ValueError("Jaro-Winkler is searched from 0.6 on")

    def heads(side: DataFrame, x: str) -> DataFrame:
        n = F.length(f"squash_{x}")
        # c <= b gives c/a >= need - 1, c <= a gives c/b >= need - 1; the least c for a label of a characters is (need - 1) * a
        least = F.greatest(F.ceil((need - 1) * n - 1e-9), F.lit(1))
        marks = _numbered_letters(F.col(f"squash_{x}"))
        return side.withColumn(f"marks_{x}", marks).withColumn("head", F.slice(marks, F.lit(1), (n - least + 1).cast("int")))

    a, b = heads(l, "l"), heads(m, "m")
    pairs = a.select("e_l", "kind", F.explode("head").alias("key")).join(b.select("e_m", "kind", F.explode("head").alias("key")), ["kind", "key"]).select("e_l", "e_m").distinct()
    both = pairs.join(a.drop("head"), "e_l").join(b.drop("kind", "head"), "e_m")
    common = F.size(F.array_intersect("marks_l", "marks_m"))
    enough = common / F.length("squash_l") + common / F.length("squash_m") >= need - 1e-9
    return both.where(enough).drop("marks_l", "marks_m")


def string_sim(left: DataFrame, right: DataFrame, metric: str = "jaccard", min_sim: float = 0.0, kinds: Sequence[str] | None = TERMS) -> DataFrame:
    """`jaccard` of tokens, `containment` of labels without blanks, or `jaro_winkler`, of all pairs of a kind that are above 0
    and reach `min_sim`. Pairs meet by keys that any such pair must share, so none is lost."""
    l, m = _sides(left, right, kinds)
    if metric == "jaccard":
        pairs, sim = _jaccard_pairs(l, m, min_sim), L.jaccard(F.col("toks_l"), F.col("toks_m"))
    elif metric == "containment":
        ids = _within(l, m, "l", "m").unionByName(_within(m, l, "m", "l")).distinct()
        pairs, sim = ids.join(l, "e_l").join(m.drop("kind"), "e_m"), L.containment(F.col("squash_l"), F.col("squash_m"))
    elif metric == "jaro_winkler":
        from ontomerge.functions.jaro import jaro_winkler

        pairs, sim = _jaro_pairs(l, m, min_sim), jaro_winkler("squash_l", "squash_m")
    else:
        raise ValueError(metric)
    scored = pairs.withColumn("sim", sim)
    return _found(scored.where((F.col("sim") > 0) & (F.col("sim") >= min_sim)), metric, "T", F.col("sim"))


def head_subsumption(left: DataFrame, right: DataFrame, kind_l: str = "class", kind_m: str = "class") -> DataFrame:
    """A learned label that ends with a master's label is below it; an individual is an instance of the class."""
    l, m = _sides(left, right, None)
    l, m = l.where(F.col("kind") == kind_l), m.where(F.col("kind") == kind_m).drop("kind")
    relation = "instance" if kind_l == "individual" else "sub"
    tails = F.expr("transform(sequence(2, greatest(size(toks_l), 2)), i -> array_join(slice(toks_l, i, size(toks_l)), ' '))")
    pairs = l.where("size(toks_l) > 1").select("e_l", "kind", F.explode(tails).alias("norm_m")).join(m.select("e_m", "norm_m"), "norm_m")
    return _found(pairs, "head", "T", F.lit(0.8), relation)


def head_subproperty(left: DataFrame, right: DataFrame) -> DataFrame:
    """A learned property whose label ends with a master's property is below it ("newly shipped by", "shipped by")."""
    return head_subsumption(left, right, "property", "property")


def head_instance(left: DataFrame, right: DataFrame) -> DataFrame:
    return head_subsumption(left, right, "individual", "class")


def extensional(left: Ontology, right: Ontology, shared: DataFrame | None = None, min_sim: float = 0.0) -> DataFrame:
    """Jaccard of the individuals of two classes, individuals being shared by label (or by `shared`: e_l, e_m)."""
    shared = lexical_equal(left.entities, right.entities, ["individual"]).select("e_l", "e_m") if shared is None else shared
    types_l, types_m = left.where(INSTANCE).distinct().toDF("i_l", "c_l"), right.where(INSTANCE).distinct().toDF("i_m", "c_m")
    size_l, size_m = types_l.groupBy("c_l").agg(F.count("*").alias("n_l")), types_m.groupBy("c_m").agg(F.count("*").alias("n_m"))
    both = shared.withColumnsRenamed({"e_l": "i_l", "e_m": "i_m"}).join(types_l, "i_l").join(types_m, "i_m").groupBy("c_l", "c_m").agg(F.count("*").alias("n"))
    pairs = both.join(size_l, "c_l").join(size_m, "c_m").withColumn("sim", F.col("n") / (F.col("n_l") + F.col("n_m") - F.col("n"))).where(F.col("sim") >= min_sim)
    pairs = pairs.select(F.col("c_l").alias("e_l"), F.col("c_m").alias("e_m"), F.lit("class").alias("kind"), "sim")
    return _found(pairs, "extensional", "E", F.col("sim"))


def neighbours(onto: Ontology) -> DataFrame:
    """(e, role, f): the entities beside a class or property, by the role they play for it."""
    up = onto.where(SUB_CLASS)
    roles = [up.select(F.col("s").alias("e"), F.lit("super").alias("role"), F.col("o").alias("f")), up.select(F.col("o").alias("e"), F.lit("sub").alias("role"), F.col("s").alias("f"))]
    for p in ("domain", "range"):
        roles.append(onto.where(p).select(F.col("s").alias("e"), F.lit("end").alias("role"), F.col("o").alias("f")))
    return reduce(DataFrame.unionByName, roles).distinct()


def context_sim(left: Ontology, right: Ontology, min_sim: float = 0.1) -> DataFrame:
    """Cosine of the bags of tokens on the labels beside two entities."""

    def bag(onto: Ontology, x: str) -> tuple[DataFrame, DataFrame]:
        names = prepared(onto.entities)
        beside = neighbours(onto).join(names.select(F.col("id").alias("f"), "toks"), "f").select("e", F.explode("toks").alias("t"))
        counts = beside.groupBy("e", "t").agg(F.count("*").alias(f"n_{x}"))
        norm = counts.groupBy("e").agg(F.sqrt(F.sum(F.col(f"n_{x}") * F.col(f"n_{x}"))).alias(f"len_{x}"))
        kinds = names.select(F.col("id").alias("e"), "kind")
        return counts.join(kinds, "e").withColumnRenamed("e", f"e_{x}"), norm.withColumnRenamed("e", f"e_{x}")

    (a, la), (b, lb) = bag(left, "l"), bag(right, "m")
    dots = a.join(b, ["kind", "t"]).groupBy("e_l", "e_m", "kind").agg(F.sum(F.col("n_l") * F.col("n_m")).alias("dot"))
    pairs = dots.join(la, "e_l").join(lb, "e_m").withColumn("sim", F.col("dot") / (F.col("len_l") * F.col("len_m"))).where(F.col("sim") >= min_sim)
    return _found(pairs, "context", "ES", F.col("sim"))


def structural(left: Ontology, right: Ontology, seed: DataFrame, eps: float = 1e-3, max_iter: int = 10, rounds: int | None = None) -> DataFrame:
    """Iterated similarity: half from labels (`seed`, its best strength for a pair), the rest from the best partners
    among supers (0.2), subs (0.2) and domain or range (0.1); a role that one side lacks gives its weight to labels.

    Ends when no pair moved by `eps`, or after `max_iter` rounds (`rounds`: exactly so many).
    """
    weights = {"super": 0.2, "sub": 0.2, "end": 0.1}
    start = seed.where("relation = 'equiv'").groupBy("e_l", "e_m", "kind").agg(F.max("strength").alias("s0"))
    nl, nm = stored(neighbours(left).toDF("e_l", "role", "f_l"), "beside"), stored(neighbours(right).toDF("e_m", "role", "f_m"), "beside")
    now = stored(start.withColumn("sim", F.col("s0")), "sim")
    has = lambda d, e: d.select(e, "role").distinct()
    usable = now.select("e_l", "e_m").join(has(nl, "e_l"), "e_l").join(has(nm, "e_m"), ["e_m", "role"])
    weight = F.coalesce(*[F.when(F.col("role") == r, F.lit(w)) for r, w in weights.items()])
    given = stored(usable.groupBy("e_l", "e_m").agg(F.sum(weight).alias("given")), "given")
    fan = nl.groupBy("e_l", "role").agg(F.count("*").alias("fan"))
    for step in range(rounds or max_iter):
        beside = now.select(F.col("e_l").alias("f_l"), F.col("e_m").alias("f_m"), F.col("sim").alias("f_sim"))
        reach = nl.join(beside, "f_l").join(nm, ["f_m", "role"]).groupBy("e_l", "e_m", "role", "f_l").agg(F.max("f_sim").alias("best"))
        mean = reach.groupBy("e_l", "e_m", "role").agg(F.sum("best").alias("total")).join(fan, ["e_l", "role"]).groupBy("e_l", "e_m").agg(F.sum(weight * F.col("total") / F.col("fan")).alias("near"))
        moved = now.join(mean, ["e_l", "e_m"], "left").join(given, ["e_l", "e_m"], "left")
        value = (1 - F.coalesce("given", F.lit(0.0))) * F.col("s0") + F.coalesce("near", F.lit(0.0))
        moved = moved.select("e_l", "e_m", "kind", "s0", F.least(F.lit(1.0), F.greatest(F.lit(0.0), value)).alias("next"), "sim")
        moved = stored(moved.withColumn("moved", F.abs(F.col("next") - F.col("sim"))), "sim")
        now = moved.select("e_l", "e_m", "kind", "s0", F.col("next").alias("sim"))
        if rounds is None and (moved.agg(F.max("moved")).first()[0] or 0.0) < eps:
            break
    return _found(now, "structural", "ES", F.col("sim"))


#: Vectors held at once for comparing all others with them, in bytes of doubles.
BLOCK_BYTES = 32 << 20


def vector_sim(left: DataFrame, right: DataFrame, k: int = 1, block_bytes: int = BLOCK_BYTES) -> DataFrame:
    """For every vector of `left` (id, vec) the `k` nearest of `right` by cosine: (e_l, e_m, strength), exact.

    `left` is a query set; it is dealt into blocks of bounded size, and `right` streams past each block. A task keeps
    its `k` best for each query, so what is shuffled doesn't grow with the rows of `right`.
    """
    import numpy as np

    rows = left.where("vec is not null").count()
    width = left.where("vec is not null").select(F.max(F.size("vec"))).first()[0] or 1
    blocks = max(1, -(-rows * width * 8 // block_bytes))
    out = None
    kind = left.schema["id"].dataType.simpleString(), right.schema["id"].dataType.simpleString()
    for b in range(blocks):
        mine = left.where("vec is not null").where(F.pmod(F.xxhash64("id"), F.lit(blocks)) == b).select("id", "vec").collect()
        if not mine:
            continue
        held = left.sparkSession.sparkContext.broadcast(([r.id for r in mine], np.array([r.vec for r in mine], dtype=float)))

        def best(batches, held=held):
            import pandas as pd

            ids, q = held.value
            q = q / np.maximum(np.linalg.norm(q, axis=1, keepdims=True), 1e-300)
            top_s, top_i = np.full((len(ids), 0), -2.0), np.empty((len(ids), 0), dtype=object)
            for batch in batches:
                batch = batch[batch["vec"].notna()]
                if len(batch):
                    v = np.stack(batch["vec"].to_numpy()).astype(float)
                    s = q @ (v / np.maximum(np.linalg.norm(v, axis=1, keepdims=True), 1e-300)).T
                    s, i = np.hstack([top_s, np.round(s, 6)]), np.hstack([top_i, np.repeat(batch["id"].to_numpy(dtype=object)[None], len(ids), axis=0)])
                    names = np.unique(i, return_inverse=True)[1].reshape(i.shape)  # equal strengths: the smaller id first
                    order = np.lexsort((names, -s), axis=1)[:, :k]
                    top_s, top_i = np.take_along_axis(s, order, 1), np.take_along_axis(i, order, 1)
            if top_s.shape[1]:
                yield pd.DataFrame({"e_l": np.repeat(np.array(ids, dtype=object), top_s.shape[1]), "e_m": top_i.reshape(-1), "strength": top_s.reshape(-1)})

        one = right.select("id", "vec").mapInPandas(best, f"e_l {kind[0]}, e_m {kind[1]}, strength double")
        out = one if out is None else out.unionByName(one)
    if out is None:
        return left.sparkSession.createDataFrame([], f"e_l {kind[0]}, e_m {kind[1]}, strength double")
    order = Window.partitionBy("e_l").orderBy(F.desc("strength"), "e_m")
    return out.withColumn("r", F.row_number().over(order)).where(F.col("r") <= k).drop("r")


METHODS = ("equal", "edit", "jaccard", "containment", "extensional", "context", "head", "structural")


def discover(left: Ontology, right: Ontology, methods: Sequence[str] = ("equal", "edit", "jaccard", "extensional", "head")) -> DataFrame:
    """The union of what the named methods find. `structural` starts from the others' equivalences."""
    of = {
        "equal": lambda: lexical_equal(left.entities, right.entities),
        "edit": lambda: edit_distance(left.entities, right.entities),
        "jaccard": lambda: string_sim(left.entities, right.entities, "jaccard"),
        "containment": lambda: string_sim(left.entities, right.entities, "containment"),
        "jaro_winkler": lambda: string_sim(left.entities, right.entities, "jaro_winkler", 0.85),
        "extensional": lambda: extensional(left, right),
        "context": lambda: context_sim(left, right),
        "head": lambda: head_subsumption(left.entities, right.entities).unionByName(head_instance(left.entities, right.entities)).unionByName(head_subproperty(left.entities, right.entities)),
    }
    found = [of[m]() for m in methods if m != "structural"] or [lexical_equal(left.entities, right.entities)]
    out = reduce(DataFrame.unionByName, found)
    if "structural" in methods:
        seed = stored(out, "candidates")
        out = seed.unionByName(structural(left, right, seed.where(F.col("kind") != "individual")))
    return out
