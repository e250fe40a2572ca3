"""Reasoning that the merge needs: closures, realisation, equivalence classes, cycles. Loops of joins with stored rounds."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ontomerge.model import DISJOINT, INSTANCE, SUB_CLASS, SUB_PROPERTY, Ontology
from ontomerge.store import dropped, stored


def closure(edges: DataFrame, mode: str = "frontier", max_rounds: int = 200) -> DataFrame:
    """(a, b) with a path of one edge or more from a to b in `edges` (s, o); for class hierarchies, never individuals.

    "frontier" extends new pairs by one edge a round; "doubling" joins all pairs with themselves, for deep chains.
    """
    step = stored(edges.select(F.col("s").alias("a"), F.col("o").alias("b")).distinct(), "edges")
    known = fresh = step
    for _ in range(max_rounds):
        if mode == "frontier":
            grown = fresh.join(step.select(F.col("a").alias("b"), F.col("b").alias("c")), "b").select("a", F.col("c").alias("b"))
        else:
            grown = known.join(known.select(F.col("a").alias("b"), F.col("b").alias("c")), "b").select("a", F.col("c").alias("b"))
        new = stored(grown.distinct().join(known, ["a", "b"], "left_anti"), "fresh")
        if new.isEmpty():
            dropped(new, fresh, step, keep=(known,))
            return known
        past, known = (fresh, known), stored(known.unionByName(new), "known")
        dropped(*past, keep=(step,))
        fresh = new
    raise RuntimeError(f"hierarchy deeper than {max_rounds} rounds")


def bottlenecks(edges: DataFrame, max_rounds: int = 200, ends: DataFrame | None = None) -> DataFrame:
    """(a, b, w) for every path in `edges` (a, b, w): of all paths from a to b, the greatest of their smallest w. `ends`, (a) or
    (b): only paths that begin, or end, there.

    The closure's search from new pairs on, where a pair that got a better path counts as new; it ends, since w only takes
    values of edges and only grows.
    """
    step = stored(edges.groupBy("a", "b").agg(F.max("w").alias("w")), "edges")
    to = ends is not None and ends.columns == ["b"]
    known = fresh = step if ends is None else stored(step.join(ends, ends.columns, "left_semi"), "fresh")
    mid, far = ("a", "b") if to else ("b", "a")  # the end that grows; of the next edge, the one that meets it is `far`
    on = step.select(F.col(far).alias(mid), F.col(mid).alias("next_"), F.col("w").alias("w2"))
    for _ in range(max_rounds):
        grown = fresh.join(on, mid).drop(mid).withColumnRenamed("next_", mid).groupBy("a", "b").agg(F.max(F.least("w", "w2")).alias("w"))
        better = grown.join(known.withColumnRenamed("w", "old"), ["a", "b"], "left").where("old is null or w > old").select("a", "b", "w")
        new = stored(better, "fresh")
        if new.isEmpty():
            dropped(new, fresh, step, keep=(known,))
            return known
        past, known = (fresh, known), stored(known.unionByName(new).groupBy("a", "b").agg(F.max("w").alias("w")), "known")
        dropped(*past, keep=(step,))
        fresh = new
    raise RuntimeError(f"hierarchy deeper than {max_rounds} rounds")


def realise(types: DataFrame, ancestors: DataFrame) -> DataFrame:
    """(s, o): individuals with all their classes, given their asserted ones and the class closure."""
    higher = types.join(ancestors.select(F.col("a").alias("o"), "b"), "o").select("s", F.col("b").alias("o"))
    return types.select("s", "o").unionByName(higher).distinct()


def instances_of(onto: Ontology, cls: str) -> DataFrame:
    """(s): individuals of a class or of anything below it. The class's descendants are walked, not the whole closure."""
    below = stored(onto.axioms.sparkSession.createDataFrame([(cls,)], "o string"), "below")
    edges, known = onto.where(SUB_CLASS), below
    while True:
        below = stored(edges.join(below, "o").select(F.col("s").alias("o")).distinct().join(known, "o", "left_anti"), "below")
        if below.isEmpty():
            break
        known = stored(known.unionByName(below), "known")
    return onto.where(INSTANCE).join(known, "o", "left_semi").select("s").distinct()


def canonical(pairs: DataFrame, max_rounds: int = 60) -> DataFrame:
    """(id, name): every entity of an equivalence (s, o) with the smallest one it is equivalent to."""
    edges = stored(pairs.select("s", "o").unionByName(pairs.select(F.col("o").alias("s"), F.col("s").alias("o"))).distinct(), "edges")
    now = stored(edges.groupBy("s").agg(F.least("s", F.min("o")).alias("name")).withColumnRenamed("s", "id"), "names")
    for _ in range(max_rounds):
        seen = edges.join(now.withColumnRenamed("id", "o"), "o").groupBy(F.col("s").alias("id")).agg(F.min("name").alias("seen"))
        moved = now.join(seen, "id").select("id", F.least("name", "seen").alias("near"), "name")
        jump = moved.join(now.select(F.col("id").alias("near"), F.col("name").alias("far")), "near").select("id", F.least("near", "far").alias("to"), "name")
        jump = stored(jump, "names")
        now = jump.select("id", F.col("to").alias("name"))
        if jump.where("to <> name").isEmpty():
            return now
    raise RuntimeError(f"equivalences did not settle in {max_rounds} rounds")


def expand(onto: Ontology, rules: frozenset[str] = frozenset({"sub_property", "disjoint"})) -> DataFrame:
    """Entailed triples that are not asserted: assertions under super-properties, disjointness handed down to sub-classes."""
    out = onto.axioms.select("s", "p", "o").limit(0)
    if "sub_property" in rules:
        up = closure(onto.where(SUB_PROPERTY)).toDF("p", "q")
        out = out.unionByName(onto.axioms.join(up, "p").select("s", F.col("q").alias("p"), "o"))
    if "disjoint" in rules:
        up = closure(onto.where(SUB_CLASS))
        both = onto.where(DISJOINT)
        both = both.unionByName(both.select(F.col("o").alias("s"), F.col("s").alias("o")))
        down = both.join(up.select(F.col("b").alias("s"), "a"), "s").select(F.col("a").alias("s"), F.lit(DISJOINT).alias("p"), "o")
        out = out.unionByName(down.select("s", "p", "o"))
    return out.distinct().join(onto.axioms, ["s", "p", "o"], "left_anti")


def core(edges: DataFrame, max_rounds: int = 500, enough: int = 0) -> DataFrame:
    """Edges (s, o) left after taking away, again and again, nodes without an edge in or without one out; with `enough`, only
    until so few are left."""
    rest = stored(edges.select("s", "o").distinct(), "core")
    n = rest.count()
    if n <= enough:
        return rest
    for _ in range(max_rounds):
        inner = rest.select(F.col("s").alias("x")).distinct().join(rest.select(F.col("o").alias("x")).distinct(), "x")
        inner = stored(inner, "inner")
        past, rest = rest, stored(rest.join(inner.withColumnRenamed("x", "s"), "s", "left_semi").join(inner.withColumnRenamed("x", "o"), "o", "left_semi"), "core")
        dropped(past, inner)
        left = rest.count()
        if left == n or left <= enough:
            return rest
        n = left
    raise RuntimeError(f"no core after {max_rounds} rounds")


def cycles(edges: DataFrame) -> DataFrame:
    """(s, o, ring): the edges inside strongly connected parts, named by their smallest node."""
    inner = core(edges)
    reach = closure(inner)
    mutual = reach.join(reach.select(F.col("a").alias("b"), F.col("b").alias("a")), ["a", "b"]) if not reach.isEmpty() else reach
    ring = mutual.groupBy("a").agg(F.min("b").alias("ring"))
    return inner.join(mutual.select(F.col("a").alias("s"), F.col("b").alias("o")), ["s", "o"]).join(ring.withColumnRenamed("a", "s"), "s").select("s", "o", F.least("ring", "s").alias("ring"))
