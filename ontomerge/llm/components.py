"""Connected components by hooking and contraction, on DataFrames of integer edges."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ontomerge.llm.common import stored


def connected(edges: DataFrame, max_rounds: int = 60) -> DataFrame:
    """(node, component) for every end of an edge (a, b); a component is named by its smallest node.

    Each round every vertex points to the smallest vertex next to it, pointers are followed once more, and the graph is
    contracted along them, so that the edges shrink by a constant factor or more a round and stars vanish at once. The
    driver only asks whether edges are left. A vertex with very many edges is pre-aggregated (a minimum) or the split
    side of a join. Empty edges give an empty result.
    """
    rest = stored(edges.select(F.col("a").cast("bigint").alias("a"), F.col("b").cast("bigint").alias("b")).where("a <> b").distinct(), "edges")
    named: DataFrame | None = None
    for _ in range(max_rounds):
        both = rest.select(F.col("a").alias("v"), F.col("b").alias("w")).unionByName(rest.select(F.col("b").alias("v"), F.col("a").alias("w")))
        hook = stored(both.groupBy("v").agg(F.least("v", F.min("w")).alias("up")), "hook")
        top = hook.select(F.col("v").alias("up"), F.col("up").alias("upper"))
        jump = stored(hook.join(top, "up").select("v", F.col("upper").alias("to")), "jump")
        if named is None:
            named = jump.select(F.col("v").alias("node"), F.col("to").alias("component"))
        else:
            moved = named.join(jump.withColumnRenamed("v", "component"), "component", "left")
            named = stored(moved.select("node", F.coalesce("to", "component").alias("component")), "named")
        to_a, to_b = jump.select(F.col("v").alias("a"), F.col("to").alias("x")), jump.select(F.col("v").alias("b"), F.col("to").alias("y"))
        rest = stored(rest.join(to_a, "a").join(to_b, "b").select(F.least("x", "y").alias("a"), F.greatest("x", "y").alias("b")).where("a <> b").distinct(), "edges")
        if rest.isEmpty():
            return named
    raise RuntimeError(f"components did not settle in {max_rounds} rounds")
