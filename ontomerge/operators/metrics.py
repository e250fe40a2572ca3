"""Structural metrics of an ontology, measures of results, and the gate before integration."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ontomerge.model import INSTANCE, SUB_CLASS, Ontology
from ontomerge.operators import reason
from ontomerge.operators.negotiate import Preferences, derive_preferences
from ontomerge.store import dropped, stored


def depth(onto: Ontology, max_rounds: int = 200) -> int:
    """Edges on the longest chain. On a hierarchy with rings, of what is left when edges within rings are taken out.

    Classes that no class lies below go, level by level; the number of levels less one is the longest chain.
    """
    edges = onto.where(SUB_CLASS).where("s <> o").distinct()
    rest = stored(edges.join(reason.cycles(edges).select("s", "o"), ["s", "o"], "left_anti"), "edges")
    for level in range(max_rounds):
        if rest.isEmpty():
            return level
        past, rest = rest, stored(rest.join(rest.select(F.col("o").alias("s")).distinct(), "s", "left_semi"), "edges")
        dropped(past)
    raise RuntimeError(f"deeper than {max_rounds}")


def summary(onto: Ontology) -> DataFrame:
    """One row: branching (mean and max), classes, properties, individuals, prop_ratio, instance_ratio."""
    kids = onto.where(SUB_CLASS).distinct().groupBy("o").agg(F.count("*").alias("n"))
    shape = kids.agg(F.round(F.coalesce(F.avg("n"), F.lit(0.0)), 6).alias("branching"), F.coalesce(F.max("n"), F.lit(0)).alias("max_branching"))
    kinds = onto.entities.agg(*[F.count_if(F.col("kind") == k).alias(n) for k, n in (("class", "classes"), ("property", "properties"))])
    typed = onto.where(INSTANCE).agg(F.countDistinct("s").alias("individuals"))
    row = shape.crossJoin(F.broadcast(kinds)).crossJoin(F.broadcast(typed))
    ratio = lambda a: F.round(F.coalesce(F.try_divide(F.col(a).cast("double"), F.col("classes")), F.lit(0.0)), 6)
    return row.withColumn("prop_ratio", ratio("properties")).withColumn("instance_ratio", ratio("individuals"))


def metrics(onto: Ontology) -> DataFrame:
    return summary(onto).withColumn("depth", F.lit(depth(onto)).cast("bigint"))


def preferences(onto: Ontology, audience: str) -> Preferences:
    """The order of grounds that an ontology's own structure speaks for."""
    row = metrics(onto).first()
    return derive_preferences(audience, row["depth"], row["branching"], row["instance_ratio"])


def gate(onto: Ontology, rules: dict[str, tuple[float, float]]) -> DataFrame:
    """(metric, value, low, high, passed) for each rule; all must pass before an ontology is integrated."""
    row = metrics(onto).first().asDict()
    rows = [(k, float(row[k]), float(lo), float(hi), bool(lo <= row[k] <= hi)) for k, (lo, hi) in sorted(rules.items())]
    return onto.axioms.sparkSession.createDataFrame(rows, "metric string, value double, low double, high double, passed boolean")


def prf(found: DataFrame, reference: DataFrame) -> DataFrame:
    """One row: precision, recall and F1 of pairs (e_l, e_m), counted without bringing any to the driver."""
    a, b = found.select("e_l", "e_m").distinct().withColumn("f", F.lit(1)), reference.select("e_l", "e_m").distinct().withColumn("r", F.lit(1))
    n = a.join(b, ["e_l", "e_m"], "full_outer").agg(F.count("f").alias("found"), F.count("r").alias("expected"), F.count_if(F.col("f").isNotNull() & F.col("r").isNotNull()).alias("right"))
    p, r = F.try_divide(F.col("right").cast("double"), F.col("found")), F.try_divide(F.col("right").cast("double"), F.col("expected"))
    n = n.withColumn("precision", F.round(F.coalesce(p, F.lit(0.0)), 6)).withColumn("recall", F.round(F.coalesce(r, F.lit(0.0)), 6))
    return n.withColumn("f1", F.round(F.coalesce(F.try_divide(2 * F.col("right").cast("double"), F.col("found") + F.col("expected")), F.lit(0.0)), 6))


def placement(ranked: DataFrame, truth: DataFrame) -> DataFrame:
    """How far an order agrees with a person's: one row with the share of items of equal rank (`rank`, ties count where
    the intervals meet), of equal class (`bucket`: score sign against relevant 1, neutral 0, irrelevant -1), on the
    longest common increasing run (`lis`), and Kendall's concordance of pairs.

    `ranked`: (item, score); `truth`: (item, level), a higher level standing for more relevance.
    """
    both = ranked.join(truth, "item").select("item", F.col("score").cast("double"), F.col("level").cast("int"))
    levels = Window.orderBy(F.desc("level"))
    per_level = both.groupBy("level").agg(F.count("*").alias("n"))
    bounds = per_level.select("level", F.coalesce(F.sum("n").over(levels.rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)).alias("t0"), F.sum("n").over(levels).alias("t1"))
    scores = both.groupBy("score").agg(F.count("*").alias("m"))
    down = Window.orderBy(F.desc("score"))
    places = scores.select("score", F.coalesce(F.sum("m").over(down.rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)).alias("s0"), F.sum("m").over(down).alias("s1"))
    placed = both.join(F.broadcast(bounds), "level").join(places, "score")
    equal = F.avg(((F.col("s0") < F.col("t1")) & (F.col("t0") < F.col("s1"))).cast("int"))
    bucket = F.avg((F.signum("score") == F.signum(F.col("level"))).cast("int"))
    out = placed.agg(F.count("*").alias("items"), F.round(equal, 6).alias("rank"), F.round(bucket, 6).alias("bucket"))
    cells = both.groupBy("score", "level").agg(F.count("*").alias("c"))
    return out.crossJoin(F.broadcast(kendall(cells))).crossJoin(F.broadcast(longest_run(cells)))


def kendall(cells: DataFrame) -> DataFrame:
    """Share of concordant pairs among pairs that differ in both orders, from counts (score, level, c), not from pairs.

    There are few levels, so the cells of lower scores are summed per level and each cell meets those sums.
    """
    levels = cells.select("level").distinct()
    grid = cells.select("score").distinct().crossJoin(F.broadcast(levels)).join(cells, ["score", "level"], "left").fillna(0, ["c"])
    lower = F.coalesce(F.sum("c").over(Window.partitionBy("level").orderBy("score").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    below = grid.withColumn("lower", lower).select("score", F.col("level").alias("other"), "lower")
    met = cells.join(below, "score")
    con, dis = F.sum(F.when(F.col("other") < F.col("level"), F.col("c") * F.col("lower"))), F.sum(F.when(F.col("other") > F.col("level"), F.col("c") * F.col("lower")))
    both = met.agg(F.coalesce(con, F.lit(0)).alias("con"), F.coalesce(dis, F.lit(0)).alias("dis"))
    return both.select(F.round(F.coalesce(F.try_divide(F.col("con").cast("double"), F.col("con") + F.col("dis")), F.lit(0.0)), 6).alias("kendall"))


def longest_run(cells: DataFrame) -> DataFrame:
    """Longest subsequence, in descending score, of levels that never rise, over all items. With a few levels it is a
    best split of the score axis, found from the counts per (score, level): one grouped task sees distinct scores only."""

    def run(frame):
        import pandas as pd

        frame = frame.sort_values("score", ascending=False)
        levels = sorted(frame["level"].unique(), reverse=True)
        best = {v: 0 for v in levels}
        for _, rows in frame.groupby("score", sort=False):
            here = dict(zip(rows["level"], rows["c"], strict=True))
            new = {}
            for k, v in enumerate(levels):  # at one score items may stand in any order: levels up to v, from any level before
                top = 0
                for j, u in enumerate(levels[: k + 1]):
                    top = max(top, best[u] + sum(here.get(x, 0) for x in levels[j : k + 1]))
                new[v] = top
            best = new
        total = float(frame["c"].sum()) or 1.0
        return pd.DataFrame({"lis": [round(max(best.values(), default=0) / total, 6)]})

    return cells.withColumn("all", F.lit(1)).groupBy("all").applyInPandas(run, "lis double")


def conflict_summary(log: DataFrame) -> DataFrame:
    return log.groupBy("kind").agg(F.count("*").alias("found"), F.count_if(F.col("resolution") == "learned_removed").alias("resolved"), F.count_if(F.col("resolution") == "kept_master_only").alias("kept"))


def burden(scored: DataFrame, min_score: float, good: DataFrame | None = None) -> DataFrame:
    """One row: additions, what a threshold takes away, and, given (s, p, o) that a user wants, how many suggestions
    must be read before all of these are seen, sorted and unsorted (by the triple)."""
    out = scored.agg(F.count("*").alias("additions"), F.count_if(F.col("score") < min_score).alias("eliminated"))
    out = out.withColumn("share", F.round(F.coalesce(F.try_divide(F.col("eliminated").cast("double"), F.col("additions")), F.lit(0.0)), 6))
    if good is None:
        return out
    wanted = scored.join(good.select("s", "p", "o").distinct(), ["s", "p", "o"], "left_semi")
    worst = wanted.agg(F.max_by(F.struct("score", "s", "p", "o"), F.struct(-F.col("score"), "s", "p", "o")).alias("w"), F.max(F.struct("s", "p", "o")).alias("x"))
    read = scored.crossJoin(F.broadcast(worst)).agg(
        F.count_if(F.struct(-F.col("score"), "s", "p", "o") <= F.struct(-F.col("w.score"), "w.s", "w.p", "w.o")).alias("read_sorted"), F.count_if(F.struct("s", "p", "o") <= F.col("x")).alias("read_unsorted")
    )
    return out.crossJoin(F.broadcast(read))


def tally(votes: DataFrame, quorum: int = 10, majority: float = 0.5, strict: bool = False) -> DataFrame:
    """(change_id, votes, pos, share, accepted) from (change_id, user_id, ts, vote); a user's last vote counts.

    The last vote is a maximum over (time, vote), which Spark combines before the shuffle, so a user or a change with
    very many votes makes no large group.
    """
    last = votes.where("vote <> 0").groupBy("change_id", "user_id").agg(F.max(F.struct("ts", "vote")).alias("last")).select("change_id", F.col("last.vote").alias("vote"))
    n = last.groupBy("change_id").agg(F.count("*").alias("votes"), F.count_if(F.col("vote") > 0).alias("pos"))
    share = F.col("pos") / F.col("votes")
    enough = share > majority if strict else share >= majority
    return n.select("change_id", "votes", "pos", F.round(share, 6).alias("share"), ((F.col("votes") >= quorum) & enough).alias("accepted"))


def votes_from_events(events: DataFrame) -> DataFrame:
    """Purchases and sign-ups speak for a change, errors against it; the change's number is in the properties."""
    vote = F.when(F.col("event_type").isin("purchase", "signup"), 1).when(F.col("event_type") == "error", -1).otherwise(0)
    return events.select(F.get_json_object("props", "$.k").cast("bigint").alias("change_id"), "user_id", "ts", vote.alias("vote")).where("change_id is not null")
