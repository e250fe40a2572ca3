"""Negotiation: which correspondences both sides can agree on.

An argument speaks for or against a correspondence on some ground (terminological, structural, extensional, ...). An
audience orders the grounds; an attack fails where its target's ground ranks higher. With attacks only between the two
sides of one correspondence, whether its "for" side survives in every preferred set, in some, or in none depends on the
best-ranked ground on each side alone, so one aggregation settles all correspondences at once.
"""

from __future__ import annotations

from collections.abc import Sequence
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ontomerge.model import GROUNDS
from ontomerge.store import dropped, stored

KEY = ["e_l", "e_m", "kind", "relation"]


@dataclass(frozen=True)
class Preferences:
    """One audience and its grounds, the most preferred first."""

    audience: str
    order: tuple[str, ...]

    def __post_init__(self) -> None:
        if sorted(self.order) != sorted(GROUNDS):
            raise ValueError(f"an order must name each of {GROUNDS} once")

    @classmethod
    def terminological(cls, audience: str = "any") -> Preferences:
        return cls(audience, ("T", "IS", "ES", "E", "S"))

    @classmethod
    def extensional(cls, audience: str = "any") -> Preferences:
        return cls(audience, ("E", "T", "IS", "ES", "S"))

    @classmethod
    def structural(cls, audience: str = "any") -> Preferences:
        return cls(audience, ("ES", "T", "IS", "E", "S"))


def derive_preferences(audience: str, depth: float, branching: float, instance_ratio: float, min_depth: float = 2, min_branching: float = 1.5, many: float = 5) -> Preferences:
    """From structural metrics: poor structure speaks for labels, many instances for extensions, else structure."""
    poor, rich = depth < min_depth or branching < min_branching, instance_ratio >= many
    if poor and rich:
        return Preferences(audience, ("T", "E", "IS", "ES", "S"))
    if poor:
        return Preferences.terminological(audience)
    return Preferences.extensional(audience) if rich else Preferences.structural(audience)


def identity(candidates: DataFrame) -> DataFrame:
    """Every candidate is agreed, with its best strength: the baseline without argumentation."""
    return candidates.groupBy(*KEY).agg(F.max("strength").alias("strength")).withColumn("status", F.lit("agreed"))


def sides(candidates: DataFrame, accept: float = 0.6, reject: float = 0.3, lead: float = 0.1) -> DataFrame:
    """Per correspondence: strength, grounds for it and grounds against it.

    For: grounds of strength `accept` and more. Against: grounds below `reject`, and the ground of a rival equivalence
    of the same entity that is stronger by `lead`. Rivals are compared through the two best per entity, not in pairs.
    """
    best = candidates.groupBy(*KEY, "ground").agg(F.max("strength").alias("strength"))
    per = best.groupBy(*KEY).agg(
        F.max("strength").alias("strength"), F.max_by("ground", F.struct("strength", "ground")).alias("top_ground"),
        F.array_sort(F.collect_set(F.when(F.col("strength") >= accept, F.col("ground")))).alias("pro"),
        F.array_sort(F.collect_set(F.when(F.col("strength") < reject, F.col("ground")))).alias("weak"),
    )
    top = F.struct("strength", "top_ground", "e_l", "e_m")
    rivals = per
    for side in ("e_l", "e_m"):
        strongest = per.where("relation = 'equiv'").groupBy(side, "kind").agg(F.max(top).alias(f"rival_{side}"))
        rivals = rivals.join(strongest, [side, "kind"], "left")
    other = lambda side: F.when((F.col("relation") == "equiv") & (F.col(f"rival_{side}.strength") >= F.col("strength") + lead - 1e-9), F.col(f"rival_{side}.top_ground"))
    con = F.array_sort(F.array_union("weak", F.array_compact(F.array(other("e_l"), other("e_m")))))
    return rivals.select(*KEY, "strength", "pro", con.alias("con"))


def _best_rank(grounds: str, order: Sequence[str]) -> Column:
    ranked = F.transform(grounds, lambda g: F.coalesce(*[F.when(g == x, F.lit(k)) for k, x in enumerate(order)], F.lit(99)))
    return F.coalesce(F.array_min(ranked), F.lit(99))


def argue(candidates: DataFrame, audiences: Sequence[Preferences], accept: float = 0.6, reject: float = 0.3, lead: float = 0.1) -> DataFrame:
    """Each correspondence with its status: agreed (survives for every audience whatever set is chosen), agreeable (in
    some set for every audience), subjective (in some set for one audience), or rejected."""
    return settled(sides(candidates, accept, reject, lead), audiences)


def settled(both: DataFrame, audiences: Sequence[Preferences]) -> DataFrame:
    verdicts = []
    for a in audiences:
        p, c = _best_rank("pro", a.order), _best_rank("con", a.order)
        verdicts.append(F.when(p < c, 1).when(c < p, -1).when(F.size("pro") == 0, -1).otherwise(0))
    v = F.array(*verdicts)
    status = F.when(F.forall(v, lambda x: x == 1), "agreed").when(F.forall(v, lambda x: x >= 0), "agreeable").when(F.exists(v, lambda x: x >= 0), "subjective").otherwise("rejected")
    return both.withColumn("status", status)


def accepted(settled_: DataFrame, level: str = "agreed") -> DataFrame:
    """Those of at least that status."""
    levels = ("agreed", "agreeable", "subjective")
    return settled_.where(F.col("status").isin(*levels[: levels.index(level) + 1]))


def one_to_one(agreed: DataFrame, max_rounds: int = 50) -> DataFrame:
    """At most one equivalence per entity: rounds of mutual best, ties by name. Other relations pass."""
    rest = stored(agreed.where("relation = 'equiv'"), "rest")
    out = agreed.where("relation <> 'equiv'")
    for _ in range(max_rounds):
        order = [F.desc("strength"), "e_l", "e_m"]
        ranked = rest.withColumn("a", F.row_number().over(Window.partitionBy("e_l").orderBy(*order))).withColumn("b", F.row_number().over(Window.partitionBy("e_m").orderBy(*order)))
        chosen = stored(ranked.where("a = 1 and b = 1").drop("a", "b"), "chosen")
        out = out.unionByName(chosen)
        past, rest = rest, stored(rest.join(chosen.select("e_l"), "e_l", "left_anti").join(chosen.select("e_m"), "e_m", "left_anti"), "rest")
        dropped(past)
        if rest.isEmpty():
            return out
    raise RuntimeError(f"no one-to-one choice after {max_rounds} rounds")


def justifications(candidates: DataFrame, accept: float = 0.6, reject: float = 0.3) -> DataFrame:
    """Per correspondence the reasons that were found: structs (ground, sign, strength, why), the strongest first."""
    sign = F.when(F.col("strength") >= accept, 1).when(F.col("strength") < reject, -1).otherwise(0)
    why = F.concat_ws(" ", F.col("method"), F.lit("gives"), F.round("strength", 2).cast("string"))
    reason_ = F.struct((-F.col("strength")).alias("order"), "ground", sign.alias("sign"), "strength", why.alias("why"))
    gathered = candidates.groupBy(*KEY).agg(F.array_sort(F.collect_set(reason_)).alias("r"))
    return gathered.select(*KEY, F.transform("r", lambda x: F.struct(x["ground"].alias("ground"), x["sign"].alias("sign"), x["strength"].alias("strength"), x["why"].alias("why"))).alias("reasons"))
