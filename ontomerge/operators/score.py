"""Relevance of additions to a user's preferred and unwanted words, and their order.

A label's relevance is worked out once per distinct label, however many triples it stands in. The word sets are given
by a user and small; they are held as literals, so no join is needed to compare a label with all of them.
"""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ontomerge.functions import labels as L
from ontomerge.model import INSTANCE, SUB_CLASS
from ontomerge.store import numbered, stored

#: How the two commonest predicates are named when they are scored.
SPOKEN = {INSTANCE: "type", SUB_CLASS: "subClassOf"}


def words(given: Sequence[str]) -> list[str]:
    """Lower case, without blanks and separators, each once."""
    return sorted({"".join(c for c in w.lower() if c not in "-_ ") for w in given} - {""})


def _near(text: Column, against: Sequence[str], t: int, alpha: float, min_contain: int) -> Column:
    """Relevance of a text as it stands: 1 on containment either way, else falling with the least edit distance."""
    inside = [F.contains(F.lit(w), text) & (F.length(text) >= min_contain) | F.contains(text, F.lit(w)) for w in against]
    hit = inside[0]
    for x in inside[1:]:
        hit = hit | x
    near = F.lit(0.0)
    if t > 0:
        d = [F.levenshtein(text, F.lit(w), t) for w in against]
        least = F.array_min(F.array(*[F.when(x >= 0, x).otherwise(t + 1) for x in d]))
        near = F.when(least <= t, F.greatest(F.lit(0.0), 1 - alpha * least / t)).otherwise(0.0)
    return F.when(text == "", 0.0).when(hit, 1.0).otherwise(near)


def label_rel(label: Column, given: Sequence[str], t: int = 3, alpha: float = 1.0, part_discount: float = 0.5, min_contain: int = 0) -> Column:
    """Relevance of a label to a set of words, in [0, 1]: of the whole label, else of its best part, discounted."""
    against = words(given)
    if not against:
        return F.lit(0.0)
    whole = F.coalesce(L.squash(label), F.lit(""))
    parts = F.transform(F.coalesce(L.tokens(label), F.array().cast("array<string>")), lambda p: _near(p, against, t, alpha, min_contain))
    direct = _near(whole, against, t, alpha, min_contain)
    return F.when(direct > 0, direct).otherwise(F.greatest(F.lit(0.0), part_discount * F.coalesce(F.array_max(parts), F.lit(0.0))))


def combined(s: Column, p: Column, o: Column, combine: str = "mean") -> Column:
    if combine == "mean":
        return (s + p + o) / 3
    if combine == "max":
        return F.greatest(s, p, o)
    if combine == "object":
        return (s + p + 2 * o) / 4
    raise ValueError(combine)


def score(triples: DataFrame, entities: DataFrame, preferred: Sequence[str], unwanted: Sequence[str], t: int = 3, alpha: float = 1.0, part_discount: float = 0.5, combine: str = "mean", min_contain: int = 0) -> DataFrame:
    """`triples` with rel_pos, rel_neg and score = rel_pos - rel_neg, rounded to six places."""
    how = (t, alpha, part_discount, min_contain)
    spoken = F.coalesce(*[F.when(F.col("id") == k, F.lit(v)) for k, v in SPOKEN.items()], F.col("label"), F.col("id"))
    used = triples.select(F.explode(F.array("s", "p", "o")).alias("id")).distinct()
    named = used.join(entities.groupBy("id").agg(F.min("label").alias("label")), "id", "left").select("id", spoken.alias("label"))
    rel = named.select("label").distinct().select("label", label_rel(F.col("label"), preferred, *how).alias("pos"), label_rel(F.col("label"), unwanted, *how).alias("neg"))
    of = stored(named.join(rel, "label").select("id", "pos", "neg"), "relevance")
    out = triples
    for c in ("s", "p", "o"):
        out = out.join(of.select(F.col("id").alias(c), F.col("pos").alias(f"pos_{c}"), F.col("neg").alias(f"neg_{c}")), c)
    both = {x: combined(*[F.col(f"{x}_{c}") for c in ("s", "p", "o")], combine) for x in ("pos", "neg")}
    return out.select(*[f"`{c}`" for c in triples.columns], F.round(both["pos"], 6).alias("rel_pos"), F.round(both["neg"], 6).alias("rel_neg"), F.round(both["pos"] - both["neg"], 6).alias("score"))


def order() -> list[Column]:
    """Descending score; equal scores by the triple, so that the order is total and nothing is lost."""
    return [F.desc("score"), F.asc("s"), F.asc("p"), F.asc("o")]


def ranked(scored: DataFrame) -> DataFrame:
    """With rnk, from 1; no task sees all rows."""
    return numbered(scored, *order()).withColumnRenamed("number", "rnk")


def present(scored: DataFrame, min_score: float | None = None, top_k: int | None = None) -> DataFrame:
    """What a user is shown: from a score on, and at most the k best, which are found without sorting the rest."""
    out = scored if min_score is None else scored.where(F.col("score") >= min_score)
    return out if top_k is None else out.orderBy(*order()).limit(top_k)
