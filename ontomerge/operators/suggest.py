"""Suggestions in plain language, each bound to the triple that it stands for."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ontomerge.functions import labels as L
from ontomerge.model import DISJOINT, DOMAIN, EQUIVALENCES, INSTANCE, RANGE, SUB_CLASS, SUB_PROPERTY, Ontology


def render(scored: DataFrame, entities: DataFrame, master: Ontology) -> DataFrame:
    """`scored` with `sentence`. A subject that the master doesn't have is called new."""
    name = entities.groupBy("id").agg(F.min("label").alias("label"))
    out = scored
    for c in ("s", "p", "o"):
        out = out.join(name.select(F.col("id").alias(c), F.col("label").alias(f"label_{c}")), c, "left").withColumn(f"label_{c}", L.display(F.coalesce(f"label_{c}", c)))
    known = master.entities.select(F.col("id").alias("s")).distinct().withColumn("known", F.lit(True))
    out = out.join(known, "s", "left")
    s, o, p, new = F.col("label_s"), F.col("label_o"), F.lower("label_p"), F.col("known").isNull()
    said = (
        F.when((F.col("p") == INSTANCE) & new, F.concat(F.lit("A new individual "), s, F.lit(" belongs to the class "), o, F.lit(".")))
        .when(F.col("p") == INSTANCE, F.concat(F.lit("The individual "), s, F.lit(" belongs to the class "), o, F.lit(".")))
        .when((F.col("p") == SUB_CLASS) & new, F.concat(F.lit("A new class "), s, F.lit(" lies below the class "), o, F.lit(".")))
        .when(F.col("p") == SUB_CLASS, F.concat(F.lit("The class "), s, F.lit(" lies below the class "), o, F.lit(".")))
        .when(F.col("p") == SUB_PROPERTY, F.concat(F.lit("The property "), s, F.lit(" is a kind of "), o, F.lit(".")))
        .when(F.col("p").isin(*EQUIVALENCES), F.concat(s, F.lit(" and "), o, F.lit(" are the same.")))
        .when(F.col("p") == DISJOINT, F.concat(F.lit("Nothing is both "), s, F.lit(" and "), o, F.lit(".")))
        .when(F.col("p") == DOMAIN, F.concat(F.lit("Only "), o, F.lit(" has the property "), s, F.lit(".")))
        .when(F.col("p") == RANGE, F.concat(F.lit("The property "), s, F.lit(" leads to "), o, F.lit(".")))
        .otherwise(F.concat(s, F.lit(" "), p, F.lit(" "), o, F.lit(".")))
    )
    return out.withColumn("sentence", said).select(*[f"`{c}`" for c in scored.columns], "sentence")
