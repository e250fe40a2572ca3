"""Completing learned facts from the master's property definitions, and comparing the result with the master."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ontomerge.model import DOMAIN, INSTANCE, RANGE, SCHEMA_PREDICATES, SUB_CLASS, SUB_PROPERTY, Ontology
from ontomerge.operators import reason

KEY = ["s", "p", "o"]


def definitions(onto: Ontology, schema_origin: str | None = "master", inherit: bool = False) -> DataFrame:
    """(p, side, cls): domains and ranges, by default only the master's; `inherit` hands them down to sub-properties."""
    rows = onto.axioms.where(F.col("p").isin(DOMAIN, RANGE))
    if schema_origin:
        rows = rows.where(F.col("origin") == schema_origin)
    rows = rows.select(F.col("s").alias("prop"), F.col("p").alias("side"), F.col("o").alias("cls"))
    if inherit:
        up = reason.closure(onto.where(SUB_PROPERTY))
        rows = rows.unionByName(rows.join(up.select(F.col("b").alias("prop"), "a"), "prop").select(F.col("a").alias("prop"), "side", "cls"))
    return rows.distinct()


def _ends(onto: Ontology, origins: tuple[str, ...], schema_origin: str | None, inherit: bool) -> DataFrame:
    """(x, cls, confidence): entities that an assertion places in a class through its property."""
    facts = onto.axioms.where(~F.col("p").isin(*SCHEMA_PREDICATES) & F.col("origin").isin(*origins)).withColumnRenamed("p", "prop")
    placed = facts.join(definitions(onto, schema_origin, inherit), "prop")
    return placed.select(F.when(F.col("side") == DOMAIN, F.col("s")).otherwise(F.col("o")).alias("x"), "cls", "confidence").groupBy("x", "cls").agg(F.max("confidence").alias("confidence"))


def instances(onto: Ontology, origins: tuple[str, ...] = ("learned", "bridge"), schema_origin: str | None = "master", inherit: bool = False) -> DataFrame:
    """New typings: the subject of P belongs to P's domain, the object to its range. Individuals only."""
    ends = _ends(onto, origins, schema_origin, inherit)
    individuals = onto.entities.where("kind = 'individual'").select(F.col("id").alias("x"))
    out = ends.join(individuals, "x").select(F.col("x").alias("s"), F.lit(INSTANCE).alias("p"), F.col("cls").alias("o"), F.lit("inferred").alias("origin"), "confidence")
    return out.join(onto.axioms.select(*KEY), KEY, "left_anti")


def subclasses(onto: Ontology, origins: tuple[str, ...] = ("learned", "bridge"), schema_origin: str | None = "master", inherit: bool = False) -> DataFrame:
    """New class edges, where a property links classes: the linked classes go below its domain and range."""
    ends = _ends(onto, origins, schema_origin, inherit)
    classes = onto.entities.where("kind = 'class'").select(F.col("id").alias("x"))
    out = ends.join(classes, "x").where("x <> cls").select(F.col("x").alias("s"), F.lit(SUB_CLASS).alias("p"), F.col("cls").alias("o"), F.lit("inferred").alias("origin"), "confidence")
    return out.join(onto.axioms.select(*KEY), KEY, "left_anti")


def augmented(onto: Ontology, **how) -> Ontology:
    return Ontology(onto.axioms.unionByName(instances(onto, **how)).unionByName(subclasses(onto, **how)), onto.entities)


def additions(integrated: Ontology, master: Ontology, semantic: bool = False) -> DataFrame:
    """What the result has and the master has not. `semantic`: also without what the master's hierarchy entails."""
    new = integrated.axioms.join(master.axioms.select(*KEY), KEY, "left_anti")
    if semantic:
        up = reason.closure(master.where(SUB_CLASS))
        entailed = up.select(F.col("a").alias("s"), F.lit(SUB_CLASS).alias("p"), F.col("b").alias("o"))
        types = reason.realise(master.where(INSTANCE), up).select("s", F.lit(INSTANCE).alias("p"), "o")
        new = new.join(entailed.unionByName(types), KEY, "left_anti")
    return new


def changes(old: DataFrame, new: DataFrame) -> DataFrame:
    """(s, p, o, change) between two versions: added or removed."""
    a, b = old.select(*KEY).distinct().withColumn("old", F.lit(True)), new.select(*KEY).distinct().withColumn("new", F.lit(True))
    both = a.join(b, KEY, "full_outer").where("old is null or new is null")
    return both.select(*KEY, F.when(F.col("old").isNull(), "added").otherwise("removed").alias("change"))
