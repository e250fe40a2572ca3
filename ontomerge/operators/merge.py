"""Bridge axioms from agreed correspondences, and the merge under the master's names."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ontomerge.model import EQUIV_CLASS, EQUIV_PROPERTY, EQUIVALENCES, INSTANCE, ORIGINS, SAME_AS, SUB_CLASS, SUB_PROPERTY, Ontology


def bridge(agreed: DataFrame) -> DataFrame:
    """Agreed correspondences as axioms of origin bridge, their strength as confidence."""
    p = (
        F.when((F.col("relation") == "equiv") & (F.col("kind") == "class"), EQUIV_CLASS).when((F.col("relation") == "equiv") & (F.col("kind") == "property"), EQUIV_PROPERTY)
        .when(F.col("relation") == "equiv", SAME_AS).when(F.col("relation") == "instance", INSTANCE)
        .when((F.col("relation") == "sub") & (F.col("kind") == "property"), SUB_PROPERTY).when(F.col("relation") == "sub", SUB_CLASS)
    )
    return agreed.select(F.col("e_l").alias("s"), p.alias("p"), F.col("e_m").alias("o"), F.lit("bridge").alias("origin"), F.col("strength").alias("confidence")).where("p is not null").distinct()


def united(axioms: DataFrame) -> DataFrame:
    """One row per triple: the strongest origin, the highest confidence (none for the master's)."""
    rank = F.coalesce(*[F.when(F.col("origin") == o, F.lit(k)) for k, o in enumerate(ORIGINS)])
    one = axioms.withColumn("rank", rank).groupBy("s", "p", "o").agg(F.min("rank").alias("rank"), F.max("confidence").alias("confidence"))
    origin = F.element_at(F.array(*[F.lit(o) for o in ORIGINS]), F.col("rank") + 1)
    return one.select("s", "p", "o", origin.alias("origin"), F.when(F.col("rank") > 0, F.col("confidence")).alias("confidence"))


def renaming(bridge_axioms: DataFrame) -> DataFrame:
    """(old, new) for every learned entity with a master's equivalent; the smallest where there are several."""
    return bridge_axioms.where(F.col("p").isin(*EQUIVALENCES)).groupBy(F.col("s").alias("old")).agg(F.min("o").alias("new"))


def relabel(axioms: DataFrame, names: DataFrame) -> DataFrame:
    """Subject, predicate and object under their new names."""
    out = axioms
    for c in ("s", "p", "o"):
        out = out.join(names.select(F.col("old").alias(c), F.col("new").alias(f"new_{c}")), c, "left").withColumn(c, F.coalesce(f"new_{c}", c)).drop(f"new_{c}")
    return out.select("s", "p", "o", "origin", "confidence")


def merge(master: Ontology, learned: Ontology, bridge_axioms: DataFrame, labels: str = "master") -> Ontology:
    """Both ontologies and the bridge as one.

    labels="master": learned entities take their equivalents' names and equivalences go; labels="keep": all names and
    the equivalences stay, as for looking up synonyms. A triple that both sides have is the master's. An edge from a
    class to itself that renaming made says nothing and goes.
    """
    if labels == "keep":
        axioms = master.axioms.unionByName(learned.axioms).unionByName(bridge_axioms)
        return Ontology(united(axioms), master.entities.unionByName(learned.entities).dropDuplicates(["id"]))
    if labels != "master":
        raise ValueError(labels)
    names = renaming(bridge_axioms)
    new = relabel(learned.axioms.unionByName(bridge_axioms.where(~F.col("p").isin(*EQUIVALENCES))), names)
    new = new.where(~((F.col("p") == SUB_CLASS) & (F.col("s") == F.col("o"))))
    others = learned.entities.join(names.withColumnRenamed("old", "id"), "id", "left_anti")
    return Ontology(united(master.axioms.unionByName(new)), master.entities.unionByName(others).dropDuplicates(["id"]))


def synonyms(merged: Ontology) -> DataFrame:
    """(name, other) of entities that equivalences of a merge with labels="keep" declare to be one thing."""
    label = merged.entities.select("id", "label")
    pairs = merged.axioms.where(F.col("p").isin(*EQUIVALENCES)).select("s", "o")
    a, b = label.toDF("o", "name"), label.toDF("s", "other")
    return pairs.join(a, "o").join(b, "s").where("name <> other").select("name", "other")
