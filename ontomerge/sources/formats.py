"""Ontologies in and out of text formats: N-Triples and a subset of RDF/XML, by Spark's own readers and writers."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

BASE = "urn:onto:"


def _escaped(c: str):
    return F.replace(F.replace(F.replace(F.col(c), F.lit("%"), F.lit("%25")), F.lit(">"), F.lit("%3E")), F.lit(" "), F.lit("%20"))


def _plain(c):
    return F.replace(F.replace(F.replace(c, F.lit("%20"), F.lit(" ")), F.lit("%3E"), F.lit(">")), F.lit("%25"), F.lit("%"))


def write_ntriples(triples: DataFrame, path: str) -> None:
    line = F.concat(*[x for c in ("s", "p", "o") for x in (F.lit(f"<{BASE}"), _escaped(c), F.lit("> "))], F.lit("."))
    triples.select(line.alias("value")).write.text(path)


def read_ntriples(spark: SparkSession, path: str) -> DataFrame:
    """(s, p, o); literals as their text; lines that are no triple are left out."""
    pattern = r'^<([^>]*)> <([^>]*)> (?:<([^>]*)>|"((?:[^"\\]|\\.)*)"[^ ]*) \.\s*$'
    part = lambda k: F.regexp_extract("value", pattern, k)
    rows = spark.read.text(path).where(F.col("value").rlike(pattern)).select(part(1).alias("s"), part(2).alias("p"), F.when(part(3) != "", part(3)).otherwise(part(4)).alias("o"))
    strip = lambda c: _plain(F.when(F.startswith(c, F.lit(BASE)), F.substr(F.col(c), F.lit(len(BASE) + 1))).otherwise(F.col(c)))
    return rows.select(*[strip(c).alias(c) for c in ("s", "p", "o")])


#: Elements of the schema's axioms.
ELEMENTS = {
    "sub_class_of": "subClassOf", "instance_of": "type", "disjoint_with": "disjointWith", "sub_property_of": "subPropertyOf", "equivalent_class": "equivalentClass",
    "same_as": "sameAs", "equivalent_property": "equivalentProperty", "domain": "domain", "range": "range",
}
XML = "_about string, label string, " + ", ".join(f"{e} array<struct<_VALUE: string, _resource: string>>" for e in ELEMENTS.values())


def write_xml(triples: DataFrame, path: str) -> None:
    """The schema and the typings as RDF/XML: a description for each subject, an element for each axiom."""
    rows = triples.where(F.col("p").isin(*ELEMENTS)).groupBy("s").agg(*[F.array_sort(F.collect_set(F.when(F.col("p") == p, F.struct(F.col("o").alias("_resource"))))).alias(e) for p, e in ELEMENTS.items()])
    rows.withColumnRenamed("s", "_about").write.format("xml").option("rowTag", "Description").option("rootTag", "RDF").save(path)


def read_xml(spark: SparkSession, path: str) -> DataFrame:
    """(s, p, o) of what `ELEMENTS` names; other elements are left out."""
    rows = spark.read.format("xml").option("rowTag", "Description").schema(XML).load(path)

    def of(p: str, e: str):
        return F.transform(e, lambda x: F.struct(F.lit(p).alias("p"), x["_resource"].alias("o")))

    none = F.array().cast("array<struct<p:string,o:string>>")
    found = F.flatten(F.array(*[F.coalesce(of(p, e), none) for p, e in ELEMENTS.items()]))
    return rows.select(F.col("_about").alias("s"), F.explode(found).alias("x")).select("s", "x.p", "x.o").where("o is not null")
