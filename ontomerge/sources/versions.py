"""Versions of an ontology in Parquet: one folder each, taken up when its marker row is written."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ontomerge.operators.augment import changes

LOG = "version int, parent int, committed_at timestamp, n_axioms bigint, n_added bigint, n_removed bigint, author string, tag string"


class VersionStore:
    """Readers only see versions in the log, which is written last; a writer that dies leaves a folder that nobody reads."""

    def __init__(self, spark: SparkSession, path: str) -> None:
        self.spark, self.path = spark, path.rstrip("/")

    def log(self) -> DataFrame:
        try:
            return self.spark.read.schema(LOG).parquet(f"{self.path}/log")
        except Exception as e:
            if "PATH_NOT_FOUND" not in str(e):
                raise
            return self.spark.createDataFrame([], LOG)

    def latest(self) -> int:
        return self.log().agg(F.max("version")).first()[0] or 0

    def checkout(self, version: int | None = None) -> DataFrame:
        return self.spark.read.parquet(f"{self.path}/version={version or self.latest()}")

    def snapshot(self, axioms: DataFrame, author: str = "", tag: str | None = None) -> int:
        parent = self.latest()
        number = parent + 1
        axioms.write.mode("overwrite").parquet(f"{self.path}/version={number}")
        now = self.checkout(number) if parent else self.spark.read.parquet(f"{self.path}/version={number}")
        n = now.count()
        moved = {r["change"]: r["count"] for r in changes(self.checkout(parent), now).groupBy("change").count().collect()} if parent else {"added": n}
        row = [(number, parent or None, n, moved.get("added", 0), moved.get("removed", 0), author, tag)]
        entry = self.spark.createDataFrame(row, "version int, parent int, n_axioms bigint, n_added bigint, n_removed bigint, author string, tag string").withColumn("committed_at", F.current_timestamp())
        entry.select(*[f.split()[0] for f in LOG.split(", ")]).write.mode("append").parquet(f"{self.path}/log")
        return number

    def commit(self, accepted: DataFrame, author: str = "") -> int:
        """The latest version and the axioms of accepted suggestions, which are the master's from now on."""
        new = accepted.select("s", "p", "o", F.lit("master").alias("origin"), F.lit(None).cast("double").alias("confidence"))
        both = self.checkout().select("s", "p", "o", "origin", "confidence").unionByName(new).dropDuplicates(["s", "p", "o"])
        return self.snapshot(both, author)

    def between(self, a: int, b: int) -> DataFrame:
        return changes(self.checkout(a), self.checkout(b))


def as_of(events: DataFrame, versions: DataFrame) -> DataFrame:
    """Each event (event_id, ts) with the version in force: `versions` (version, valid_from, valid_to) hold at no time
    twice. The version table has a row per commit, and is met on the day, so that events are not shuffled to one task."""
    days = versions.withColumn("day", F.explode(F.sequence(F.to_date("valid_from"), F.to_date("valid_to"))))
    on = (F.to_date("ts") == F.col("day")) & (F.col("ts") >= F.col("valid_from")) & (F.col("ts") < F.col("valid_to"))
    return events.join(days, on, "left").select("event_id", "ts", "version")
