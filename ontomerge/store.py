"""Scratch tables in storage that all executors share, for loops whose lineage has to be cut."""

from __future__ import annotations

import atexit
import re
import shutil
import tempfile
import uuid

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F


def scratch_root(spark: SparkSession) -> str:
    """`spark.checkpoint.dir`; where that is unset, a temporary folder that goes at exit on a single machine (as in tests), an
    error on a cluster."""
    root = spark.conf.get("spark.checkpoint.dir", None)
    if not root:
        if not re.match(r"local(\[|$)", spark.sparkContext.master):
            raise RuntimeError("set spark.checkpoint.dir to a folder that all executors share")
        folder = tempfile.mkdtemp(prefix="ontomerge-")
        atexit.register(shutil.rmtree, folder, ignore_errors=True)
        root = f"file://{folder}"
        spark.conf.set("spark.checkpoint.dir", root)
    return root.rstrip("/")


def stored(df: DataFrame, label: str) -> DataFrame:
    """Write `df` as Parquet and read it back: what is lost with an executor is recomputed from files, not from the start."""
    path = f"{scratch_root(df.sparkSession)}/{label}-{uuid.uuid4().hex}"
    df.write.parquet(path)
    out = df.sparkSession.read.schema(df.schema).parquet(path)
    out._scratch_path = path
    return out


def dropped(*frames: DataFrame, keep: tuple[DataFrame, ...] = ()) -> None:
    """Delete the files of frames that `stored` gave, but of those in `keep`. Only for what nothing still to be run reads:
    what was made of it must itself be stored, so that a lost executor never asks for it again."""
    for df in frames:
        if not any(df is k for k in keep):
            path = df.sparkSession._jvm.org.apache.hadoop.fs.Path(df._scratch_path)
            path.getFileSystem(df.sparkSession._jsc.hadoopConfiguration()).delete(path, True)


def numbered(df: DataFrame, *order: Column) -> DataFrame:
    """With `number` from 1, by a range-partitioned sort: counts per range give each its first number, so no task sees all
    rows. The order should be total."""
    ordered = df.repartitionByRange(*order).sortWithinPartitions(*order).withColumn("part_", F.spark_partition_id())
    ordered = stored(ordered.withColumn("place_", F.monotonically_increasing_id()), "sorted")
    sizes = ordered.groupBy("part_").agg(F.count("*").alias("n_"), F.min("place_").alias("low_"))
    before = sizes.select("part_", "low_", F.coalesce(F.sum("n_").over(Window.orderBy("part_").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)).alias("before_"))
    return ordered.join(before, "part_").withColumn("number", F.col("before_") + F.col("place_") - F.col("low_") + 1).drop("part_", "place_", "low_", "before_")
