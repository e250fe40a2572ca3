"""What several operators of this subpackage share: table reading, scratch tables, document keys."""

from __future__ import annotations

import atexit
import gc
import re
import shutil
import sys
import tempfile
import uuid
from collections.abc import Callable, Iterable, Sequence

import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """One input table. Only Spark's reader touches the path, so any file system it knows will do."""
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def scratch_root(spark: SparkSession) -> str:
    """Folder that every executor reaches: `spark.checkpoint.dir`. Where that is unset a single machine, as in tests, gets a
    temporary one that goes at exit, and a cluster an error, since its machines would not see each other's files."""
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
    """Write `df` as Parquet in the scratch folder and read it back.

    Cuts the lineage with files in shared storage: a lost executor costs its running tasks, not this result.
    """
    path = f"{scratch_root(df.sparkSession)}/{label}-{uuid.uuid4().hex}"
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def text_key() -> Column:
    """128 bits of the text. With doc_id it names a row; rows equal in both are one document to every operator."""
    return F.unhex(F.md5(F.coalesce("text", F.lit("\u0000null"))))


def quoted(name: str) -> Column:
    """The column of that name, whatever characters the name holds."""
    return F.col("`" + name.replace("`", "``") + "`")


def unused(name: str, taken: Iterable[str]) -> str:
    """`name`, longer where one of `taken` is the same; names don't differ by case."""
    folded = {t.lower() for t in taken}
    while name.lower() in folded:
        name += "_"
    return name


def packed(columns: Sequence[str]) -> Column:
    """All columns as one struct `row`, so that what an operator adds beside it can't clash with a name."""
    return F.struct(*[quoted(c).alias(c) for c in columns]).alias("row")


def unpacked(df: DataFrame, columns: Sequence[str], **changed: Column) -> DataFrame:
    """The columns that `packed` took, some of them changed."""
    return df.select(*[changed.get(c, F.col("row")[c]).alias(c) for c in columns])


def small_batches(spark: SparkSession, rows: int = 500) -> None:
    """Python workers get few texts at a time, so that long texts don't pile up in memory on either side."""
    key = "spark.sql.execution.arrow.maxRecordsPerBatch"
    if int(spark.conf.get(key, "10000")) > rows:
        spark.conf.set(key, str(rows))


_caches: dict[str, Callable[[], None]] = {}


def holding(name: str, clear: Callable[[], None] = lambda: None) -> None:
    """Called in a Python worker by the operator that uses it now. Workers live on from operator to operator; the caches
    of the others go, and memory that is free is given back, so that a worker holds one operator's caches at a time."""
    import ctypes

    for other in [n for n in _caches if n != name]:
        _caches.pop(other)()
    if name not in _caches:
        gc.collect()
        pa.default_memory_pool().release_unused()
        if sys.platform == "linux":
            ctypes.CDLL(None).malloc_trim(0)
    _caches[name] = clear


def by_text(df: DataFrame, keep: list[str], columns: str, make, rows_at_once: int = 256, beside: Column | None = None) -> DataFrame:
    """`keep` and new `columns` (DDL) for every row, from its text alone, without a shuffle.

    `make()` runs once a task and gives a function from a list of texts (or Nones) to a list of tuples; it gets the values
    of `beside` as a second list, if that is given. Kept columns
    pass through as Arrow arrays, so no value changes type. Output batches hold few rows, so that long results don't
    pile up.
    """
    from pyspark.sql.pandas.types import to_arrow_schema
    from pyspark.sql.types import StructType

    small_batches(df.sparkSession)
    new = StructType.fromDDL(columns)
    kept = [f"k{i}" for i in range(len(keep))]  # mapInArrow takes no odd names
    source = df.select(*[quoted(c).alias(k) for k, c in zip(kept, keep, strict=True)], F.col("text").alias("text"), *([] if beside is None else [beside.alias("beside")]))
    out = StructType([source.schema[k] for k in kept] + [type(f)(f"n{i}", f.dataType, f.nullable) for i, f in enumerate(new.fields)])

    def run(batches):
        made, types = make(), to_arrow_schema(new)
        for whole in batches:
            for at in range(0, whole.num_rows, rows_at_once):
                batch = whole.slice(at, rows_at_once)
                got = made(*[c.to_pylist() for c in batch.columns[len(keep) :]])
                arrays = [pa.array([g[i] for g in got], type=f.type) for i, f in enumerate(types)]
                yield pa.RecordBatch.from_arrays([*batch.columns[: len(keep)], *arrays], names=out.names)

    return source.mapInArrow(run, out).toDF(*keep, *new.names)
