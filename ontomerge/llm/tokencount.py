"""Token counts with a digest cache.

A count belongs to (digest of the text, digest of the tokenizer's file). Documents are joined with the stored counts;
texts without one are encoded, each distinct text once, and appended, and all counts are read from the cache, which is
partitioned by tokenizer. Copies are collapsed on the map side before the texts move, so a text that fills a third of all
rows is sent once per task, and encoded once.

Defined cases: null text counts as empty and has 0 tokens; equal rows get equal counts; empty tables give no rows; a
cache path without files is an empty cache; a digest that was appended twice counts once; extra columns are not read.
"""

from __future__ import annotations

import hashlib

from pyspark.errors import AnalysisException
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ontomerge.llm.common import by_text, stored
from ontomerge.llm.encode import encoder

CACHE = "digest binary, n_tokens bigint, tokenizer string"


def tokenizer_digest(path: str) -> str:
    with open(path, "rb") as f:
        return hashlib.sha256(f.read()).hexdigest()


def cached_counts(spark: SparkSession, cache_path: str) -> DataFrame:
    try:
        return spark.read.schema(CACHE).parquet(cache_path)
    except AnalysisException as e:
        if e.getCondition() != "PATH_NOT_FOUND":
            raise
    return spark.createDataFrame([], CACHE)


def _counter(path: str):
    def make():
        encode = encoder(path)
        return lambda texts: [(len(encode(t)),) for t in texts]

    return make


def counted(docs: DataFrame, tokenizer_path: str, cache_path: str, limit: int = 1024) -> DataFrame:
    """doc_id, n_bytes, n_tokens, over_limit for every row. Texts without a stored count are encoded and appended to the
    cache; every count is then taken from there."""
    spark = docs.sparkSession
    version = tokenizer_digest(tokenizer_path)
    keyed = docs.select("doc_id", F.coalesce("text", F.lit("")).alias("text")).withColumn("digest", F.unhex(F.sha2("text", 256)))
    known = cached_counts(spark, cache_path).where(F.col("tokenizer") == version).select("digest")
    texts = keyed.select("digest", "text").join(known, "digest", "left_anti").dropDuplicates(["digest"])
    fresh = by_text(texts, ["digest"], "n_tokens bigint", _counter(tokenizer_path)).withColumn("tokenizer", F.lit(version))
    fresh.write.mode("append").partitionBy("tokenizer").parquet(cache_path)
    sizes = keyed.select("doc_id", "digest", F.octet_length("text").cast("bigint").alias("n_bytes"))
    counts = needed(sizes.select("digest"), cached_counts(spark, cache_path).where(F.col("tokenizer") == version))
    found = sizes.join(counts.hint("merge"), "digest")
    return found.select("doc_id", "n_bytes", "n_tokens", (F.col("n_tokens") > limit).alias("over_limit"))


def needed(digests: DataFrame, cache: DataFrame) -> DataFrame:
    """One stored count for each of `digests`: calls that ran at the same time may have appended a digest twice. Written, so
    that in the join with the documents both sides are plain and Spark can split a digest that very many rows have."""
    once = cache.join(digests.distinct().hint("merge"), "digest", "left_semi").groupBy("digest").agg(F.max("n_tokens").alias("n_tokens"))
    return stored(once, "counts")
