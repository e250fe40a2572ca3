"""Sharding by a permutation-filled lookup table.

Every shard walks its own permutation of the slots of a prime-sized table; shards take turns and each claims the next
slot of its walk that is still free. A row's key picks a slot, the table names the shard: constant time, nearly even
shares, and few keys move when a shard comes or goes. The table's size is a parameter and no function of the data, so
it can always be broadcast. Rows are placed by DataFrame functions only.

Defined cases: a null key is placed like the text NULL_KEY, so such rows stay together; an empty table gives no rows;
repeated rows get equal places; other columns are kept, and one already named `slot` or `shard` is replaced.
"""

from __future__ import annotations

import hashlib
from collections.abc import Sequence

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

NULL_KEY = "\u0000null"


def digest_number(text: str) -> int:
    """32 bits of an MD5 digest; DataFrame and SQL form: see `slot_of`."""
    return int(hashlib.md5(text.encode()).hexdigest()[:8], 16)


def is_prime(n: int) -> bool:
    return n > 1 and all(n % d for d in range(2, int(n**0.5) + 1))


def filled_table(shards: Sequence[str], size: int) -> list[int]:
    """Index into `shards` for each of `size` slots. `size` must be a prime of at least the number of shards."""
    if not shards or len(set(shards)) != len(shards):
        raise ValueError("shards must be named, each once")
    if not is_prime(size) or size < len(shards):
        raise ValueError("the table's size must be a prime, not below the number of shards")
    start = [digest_number(f"{s}:offset") % size for s in shards]
    stride = [digest_number(f"{s}:skip") % (size - 1) + 1 if size > 2 else 1 for s in shards]
    owner, walked, free = [-1] * size, [0] * len(shards), size
    while free:
        for k in range(len(shards)):
            slot = (start[k] + walked[k] * stride[k]) % size
            while owner[slot] >= 0:
                walked[k] += 1
                slot = (start[k] + walked[k] * stride[k]) % size
            owner[slot] = k
            walked[k] += 1
            free -= 1
            if not free:
                break
    return owner


def slot_of(key: Column, size: int) -> Column:
    text = F.coalesce(key.cast("string"), F.lit(NULL_KEY))
    return F.conv(F.substring(F.md5(text), 1, 8), 16, 10).cast("bigint") % size


def table_frame(spark: SparkSession, shards: Sequence[str], size: int) -> DataFrame:
    """(slot, shard) as a relation that the planner holds itself; `size` rows, whatever the data."""
    owner = ",".join(map(str, filled_table(shards, size)))
    names = F.array(*[F.lit(s) for s in shards])
    slots = spark.range(1).select(F.posexplode(F.split(F.lit(owner), ",")).alias("slot", "k"))
    return slots.select(F.col("slot").cast("bigint").alias("slot"), F.element_at(names, F.col("k").cast("int") + 1).alias("shard"))


def place(df: DataFrame, key: str, shards: Sequence[str], size: int = 4099) -> DataFrame:
    """`df` with `slot` and `shard`. No shuffle: the table is broadcast, `df` streams past it."""
    placed = df.withColumn("slot", slot_of(F.col(f"`{key}`"), size)).drop("shard")
    return placed.join(F.broadcast(table_frame(df.sparkSession, shards, size)), "slot", "left")


def write_sharded(df: DataFrame, key: str, shards: Sequence[str], path: str, size: int = 4099, files_per_shard: int = 8) -> None:
    """One folder for each shard. A shard's rows go to `files_per_shard` tasks by slot, not to one."""
    placed = place(df, key, shards, size)
    placed.repartition(len(shards) * files_per_shard, "shard", F.col("slot") % files_per_shard).write.partitionBy("shard").parquet(path)
