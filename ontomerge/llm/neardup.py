"""Near-duplicate documents by MinHash with tensored banding.

A document is its set of five-word shingles. Two small collections of MinHash bundles are computed for it, and a table
key is made for every pair of one bundle from each: `tables**2` keys from `2 * tables` bundles, so the number of hash
values needed grows with the square root of the number of tables. Two documents of similarity s share a key with
probability (1 - (1 - s**bundle)**tables)**2; with 8 bundles of 2 that is 0.997 at s = 0.75 and 0.9998 at 0.85.

Equal sets are collapsed first. Within a bucket documents are not paired with each other: each is checked against the
bucket's smallest document on full sets, and most buckets are then known to hold one component. Only buckets that
still hold several components are looked at again: pairs across components in buckets of at most `small_bucket`, and
beyond that an exact prefix-filtered set join, so that no bucket is cut short.

Defined cases: null or wordless text has an empty set and is linked with nothing; rows with one doc_id are one document;
a null doc_id can't be named, so such a row is kept with a null component; empty tables give an empty result; extra
columns are ignored by `groups` and kept by `deduplicated`.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ontomerge.llm.common import by_text, holding, stored
from ontomerge.llm.components import connected

LOWER = bytes(b + 32 if 65 <= b <= 90 else b for b in range(256))
WIDTH = 5
#: Words whose hashes a worker remembers.
CACHE_ENTRIES = 150_000


@dataclass(frozen=True)
class Banding:
    """Similarity in percent, bundles on each side, MinHash values in a bundle, members up to which a mixed bucket is paired."""

    percent: int = 75
    tables: int = 8
    bundle: int = 2
    small_bucket: int = 24
    seed: int = 20240229


def _mixed(h: np.ndarray) -> np.ndarray:
    h ^= h >> np.uint64(31)
    h *= np.uint64(0x9E3779B97F4A7C15)
    h ^= h >> np.uint64(29)
    return h


class Shingler:
    """text -> sorted distinct 64-bit shingle hashes, equal in every process."""

    def __init__(self) -> None:
        import xxhash

        holding("shingles")
        self.digest = xxhash.xxh3_64_intdigest
        self.seen: dict[bytes, int] = {}

    def __call__(self, text: str | None) -> np.ndarray:
        words = text.encode("utf-8").translate(LOWER).split() if text else []
        if not words:
            return np.zeros(0, dtype=np.uint64)
        seen, digest = self.seen, self.digest
        if len(seen) > CACHE_ENTRIES:
            seen.clear()
        values = []
        for w in words:
            h = seen.get(w)
            if h is None:
                h = digest(w)
                if len(w) < 64:
                    seen[w] = h
            values.append(h)
        h = np.array(values, dtype=np.uint64)
        n = max(1, len(h) - WIDTH + 1)
        out = h[:n].copy() + np.uint64(min(len(h), WIDTH))
        for j in range(1, min(len(h), WIDTH)):
            out = _mixed(out) * np.uint64(3) + h[j : n + j]
        return np.unique(_mixed(out))


def _minima(x: np.ndarray, a: np.ndarray, b: np.ndarray) -> np.ndarray:
    least = np.full(len(a), np.iinfo(np.uint64).max, dtype=np.uint64)
    for at in range(0, len(x), 4096):
        np.minimum(least, (x[at : at + 4096, None] * a + b).min(axis=0), out=least)
    return least


def _signer(how: Banding):
    def make():
        import xxhash

        rng = np.random.default_rng(how.seed)
        k = 2 * how.tables * how.bundle
        a = rng.integers(1, 1 << 63, size=k, dtype=np.uint64) * np.uint64(2) + np.uint64(1)
        b = rng.integers(0, 1 << 63, size=k, dtype=np.uint64)
        shingles = Shingler()

        def one(text: str | None) -> tuple:
            x = shingles(text)
            if not len(x):
                return 0, None, None, None
            whole = xxhash.xxh3_128_intdigest(x.tobytes())
            low, high = (np.array([whole & (1 << 64) - 1, whole >> 64], dtype=np.uint64)).view(np.int64).tolist()
            halves = _minima(x, a, b).reshape(2 * how.tables, how.bundle)
            bundles = halves[:, 0].copy()
            for j in range(1, how.bundle):
                bundles = _mixed(bundles) + halves[:, j]
            return len(x), low, high, _mixed(bundles).view(np.int64).tolist()

        return lambda texts: [one(t) for t in texts]

    return make


def signatures(docs: DataFrame, how: Banding) -> DataFrame:
    """doc_id, set size, 128-bit digest of the set, and the bundles of both sides."""
    return by_text(docs, ["doc_id"], "n_shingles bigint, low bigint, high bigint, bundles array<bigint>", _signer(how))


def tensored_keys(bundles: str, tables: int) -> Column:
    left, right = F.slice(bundles, 1, tables), F.slice(bundles, tables + 1, tables)
    return F.flatten(F.transform(left, lambda x, i: F.transform(right, lambda y, j: F.xxhash64(x, y, i * tables + j))))


def similar(a: str, b: str, percent: int) -> Column:
    """On full sets, as arrays of distinct hashes."""
    na, nb = F.size(a), F.size(b)
    both = F.size(F.array_intersect(a, b))
    fits = (100 * na >= percent * nb) & (100 * nb >= percent * na)
    return F.when(fits, 100 * both >= percent * (na + nb - both)).otherwise(False)


def _sets(docs: DataFrame, ids: DataFrame) -> DataFrame:
    """Full sets of the documents named in `ids` (id)."""

    def make():
        shingles = Shingler()
        return lambda texts: [(shingles(t).view(np.int64).tolist(),) for t in texts]

    # The ids grow with the documents, so they are never broadcast, not even where they happen to be few.
    wanted = docs.select("doc_id", "text").join(ids.select(F.col("id").alias("doc_id")).hint("merge"), "doc_id", "left_semi")
    return by_text(wanted, ["doc_id"], "shingles array<bigint>", make)


def _confirmed(pairs: DataFrame, sets: DataFrame, percent: int) -> DataFrame:
    """Those of `pairs` (a, b) that are similar."""
    of_a = sets.select(F.col("doc_id").alias("a"), F.col("shingles").alias("set_a"))
    of_b = sets.select(F.col("doc_id").alias("b"), F.col("shingles").alias("set_b"))
    return pairs.join(of_a, "a").join(of_b, "b").where(similar("set_a", "set_b", percent)).select("a", "b")


def _named(frame: DataFrame, components: DataFrame) -> DataFrame:
    """`frame` (node, ...) with its component, itself where no link is known."""
    return frame.join(components, "node", "left").withColumn("component", F.coalesce("component", "node"))


#: Classes of shingles that are counted for the order of the prefix join: a fixed number, so the counts are small.
ORDER_CLASSES = 1 << 18


def _heads(sets: DataFrame, percent: int) -> DataFrame:
    """(node, n, at, token): each set's prefix, its shingles ordered from rare to frequent.

    Any order that all sets share is exact; this one goes by the counts of ORDER_CLASSES classes of shingles, which are
    held by every task, so that shingles need not meet their counts in a join.
    """
    token = sets.select(F.explode("shingles").alias("token"))
    counts = np.zeros(ORDER_CLASSES, dtype=np.int64)
    for r in token.groupBy(F.col("token").bitwiseAND(ORDER_CLASSES - 1).alias("c")).count().collect():
        counts[r["c"]] = r["count"]
    held = sets.sparkSession.sparkContext.broadcast(counts)

    def run(batches):
        import pyarrow as pa

        holding("shingles")
        for batch in batches:
            heads = []
            for x in batch.column(1):
                x = x.values.to_numpy()
                k = len(x) + (-percent * len(x)) // 100 + 1
                heads.append(x[np.lexsort((x, held.value[x & (ORDER_CLASSES - 1)]))[:k]].tolist())
            sizes = pa.array([len(x) for x in batch.column(1)], type=pa.int32())
            yield pa.RecordBatch.from_arrays([batch.column(0), sizes, pa.array(heads, type=pa.list_(pa.int64()))], names=["node", "n", "head"])

    headed = sets.select("doc_id", "shingles").mapInArrow(run, "node bigint, n int, head array<bigint>")
    return headed.select("node", "n", F.posexplode("head").alias("at", "token"))


def _prefix_pairs(sets: DataFrame, components: DataFrame, percent: int) -> DataFrame:
    """Exact candidates across components: sets ordered from rare to frequent shingles, a similar pair shares one in its
    prefixes, and the position of the first such shingle bounds the overlap that can follow."""
    head = _heads(sets, percent)
    index = stored(_named(head, components), "prefix")
    mixed = stored(index.groupBy("token").agg(F.min("component").alias("lo"), F.max("component").alias("hi")).where("lo <> hi").select("token"), "tokens")
    index = stored(index.join(mixed, "token"), "prefix")
    left = index.select("token", F.col("node").alias("a"), F.col("n").alias("na"), F.col("at").alias("pa"), F.col("component").alias("ca"))
    right = index.select("token", F.col("node").alias("b"), F.col("n").alias("nb"), F.col("at").alias("pb"), F.col("component").alias("cb"))
    enough = F.expr(f"{100 + percent} * (1 + least(na - pa - 1, nb - pb - 1)) >= {percent} * (na + nb)")
    fits = F.expr(f"ca < cb and 100 * na >= {percent} * nb and 100 * nb >= {percent} * na")
    return left.join(right, "token").where(fits & enough).select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")).distinct()


def groups(docs: DataFrame, how: Banding = Banding()) -> DataFrame:
    """One row per document: doc_id, n_shingles, component_id, kept."""
    signed = stored(signatures(docs, how), "signatures")
    named = signed.where("n_shingles > 0 and doc_id is not null")
    classes = stored(named.groupBy("low", "high").agg(F.min("doc_id").alias("node")), "classes")
    first = named.join(classes.select(F.col("node").alias("doc_id")).distinct(), "doc_id", "left_semi")
    keys = first.select(F.col("doc_id").alias("node"), F.explode(tensored_keys("bundles", how.tables)).alias("key"))
    buckets = stored(keys.groupBy("key").agg(F.min("node").alias("hub"), F.max("node").alias("last"), F.count("*").alias("members")).where("hub <> last").drop("last"), "buckets")
    held = stored(keys.join(buckets.hint("merge"), "key"), "members")
    pairs = stored(held.where("node <> hub").select(F.col("hub").alias("a"), F.col("node").alias("b")).distinct(), "pairs")
    wanted = pairs.select(F.col("a").alias("id")).unionByName(pairs.select(F.col("b").alias("id"))).distinct()
    sets = stored(_sets(docs, wanted), "sets")
    links = stored(_confirmed(pairs, sets, how.percent), "links")
    components = connected(links)
    held = _named(held.select("key", "node", "hub", "members"), components)
    mixed = stored(held.groupBy("key").agg(F.min("component").alias("lo"), F.max("component").alias("hi")).where("lo <> hi").select("key"), "mixed")
    rest = stored(held.join(mixed, "key"), "rest")
    left = rest.where(F.col("members") <= how.small_bucket).select("key", F.col("node").alias("a"), F.col("component").alias("ca"))
    right = rest.where(F.col("members") <= how.small_bucket).select("key", F.col("node").alias("b"), F.col("component").alias("cb"))
    few = left.join(right, "key").where("ca < cb").select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")).distinct()
    few = few.join(pairs, ["a", "b"], "left_anti")
    crowd = rest.where(F.col("members") > how.small_bucket).select(F.col("node").alias("doc_id")).distinct()
    more = few.unionByName(_prefix_pairs(sets.join(crowd, "doc_id", "left_semi").dropDuplicates(["doc_id"]), components, how.percent))
    again = _confirmed(stored(more, "pairs"), sets, how.percent)
    components = connected(stored(links.unionByName(again), "links"))
    return result(signed, classes, components)


def result(signed: DataFrame, classes: DataFrame, components: DataFrame) -> DataFrame:
    of_row = signed.select("doc_id", "n_shingles", "low", "high").join(classes, ["low", "high"], "left")
    out = of_row.join(components, "node", "left").withColumn("component_id", F.when(F.col("doc_id").isNotNull(), F.coalesce("component", "node", "doc_id")))
    return out.select("doc_id", "n_shingles", "component_id", F.col("doc_id").eqNullSafe(F.col("component_id")).alias("kept"))


def deduplicated(docs: DataFrame, how: Banding = Banding()) -> DataFrame:
    """The documents that are the first of their group, all columns kept."""
    gone = groups(docs, how).where("not kept").select(F.col("doc_id").alias("gone_id"))
    return docs.join(gone.hint("merge"), docs.doc_id == gone.gone_id, "left_anti")
