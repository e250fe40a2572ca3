"""Token ids in files, with Elias-Fano encoded document boundaries.

A file is a row of a Parquet folder: a segment of consecutive documents holds their ids as one array of unsigned
integers of `width` bytes, and the documents' end positions as an Elias-Fano sequence: low bits packed, high bits in
unary, and a sample of every SAMPLE-th one's place, from which `select` finds any boundary. That is about
2 + log2(tokens per document) bits for a boundary, with no table of 64-bit offsets. The documents' ids, which ascend too,
are a second such sequence. Segments lie in ascending doc_id order over the whole folder. Parquet is the container because
every store that Spark reaches can hold it.

Defined cases: null text is the end token alone; null doc_ids come first; rows with one doc_id are ordered by text and
keep their own entries; doc_ids of a type that isn't integer are refused with a TypeError; an empty table gives a folder
without segments; extra columns are not read.
"""

from __future__ import annotations

import zlib
from dataclasses import dataclass

import numpy as np
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F
from pyspark.sql.types import IntegralType

from ontomerge.llm.common import small_batches
from ontomerge.llm.encode import encoder

SAMPLE = 256
SEGMENTS = "part int, segment int, n_docs bigint, n_ids bigint, n_null bigint, first_id bigint, last_id bigint, doc_ids binary, boundaries binary, width int, ids binary"


@dataclass
class EliasFano:
    """A non-decreasing sequence of `n` integers below `universe`."""

    n: int
    universe: int
    low_bits: int
    low: np.ndarray
    high: np.ndarray
    samples: np.ndarray

    @classmethod
    def of(cls, values: np.ndarray, universe: int) -> EliasFano:
        v = np.asarray(values, dtype=np.uint64)
        n = len(v)
        bits = max(0, int(universe // n).bit_length() - 1) if n else 0
        if n and bits:
            grid = (v[:, None] >> np.arange(bits, dtype=np.uint64)) & np.uint64(1)
            low = np.packbits(grid.astype(np.uint8).reshape(-1), bitorder="little")
        else:
            low = np.zeros(0, dtype=np.uint8)
        ones = (v >> np.uint64(bits)).astype(np.int64) + np.arange(n)
        unary = np.zeros(int(ones[-1]) + 1 if n else 0, dtype=np.uint8)
        unary[ones] = 1
        return cls(n, universe, bits, low, np.packbits(unary, bitorder="little"), ones[::SAMPLE].astype("<u4"))

    def _low(self, first: int, last: int) -> np.ndarray:
        if not self.low_bits:
            return np.zeros(last - first, dtype=np.int64)
        a, b = first * self.low_bits, last * self.low_bits
        bits = np.unpackbits(self.low[a // 8 : -(-b // 8)], bitorder="little")[a % 8 : a % 8 + b - a]
        return bits.reshape(-1, self.low_bits).astype(np.int64) @ (1 << np.arange(self.low_bits, dtype=np.int64))

    def select(self, first: int, last: int | None = None) -> np.ndarray:
        """The values from place `first` up to, not including, `last` (one value without it): from the sample before them and
        a scan of the unary bits up to the sample after them, whatever the length of the sequence."""
        last = first + 1 if last is None else last
        if not 0 <= first <= last <= self.n:
            raise IndexError((first, last))
        if first == last:
            return np.zeros(0, dtype=np.int64)
        begin, end = first // SAMPLE, -(-last // SAMPLE)
        at = int(self.samples[begin])
        stop = int(self.samples[end]) if end < len(self.samples) else 8 * len(self.high)
        bits = np.unpackbits(self.high[at // 8 : stop // 8 + 1], bitorder="little")
        places = np.flatnonzero(bits[at % 8 :])[first - begin * SAMPLE : last - begin * SAMPLE] + at
        return ((places - np.arange(first, last)) << self.low_bits) + self._low(first, last)

    def to_bytes(self) -> bytes:
        head = np.array([self.n, min(self.universe, (1 << 64) - 1), self.low_bits, len(self.low), len(self.high), len(self.samples)], dtype="<u8")
        return b"EFB1" + head.tobytes() + self.low.tobytes() + self.high.tobytes() + self.samples.tobytes()

    @classmethod
    def from_bytes(cls, data: bytes) -> EliasFano:
        if data[:4] != b"EFB1":
            raise ValueError("not a boundary sequence")
        n, universe, bits, a, b, c = (int(x) for x in np.frombuffer(data, dtype="<u8", count=6, offset=4))
        at = 52
        low = np.frombuffer(data, dtype=np.uint8, count=a, offset=at)
        high = np.frombuffer(data, dtype=np.uint8, count=b, offset=at + a)
        return cls(n, universe, bits, low, high, np.frombuffer(data, dtype="<u4", count=c, offset=at + a + b))


def segments(docs: DataFrame, tokenizer_path: str, end_id: int, width: int = 2, segment_ids: int = 1 << 16) -> DataFrame:
    """Documents in ascending doc_id order as segments of about `segment_ids` ids."""
    small_batches(docs.sparkSession)
    if not isinstance(docs.schema["doc_id"].dataType, IntegralType):
        raise TypeError("token files are ordered by integer doc_ids")
    ordered = docs.select(F.col("doc_id").cast("bigint").alias("doc_id"), "text").repartitionByRange("doc_id").sortWithinPartitions("doc_id", "text")

    def run(batches):
        import pyarrow as pa
        from pyspark import TaskContext

        encode = encoder(tokenizer_path)
        part, number = TaskContext.get().partitionId(), 0
        keys: list[int | None] = []
        parts: list[np.ndarray] = []
        total = 0

        def segment() -> pa.RecordBatch:
            nonlocal number, keys, parts, total
            ends = EliasFano.of(np.cumsum([len(p) for p in parts]), total + 1).to_bytes()
            named = [k for k in keys if k is not None]
            first, last = (named[0], named[-1]) if named else (None, None)
            coded = EliasFano.of(np.array([k - first for k in named], dtype=np.uint64), last - first + 1 if named else 1).to_bytes()
            row = (part, number, len(keys), total, len(keys) - len(named), first, last, coded, ends, width, np.concatenate(parts).tobytes())
            kinds = (pa.int32(), pa.int32(), *[pa.int64()] * 5, pa.binary(), pa.binary(), pa.int32(), pa.binary())
            number, keys, parts, total = number + 1, [], [], 0
            return pa.RecordBatch.from_arrays([pa.array([v], type=k) for v, k in zip(row, kinds, strict=True)], names=[c.split()[0] for c in SEGMENTS.split(", ")])

        for batch in batches:
            for key, text in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                ids = np.append(encode(text), np.uint32(end_id))
                if width < 4 and int(ids.max()) >> 8 * width:
                    raise ValueError(f"an id needs more than {width} bytes")
                keys.append(key)
                parts.append(ids.astype(f"<u{width}"))
                total += len(ids)
                if total >= segment_ids:
                    yield segment()
        if keys:
            yield segment()

    return ordered.mapInArrow(run, SEGMENTS)


def write(docs: DataFrame, path: str, tokenizer_path: str, end_id: int, width: int = 2, segment_ids: int = 1 << 16) -> None:
    segments(docs, tokenizer_path, end_id, width, segment_ids).write.option("compression", "zstd").parquet(path)


def read(spark: SparkSession, path: str) -> DataFrame:
    """doc_id, start (ids of all documents before), n_tokens, ids_crc32, ids' boundaries taken from the files alone.

    Starts are summed in two steps, within a part and over parts, so that only one row per part meets in one task.
    """
    files = spark.read.schema(SEGMENTS).parquet(path)
    sizes = files.select("part", "segment", "n_ids")
    before = F.coalesce(F.sum("n_ids").over(Window.partitionBy("part").orderBy("segment").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    parts = sizes.groupBy("part").agg(F.sum("n_ids").alias("n_ids"))
    of_part = parts.select("part", F.coalesce(F.sum("n_ids").over(Window.orderBy("part").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)).alias("part_start"))
    starts = sizes.withColumn("inner", before).join(of_part, "part").select("part", "segment", (F.col("part_start") + F.col("inner")).alias("first"))
    found = files.select("part", "segment", *CODED).mapInArrow(_decoded, DECODED)
    return found.join(starts, ["part", "segment"]).select("doc_id", (F.col("inner_start") + F.col("first")).alias("start"), "n_tokens", "ids_crc32")


def token_ids(spark: SparkSession, path: str, first: int, last: int) -> DataFrame:
    """(doc_id, ids) of the documents with ids from `first` to `last`: only their segments are read, and of these only the
    boundaries around them."""
    files = spark.read.schema(SEGMENTS).parquet(path).where((F.col("first_id") <= last) & (F.col("last_id") >= first))

    def run(batches):
        import pyarrow as pa

        for row in _rows(batches):
            names = _names(row)
            a, b = (int(x) for x in np.searchsorted(names, (first, last + 1)))
            a, b = a + row["n_null"], b + row["n_null"]
            if a < b:
                begins, ends, ids = _documents(row, a, b)
                pieces = [ids[x:y].astype(np.int64) for x, y in zip(begins.tolist(), ends.tolist(), strict=True)]
                yield pa.RecordBatch.from_arrays([pa.array(names[a - row["n_null"] : b - row["n_null"]]), pa.array(pieces, type=pa.list_(pa.int64()))], names=["doc_id", "ids"])

    return files.select("part", "segment", *CODED).mapInArrow(run, "doc_id bigint, ids array<bigint>")


CODED = ("n_docs", "n_null", "first_id", "doc_ids", "boundaries", "width", "ids")
DECODED = "part int, segment int, doc_id bigint, inner_start bigint, n_tokens bigint, ids_crc32 bigint"


def _rows(batches):
    for batch in batches:
        for at in range(batch.num_rows):
            yield batch.slice(at, 1).to_pylist()[0]


def _names(row: dict) -> np.ndarray:
    """The documents' ids, those that have one."""
    code = EliasFano.from_bytes(row["doc_ids"])
    return code.select(0, code.n) + np.int64(row["first_id"] or 0)


def _documents(row: dict, first: int, last: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Where the ids of documents number `first` up to `last` begin and end, and all ids of the segment."""
    code = EliasFano.from_bytes(row["boundaries"])
    edges = code.select(max(first - 1, 0), last)
    begins = edges[:-1] if first else np.concatenate([[0], edges[:-1]])
    return begins, edges[-len(begins) :], np.frombuffer(row["ids"], dtype=f"<u{row['width']}")


def _decoded(batches):
    import pyarrow as pa

    for row in _rows(batches):
        begins, ends, ids = _documents(row, 0, row["n_docs"])
        sums = [zlib.crc32(ids[a:b].astype("<u4").tobytes()) for a, b in zip(begins.tolist(), ends.tolist(), strict=True)]
        names = pa.chunked_array([pa.nulls(row["n_null"], pa.int64()), pa.array(_names(row), type=pa.int64())]).combine_chunks()
        place = [pa.array(np.full(len(sums), row[c]), type=pa.int32()) for c in ("part", "segment")]
        arrays = [*place, names, *(pa.array(x, type=pa.int64()) for x in (begins, ends - begins, sums))]
        yield pa.RecordBatch.from_arrays(arrays, names=[c.split()[0] for c in DECODED.split(", ")])
