"""Cost-balanced packing of documents into training sequences.

A sequence of pieces costs `linear * tokens + quadratic * sum(piece tokens squared)`: attention is within a piece. In
each block of documents, pieces go in descending length to the sequence of lowest cost that has room; what fits nowhere
whole is cut into the room that is left, so that full sequences have no padding. A task packs the rows it reads, a
bounded block of tokens at a time, and hands what is left over to its next block: no shuffle, and memory doesn't grow.
The last tokens of a task fill sequences whose lengths are powers of two, which need no padding either.

Defined cases: null text counts as empty and is the end token alone; a document longer than a sequence fills whole
sequences first; rows are packed one by one, so repeated rows and ids each keep all their tokens; an empty table gives
no rows; extra columns are not read.
"""

from __future__ import annotations

import zlib
from collections.abc import Iterator

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql.types import StructField, StructType

from ontomerge.llm.common import small_batches
from ontomerge.llm.encode import encoder

PIECES = "start bigint, length bigint, ids_crc32 bigint, doc_tokens bigint, sequence_id bigint, offset bigint"


class Packer:
    """Packs documents given as (key, ids) into pieces (key, start, length, ids, document tokens, sequence, offset)."""

    def __init__(self, capacity: int = 4096, block_tokens: int = 1 << 21, linear: float = 1.0, quadratic: float = 1 / 4096, first_sequence: int = 0) -> None:
        self.capacity, self.block_tokens, self.linear, self.quadratic = capacity, block_tokens, linear, quadratic
        self.next, self.held, self.tokens = first_sequence, [], 0

    def add(self, key: object, ids: np.ndarray) -> Iterator[tuple]:
        at = 0
        while len(ids) - at >= self.capacity:
            yield key, at, self.capacity, ids[at : at + self.capacity], len(ids), self.next, 0
            self.next += 1
            at += self.capacity
        if at < len(ids):
            self.held.append((len(ids) - at, at, key, ids))
            self.tokens += len(ids) - at
        if self.tokens >= self.block_tokens:
            yield from self.flush(last=False)

    def flush(self, last: bool = True) -> Iterator[tuple]:
        """Packs what is held: whole sequences, and at the end of a task powers of two for the rest."""
        whole, rest = divmod(self.tokens, self.capacity)
        sizes = [self.capacity] * whole
        if last:
            sizes += [1 << b for b in range(self.capacity.bit_length() - 1, -1, -1) if rest >> b & 1]
        if sizes:
            yield from self._fill(np.array(sizes, dtype=np.int64))

    def _fill(self, room: np.ndarray) -> Iterator[tuple]:
        cost, used = np.zeros(len(room)), np.zeros(len(room), dtype=np.int64)
        left = []
        for n, at, key, ids in sorted(self.held, key=lambda h: -h[0]):
            while n:
                fits = np.where(room >= n, cost, np.inf)
                k = int(fits.argmin())
                take = n
                if fits[k] == np.inf:
                    k = int(room.argmax())
                    take = int(room[k])
                if not take:
                    left.append((n, at, key, ids))
                    break
                yield key, at, take, ids[at : at + take], len(ids), self.next + k, int(used[k])
                cost[k] += self.linear * take + self.quadratic * take * take
                used[k] += take
                room[k] -= take
                at, n = at + take, n - take
        self.next += len(room)
        self.held, self.tokens = left, sum(h[0] for h in left)


def packed_pieces(docs: DataFrame, tokenizer_path: str, end_id: int, capacity: int = 4096, block_tokens: int = 1 << 21, linear: float = 1.0, quadratic: float = 1 / 4096) -> DataFrame:
    """One row per piece. sequence_id: the task's number times 2^32, and a count within the task."""
    small_batches(docs.sparkSession)
    source = docs.select("doc_id", "text")
    new = StructType.fromDDL(PIECES)
    out = StructType([StructField("doc_id", docs.schema["doc_id"].dataType), *new.fields])

    def run(batches):
        import pyarrow as pa
        from pyspark import TaskContext
        from pyspark.sql.pandas.types import to_arrow_schema

        schema = to_arrow_schema(out)
        encode = encoder(tokenizer_path)
        packer = Packer(capacity, block_tokens, linear, quadratic, TaskContext.get().partitionId() << 32)

        def rows(pieces) -> Iterator:
            got = [(key, at, n, zlib.crc32(ids.tobytes()), total, seq, off) for key, at, n, ids, total, seq, off in pieces]
            if got:
                yield pa.RecordBatch.from_arrays([pa.array(c, type=f.type) for c, f in zip(zip(*got, strict=True), schema, strict=True)], schema=schema)

        def pieces(batch):
            for key, text in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                yield from packer.add(key, np.append(encode(text), np.uint32(end_id)))

        for whole in batches:
            for at in range(0, whole.num_rows, 512):
                yield from rows(pieces(whole.slice(at, 512)))
        yield from rows(packer.flush())

    return source.mapInArrow(run, out)
