"""Best-fit-decreasing packing to binary rows (operator 9).

A task gathers token ids up to a budget, packs that load by best fit with
decreasing lengths, and writes each sequence as one binary row: a row of the
id matrix, the cumulative segment lengths and the position resets.  Loads are
independent, so memory is bounded, no shuffle is needed and a lost task is
simply run again.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import slices, tidied
from .tokens import SLICE_BYTES, tokenizer_for

CAPACITY = 2048
#: Tokens a task gathers before it packs them: about 2,000 full sequences.
LOAD_TOKENS = 4 << 20
#: Segment columns: doc_id, piece and start say which tokens of which document a segment holds.
SCHEMA = "sequence_id long, n_tokens int, ids binary, positions binary, cu_seqlens array<int>, doc_ids array<long>, pieces array<int>, starts array<long>"
_ARROW = pa.schema([("sequence_id", pa.int64()), ("n_tokens", pa.int32()), ("ids", pa.binary()), ("positions", pa.binary()), ("cu_seqlens", pa.list_(pa.int32())), ("doc_ids", pa.list_(pa.int64())), ("pieces", pa.list_(pa.int32())), ("starts", pa.list_(pa.int64()))])


class CapacityTree:
    """Open bins by free space, under a segment tree over the spaces 0..capacity.

    A node counts the bins below it.  ``take(n)`` finds the bin with the least
    space of at least n in O(log capacity): up from leaf n to the first ancestor
    with a non-empty right part, then down to its leftmost bin.
    """

    def __init__(self, capacity: int):
        self.capacity = capacity
        self.width = 1 << capacity.bit_length()
        self.count = [0] * (2 * self.width)
        self.bins: list[list[int]] = [[] for _ in range(capacity + 1)]

    def _add(self, space: int, step: int) -> None:
        node = self.width + space
        while node:
            self.count[node] += step
            node >>= 1

    def put(self, number: int, space: int) -> None:
        if space:
            self.bins[space].append(number)
            self._add(space, 1)

    def take(self, need: int) -> tuple[int, int] | None:
        count, node = self.count, self.width + need
        if not count[node]:
            while node > 1 and (node & 1 or not count[node + 1]):
                node >>= 1
            if node <= 1:
                return None
            node += 1
            while node < self.width:
                node <<= 1
                if not count[node]:
                    node += 1
        space = node - self.width
        self._add(space, -1)
        return self.bins[space].pop(), space


def best_fit_bins(lengths: list[int], capacity: int) -> list[list[int]]:
    """Indexes of the pieces of each bin, in place order; ties go to the earlier piece."""
    tree, out = CapacityTree(capacity), []
    for i in sorted(range(len(lengths)), key=lambda i: -lengths[i]):
        found = tree.take(lengths[i])
        number, space = found or (len(out), capacity)
        if found is None:
            out.append([])
        out[number].append(i)
        tree.put(number, space - lengths[i])
    return out


def pack_binary(docs: DataFrame, *, tokenizer_path: str | None = None, capacity: int = CAPACITY, closing_id: int = 0, load_tokens: int = LOAD_TOKENS) -> DataFrame:
    """One row a packed sequence; ids and positions are little-endian unsigned 32 and 16 bit.

    In: ``doc_id``, ``text`` (null: empty; other columns are ignored).  A
    document is its ids and ``closing_id``; only longer ones are cut, at the
    capacity, and all their tokens are kept.  ``positions`` restart at 0 with
    each segment, ``cu_seqlens`` begins with 0 and ends with ``n_tokens``.
    Sequences aren't padded; ``matrix`` pads.  No rows in, no rows out.
    """

    @tidied
    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        tokenizer, first = tokenizer_for(tokenizer_path), TaskContext.get().partitionId() << 40
        load: list[tuple[int | None, int, int, np.ndarray]] = []
        tokens = made = 0

        def flush() -> pa.RecordBatch:
            nonlocal made
            rows: list[list] = [[] for _ in _ARROW]
            for own in best_fit_bins([len(x[3]) for x in load], capacity):
                segments = [load[i] for i in own]
                lengths = [len(x[3]) for x in segments]
                bounds = np.concatenate(([0], np.cumsum(lengths)))
                positions = np.arange(bounds[-1]) - np.repeat(bounds[:-1], lengths)
                for column, x in zip(rows, (first + made, int(bounds[-1]), b"".join(x[3].tobytes() for x in segments), positions.astype("<u2" if capacity <= 1 << 16 else "<u4").tobytes(), bounds.tolist(), [x[0] for x in segments], [x[1] for x in segments], [x[2] for x in segments]), strict=True):
                    column.append(x)
                made += 1
            return pa.record_batch([pa.array(x, type=f.type) for x, f in zip(rows, _ARROW, strict=True)], schema=_ARROW)

        for batch in slices(batches, most=SLICE_BYTES):
            for doc_id, ids in zip(batch.column(0).to_pylist(), tokenizer.batch(batch.column("text")), strict=True):
                whole = np.append(ids.astype("<u4"), np.uint32(closing_id)).astype("<u4")
                for piece, start in enumerate(range(0, len(whole), capacity)):
                    load.append((doc_id, piece, start, whole[start : start + capacity]))
                    tokens += len(load[-1][3])
                    if tokens >= load_tokens:
                        yield flush()
                        load, tokens = [], 0
        tokenizer.forget()
        if load:
            yield flush()

    return docs.select(F.col("doc_id").cast("long"), "text").mapInArrow(work, SCHEMA)


def matrix(packed: DataFrame, capacity: int = CAPACITY) -> DataFrame:
    """``packed`` with id and position rows padded with zeros to one width; the segment bounds say where padding begins."""
    wide = lambda c, size: F.rpad(F.col(c), F.lit(capacity * size), F.lit(b"\0"))
    return packed.withColumns({"ids": wide("ids", 4), "positions": wide("positions", 2 if capacity <= 1 << 16 else 4)})


def write_matrix(packed: DataFrame, path: str, capacity: int = CAPACITY) -> None:
    """The padded rows as Parquet under ``path``."""
    matrix(packed, capacity).write.parquet(path)


def unpack(packed: DataFrame) -> DataFrame:
    """The pieces again: doc_id, piece, start, ids (binary); the inverse of packing."""
    at = F.arrays_zip("doc_ids", "pieces", "starts", F.slice("cu_seqlens", 1, F.size("cu_seqlens") - 1).alias("a"), F.slice("cu_seqlens", 2, F.size("cu_seqlens") - 1).alias("b"))
    return packed.select("ids", F.explode(at).alias("s")).select(
        F.col("s.doc_ids").alias("doc_id"), F.col("s.pieces").alias("piece"), F.col("s.starts").alias("start"), F.substring(F.col("ids"), F.col("s.a") * 4 + 1, (F.col("s.b") - F.col("s.a")) * 4).alias("ids")
    )
