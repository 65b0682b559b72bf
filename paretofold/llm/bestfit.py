"""Best-fit packing with dominance reduction (operator 7).

Every document becomes its token ids and a closing id 0.  Longer ones are cut
into pieces of the capacity.  Lengths are integers up to the capacity, so the
bin-packing instance is its *histogram*: one row per length whatever the corpus
holds.  The driver reduces and packs the histogram; a plan of bin groups
("so many bins with this pattern") has at most a few times ``capacity`` rows.
Tasks number their own pieces of each length while they tokenise; prefix sums
over tasks make these numbers global, and a binary search in the plan turns
(length, number) into (sequence, offset).  No task sees more than its share, and
a length shared by a third of all pieces is still dealt by task.
"""

from __future__ import annotations

import zlib
from bisect import bisect_left, insort
from collections import defaultdict
from collections.abc import Iterator
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import materialise, slices, tidied
from .tokens import SLICE_BYTES, tokenizer_for

CAPACITY = 2048
_PIECES = pa.schema([("doc_id", pa.int64()), ("piece", pa.int32()), ("start", pa.int64()), ("length", pa.int64()), ("ids_crc32", pa.int64()), ("task", pa.int32()), ("nth", pa.int64())])


# ---------------------------------------------------------------- the instance


@dataclass
class Plan:
    """Bin groups: ``groups[i] = (pattern, bins)``, pattern a tuple of (length, copies) in place order."""

    capacity: int
    groups: list[tuple[tuple[tuple[int, int], ...], int]] = field(default_factory=list)

    @property
    def bins(self) -> int:
        return sum(n for _, n in self.groups)

    def place(self) -> dict[int, tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]]:
        """For each length: first numbers, first sequence, copies a bin, first offset; all sorted by number."""
        out: dict[int, list[tuple[int, int, int, int]]] = defaultdict(list)
        used: dict[int, int] = defaultdict(int)
        sequence = 0
        for pattern, bins in self.groups:
            offset = 0
            for length, copies in pattern:
                out[length].append((used[length], sequence, copies, offset))
                used[length] += bins * copies
                offset += length * copies
            sequence += bins
        return {k: tuple(np.array(x, dtype=np.int64) for x in zip(*v, strict=True)) for k, v in out.items()}


def reduce_dominated(counts: dict[int, int], capacity: int) -> list[tuple[tuple[tuple[int, int], ...], int]]:
    """Martello-Toth reduction on a histogram; fixed bins are taken out of ``counts``.

    A set of pieces dominates another for the same largest piece j if the other's
    remaining pieces can be grouped so that each group is no longer than one of
    the set's pieces: swapping then never costs a bin.  Fixed are, for j from the
    longest down,
      * j with a piece that fills the bin exactly (whatever else shares j's bin is
        at most that long in all),
      * j alone where nothing else fits,
      * j with the longest piece r that fits, where no two others fit together, or
        where three don't and no fitting pair is longer than r.
    """
    fixed: list[tuple[tuple[tuple[int, int], ...], int]] = []

    def fix(lengths: tuple[int, ...], bins: int) -> None:
        pattern: dict[int, int] = {}
        for x in lengths:
            pattern[x] = pattern.get(x, 0) + 1
        for x, copies in pattern.items():
            counts[x] -= copies * bins
            if not counts[x]:
                del counts[x]
        fixed.append((tuple(sorted(pattern.items(), reverse=True)), bins))

    for j in sorted(counts, reverse=True):
        if j in counts and j == capacity:
            fix((j,), counts[j])
        other = capacity - j
        if j in counts and other in counts and (other < j or other == j and counts[j] > 1):
            fix((j, other), min(counts[j], counts[other]) if other < j else counts[j] // 2)

    order = sorted(counts)
    for j in sorted(counts, reverse=True):
        while counts.get(j):
            left = capacity - j
            order = [x for x in order if x in counts]

            def available(x: int, j: int = j) -> int:
                return counts[x] - (x == j)

            small: list[int] = []
            for x in order:
                small += [x] * min(3 - len(small), available(x))
                if len(small) == 3:
                    break
            fits = [x for x in order if x <= left and available(x)]
            if not fits:
                fix((j,), counts[j])
                continue
            r = fits[-1]
            two = small[0] + small[1] if len(small) > 1 else capacity + 1
            three = sum(small) if len(small) > 2 else capacity + 1
            if two > left or three > left and _best_pair(fits, available, left) <= r:
                # taking pieces away only removes rivals, so it holds until j or r runs out
                fix((j, r), counts[j] // 2 if r == j else min(counts[j], counts[r]))
                continue
            break
    return fixed


def _best_pair(fits: list[int], available, left: int) -> int:
    best, a, b = 0, 0, len(fits) - 1
    while a <= b:
        if fits[a] + fits[b] > left or a == b and available(fits[a]) < 2:
            b -= 1
            continue
        best = max(best, fits[a] + fits[b])
        a += 1
    return best


def best_fit_decreasing(counts: dict[int, int], capacity: int) -> list[tuple[tuple[tuple[int, int], ...], int]]:
    """Best fit, longest pieces first, on a histogram.

    Bins with the same content are one group.  A length visits the free spaces
    from the smallest that holds it; each bin it meets takes as many copies as
    fit, as best fit would one by one.  At most two groups are split a length.
    """
    free: dict[int, list[tuple[tuple[tuple[int, int], ...], int]]] = defaultdict(list)
    spaces: list[int] = []

    def put(space: int, pattern: tuple[tuple[int, int], ...], bins: int) -> None:
        if space not in free:
            insort(spaces, space)
        free[space].append((pattern, bins))

    for length in sorted(counts, reverse=True):
        n = counts[length]
        new: list[tuple[int, tuple[tuple[int, int], ...], int]] = []

        def fill(space: int, pattern: tuple[tuple[int, int], ...], bins: int, n: int, length: int = length, new: list = new) -> int:
            """Deal n pieces into these bins; what isn't touched goes back."""
            each = space // length
            full = min(bins, n // each)
            if full:
                new.append((space - each * length, (*pattern, (length, each)), full))
            n -= full * each
            rest = bins - full
            if rest and n and n < each:
                new.append((space - n * length, (*pattern, (length, n)), 1))
                rest, n = rest - 1, 0
            if rest and pattern:
                new.append((space, pattern, rest))
            return n

        for space in spaces[bisect_left(spaces, length) :]:
            if not n:
                break
            groups = free.pop(space)
            spaces.remove(space)
            for pattern, bins in groups:
                n = fill(space, pattern, bins, n) if n else new.append((space, pattern, bins)) or 0
        if n:
            fill(capacity, (), -(-n // (capacity // length)), n)
        for space, pattern, bins in new:
            put(space, pattern, bins)
    return [g for space in spaces for g in free[space]]


def solve(counts: dict[int, int], capacity: int = CAPACITY) -> Plan:
    """Reduce by dominance, then best fit; plain best fit if that should need fewer bins."""
    rest = {k: v for k, v in counts.items() if v}
    fixed = reduce_dominated(rest, capacity)
    plan = Plan(capacity, fixed + best_fit_decreasing(rest, capacity))
    plain = Plan(capacity, best_fit_decreasing({k: v for k, v in counts.items() if v}, capacity))
    return plan if plan.bins <= plain.bins else plain


def lower_bound(counts: dict[int, int], capacity: int = CAPACITY) -> int:
    """No packing has fewer bins: volume, and pieces over half a bin with those they exclude."""
    best = -(-sum(k * v for k, v in counts.items()) // capacity)
    for cut in {min(k, capacity - k) for k in counts} | {0}:
        alone = sum(v for k, v in counts.items() if k > capacity - cut)
        half = {k: v for k, v in counts.items() if capacity // 2 < k <= capacity - cut}
        low = sum(k * v for k, v in counts.items() if cut <= k <= capacity // 2)
        space = sum(v for v in half.values()) * capacity - sum(k * v for k, v in half.items())
        best = max(best, alone + sum(half.values()) + max(0, -(-(low - space) // capacity)))
    return best


# ---------------------------------------------------------------- the corpus


def tokenised_pieces(docs: DataFrame, *, tokenizer_path: str | None = None, capacity: int = CAPACITY) -> DataFrame:
    """One row a piece, with the number of the task that made it and its number there among its length."""

    @tidied
    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        tokenizer, task = tokenizer_for(tokenizer_path), TaskContext.get().partitionId()
        seen = np.zeros(capacity + 1, dtype=np.int64)
        for batch in slices(batches, most=SLICE_BYTES):
            rows: list[list] = [[] for _ in _PIECES]
            for doc_id, ids in zip(batch.column(0).to_pylist(), tokenizer.batch(batch.column("text")), strict=True):
                data = ids.astype("<u4").tobytes() + b"\0\0\0\0"
                n = len(data) // 4
                for piece, start in enumerate(range(0, n, capacity)):
                    length = min(capacity, n - start)
                    for column, x in zip(rows, (doc_id, piece, start, length, zlib.crc32(data[4 * start : 4 * (start + length)]), task, seen[length]), strict=True):
                        column.append(x)
                    seen[length] += 1
            yield pa.record_batch([pa.array(x, type=f.type) for x, f in zip(rows, _PIECES, strict=True)], schema=_PIECES)
        tokenizer.forget()

    return docs.select(F.col("doc_id").cast("long"), "text").mapInArrow(work, "doc_id long, piece int, start long, length long, ids_crc32 long, task int, nth long")


def pack_best_fit(docs: DataFrame, *, tokenizer_path: str | None = None, capacity: int = CAPACITY) -> DataFrame:
    """Pack all documents into sequences of ``capacity`` tokens.

    In: ``doc_id``, ``text`` (null: empty; other columns are ignored).  Out, per
    piece: doc_id, piece, start, length, ids_crc32, sequence_id, offset.  An
    empty text is the closing id alone.  Repeated rows are packed as often as
    they occur; an empty table gives no rows.
    """
    pieces = materialise(tokenised_pieces(docs, tokenizer_path=tokenizer_path, capacity=capacity))
    by_task = pieces.groupBy("length", "task").agg((F.max("nth") + 1).alias("n"))
    before = Window.partitionBy("length").orderBy("task").rowsBetween(Window.unboundedPreceding, -1)
    first = by_task.select("length", "task", F.coalesce(F.sum("n").over(before), F.lit(0)).alias("first"))
    counts = {r["length"]: r["n"] for r in by_task.groupBy("length").agg(F.sum("n").alias("n")).collect()}  # at most ``capacity`` rows
    places = solve(counts, capacity).place()

    @tidied
    def assign(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            length, nth = (batch.column(name).to_numpy() for name in ("length", "nth"))
            sequence, offset = np.empty(len(nth), np.int64), np.empty(len(nth), np.int64)
            order = np.argsort(length, kind="stable")
            bounds = np.flatnonzero(np.diff(length[order], prepend=-1, append=-1))
            for a, b in zip(bounds[:-1], bounds[1:], strict=True):
                own = order[a:b]
                begin, base, copies, at = places[int(length[own[0]])]
                k = np.searchsorted(begin, nth[own], side="right") - 1
                within = nth[own] - begin[k]
                sequence[own] = base[k] + within // copies[k]
                offset[own] = at[k] + (within % copies[k]) * length[own]
            columns = [batch.column(c) for c in ("doc_id", "piece", "start", "length", "ids_crc32")]
            yield pa.record_batch([*columns, pa.array(sequence), pa.array(offset)], names=["doc_id", "piece", "start", "length", "ids_crc32", "sequence_id", "offset"])

    return (
        pieces.join(first, ["length", "task"])
        .select("doc_id", "piece", "start", "length", "ids_crc32", (F.col("nth") + F.col("first")).alias("nth"))
        .mapInArrow(assign, "doc_id long, piece int, start long, length long, ids_crc32 long, sequence_id long, offset long")
    )
