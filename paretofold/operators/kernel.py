"""The scan behind fronts and cores, over Arrow batches.

Rows come in batches, in key order or put so within each; a row is read as long
as its key isn't above the least reach of the rows before it, then tested
against the window, and what it beats leaves the window.  The memory held is the
window and a batch.  For batches that follow one another in key order, window,
cutoff and counters are those of a row-by-row scan that stops at its cutoff and
tests each row it reads against the whole window of that moment.
"""

from __future__ import annotations

import time
from collections.abc import Iterable, Sequence
from dataclasses import dataclass

import numpy as np
import pyarrow as pa

from ..functions.relation import CELLS, beaten, block_dominates, block_strictly_dominates

#: Rows tested together, and rows that meet the window first, of which most go no further.
BLOCK, RUN = 128, 8192
STATS = "struct<rows_in:bigint,rows_scanned:bigint,rows_kept:bigint,tests:bigint,cutoff:double,compute_ms:double>"
_STATS = pa.struct([("rows_in", pa.int64()), ("rows_scanned", pa.int64()), ("rows_kept", pa.int64()), ("tests", pa.int64()), ("cutoff", pa.float64()), ("compute_ms", pa.float64())])


class DominanceIndex:
    """Window rows, asked which of some points a row beats.

    ``scan`` tests them all.  ``blocks`` keeps the least corner of each run of
    rows and skips runs whose corner isn't below the point.  ``rtree`` packs
    corners of corners, rebuilt when the rows have doubled; rows since then are
    scanned.
    """

    FAN = 16

    def __init__(self, dims: int, kind: str = "scan", strict: bool = False):
        if kind not in ("scan", "blocks", "rtree"):
            raise ValueError(f"unknown index {kind}")
        self.kind, self.strict, self.tests = kind, strict, 0
        self.rows = np.zeros((0, dims))
        self.packed = 0
        self.levels: list[np.ndarray] = []

    def _pack(self) -> None:
        order = np.lexsort((self.rows.sum(axis=1), *(self.rows[:, k] for k in range(min(2, self.rows.shape[1])))))
        self.order = order
        level = self.rows[order]
        fan = 256 if self.kind == "blocks" else self.FAN
        self.levels = []
        while len(level) > 1:
            level = np.stack([level[at : at + fan].min(axis=0) for at in range(0, len(level), fan)])
            self.levels.append(level)
            if self.kind == "blocks":
                break
        self.packed, self.fan = len(self.rows), fan

    def beaten(self, points: np.ndarray) -> np.ndarray:
        if not len(self.rows) or not len(points):
            return np.zeros(len(points), bool)
        if self.kind == "scan" or len(self.rows) < 64:
            return beaten(points, self.rows, self.strict)
        if not self.packed or len(self.rows) > 2 * self.packed:
            self._pack()
        out = np.zeros(len(points), bool)
        if self.packed < len(self.rows):
            tail = self.rows[self.packed :]
            self.tests += len(tail) * len(points)
            out = beaten(points, tail, self.strict)
        for i in np.flatnonzero(~out):
            p, nodes = points[i], np.arange(len(self.levels[-1]))
            for depth in range(len(self.levels) - 1, -1, -1):
                self.tests += len(nodes)
                nodes = nodes[(self.levels[depth][nodes] <= p).all(axis=1)]
                nodes = (nodes[:, None] * self.fan + np.arange(self.fan)).ravel()
                nodes = nodes[nodes < (len(self.levels[depth - 1]) if depth else self.packed)]
            self.tests += len(nodes)
            out[i] = len(nodes) > 0 and beaten(p[None, :], self.rows[self.order[nodes]], self.strict)[0]
        return out

    def add(self, points: np.ndarray) -> None:
        self.rows = np.vstack((self.rows, points))

    def leaving(self, by: np.ndarray) -> np.ndarray:
        """For each row of the window the first of ``by`` that beats it, or the number of ``by``."""
        first = np.full(len(self.rows), len(by), dtype=np.int64)
        test = block_strictly_dominates if self.strict else block_dominates
        step = max(1, CELLS // max(1, len(by)))
        for at in range(0, len(self.rows) if len(by) else 0, step):
            lost = test(by, self.rows[at : at + step])
            first[at : at + step] = np.where(lost.any(axis=0), lost.argmax(axis=0), len(by))
        return first

    def keep(self, stay: np.ndarray) -> None:
        if not stay.all():
            self.rows, self.packed, self.levels = self.rows[stay], 0, []


@dataclass
class Scan:
    """A window that takes batches; ``values`` are raw, ``keys`` and ``reach`` scaled."""

    dims: int
    relation: str = "front"
    cutoff: float = float("inf")
    order: str = "floor_key"
    index: str = "scan"

    def __post_init__(self) -> None:
        self.window = DominanceIndex(self.dims, self.index, strict=self.relation == "core")
        self.rows_in = self.rows_scanned = 0
        self.began = time.perf_counter_ns()

    def take(self, values: np.ndarray, keys: np.ndarray, reach: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Indexes of the batch that stay, and which window rows of before stay."""
        self.rows_in += len(values)
        before = np.arange(len(self.window.rows))
        if self.order == "sum":  # no row is beaten by a later one
            order = np.lexsort((*values.T[::-1], values.sum(axis=1)))
        else:
            order = np.argsort(keys, kind="stable")
            limit = np.minimum.accumulate(np.concatenate(([self.cutoff], reach[order])))[:-1]
            order = order[keys[order] <= limit]  # keys rise and limits fall; at equality a row stays
            self.rows_scanned += len(order)
        from_batch = np.zeros(0, dtype=np.int64)  # window rows that came with this batch
        at, size = 0, BLOCK
        while at < len(order):
            run, at = order[at : at + size], at + size
            if self.order == "sum" or self.index != "scan":
                before, from_batch, _ = self._blocks(run, values, keys, reach, before, from_batch)
                continue
            # what a row of the window beats changes nothing: it is counted only
            fresh = ~self.window.beaten(values[run])
            before, from_batch, alive = self._blocks(run[fresh], values, keys, reach, before, from_batch)
            self.window.tests += int(alive[np.cumsum(fresh) - fresh][~fresh].sum())
            size = min(4 * size, RUN)
        return from_batch, before

    def _blocks(self, rows: np.ndarray, values: np.ndarray, keys: np.ndarray, reach: np.ndarray, before: np.ndarray, from_batch: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Test rows block by block; also the window's size before each of them and, last, after all."""
        test = block_strictly_dominates if self.relation == "core" else block_dominates
        sizes = []
        for at in range(0, len(rows), BLOCK):
            own = rows[at : at + BLOCK]
            if self.order == "sum":
                own = own[keys[own] <= self.cutoff]
                self.rows_scanned += len(own)
            if not len(own):
                continue
            points, times = values[own], np.arange(len(own))
            lost = test(points, points)
            enters = ~self.window.beaten(points) & ~np.triu(lost, 1).any(axis=0)
            late = np.tril(lost, -1)
            leaves = np.where(late.any(axis=0), late.argmax(axis=0), len(own))  # an entered row's own end
            ends = self.window.leaving(points)
            # rows in the window when each row of the block comes
            born, gone = np.cumsum(enters) - enters, np.bincount(np.concatenate((ends, leaves[enters])), minlength=len(own) + 1)
            alive = len(ends) + born - (np.cumsum(gone) - gone)[times]
            sizes.append(alive)
            self.window.tests += int(alive.sum())
            stay = ends == len(own)
            n = len(before)
            before, from_batch = before[stay[:n]], from_batch[stay[n:]]
            self.window.keep(stay)
            own = own[enters & (leaves == len(own))]
            self.window.add(values[own])
            from_batch = np.concatenate((from_batch, own))
            if len(own):
                self.cutoff = min(self.cutoff, float(reach[own].min()))
        return before, from_batch, np.concatenate([*sizes, [len(self.window.rows)]])

    def stats(self) -> dict:
        return {"rows_in": self.rows_in, "rows_scanned": self.rows_scanned, "rows_kept": len(self.window.rows), "tests": self.window.tests, "cutoff": self.cutoff, "compute_ms": (time.perf_counter_ns() - self.began) / 1e6}


#: Rows of least standing that meet all rows of a scan first, and rivals that meet them together.
PILOTS, TOGETHER = 8, 512


def scan_whole(values: Sequence[np.ndarray], keys: np.ndarray, reach: np.ndarray, cutoff: float) -> tuple[np.ndarray, dict]:
    """What ``Scan`` for a front would keep of one batch of columns, in key order, and its counters, without its window.

    A row enters if no earlier one beats it and stays up to the first that does,
    which is one that entered; in between it meets every row that is read.
    Equal rows have the same end, which is found once.
    """
    order = None
    if (keys[1:] < keys[:-1]).any():
        order = np.argsort(keys, kind="stable")
        keys, reach = keys[order], reach[order]
    limit = np.minimum.accumulate(np.concatenate(([cutoff], reach)))[:-1]
    n = int((keys <= limit).sum())  # keys rise and limits fall
    columns = [(c if order is None else c[order])[:n] for c in values]
    low = min(cutoff, float(reach[:n].min(initial=np.inf)))
    counted = {"rows_in": len(keys), "rows_scanned": n, "rows_kept": 0, "tests": 0, "cutoff": low}
    if not n:
        return np.zeros(0, dtype=np.int64), counted
    rank = sum(_to_range(c) for c in columns)
    best = np.argpartition(rank, min(PILOTS, n) - 1)[:PILOTS]
    at = np.arange(n)  # rows not yet known to be beaten by an earlier one
    for q in best[np.argsort(rank[best], kind="stable")]:
        no_worse, better = at > q, np.zeros(len(at), bool)
        for c in columns:
            own = c if len(at) == n else c[at]
            no_worse &= c[q] <= own
            better |= c[q] < own
        at = at[~(no_worse & better)]
    v = np.column_stack([c[at] for c in columns])
    by_vector = np.lexsort((at, *v.T))
    own = v[by_vector]
    fresh = np.concatenate(([True], (own[1:] != own[:-1]).any(axis=1)))
    place = np.empty(len(at), dtype=np.int64)
    place[by_vector] = np.cumsum(fresh) - 1
    first = at[by_vector[fresh]]  # where each vector comes first
    turn = np.argsort(first)
    vectors, first = own[fresh][turn], first[turn]
    back = np.empty(len(turn), dtype=np.int64)
    back[turn] = np.arange(len(turn))
    ends, open_ = np.full(len(first), n), np.arange(len(first))
    for a in range(0, len(first), TOGETHER):
        rivals = a + np.flatnonzero(ends[a : a + TOGETHER] > first[a : a + TOGETHER])  # others are beaten earlier
        step = max(1, CELLS // TOGETHER)
        for b in range(0, len(open_) if len(rivals) else 0, step):
            points = open_[b : b + step]
            beats = block_dominates(vectors[rivals], vectors[points])
            hit = beats.any(axis=0)
            ends[points[hit]] = first[rivals[beats.argmax(axis=0)[hit]]]
        open_ = open_[ends[open_] == n]
    end = ends[back[place]]
    entered = at < end
    kept = at[end == n]
    counted |= {"rows_kept": len(kept), "tests": int((np.minimum(end[entered], n - 1) - at[entered]).sum())}
    return kept if order is None else order[kept], counted


def _to_range(column: np.ndarray) -> np.ndarray:
    low, high = column.min(), column.max()
    with np.errstate(all="ignore"):
        return np.nan_to_num((column - low) / (high - low if high > low else 1.0), nan=0.0)


def matrix(batch: pa.RecordBatch, names: list[str]) -> np.ndarray:
    return np.column_stack([batch.column(batch.schema.get_field_index(n)).to_numpy(zero_copy_only=False) for n in names]).astype(np.float64) if batch.num_rows else np.zeros((0, len(names)))


def scan_batches(batches: Iterable[pa.RecordBatch], values: list[str], *, key: str | None, reach: str | None, relation: str, cutoff: float = float("inf"), order: str = "floor_key", index: str = "scan") -> tuple[pa.Table | None, Scan]:
    """The surviving rows of some batches, and the scan's counters."""
    scan, window = Scan(len(values), relation, cutoff, order, index), None
    for batch in batches:
        if not batch.num_rows:
            continue
        v = matrix(batch, values)
        k = matrix(batch, [key])[:, 0] if key else np.full(len(v), -np.inf)
        r = matrix(batch, [reach])[:, 0] if reach else np.full(len(v), np.inf)
        kept, before = scan.take(v, k, r)
        new = pa.Table.from_batches([batch]).take(pa.array(kept))
        window = new if window is None else pa.concat_tables([window.take(pa.array(before)), new])
    return window, scan


def kway_merge(lists: list[np.ndarray], keys: list[np.ndarray], reach: list[np.ndarray], relation: str = "front") -> tuple[list[tuple[int, int]], int]:
    """(list, row) of the merged front of key-ordered lists, and how many rows were read.

    Lists are read from the least head on, and none beyond the running cutoff:
    the order of all rows by key, lists in turn at ties.
    """
    sizes = [len(k) for k in keys]
    if not sum(sizes):
        return [], 0
    scan = Scan(next(x.shape[1] for x in lists if len(x)), relation)
    kept, _ = scan.take(*(np.concatenate([x for x in parts if len(x)]) for parts in (lists, keys, reach)))
    which, first = np.repeat(np.arange(len(sizes)), sizes), np.concatenate(([0], np.cumsum(sizes)))
    return [(int(which[i]), int(i - first[which[i]])) for i in kept], scan.rows_scanned
