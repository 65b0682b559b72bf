"""The two dominance relations.

``dominates``: no worse on every dimension and better on one.  ``strictly
dominates``: better on every dimension; this is the relation of cores.  Smaller
is better throughout; equal rows don't dominate each other.
"""

from __future__ import annotations

from collections.abc import Sequence
from functools import reduce
from operator import and_, or_

import numpy as np
from pyspark.sql import Column
from pyspark.sql import functions as F

#: Cells of a comparison matrix held at once.
CELLS = 1 << 22


def dominates(a: str, b: str, dims: Sequence[str]) -> Column:
    """Of columns ``a.dim`` and ``b.dim`` of two aliased relations."""
    pairs = [(F.col(f"{a}.{d}"), F.col(f"{b}.{d}")) for d in dims]
    return reduce(and_, [x <= y for x, y in pairs]) & reduce(or_, [x < y for x, y in pairs])


def strictly_dominates(a: str, b: str, dims: Sequence[str]) -> Column:
    return reduce(and_, [F.col(f"{a}.{d}") < F.col(f"{b}.{d}") for d in dims])


def array_dominates(a: Column, b: Column) -> Column:
    """Dominance of whole arrays of numbers."""
    return F.forall(F.zip_with(a, b, lambda x, y: x <= y), lambda z: z) & F.exists(F.zip_with(a, b, lambda x, y: x < y), lambda z: z)


def reach_of(a: Column) -> Column:
    """The largest component of an array."""
    return F.array_max(a)


def block_dominates(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """[i, j]: row i of ``a`` dominates row j of ``b``."""
    no_worse, better = np.ones((len(a), len(b)), bool), np.zeros((len(a), len(b)), bool)
    for k in range(a.shape[1]):
        x, y = a[:, k, None], b[None, :, k]
        no_worse &= x <= y
        better |= x < y
    return no_worse & better


def block_strictly_dominates(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """[i, j]: row i of ``a`` is smaller than row j of ``b`` on every dimension."""
    out = np.ones((len(a), len(b)), bool)
    for k in range(a.shape[1]):
        out &= a[:, k, None] < b[None, :, k]
    return out


def _prefixes(by: np.ndarray, k: int) -> tuple[np.ndarray, np.ndarray]:
    """Column ``k`` in order, and as bits the rows that are the first 0, 1, 2, ... of that order."""
    order = np.argsort(by[:, k], kind="stable")
    bits = np.zeros((len(by) + 1, -(-len(by) // 64)), dtype=np.uint64)
    bits[np.arange(1, len(by) + 1), order >> 6] = np.uint64(1) << (order & 63).astype(np.uint64)
    return by[order, k], np.bitwise_or.accumulate(bits, axis=0, out=bits)


def _beaten_by_bits(rows: np.ndarray, by: np.ndarray, strict: bool) -> np.ndarray:
    """``beaten`` for at most ``RIVALS`` rows ``by``: per dimension the smaller ones as bits, met by AND."""
    out, d = np.zeros(len(rows), bool), rows.shape[1]
    tables = [_prefixes(by, k) for k in range(d)]
    for at in range(0, len(rows), RUN):
        own = rows[at : at + RUN]
        below = [t[np.searchsorted(v, own[:, k], "left")] for k, (v, t) in enumerate(tables)] if not strict else None
        all_of = None
        for k, (v, t) in enumerate(tables):
            one = t[np.searchsorted(v, own[:, k], "left" if strict else "right")]
            all_of = one if all_of is None else np.bitwise_and(all_of, one, out=all_of)
        if not strict:  # no worse on all, and better on one
            all_of &= reduce(lambda x, y: np.bitwise_or(x, y, out=x), below)
        out[at : at + RUN] = all_of.any(axis=1)
    return out


#: Rivals whose bits are held at once, and rows that meet them together.
RIVALS, RUN = 4096, 1024


def beaten(rows: np.ndarray, by: np.ndarray, strict: bool = False) -> np.ndarray:
    """Which rows some row of ``by`` beats, in blocks of bounded size: the first rivals by cells, many by bits."""
    test = block_strictly_dominates if strict else block_dominates
    out = np.zeros(len(rows), bool)
    step, at = max(1, CELLS // max(1, len(rows))), 0
    while at < len(by):
        left = np.flatnonzero(~out)
        if not len(left):
            break
        if min(len(left), len(by) - at) >= FEW:
            size = FEW if not at else RIVALS  # most rows that are beaten at all meet a rival soon
            out[left] = _beaten_by_bits(rows[left], by[at : at + size], strict)
        else:
            size = step
            out[left] |= test(by[at : at + size], rows[left]).any(axis=0)
        at += size
    return out


#: With fewer rows or rivals, cells are compared.
FEW = 256


def core_of(values: np.ndarray) -> np.ndarray:
    """Which rows no other row beats on every column.

    Equal rows are decided once.  In order of their sums no row is beaten by a
    later one, so what a run keeps is final and clears what comes after it.
    Columns of few values part many rows into cells first: a row is beaten only
    from cells that are lower on each of them.
    """
    stays = np.ones(len(values), bool)
    if len(values) < 2 or (values.min(axis=0) == values.max(axis=0)).any():  # nothing is smaller on a column of one value
        return stays
    order = np.lexsort((_mixed(values), values[:, 0], values.sum(axis=1)))
    v = values[order]
    fresh = np.concatenate(([True], (v[1:] != v[:-1]).any(axis=1)))
    distinct, place = v[fresh], np.cumsum(fresh) - 1
    stays[order] = (_core_by_cells(distinct) if len(distinct) >= MANY else _core_by_sums(distinct))[place]
    return stays


#: Rows that are parted into cells, rows a cell should have, and rows of least standing that meet all others first.
MANY, CELL, PILOTS = 1 << 13, 512, 256


def _mixed(values: np.ndarray) -> np.ndarray:
    """A number a row, the same for equal rows."""
    out = np.zeros(len(values), dtype=np.uint64)
    for column in values.T:
        out = (out ^ np.ascontiguousarray(column + 0.0, dtype=np.float64).view(np.uint64)) * np.uint64(0x9E3779B97F4A7C15)
        out ^= out >> np.uint64(29)
    return out


def standing(values: np.ndarray) -> np.ndarray:
    """Sums of the columns, each brought to its range: rows of little standing beat most."""
    with np.errstate(all="ignore"):
        low, high = values.min(axis=0), values.max(axis=0)
        return np.nan_to_num(((values - low) / np.where(high > low, high - low, 1.0)).sum(axis=1), nan=np.inf)


def _core_by_sums(v: np.ndarray) -> np.ndarray:
    """The core of rows in order of their sums."""
    kept, left, size = np.zeros(len(v), bool), np.arange(len(v)), 64
    while len(left):
        own, left = left[:size], left[size:]
        own = own[~beaten(v[own], v[own], True)]
        kept[own] = True
        left = left[~beaten(v[left], v[own], True)]
        size = min(2 * size, RIVALS)
    return kept


def _core_by_cells(v: np.ndarray) -> np.ndarray:
    """The core of rows in order of their sums; cells follow one another upwards, and each clears those above it."""
    ranks, sizes = [], []
    for k in range(v.shape[1]):
        few = np.unique(v[:: max(1, len(v) // 4096), k])
        if len(few) > 64:
            continue
        own, rank = np.unique(v[:, k], return_inverse=True)
        ranks.append((len(own), k, rank))
    chosen, cells = [], 1
    for n, k, rank in sorted(ranks, key=lambda x: x[:2]):
        if cells * n * CELL <= len(v):
            chosen.append((n, k, rank))
            cells *= n
    left = np.flatnonzero((v > v.min(axis=0)).all(axis=1))  # what has a least value is not beaten
    kept = np.ones(len(v), bool)
    best = np.argsort(standing(v), kind="stable")[:PILOTS]
    lost = beaten(v[left], v[best], True)
    kept[left[lost]] = False
    left = left[~lost]
    if not chosen:
        clear = np.flatnonzero(kept)
        return _scatter(len(v), clear[_core_by_sums(v[clear])])
    at = np.zeros(len(v), dtype=np.int64)
    for n, _, rank in chosen:
        at = at * n + rank
    rest = [k for k in range(v.shape[1]) if k not in {c for _, c, _ in chosen}]
    clear = np.flatnonzero(kept)
    clear = clear[np.argsort(at[clear], kind="stable")]
    starts = np.flatnonzero(np.diff(at[clear], prepend=-1))
    for own in np.split(clear, starts[1:]):
        own = own[kept[own]]  # final: all cells below came before
        if not len(own) or not len(left):
            continue
        above = np.ones(len(left), bool)
        for _, _, rank in chosen:
            above &= rank[left] > rank[own[0]]
        points = left[above]
        if len(points):
            lost = beaten(v[np.ix_(points, rest)], v[np.ix_(own, rest)], True) if rest else np.ones(len(points), bool)
            kept[points[lost]] = False
            left = left[kept[left]]
    return kept


def _scatter(n: int, at: np.ndarray) -> np.ndarray:
    out = np.zeros(n, bool)
    out[at] = True
    return out


#: Rows of which all pairs are compared at once.
PAIRS = 1 << 10


def core_sizes(values: np.ndarray, sizes: Sequence[int]) -> np.ndarray:
    """For each row, by how many of the rising ``sizes`` of first columns some row beats it on all of them.

    What is beaten on more columns is beaten on fewer, so the core of fewer
    columns is that of the rows left with more.
    """
    lost = np.zeros(len(values), dtype=np.int64)
    if len(values) < 2:
        return lost
    if len(values) <= PAIRS:
        smaller = None
        for k in range(sizes[-1]):
            rank = np.unique(values[:, k], return_inverse=True)[1].astype(np.int16)
            less = rank[:, None] < rank[None, :]
            smaller = less if smaller is None else np.logical_and(smaller, less, out=smaller)
            if k + 1 in sizes:
                lost += smaller.any(axis=0)
        return lost
    left = np.arange(len(values))
    for n in range(len(sizes), 0, -1):
        stays = core_of(values[left, : sizes[n - 1]])
        lost[left[~stays]] = n
        left = left[stays]
    return lost
