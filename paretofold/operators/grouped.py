"""The kernel as a Spark operator: one scan per group of rows."""

from __future__ import annotations

from collections.abc import Iterator, Sequence

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.relation import core_of, core_sizes
from ..functions.space import KEY, Scaling, Space
from .kernel import _STATS, STATS, matrix, scan_batches

_STAT, _REACH = "__stats", "__reach"


def _fields(df: DataFrame) -> str:
    return ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in df.schema if f.name not in (_STAT, _REACH))


def scan_groups(
    df: DataFrame,
    space: Space,
    scaling: Scaling,
    dims: Sequence[str],
    by: Sequence[str],
    *,
    relation: str = "front",
    cutoff: float = float("inf"),
    cutoff_column: str | None = None,
    order: str = "floor_key",
    index: str = "scan",
    stats: bool = False,
    local_stop: bool = True,
) -> DataFrame:
    """The front (or core) of each group; with ``stats`` also a row of counters a group, in column ``__stats``.

    A group streams through its scan batch by batch and in key order, so only its
    window is held and the scan stops where a row-by-row one would.
    ``cutoff_column`` gives each group its own starting cutoff.  Without
    ``local_stop`` the scan reads all its rows.
    """
    names = [d.column for d in space.subspace(dims)]
    rows = df.withColumn(_REACH, space.reach(dims, scaling) if local_stop else F.lit(float("inf")))
    columns = [f.name for f in df.schema]

    def work(key: tuple, batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        start, first = cutoff, None
        for first in batches:
            break
        if first is None:
            return
        if cutoff_column:
            start = min(start, first.column(first.schema.get_field_index(cutoff_column))[0].as_py())

        def every() -> Iterator[pa.RecordBatch]:
            yield first
            yield from batches

        window, scan = scan_batches(every(), names, key=KEY, reach=_REACH, relation=relation, cutoff=start, order=order, index=index)
        if window is not None and window.num_rows:
            out = window.select(columns)
            if stats:
                out = out.append_column(_STAT, pa.nulls(out.num_rows, _STATS))
            yield from out.combine_chunks().to_batches()
        if stats:
            one = pa.table({c: pa.nulls(1, first.schema.field(c).type) for c in columns})
            for k, name in zip(key, by, strict=True):
                one = one.set_column(one.schema.get_field_index(name), one.schema.field(name), pa.array([k.as_py()], one.schema.field(name).type))
            yield from one.append_column(_STAT, pa.array([scan.stats()], _STATS)).to_batches()

    schema = _fields(df) + (f", {_STAT} {STATS}" if stats else "")
    if order == "floor_key":  # the sort also serves the grouping
        rows = rows.repartition(*by).sortWithinPartitions(*by, KEY)
    return rows.groupBy(*by).applyInArrow(work, schema)


#: Rows a task gathers before it compares those of each group with the group's first ones.
HELD_ROWS, PILOTS = 1 << 16, 32


def reduce_in_place(df: DataFrame, space: Space, dims: Sequence[str], by: Sequence[str], *, strict: bool) -> DataFrame:
    """Rows that none of the rows of least sum of their group, among those a task holds, beats; no shuffle.

    Groups of up to ``PILOTS`` held rows are reduced wholly, larger ones for the
    most part; what is left is what a merge has to move.
    """
    names = [d.column for d in space.subspace(dims)]

    def left(table: pa.Table) -> Iterator[pa.RecordBatch]:
        codes = np.zeros(table.num_rows, dtype=np.int64)
        for b in by:
            own = pc.dictionary_encode(table.column(b), null_encoding="encode").combine_chunks()
            codes = np.unique(codes * (len(own.dictionary) + 1) + own.indices.to_numpy(), return_inverse=True)[1]
        values = np.column_stack([table.column(n).to_numpy() for n in names])
        order = np.lexsort((values.sum(axis=1), codes))
        v, codes = values[order], codes[order]
        start = np.flatnonzero(np.diff(codes, prepend=-1))
        sizes = np.diff(np.append(start, len(codes)))
        group, lost = np.repeat(np.arange(len(start)), sizes), np.zeros(len(codes), bool)
        for k in range(min(PILOTS, int(sizes.max(initial=0)))):
            rows = np.flatnonzero(~lost & (np.arange(len(codes)) > start[group] + k))
            pilot = v[start[group[rows]] + k]
            lost[rows] = (pilot < v[rows]).all(axis=1) if strict else (pilot <= v[rows]).all(axis=1) & (pilot < v[rows]).any(axis=1)
        yield from table.take(pa.array(np.sort(order[~lost]))).combine_chunks().to_batches()

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held, n = [], 0
        for batch in batches:
            if batch.num_rows:
                held.append(batch)
                n += batch.num_rows
            if n >= HELD_ROWS:
                yield from left(pa.Table.from_batches(held))
                held, n = [], 0
        if held:
            yield from left(pa.Table.from_batches(held))

    return df.mapInArrow(work, df.schema)


def core_groups(df: DataFrame, space: Space, by: Sequence[str], sizes: Sequence[int] | None = None) -> DataFrame:
    """The core of each group; a task holds twice the core of a group so far and ``HELD_ROWS`` rows more.

    Groups are dealt to buckets and follow one another there, so that many
    small ones go through Python in one batch.  With ``sizes``, rising up to the
    whole space, column ``SIZE`` says from how many first dimensions on a row is
    in its group's core.
    """
    names, columns = [d.column for d in space.dims], [c for c in df.columns if not sizes or c != SIZE]

    def work(key: tuple, batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[pa.RecordBatch] = []
        n, most = 0, HELD_ROWS
        for batch in batches:
            if not batch.num_rows:
                continue
            held.append(batch.select(columns))
            n += batch.num_rows
            if n < most:
                continue
            table = pa.Table.from_batches(held)
            starts = _starts(table, by)
            done = int(starts[-1])  # the last group may go on
            if done:
                yield from _cores(table.slice(0, done), names, starts[:-1], sizes)
            table = table.slice(done)
            table = table.take(pa.array(np.flatnonzero(core_of(_values(table, names)))))
            held, n = table.combine_chunks().to_batches(), table.num_rows
            most = 2 * n + HELD_ROWS
        if held:
            table = pa.Table.from_batches(held)
            yield from _cores(table, names, _starts(table, by), sizes)

    rows = df.withColumn("__bucket", F.pmod(F.xxhash64(*by), F.lit(BUCKETS)).cast("int"))
    rows = rows.repartition("__bucket").sortWithinPartitions("__bucket", *by)  # the sort also serves the grouping
    return rows.groupBy("__bucket").applyInArrow(work, _fields(df.select(*columns)) + (f", {SIZE} int" if sizes else ""))


#: The least number of first dimensions of which a row is in the core.
SIZE = "core_size"
#: Buckets of groups; a task has many or one.
BUCKETS = 1024


def _values(table: pa.Table, names: Sequence[str]) -> np.ndarray:
    return np.column_stack([table.column(n).to_numpy() for n in names])


def _starts(table: pa.Table, by: Sequence[str]) -> np.ndarray:
    """Where groups begin in rows that are ordered by group."""
    fresh = np.zeros(table.num_rows, bool)
    fresh[0] = True
    for b in by:
        own = pc.dictionary_encode(table.column(b), null_encoding="encode").combine_chunks().indices.to_numpy()
        fresh[1:] |= own[1:] != own[:-1]
    return np.flatnonzero(fresh)


def _cores(table: pa.Table, names: Sequence[str], starts: np.ndarray, sizes: Sequence[int] | None = None) -> Iterator[pa.RecordBatch]:
    groups = np.split(_values(table, names), starts[1:])
    if sizes:
        lost = np.concatenate([core_sizes(own, sizes) for own in groups])
        table = table.append_column(SIZE, pa.array(np.append(sizes, 0)[lost].astype(np.int32)))
        stays = lost < len(sizes)
    else:
        stays = np.concatenate([core_of(own) for own in groups])
    yield from table.filter(pa.array(stays)).combine_chunks().to_batches()


def scan_partitions(df: DataFrame, space: Space, scaling: Scaling, dims: Sequence[str], *, relation: str = "front", cutoff: float = float("inf")) -> DataFrame:
    """The front (or core) of each Spark partition, without a shuffle; a first pass before any merge."""
    names = [d.column for d in space.subspace(dims)]
    rows = df.withColumn(_REACH, space.reach(dims, scaling))
    columns = [f.name for f in df.schema]

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        window, _ = scan_batches(batches, names, key=KEY, reach=_REACH, relation=relation, cutoff=cutoff, order="sum")
        if window is not None:
            yield from window.select(columns).combine_chunks().to_batches()

    return rows.mapInArrow(work, _fields(df))
