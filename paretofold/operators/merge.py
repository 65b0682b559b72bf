"""Merging partial fronts: at one place, along a tree of sites, or by a balanced tree."""

from __future__ import annotations

from collections.abc import Iterator, Sequence

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.relation import beaten
from ..functions.space import KEY, Scaling, Space
from ..plans.lineage import cut
from .grouped import _REACH, _STAT, _fields, scan_groups
from .kernel import kway_merge, matrix

#: Rows that a cross filter may broadcast.
BROADCAST_ROWS = 200_000
FAN_IN = 8


def merge_central(fronts: DataFrame, space: Space, scaling: Scaling, dims: Sequence[str], *, strategy: str = "resort", relation: str = "front", cutoff: float = float("inf"), lists_by: str = "site_id", stats: bool = False) -> DataFrame:
    """All lists at the origin.

    ``resort`` scans their union in key order; ``kway`` reads key-ordered lists
    from their heads and stops at the running cutoff.  One task holds the answer.
    """
    if strategy == "resort":
        out = scan_groups(fronts.withColumn("__all", F.lit(0)), space, scaling, dims, ("__all",), relation=relation, cutoff=cutoff, stats=stats)
        return out.drop("__all")
    names = [d.column for d in space.subspace(dims)]
    columns = [f.name for f in fronts.schema]

    def work(key: tuple, batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        table = pa.Table.from_batches(list(batches)).combine_chunks()
        rows = table.to_batches()[0]
        v, k, r = matrix(rows, names), matrix(rows, [KEY])[:, 0], matrix(rows, [_REACH])[:, 0]
        site = np.unique(np.array(rows.column(rows.schema.get_field_index(lists_by)).to_pylist(), dtype=object).astype(str), return_inverse=True)[1]
        lists = []
        for s in range(site.max() + 1):
            own = np.flatnonzero(site == s)
            lists.append(own[np.argsort(k[own], kind="stable")])
        window, _ = kway_merge([v[x] for x in lists], [k[x] for x in lists], [r[x] for x in lists], relation)
        keep = pa.array([int(lists[i][at]) for i, at in window], pa.int64())
        yield from table.select(columns).take(keep).combine_chunks().to_batches()

    held = fronts.withColumn(_REACH, space.reach(dims, scaling)).withColumn("__all", F.lit(0))
    return held.groupBy("__all").applyInArrow(work, _fields(fronts))


def merge_relayed(fronts: DataFrame, tree: DataFrame, space: Space, scaling: Scaling, dims: Sequence[str], *, log: list[DataFrame] | None = None, costs: list[dict] | None = None) -> DataFrame:
    """Each site merges what its children send with its own result, and sends the merged list up.

    ``tree``: site_id, parent (null at the origin), depth.  One round a level,
    from the deepest; the other sites' rows wait.  ``log`` takes, per round, the
    rows each link carries; ``costs`` a record of each merge: site_id, ms, tests.
    """
    places = F.broadcast(tree.select(F.col("site_id").alias("__at"), F.col("parent").alias("__parent"), F.col("depth").alias("__depth")))  # one row a site, checked by the overlay
    deepest = tree.agg(F.max("depth")).first()[0] or 0
    rows = fronts.withColumn("__at", F.col("site_id")).join(places, "__at")
    for depth in range(deepest, 0, -1):
        here = rows.where(F.col("__depth") == depth)
        if log is not None:
            log.append(here.groupBy(F.col("__at").alias("site_id")).agg(F.count("*").alias("n")))
        moved = here.withColumn("__at", F.col("__parent")).drop("__parent", "__depth").join(places, "__at")
        parents = rows.where(F.col("__depth") == depth - 1)
        merged = scan_groups(moved.select(*rows.columns).unionByName(parents), space, scaling, dims, ("__at",), stats=costs is not None)
        if costs is not None:
            merged, spent = rows_and_stats(cut(merged))
            costs += [{"site_id": r["__at"], "ms": r["s"]["compute_ms"], "tests": r["s"]["tests"]} for r in spent.select("__at", F.col(_STAT).alias("s")).collect()]  # one a site and level
        rows = cut(rows.where(F.col("__depth") < depth - 1).unionByName(merged))
    return rows.drop("__at", "__parent", "__depth")


def fold(rows: DataFrame, space: Space, scaling: Scaling, dims: Sequence[str], *, relation: str = "front", groups: int | None = None) -> DataFrame:
    """A balanced tree of merges: rounds of fan-in ``FAN_IN`` down to one group."""
    n = groups or rows.sparkSession.sparkContext.defaultParallelism
    while n > 1:
        rows = scan_groups(rows.withColumn("__g", F.pmod(F.xxhash64(*[d.column for d in space.dims]), F.lit(n))), space, scaling, dims, ("__g",), relation=relation, order="sum").drop("__g")
        n //= FAN_IN
    return scan_groups(rows.withColumn("__g", F.lit(0)), space, scaling, dims, ("__g",), relation=relation, order="sum").drop("__g")


def against(rows: DataFrame, vectors: DataFrame, names: Sequence[str], strict: bool) -> DataFrame:
    """``rows`` that none of ``vectors``, few enough to be broadcast, beats."""
    table = vectors.toArrow()
    shared = rows.sparkSession.sparkContext.broadcast(np.column_stack([table.column(c).to_numpy() for c in names]) if table.num_rows else np.zeros((0, len(names))))

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        rivals = shared.value[np.argsort(shared.value.sum(axis=1), kind="stable")]  # those that beat most come first
        for batch in batches:
            yield batch.filter(pa.array(~beaten(matrix(batch, names), rivals, strict)))

    return rows.mapInArrow(work, _fields(rows))


def cross_filter(fronts: DataFrame, space: Space, scaling: Scaling, dims: Sequence[str], *, relation: str = "front", most: int = BROADCAST_ROWS) -> DataFrame:
    """Each partition drops its rows that any partial front's row beats; no shuffle, no single task.

    The vectors of the fronts are broadcast if they're at most ``most``; more
    meet block against block.
    """
    return settle(fronts, space, dims, relation=relation, most=most)


def settle(partial: DataFrame, space: Space, dims: Sequence[str], *, relation: str = "front", most: int = BROADCAST_ROWS) -> DataFrame:
    """What is left of partial fronts or cores, by a broadcast filter or block against block."""
    names = [d.column for d in space.subspace(dims)]
    partial = cut(partial)
    vectors = partial.select(*names).distinct()
    if vectors.limit(most + 1).count() > most:
        return block_merge(partial, space, dims, relation=relation)
    return against(partial, vectors, names, relation == "core")


#: Rows a task holds when blocks meet.
BLOCK_ROWS = 1 << 17


def block_merge(partial: DataFrame, space: Space, dims: Sequence[str], *, by: Sequence[str] = (), relation: str = "front", block_rows: int = BLOCK_ROWS) -> DataFrame:
    """What is left of each group's partial fronts: a block of a group's rows is held, all its vectors stream past.

    A group of n rows becomes n / ``block_rows`` tasks and none holds more than a
    block, however large the group.
    """
    names, by = [d.column for d in space.subspace(dims)], list(by)
    rows = cut(partial.withColumn("__n", F.monotonically_increasing_id()))  # places are fixed by the checkpoint
    blocks = F.ceil(F.col("__size") / block_rows).cast("int")
    if by:
        rows = rows.join(rows.groupBy(*by).agg(F.count("*").alias("__size")), by)
    else:
        rows = rows.withColumn("__size", F.lit(rows.count()))
    held = rows.withColumns({"__i": F.pmod("__n", blocks).cast("int"), "__side": F.lit(0)}).drop("__n", "__size")
    vectors = rows.select(*by, *names, "__size").distinct()  # equal rows pass as one
    passing = vectors.select(*by, *names, F.explode(F.sequence(F.lit(0), blocks - 1)).alias("__i"), F.lit(1).alias("__side"))
    columns, strict = partial.columns, relation == "core"

    def work(key: tuple, batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own, v, alive = [], None, None
        for batch in batches:
            first = batch.column(batch.schema.get_field_index("__side")).to_numpy() == 0
            if first.any():
                own.append(batch.filter(pa.array(first)))
            if first.all():
                continue
            if v is None:
                v = np.vstack([matrix(b, names) for b in own])
                alive = np.arange(len(v))
            alive = alive[~beaten(v[alive], matrix(batch.filter(pa.array(~first)), names), strict)]
        if own:
            table = pa.Table.from_batches(own).select(columns)
            yield from table.take(pa.array(np.sort(alive))).combine_chunks().to_batches()

    both = held.unionByName(passing, allowMissingColumns=True).repartition(*by, "__i").sortWithinPartitions(*by, "__i", "__side")
    return both.groupBy(*by, "__i").applyInArrow(work, _fields(partial)).select(*columns)


def rows_and_stats(scanned: DataFrame) -> tuple[DataFrame, DataFrame]:
    return scanned.where(F.col(_STAT).isNull()).drop(_STAT), scanned.where(F.col(_STAT).isNotNull())
