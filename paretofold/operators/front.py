"""Fronts of one DataFrame, by the cheapest form that fits.

One dimension: a minimum and a filter.  Two: a running minimum over ranges of
the first.  More: a cutoff from one aggregate, distinct vectors, a scan per
partition and a merge.
"""

from __future__ import annotations

import math
from collections.abc import Iterator, Sequence
from functools import reduce
from operator import and_

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.relation import beaten, block_strictly_dominates
from ..functions.space import KEY, Scaling, Space
from ..plans.lineage import cut
from .grouped import scan_groups, scan_partitions
from .kernel import matrix
from .merge import BROADCAST_ROWS, against, cross_filter, fold


def local_front(core: DataFrame, space: Space, scaling: Scaling, dims: Sequence[str], *, cutoff: float = float("inf"), by: tuple[str, ...] = ("site_id",), **options) -> DataFrame:
    """Each site's front over its stored core, starting from a received cutoff."""
    return scan_groups(core, space, scaling, dims, by, cutoff=cutoff, **options)


def front_one(bound: DataFrame, space: Space, dims: Sequence[str]) -> DataFrame:
    column = space.subspace(dims)[0].column
    low = bound.agg(F.min(column)).first()[0]
    return bound.where(F.col(column) == F.lit(low))  # a literal reaches the scan


def front_two(bound: DataFrame, space: Space, dims: Sequence[str], parts: int | None = None) -> DataFrame:
    """Rows (a, b) where b is the least of its a and below that of every smaller a.

    Values of a are dealt by range; the least b of earlier ranges, one number a
    range, comes from the driver.
    """
    a, b = (d.column for d in space.subspace(dims))
    spark = bound.sparkSession
    steps = bound.groupBy(a).agg(F.min(b).alias(b))
    steps = cut(steps.repartitionByRange(parts or spark.sparkContext.defaultParallelism, a).withColumn("__part", F.spark_partition_id()))
    lows = sorted(steps.groupBy("__part").agg(F.min(b)).collect())
    before, low = [], float("inf")
    for part, least in lows:
        before.append((part, low))
        low = min(low, least)
    earlier = spark.createDataFrame(before, "__part int, __low double") if before else spark.createDataFrame([], "__part int, __low double")
    ahead = Window.partitionBy("__part").orderBy(a).rowsBetween(Window.unboundedPreceding, -1)
    running = steps.withColumn("__ahead", F.coalesce(F.min(b).over(ahead), F.lit(float("inf")))).join(F.broadcast(earlier), "__part")  # one row a range
    kept = running.where((F.col(b) < F.col("__ahead")) & (F.col(b) < F.col("__low"))).select(a, b)
    return bound.join(kept, [a, b], "left_semi").select(*bound.columns)


def collapse(bound: DataFrame, space: Space, dims: Sequence[str]) -> DataFrame:
    """Distinct vectors of a subspace and how many rows have each."""
    return bound.groupBy(*[d.column for d in space.subspace(dims)]).agg(F.count("*").alias("n_rows"))


def collapse_least(bound: DataFrame, space: Space, dims: Sequence[str], last: str) -> DataFrame:
    """Distinct vectors of all but one dimension with the least value of that one: all that a front needs."""
    keys = [d.column for d in space.subspace(dims) if d.name != last]
    return bound.groupBy(*keys).agg(F.min(space[last].column).alias(space[last].column))


def front_by_least(bound: DataFrame, space: Space, dims: Sequence[str], last: str, scaling: Scaling | None = None) -> DataFrame:
    """The front by ``collapse_least``, for few-valued dimensions and one of many values."""
    sub = Space(*space.subspace(dims))
    whole = front(collapse_least(bound, space, dims, last), sub, sub.names, scaling=scaling)
    return bound.join(whole, [d.column for d in sub.dims], "left_semi").select(*bound.columns)


#: Groups that a task may hold all of.
GROUPS = 1 << 16
#: Groups that the driver compares itself.
FEW = 1 << 13


def few_valued(bound: DataFrame, space: Space, dims: Sequence[str]) -> str | None:
    """The dimension of most values, if the others together have so few that their combinations can be broadcast."""
    own = space.subspace(dims)
    found = bound.agg(*[F.approx_count_distinct(d.column, 0.02).alias(d.name) for d in own]).first()
    last = max(own, key=lambda d: found[d.name]).name
    return last if math.prod(max(1, found[d.name]) for d in own if d.name != last) <= GROUPS else None


def _grouped(bound: DataFrame, space: Space, dims: Sequence[str], last: str) -> DataFrame | None:
    """``collapse_least``, if it has at most ``GROUPS`` rows."""
    groups = cut(collapse_least(bound, space, dims, last))
    return groups if groups.limit(GROUPS + 1).count() <= GROUPS else None


def _front_of_groups(groups: DataFrame, names: Sequence[str]) -> DataFrame:
    """The front of at most ``GROUPS`` vectors; a few need no task of their own."""
    if groups.limit(FEW + 1).count() > FEW:
        return against(groups, groups, names, False).select(*names)
    table = groups.select(*names).toArrow()
    v = np.column_stack([c.to_numpy() for c in table.columns])
    return groups.sparkSession.createDataFrame(table.filter(pa.array(~beaten(v, v))))


def _rivals(v: np.ndarray, every: np.ndarray, lows: np.ndarray) -> np.ndarray:
    """The least of ``lows``, which rise, among the rows of ``every`` that are smaller on all columns."""
    rival, left = np.full(len(v), np.inf), np.arange(len(v))
    for at in range(0, len(every), 512):
        if not len(left):
            break
        smaller = block_strictly_dominates(every[at : at + 512], v[left])
        hit = smaller.any(axis=0)
        rival[left[hit]] = lows[at : at + 512][smaller.argmax(axis=0)[hit]]
        left = left[~hit]
    return rival


def core_by_least(bound: DataFrame, space: Space, last: str) -> DataFrame | None:
    """The core by each group's rival; None with too many groups."""
    groups = _grouped(bound, space, space.names, last)
    if groups is None:
        return None
    keys, low = [d.column for d in space.dims if d.name != last], space[last].column
    table = groups.toArrow()  # at most ``GROUPS`` rows
    lows = table.column(low).to_numpy()
    if not keys:
        return bound.where(F.col(low) <= F.lit(float(lows.min(initial=np.inf))))
    order = np.argsort(lows, kind="stable")
    every, lows = np.column_stack([table.column(k).to_numpy() for k in keys])[order], lows[order]
    spark = bound.sparkSession
    if len(every) <= FEW:
        rivals = spark.createDataFrame(pa.table({**dict(zip(keys, every.T, strict=True)), "__rival": _rivals(every, every, lows)}))
    else:
        shared = spark.sparkContext.broadcast((every, lows))

        def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for batch in batches:
                yield batch.select(keys).append_column("__rival", pa.array(_rivals(matrix(batch, keys), *shared.value)))

        rivals = groups.repartition(spark.sparkContext.defaultParallelism).mapInArrow(work, ", ".join([*[f"`{k}` double" for k in keys], "__rival double"]))
    kept = bound.join(F.broadcast(rivals), keys).where(F.col(low) <= F.col("__rival"))  # at most ``GROUPS`` rows
    return kept.select(*bound.columns)


def _least_of_groups(bound: DataFrame, space: Space, dims: Sequence[str], by: Sequence[str]) -> tuple[str, DataFrame, int] | None:
    """The dimension of most values, the least of it per group of ``by`` and combination of the others, and how many these are.

    None if a group of ``by`` has more than ``GROUPS`` combinations.
    """
    sub = Space(*space.subspace(dims))
    last = few_valued(bound, sub, sub.names)
    if last is None:
        return None
    keys, low = [d.column for d in sub.dims if d.name != last], sub[last].column
    groups = cut(bound.groupBy(*by, *keys).agg(F.min(low).alias(low)))
    n, most = groups.groupBy(*by).agg(F.count("*").alias("n")).agg(F.coalesce(F.sum("n"), F.lit(0)), F.coalesce(F.max("n"), F.lit(0))).first()
    return (last, groups, n) if most <= GROUPS else None


def _meet(bound: DataFrame, groups: DataFrame, n: int, by: Sequence[str], keys: Sequence[str], extra: str) -> DataFrame:
    """``bound`` with its group's ``extra``; at most ``BROADCAST_ROWS`` groups are broadcast. Null is a group as well."""
    own = groups.select(*[F.col(c).alias(f"__{c}") for c in (*by, *keys)], extra)
    same = [F.col(c).eqNullSafe(F.col(f"__{c}")) for c in by] + [F.col(c) == F.col(f"__{c}") for c in keys]
    return bound.join(F.broadcast(own) if n <= BROADCAST_ROWS else own, reduce(and_, same))


def core_groups_by_least(bound: DataFrame, space: Space, by: Sequence[str]) -> DataFrame | None:
    """The core of each group of ``by`` by each combination's rival, as ``core_by_least``; no row is shuffled while rivals can be broadcast.

    None where more than one dimension has many values.
    """
    found = _least_of_groups(bound, space, space.names, by)
    if found is None:
        return None
    last, groups, n = found
    keys, low = [d.column for d in space.dims if d.name != last], space[last].column

    def work(key: tuple, batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        table = pa.Table.from_batches(list(batches))  # at most ``GROUPS`` rows
        lows = table.column(low).to_numpy()
        order = np.argsort(lows, kind="stable")
        if keys:
            every = np.column_stack([table.column(k).to_numpy() for k in keys])
            rivals = _rivals(every, every[order], lows[order])
        else:
            rivals = lows
        yield from table.select([*by, *keys]).append_column("__rival", pa.array(rivals)).combine_chunks().to_batches()

    kinds = [f"`{f.name}` {f.dataType.simpleString()}" for f in groups.schema if f.name != low]
    dealt = groups.repartition(4 * bound.sparkSession.sparkContext.defaultParallelism, *by)
    rivals = cut(dealt.groupBy(*by).applyInArrow(work, ", ".join([*kinds, "__rival double"])))
    return _meet(bound, rivals, n, by, keys, "__rival").where(F.col(low) <= F.col("__rival")).select(*bound.columns)


def least_of_groups(bound: DataFrame, space: Space, dims: Sequence[str], by: Sequence[str]) -> DataFrame:
    """Rows that none of their group with the same values on all dimensions but one beats on that one: all that the groups' fronts hold, and more.

    All rows where more than one dimension has many values.
    """
    found = _least_of_groups(bound, space, dims, by)
    if found is None:
        return bound
    last, groups, n = found
    keys, low = [d.column for d in space.subspace(dims) if d.name != last], space[last].column
    met = _meet(bound, groups.withColumnRenamed(low, "__least"), n, by, keys, "__least")
    return met.where(F.col(low) == F.col("__least")).select(*bound.columns)


def pilot_filter(bound: DataFrame, space: Space, scaling: Scaling, dims: Sequence[str], m: int = 32, relation: str = "front") -> DataFrame:
    """Rows that none of the m rows of least reach beats; a narrow pass before any shuffle."""
    names = [d.column for d in space.subspace(dims)]
    best = bound.select(*names, space.reach(dims, scaling).alias("__reach")).orderBy("__reach").limit(m).select(*names).collect()
    pilots = np.array([list(r) for r in best]).reshape(len(best), len(names))

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            yield batch.filter(pa.array(~beaten(matrix(batch, names), pilots, relation == "core")))

    return bound.mapInArrow(work, bound.schema)


def front(bound: DataFrame, space: Space, dims: Sequence[str], *, scaling: Scaling | None = None, algorithm: str = "auto", relation: str = "front") -> DataFrame:
    """Rows of ``bound`` that no other row beats on ``dims``; equal rows all stay.

    ``algorithm``: auto, one, two, least (few-valued dimensions and the least of
    another), fold (balanced merge), pilot (a pilot filter, then fold), cross
    (broadcast filter) or anti_join (the definition; only for a few thousand rows).
    """
    own = space.subspace(dims)
    if algorithm == "auto":
        algorithm = {1: "one", 2: "two"}.get(len(own), "least") if relation == "front" else "least"
    if algorithm == "anti_join":
        from ..plans.baselines import anti_join

        return anti_join(bound, [d.column for d in own], strict=relation == "core")
    if algorithm == "one":
        return front_one(bound, space, dims)
    if algorithm == "two":
        return front_two(bound, space, dims)
    sub = Space(*own)
    if algorithm == "least":
        last = few_valued(bound, sub, sub.names)
        found = None
        if last and relation == "core":
            found = core_by_least(bound, sub, last)
        elif last and (groups := _grouped(bound, sub, sub.names, last)) is not None:
            names = [d.column for d in own]
            kept = _front_of_groups(groups, names)
            found = bound.join(F.broadcast(kept), names, "left_semi").select(*bound.columns)  # at most ``GROUPS`` rows
        if found is not None:
            return found
        algorithm = "cross"
    scaling = scaling or Scaling.bounds(bound, space)
    low = bound.agg(F.min(space.reach(dims, scaling))).first()[0]
    if low is None:
        return bound.limit(0)
    inner = Scaling(scaling.kind, {d.name: scaling.knots[d.name] for d in own} if scaling.knots else {})
    columns = [d.column for d in own]
    within = bound.where(sub.floor_key(inner) <= F.lit(low))
    if algorithm == "pilot":
        within = pilot_filter(within, sub, inner, dims, relation=relation)
    vectors = sub.keyed(within.select(*columns).distinct(), inner)  # dominance is decided once a vector
    partial = scan_partitions(vectors, sub, inner, dims, relation=relation)
    whole = cross_filter(partial, sub, inner, dims, relation=relation) if algorithm == "cross" else fold(partial, sub, inner, dims, relation=relation)
    return within.join(whole.select(*columns), columns, "left_semi").select(*bound.columns)


def _two_per_group(rows: DataFrame, a: str, b: str, by: Sequence[str]) -> DataFrame:
    """Rows whose (b, a) is the least of all (b, a) up to their a, within each group."""
    so_far = F.min(F.struct(b, a)).over(Window.partitionBy(*by).orderBy(a))  # up to a and its equals
    return rows.withColumn("__low", so_far).where((F.col(f"__low.{b}") == F.col(b)) & (F.col(f"__low.{a}") == F.col(a))).drop("__low")


def front_per_group(bound: DataFrame, space: Space, dims: Sequence[str], by: Sequence[str], *, scaling: Scaling | None = None) -> DataFrame:
    """A front for each group; a group is first reduced in salted parts, so that a large one is no single task's.

    Two dimensions need windows only, more go through the scan.
    """
    own, by = [d.column for d in space.subspace(dims)], list(by)
    salted = bound.withColumn("__salt", F.pmod(F.xxhash64(*[d.column for d in space.dims]), F.lit(FAN)))
    if len(own) == 2:
        return _two_per_group(_two_per_group(salted, *own, [*by, "__salt"]).drop("__salt"), *own, by)
    scaling = scaling or Scaling.bounds(bound, space)
    partial = scan_groups(space.keyed(salted, scaling), space, scaling, dims, (*by, "__salt"), order="sum").drop("__salt")
    return scan_groups(partial, space, scaling, dims, tuple(by), order="sum").drop(KEY)


FAN = 8
