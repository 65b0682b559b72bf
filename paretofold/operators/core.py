"""Cores: rows that no row beats strictly on every dimension.

The core of the whole space holds the front of every subspace.  Cores merge:
the core of a union is the core of the cores' union, so shards, sites and later
arrivals are reduced one after the other.
"""

from __future__ import annotations

from collections.abc import Sequence
from functools import reduce
from operator import and_

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.space import Scaling, Space
from ..plans.lineage import cut
from .grouped import SIZE, core_groups, reduce_in_place, scan_partitions


#: Rows of a site's shard cores that one task merges.
SITE_ROWS = 1 << 21


def core(bound: DataFrame, space: Space, scaling: Scaling, algorithm: str = "auto") -> DataFrame:
    """The core of all rows, with the floor key.

    ``least``: where all dimensions but one have few values, a row is beaten if
    its group's rival, the least last value among the groups smaller on all
    others, is below it; rows meet their group's rival in a broadcast join and
    none is shuffled.  ``scan``: partitions first, then block against block.
    """
    from .front import core_by_least, few_valued
    from .merge import settle

    last = few_valued(bound, space, space.names) if algorithm in ("auto", "least") else None
    if last:
        found = core_by_least(bound, space, last)
        if found is not None:
            return space.keyed(found, scaling)
    return settle(scan_partitions(space.keyed(bound, scaling), space, scaling, space.names, relation="core"), space, space.names, relation="core")


def shard_core(bound: DataFrame, space: Space, scaling: Scaling, by: tuple[str, ...] = ("site_id", "shard_id"), sizes: Sequence[int] | None = None, in_place: bool = True) -> DataFrame:
    """Each shard's core, with the floor key; rows are reduced where they lie, and only what is left moves.

    With ``sizes``, see ``core_groups``.  Where a task's rows are of as many
    shards, ``in_place`` has nothing to compare.
    """
    rows = space.keyed(bound, scaling)
    return core_groups(reduce_in_place(rows, space, space.names, by, strict=True) if in_place else rows, space, by, sizes)


def site_core(shard_cores: DataFrame, space: Space, scaling: Scaling, salts: int | None = None, sizes: Sequence[int] | None = None) -> DataFrame:
    """Each site's core from its shards' cores.

    A site of more rows than one task should hold is merged in two levels:
    salted parts, then their blocks against each other.  ``salts`` sets the
    parts; by default they follow from the largest site.  ``sizes`` as in
    ``core_groups``.
    """
    from .merge import block_merge

    fixed = salts
    if salts is None:
        shard_cores = cut(shard_cores) if sizes is None else shard_cores
        most = shard_cores.groupBy("site_id").agg(F.count("*").alias("n")).agg(F.max("n")).first()[0] or 0
        salts = -(-most // SITE_ROWS)
    if salts <= 1:
        return core_groups(shard_cores, space, ("site_id",), sizes)
    if sizes:
        return _site_core_sizes(shard_cores, space, scaling, fixed, sizes)
    salted = shard_cores.withColumn("__salt", F.pmod(F.xxhash64(*[d.column for d in space.dims]), F.lit(salts)))  # equal rows meet
    parts = core_groups(salted, space, ("site_id", "__salt")).drop("__salt")
    return block_merge(parts, space, space.names, by=("site_id",), relation="core")


def _site_core_sizes(rows: DataFrame, space: Space, scaling: Scaling, salts: int | None, sizes: Sequence[int]) -> DataFrame:
    """The cores of fewer dimensions one after the other, each from that of more."""
    left, out, more = rows.drop(SIZE), [], None
    for n in reversed(sizes):
        sub = Space(*space.dims[:n])
        kept = cut(site_core(left, sub, scaling, salts))
        if more:  # a row's vector decides
            keys = ["site_id", *[d.column for d in sub.dims]]
            vectors = kept.select(*[F.col(c).alias(f"__{c}") for c in keys]).distinct()
            lost = left.join(vectors, reduce(and_, [F.col(c).eqNullSafe(F.col(f"__{c}")) for c in keys]), "left_anti")
            out.append(lost.withColumn(SIZE, F.lit(more)))
        left, more = kept, n
    return reduce(DataFrame.unionByName, out, left.withColumn(SIZE, F.lit(more)))


def core_of_sites(bound: DataFrame, space: Space, scaling: Scaling) -> DataFrame:
    """Each site's core, with the floor key, of rows or of its shards' cores.

    Where all dimensions but one have few values, each row meets its site's
    rival (``core_groups_by_least``); elsewhere shards come first, then sites.
    """
    from .front import core_groups_by_least

    found = core_groups_by_least(bound, space, ("site_id",))
    return site_core(shard_core(bound, space, scaling), space, scaling) if found is None else space.keyed(found, scaling)


def admit_shard(site_cores: DataFrame, newcomer: DataFrame, space: Space, scaling: Scaling) -> DataFrame:
    """Site cores after a shard came: only its sites are merged again, and only with the shard's core."""
    arrived = shard_core(newcomer, space, scaling)
    touched = arrived.select("site_id").distinct()
    again = site_cores.join(touched, "site_id", "left_semi").unionByName(arrived)
    return site_cores.join(touched, "site_id", "left_anti").select(*site_cores.columns).unionByName(site_core(again, space, scaling).select(*site_cores.columns))


def evict_shard(shard_cores: DataFrame, site_cores: DataFrame, shard: object, space: Space, scaling: Scaling) -> DataFrame:
    """Site cores after a shard left: its sites are merged again from the other shards' cores, or rows."""
    touched = [r[0] for r in shard_cores.where(F.col("shard_id") == shard).select("site_id").distinct().collect()]  # a shard's sites
    rest = shard_cores.where((F.col("shard_id") != shard) & F.col("site_id").isin(touched))
    others = site_cores.where(F.coalesce(~F.col("site_id").isin(touched), F.lit(True)))
    return others.unionByName(core_of_sites(rest, space, scaling).select(*site_cores.columns))
