"""Relatives of the front that users of it ask for."""

from __future__ import annotations

from collections.abc import Sequence

import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.relation import CELLS, block_dominates, dominates
from ..functions.space import Scaling, Space
from ..plans.lineage import cut
from .front import front
from .kernel import matrix

#: Rows of a block when rows are counted block against block.
COUNT_BLOCK = 1 << 13


def dominance_count(bound: DataFrame, space: Space, dims: Sequence[str]) -> DataFrame:
    """Each distinct vector, its rows, and how many rows it dominates (a theta join over distinct vectors)."""
    columns = [d.column for d in space.subspace(dims)]
    vectors = bound.groupBy(*columns).agg(F.count("*").alias("n_rows"))
    pairs = vectors.alias("a").join(vectors.alias("b"), dominates("a", "b", columns), "left")
    return pairs.groupBy(*[F.col(f"a.{c}").alias(c) for c in columns], F.col("a.n_rows").alias("n_rows")).agg(F.coalesce(F.sum("b.n_rows"), F.lit(0)).alias("n_dominated"))


def dominance_count_by_id(rows: DataFrame, by: str, values: Sequence[str], *, block: int = COUNT_BLOCK) -> DataFrame:
    """Each id and how many rows its rows dominate (n_dominated), every block of rows against every other.

    A row with a null among ``values`` dominates nothing and is dominated by
    nothing.  Counts are summed in the kernel; pairs are never rows.
    """
    complete = rows.where(" and ".join(f"`{v}` is not null" for v in values))
    n = max(1, -(-complete.count() // block))
    own = F.pmod(F.xxhash64(by, *values), F.lit(n)).cast("int")
    every = F.explode(F.sequence(F.lit(0), F.lit(n - 1)))
    left = complete.select(own.alias("i"), every.alias("j"), F.lit(0).alias("side"), by, *values)
    right = complete.select(every.alias("i"), own.alias("j"), F.lit(1).alias("side"), by, *values)

    def count(pair: pa.Table) -> pa.Table:
        side = pair.column("side").to_numpy()
        a, b = (pair.filter(pa.array(side == k)) for k in (0, 1))
        x, y = (matrix(t.combine_chunks().to_batches()[0], list(values)) if t.num_rows else None for t in (a, b))
        if x is None:
            return a.select([by]).append_column("n", pa.array([], pa.int64()))
        step = max(1, CELLS // max(1, b.num_rows))
        n = [] if y is None else [c for at in range(0, len(x), step) for c in block_dominates(x[at : at + step], y).sum(axis=1).tolist()]
        return a.select([by]).append_column("n", pa.array(n or [0] * len(x), pa.int64()))

    counted = left.unionByName(right).groupBy("i", "j").applyInArrow(count, f"`{by}` {rows.schema[by].dataType.simpleString()}, n long")
    return rows.select(by, F.lit(0).cast("long").alias("n")).unionByName(counted).groupBy(by).agg(F.sum("n").alias("n_dominated"))


def layers(bound: DataFrame, space: Space, dims: Sequence[str], depth: int) -> DataFrame:
    """The first ``depth`` fronts, each taken from what the earlier ones leave, with their number from 1."""
    columns = [d.column for d in space.subspace(dims)]
    rest, out = bound, None
    for k in range(1, depth + 1):
        top = cut(front(rest, space, dims))
        rest = cut(rest.join(top.select(*columns).distinct(), columns, "left_anti").select(*bound.columns))
        top = top.withColumn("layer", F.lit(k))
        out = top if out is None else out.unionByName(top)
    return out


def top_by_reach(bound: DataFrame, space: Space, dims: Sequence[str], scaling: Scaling, k: int, ties: Sequence[str]) -> DataFrame:
    """The k rows of least reach; ties in the order of ``ties``."""
    return bound.withColumn("reach", space.reach(dims, scaling)).orderBy("reach", *ties).limit(k)


def as_of(left: DataFrame, right: DataFrame, by: str, time: str, values: Sequence[str]) -> DataFrame:
    """Each left row with the latest values of ``right`` at or before its time, per key.

    Both sides go once through one sort by key and time; no range join.
    """
    both = left.select("*", F.lit(1).alias("__side"), *[F.lit(None).cast(right.schema[v].dataType).alias(f"__{v}") for v in values]).unionByName(
        right.select(by, time, F.lit(0).alias("__side"), *[F.col(v).alias(f"__{v}") for v in values]), allowMissingColumns=True
    )
    seen = Window.partitionBy(by).orderBy(time, "__side").rowsBetween(Window.unboundedPreceding, 0)
    filled = both.withColumns({v: F.last(f"__{v}", ignorenulls=True).over(seen) for v in values})
    return filled.where("__side = 1").drop("__side", *[f"__{v}" for v in values])
