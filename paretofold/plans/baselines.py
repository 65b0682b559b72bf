"""What the engine is compared with."""

from __future__ import annotations

from collections.abc import Sequence
from functools import reduce

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.relation import block_dominates, block_strictly_dominates, dominates, strictly_dominates
from ..functions.space import Scaling, Space, subspaces
from ..operators.front import front
from ..operators.grouped import scan_groups
from .engine import Result, subspace_front


def anti_join(bound: DataFrame, columns: Sequence[str], strict: bool = False) -> DataFrame:
    """The definition itself: a nested-loop anti join, quadratic in the rows."""
    test = strictly_dominates if strict else dominates
    return bound.alias("a").join(bound.select(*columns).distinct().alias("b"), test("b", "a", columns), "left_anti").select(*bound.columns)


def ship_all(bound: DataFrame, space: Space, scaling: Scaling, dims: Sequence[str]) -> DataFrame:
    """All rows in one place: one task reads them in key order and holds its window only."""
    return scan_groups(space.keyed(bound, scaling).withColumn("__g", F.lit(0)), space, scaling, dims, ("__g",), local_stop=False).drop("__g")


def naive(cores: DataFrame, space: Space, scaling: Scaling, dims: Sequence[str], *, local_stop: bool = False, **options) -> Result:
    """Every site answers from its core, nothing travels with the query, the origin merges."""
    return subspace_front(cores, space, scaling, dims, mode="naive", local_stop=local_stop, **options)


def full_space_missing(bound: DataFrame, space: Space, dims: Sequence[str]) -> DataFrame:
    """Rows of the subspace's front that are lost when only the whole space's front is kept."""
    kept = front(bound, space, space.names)
    return front(bound, space, dims).exceptAll(front(kept, space, dims))


def value_match_superset(bound: DataFrame, space: Space) -> DataFrame:
    """Rows that share a coordinate with a row of the whole space's front."""
    whole = front(bound, space, space.names)
    flags = []
    out = bound
    for d in space.dims:
        values = whole.select(F.col(d.column).alias(f"__{d.column}")).distinct()
        out = out.join(values, out[d.column] == values[f"__{d.column}"], "left")
        flags.append(F.col(f"__{d.column}").isNotNull())
    return out.where(reduce(lambda x, y: x | y, flags)).select(*bound.columns)


def union_of_fronts(bound: DataFrame, space: Space) -> DataFrame:
    """Rows in the front of some subspace: the least set that answers every query."""
    columns = [d.column for d in space.dims]
    vectors = [front(bound, space, dims).select(*columns) for dims in subspaces(space.names)]
    return bound.join(reduce(DataFrame.unionByName, vectors).distinct(), columns, "left_semi").select(*bound.columns)


def brute_force(values: np.ndarray, strict: bool = False) -> np.ndarray:
    """Indexes of the front (or core), by comparing all with all."""
    test = block_strictly_dominates if strict else block_dominates
    return np.flatnonzero(~test(values, values).any(axis=0))
