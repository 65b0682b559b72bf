"""The observations that make the method exact, as checks on data.

Each returns the rows that would break it, so an empty DataFrame is a pass;
``no_containment`` returns the two differences it's about.
"""

from __future__ import annotations

from collections.abc import Sequence
from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.relation import dominates
from ..functions.space import KEY, Scaling, Space, subspaces
from ..operators.core import core
from ..operators.front import front, front_per_group
from .cutoff import global_cutoff


def no_containment(bound: DataFrame, space: Space, small: Sequence[str], large: Sequence[str]) -> tuple[DataFrame, DataFrame]:
    """Fronts of nested subspaces: what each has beyond the other."""
    a, b = front(bound, space, small), front(bound, space, large)
    return a.exceptAll(b), b.exceptAll(a)


def subspace_witness(bound: DataFrame, space: Space, small: Sequence[str], large: Sequence[str]) -> DataFrame:
    """Rows of the smaller front that are neither in the larger one nor beaten there by an equal of theirs."""
    s, t = ([d.column for d in space.subspace(x)] for x in (small, large))
    own = front(bound, space, small)
    left = own.join(front(bound, space, large).select(*t).distinct(), t, "left_anti").alias("a")
    same = reduce(lambda x, y: x & y, [F.col(f"a.{c}") == F.col(f"b.{c}") for c in s])
    return left.join(own.alias("b"), same & dominates("b", "a", t), "left_anti")


def front_in_core(bound: DataFrame, space: Space, scaling: Scaling, dims: Sequence[str]) -> DataFrame:
    """Rows of a subspace's front outside the core of the whole space."""
    return front(bound, space, dims).exceptAll(core(bound, space, scaling).drop(KEY).select(*bound.columns))


def every_front_in_core(bound: DataFrame, space: Space, scaling: Scaling) -> DataFrame:
    kept = core(bound, space, scaling).drop(KEY).select(*bound.columns).persist()
    return reduce(DataFrame.unionByName, [front(bound, space, u).exceptAll(kept) for u in subspaces(space.names)])


def cutoff_safe(bound: DataFrame, space: Space, scaling: Scaling, dims: Sequence[str]) -> DataFrame:
    """Rows above the cutoff that are in the front all the same."""
    above = space.keyed(bound, scaling).where(F.col(KEY) > F.lit(global_cutoff(bound, space, scaling, dims))).drop(KEY)
    columns = [d.column for d in space.dims]
    return above.join(front(bound, space, dims).select(*columns).distinct(), columns, "left_semi")


def local_necessity(bound: DataFrame, space: Space, dims: Sequence[str], by: str) -> DataFrame:
    """Rows of the front that aren't in the front of their own part."""
    return front(bound, space, dims).exceptAll(front_per_group(bound, space, dims, [by]).select(*bound.columns))


def merge_monoid(bound: DataFrame, space: Space, dims: Sequence[str], seed: int = 5) -> DataFrame:
    """Difference between the front of all and the front of two parts' fronts."""
    side = F.rand(seed) < 0.5
    marked = bound.withColumn("__s", side).persist()
    parts = [front(marked.where(F.col("__s") == x).drop("__s"), space, dims) for x in (True, False)]
    again, once = front(parts[0].unionByName(parts[1]), space, dims), front(bound, space, dims)
    return again.exceptAll(once).unionByName(once.exceptAll(again))


def modes_agree(cores: DataFrame, bound: DataFrame, space: Space, scaling: Scaling, dims: Sequence[str]) -> DataFrame:
    """Rows in which some mode's answer differs from the front by definition."""
    from .engine import MODES, subspace_front

    truth = front(bound, space, dims).select(*bound.columns).persist()
    wrong = [exactness(subspace_front(cores, space, scaling, dims, mode=m).rows.select(*bound.columns), truth) for m in MODES]
    return reduce(DataFrame.unionByName, wrong)


def exactness(answer: DataFrame, truth: DataFrame) -> DataFrame:
    """The symmetric difference of two bags of rows; empty for an exact answer."""
    return answer.exceptAll(truth).unionByName(truth.exceptAll(answer))
