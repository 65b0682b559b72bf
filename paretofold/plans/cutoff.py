"""Cutoffs: what one existing row proves about all others.

A row whose floor key is above the reach of any other row is beaten by it on
every subspace dimension.  A site's final cutoff, started from t, is therefore
min(t, least reach of its rows), so every policy is one aggregate and no chain
of scans.
"""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.space import Scaling, Space

INF = float("inf")


def refine(cutoff: float, least_reach: float | None) -> float:
    return cutoff if least_reach is None else min(cutoff, least_reach)


def global_cutoff(rows: DataFrame, space: Space, scaling: Scaling, dims: Sequence[str]) -> float:
    """The least reach of all rows; no cutoff is sharper."""
    return refine(INF, rows.agg(F.min(space.reach(dims, scaling))).first()[0])


def origin_cutoff(rows: DataFrame, space: Space, scaling: Scaling, dims: Sequence[str], origin: int) -> float:
    """What the origin knows after its own scan; infinite if it has no rows."""
    return global_cutoff(rows.where(F.col("site_id") == F.lit(origin)), space, scaling, dims)


def relayed_cutoffs(rows: DataFrame, space: Space, scaling: Scaling, dims: Sequence[str], tree: DataFrame) -> DataFrame:
    """site_id, cutoff after each site on the way from the origin has refined it.

    A prefix minimum along root paths: one aggregate, then a join of paths and
    per-site minima, both as many as sites.
    """
    own = rows.groupBy("site_id").agg(F.min(space.reach(dims, scaling)).alias("least"))
    steps = tree.select("site_id", F.explode("path").alias("on_path"))
    return steps.join(own.withColumnRenamed("site_id", "on_path"), "on_path", "left").groupBy("site_id").agg(F.coalesce(F.min("least"), F.lit(INF)).alias("cutoff"))


def simulate_messages(least: dict[int, float], tree: dict[int, tuple[int | None, int]]) -> dict[int, float]:
    """The same, message by message; the model that tests hold the closed form against."""
    out: dict[int, float] = {}
    for site, (parent, _) in sorted(tree.items(), key=lambda x: x[1][1]):
        received = INF if parent is None else out[parent]
        out[site] = refine(received, least.get(site))
    return out
