"""The space of dimensions: expressions, directions, scaling and the floor key.

Dominance is decided on raw values.  Keys and cutoffs live on a common scale,
reached by maps that never decrease, so that a smaller scaled value means a
smaller raw value; any such map keeps pruning exact.
"""

from __future__ import annotations

from collections.abc import Sequence
from dataclasses import dataclass
from itertools import combinations

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

_NUMBERS = (T.ByteType, T.ShortType, T.IntegerType, T.LongType, T.FloatType, T.DoubleType, T.DecimalType)
KEY = "floor_key"


class SkylineError(ValueError):
    """A space, query or store that makes no sense."""


@dataclass(frozen=True)
class Dim:
    """A dimension: its name, the SQL expression it comes from, and whether less or more is better."""

    name: str
    expr: str | None = None
    direction: str = "min"

    @property
    def column(self) -> str:
        return f"d_{self.name}"


@dataclass(frozen=True)
class Scaling:
    """Per dimension a map that never decreases."""

    kind: str
    knots: dict[str, tuple[float, ...]]

    @classmethod
    def identity(cls) -> Scaling:
        return cls("identity", {})

    @classmethod
    def declared(cls, low: dict[str, float], high: dict[str, float]) -> Scaling:
        """Known bounds; values beyond them map beyond [0, 1], which is still exact."""
        return cls("linear", {k: (float(low[k]), float(high[k])) for k in low})

    @classmethod
    def bounds(cls, rows: DataFrame, space: Space) -> Scaling:
        """Least and greatest value of each dimension, in one aggregate."""
        found = rows.agg(*[f(d.column).alias(f"{p}{d.column}") for d in space.dims for p, f in (("l", F.min), ("h", F.max))]).first()
        return cls("linear", {d.name: (float(found[f"l{d.column}"] or 0.0), float(found[f"h{d.column}"] or 0.0)) for d in space.dims})

    @classmethod
    def quantile(cls, rows: DataFrame, space: Space, knots: int = 64) -> Scaling:
        """Ranks among approximate quantiles."""
        shares = [i / knots for i in range(1, knots)]
        found = rows.agg(*[F.percentile_approx(d.column, shares, 10_000).alias(d.column) for d in space.dims]).first()
        return cls("rank", {d.name: tuple(sorted(set(found[d.column] or ()))) for d in space.dims})

    def of(self, dim: Dim) -> Column:
        x = F.col(dim.column)
        if self.kind == "identity":
            return x
        knots = self.knots[dim.name]
        if self.kind == "linear":
            low, high = knots
            return (x - F.lit(low)) / F.lit(high - low if high > low else 1.0)
        if not knots:
            return F.lit(0.0)
        return F.size(F.filter(F.array(*map(F.lit, knots)), lambda k: k < x)) / F.lit(float(len(knots)))

    def values(self, dim: Dim, x: np.ndarray) -> np.ndarray:
        """``of``, of an array."""
        if self.kind == "identity":
            return x
        knots = self.knots[dim.name]
        if self.kind == "linear":
            low, high = knots
            return (x - low) / (high - low if high > low else 1.0)
        return np.searchsorted(knots, x, "left") / float(len(knots)) if knots else np.zeros(len(x))

    def within(self, space: Space) -> Scaling:
        """The same scale for a space of some of its dimensions."""
        return Scaling(self.kind, {d.name: self.knots[d.name] for d in space.dims} if self.knots else {})


class Space:
    """An ordered set of dimensions, fixed for a store."""

    def __init__(self, *dims: Dim | str):
        self.dims = tuple(Dim(d) if isinstance(d, str) else d for d in dims)
        names = [d.name for d in self.dims]
        if not names:
            raise SkylineError("a space needs a dimension")
        if len(set(names)) < len(names):
            raise SkylineError("a dimension is named twice")
        if bad := [d.name for d in self.dims if d.direction not in ("min", "max")]:
            raise SkylineError(f"direction of {bad} is neither min nor max")

    def __getitem__(self, name: str) -> Dim:
        for d in self.dims:
            if d.name == name:
                return d
        raise SkylineError(f"no dimension {name}")

    @property
    def names(self) -> tuple[str, ...]:
        return tuple(d.name for d in self.dims)

    def subspace(self, names: Sequence[str]) -> tuple[Dim, ...]:
        """Dimensions of a query: any order, repeats ignored, never none."""
        if not names:
            raise SkylineError("a query needs a dimension")
        return tuple(self[n] for n in dict.fromkeys(names))

    def bind(self, df: DataFrame, incomplete: str = "reject") -> DataFrame:
        """``df`` with a double column per dimension, smaller better, without null, NaN or -0.

        Rows without a value: ``reject`` raises when they're read, ``drop`` leaves
        them out, ``worst`` puts them behind all others.
        """
        if incomplete not in ("reject", "drop", "worst"):
            raise SkylineError(f"unknown treatment of incomplete rows: {incomplete}")
        columns = {}
        for d in self.dims:
            try:
                x = F.expr(d.expr or f"`{d.name}`")
                kind = df.select(x).schema[0].dataType
            except Exception as e:
                raise SkylineError(f"dimension {d.name}: {e}") from e
            if isinstance(kind, T.BooleanType):
                x = x.cast("int")
            elif isinstance(kind, T.DateType):
                x = F.unix_date(x)
            elif isinstance(kind, (T.TimestampType, T.TimestampNTZType)):
                x = F.unix_micros(x.cast("timestamp"))
            elif not isinstance(kind, _NUMBERS):
                raise SkylineError(f"dimension {d.name} is {kind.simpleString()}; give an expression that is a number")
            x = x.cast("double")
            x = (-x if d.direction == "max" else x) + F.lit(0.0)
            gone = x.isNull() | F.isnan(x)
            if incomplete == "worst":
                x = F.when(gone, F.lit(float("inf"))).otherwise(x)
            elif incomplete == "reject":
                x = F.when(gone, F.raise_error(F.lit(f"dimension {d.name} has rows without a value"))).otherwise(x)
            columns[d.column] = x
        out = df.withColumns(columns)
        if incomplete == "drop":
            for d in self.dims:
                out = out.where(F.col(d.column).isNotNull() & ~F.isnan(d.column))
        return out

    def floor_key(self, scaling: Scaling) -> Column:
        """The least scaled coordinate over the whole space."""
        return least([scaling.of(d) for d in self.dims])

    def keyed(self, bound: DataFrame, scaling: Scaling) -> DataFrame:
        return bound.withColumn(KEY, self.floor_key(scaling))

    def reach(self, names: Sequence[str], scaling: Scaling) -> Column:
        """The greatest scaled coordinate over a subspace."""
        own = [scaling.of(d) for d in self.subspace(names)]
        return own[0] if len(own) == 1 else F.greatest(*own)

    def survives(self, names: Sequence[str], scaling: Scaling, cutoff: float, key: str = "query") -> Column:
        """Rows that a cutoff leaves.  At equality a row stays.

        ``space`` tests the stored key; ``query`` also the least coordinate over
        the subspace, which closes what is left under dominance there.  The
        cutoff is a literal, so that the stored key's part reaches the scan.
        """
        out = F.col(KEY) <= F.lit(cutoff)
        if key == "query":
            out = out & (least([scaling.of(d) for d in self.subspace(names)]) <= F.lit(cutoff))
        return out


def least(columns: list[Column]) -> Column:
    return columns[0] if len(columns) == 1 else F.least(*columns)


def subspaces(names: Sequence[str], k: int | None = None) -> list[tuple[str, ...]]:
    """All non-empty subsets, or those of size k."""
    sizes = range(1, len(names) + 1) if k is None else (k,)
    return [c for n in sizes for c in combinations(names, n)]
