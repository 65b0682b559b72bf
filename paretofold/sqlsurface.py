"""Fronts in SQL: a table function, an aggregate, and scalar functions."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.udtf import AnalyzeArgument, AnalyzeResult

from .functions.relation import beaten, block_dominates


class FrontOf:
    """``SELECT * FROM front_of(TABLE(t) PARTITION BY (g), 'a,b')``: the front of each part, all columns kept."""

    HOLD = 1024

    @staticmethod
    def analyze(rows: AnalyzeArgument, dims: AnalyzeArgument) -> AnalyzeResult:
        if not rows.isTable:
            raise ValueError("front_of takes a table first")
        names = [f.name for f in rows.dataType.fields]
        if missing := [d for d in dims.value.split(",") if d.strip() not in names]:
            raise ValueError(f"front_of: no column {missing}")
        return AnalyzeResult(T.StructType(rows.dataType.fields))

    def __init__(self):
        self.window: list = []
        self.fresh: list = []
        self.dims: list[str] = []

    def _settle(self) -> None:
        every = [*self.window, *self.fresh]
        values = np.array([[float(r[d]) for d in self.dims] for r in every])
        self.window = [r for r, lost in zip(every, beaten(values, values), strict=True) if not lost]
        self.fresh = []

    def eval(self, row, dims: str):
        self.dims = self.dims or [d.strip() for d in dims.split(",")]
        self.fresh.append(row)
        if len(self.fresh) >= self.HOLD:
            self._settle()

    def terminate(self):
        if self.fresh:
            self._settle()
        for r in self.window:
            yield tuple(r)


def front_agg(x: pd.Series, y: pd.Series) -> list[float]:
    """Grouped aggregate: the distinct vectors of a two-dimensional front; for small groups."""
    v = np.unique(np.column_stack((x, y)).astype(float), axis=0)
    return v[~block_dominates(v, v).any(axis=0)].ravel().tolist()


def register(spark: SparkSession) -> None:
    spark.udtf.register("front_of", F.udtf(FrontOf))
    spark.udf.register("front_agg", F.pandas_udf(front_agg, "array<double>"))
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION dominates_arr(a ARRAY<DOUBLE>, b ARRAY<DOUBLE>) RETURNS BOOLEAN RETURN forall(zip_with(a, b, (x, y) -> x <= y), z -> z) AND exists(zip_with(a, b, (x, y) -> x < y), z -> z)")
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION reach_arr(a ARRAY<DOUBLE>) RETURNS DOUBLE RETURN array_max(a)")
