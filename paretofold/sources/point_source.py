"""``spark.read.format("pareto_points")``: generated points as a Python data source."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import SparkSession
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition
from pyspark.sql.types import StructType

CHUNK = 1 << 16


class PointSource(DataSource):
    """Options: rows, dims, seed, kind (uniform or clustered), shard_rows, site_shards."""

    @classmethod
    def name(cls) -> str:
        return "pareto_points"

    def schema(self) -> str:
        return ", ".join(["id long", "shard_id int", "site_id int", *[f"x{i} double" for i in range(int(self.options.get("dims", "8")))]])

    def reader(self, schema: StructType) -> DataSourceReader:
        return _Reader(self.options)


class _Reader(DataSourceReader):
    def __init__(self, options):
        get = lambda k, v: int(options.get(k, v))
        self.rows, self.dims, self.seed = get("rows", "10000"), get("dims", "8"), get("seed", "1")
        self.shard, self.site, self.clustered = get("shard_rows", "250"), get("site_shards", "20"), options.get("kind", "uniform") == "clustered"

    def partitions(self) -> list[InputPartition]:
        return [InputPartition(at) for at in range(0, self.rows, CHUNK)]

    def read(self, partition: InputPartition) -> Iterator[pa.RecordBatch]:
        at = partition.value
        n = min(CHUNK, self.rows - at)
        ids = np.arange(at, at + n)
        shard = (ids // self.shard).astype(np.int32)
        site = shard // self.site
        random = np.random.default_rng([self.seed, at])
        x = random.random((n, self.dims))
        if self.clustered:
            centres = {s: np.random.default_rng([self.seed, 1 << 20, int(s)]).random(self.dims) for s in np.unique(site)}
            x = np.stack([centres[s] for s in site]) + random.normal(0, 0.025**0.5, (n, self.dims))
        yield pa.record_batch([pa.array(ids), pa.array(shard), pa.array(site.astype(np.int32)), *[pa.array(x[:, i]) for i in range(self.dims)]], names=["id", "shard_id", "site_id", *[f"x{i}" for i in range(self.dims)]])


def register(spark: SparkSession) -> None:
    spark.dataSource.register(PointSource)
