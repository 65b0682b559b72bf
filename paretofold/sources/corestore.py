"""Site cores on disk: Parquet by site, in key order, under a versioned manifest.

Row groups hold narrow ranges of the floor key, so a literal cutoff skips most
of them.  The manifest freezes space and scaling; a write goes to a new folder
and its manifest is written last, so a failed write leaves the old version.  A
version is a stack of layers: a later layer replaces the sites it names.
"""

from __future__ import annotations

import json
import uuid
from functools import reduce

from pyspark.errors import AnalysisException
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.space import KEY, Dim, Scaling, SkylineError, Space
from ..operators.core import core_of_sites, shard_core, site_core

#: Layers of a version; with more it is written anew as one.
LAYERS = 16


def latest_manifest(spark: SparkSession, path: str) -> dict | None:
    try:
        rows = spark.read.text(f"{path}/manifest").collect()  # a line a version
    except AnalysisException as e:
        if e.getCondition() != "PATH_NOT_FOUND":
            raise
        return None
    return max((json.loads(r[0]) for r in rows), key=lambda m: m["version"], default=None)


def write_manifest(spark: SparkSession, path: str, manifest: dict) -> None:
    spark.createDataFrame([(json.dumps(manifest),)], "value string").coalesce(1).write.mode("append").text(f"{path}/manifest")


class CoreStore:
    def __init__(self, spark: SparkSession, path: str):
        self.spark, self.path = spark, path.rstrip("/")
        self.manifest = latest_manifest(spark, self.path)
        if self.manifest is None:
            raise SkylineError(f"no manifest under {path}")
        self.space = Space(*[Dim(**d) for d in self.manifest["dims"]])
        self.scaling = Scaling(self.manifest["scaling"], {k: tuple(v) for k, v in self.manifest["knots"].items()})

    @classmethod
    def build(cls, bound: DataFrame, space: Space, path: str, scaling: Scaling | None = None, files: int | None = None) -> CoreStore:
        """Site cores of rows that carry shard_id and site_id."""
        scaling = scaling or Scaling.bounds(bound, space)
        return cls.write(core_of_sites(bound, space, scaling), space, scaling, path, version=1, files=files)

    @classmethod
    def write(cls, cores: DataFrame, space: Space, scaling: Scaling, path: str, version: int, files: int | None = None, below: list[dict] | None = None, sites: list | None = None, batch: int | None = None) -> CoreStore:
        """A version of these cores, on top of the layers ``below``, of which it replaces ``sites``."""
        spark, path = cores.sparkSession, path.rstrip("/")
        folder = f"v{version}-{uuid.uuid4().hex[:8]}"
        n = files or int(spark.conf.get("spark.sql.shuffle.partitions"))
        cores.repartitionByRange(n, "site_id", KEY).sortWithinPartitions("site_id", KEY).write.partitionBy("site_id").parquet(f"{path}/{folder}")
        layers = [*(below or []), {"folder": folder, "sites": sites}]
        write_manifest(spark, path, {"version": version, "layers": layers, "batch": batch, "schema": cores.schema.json(), "dims": [vars(d) for d in space.dims], "scaling": scaling.kind, "knots": scaling.knots})
        return cls(spark, path)

    def _schema(self):
        from pyspark.sql.types import StructType

        return StructType.fromJson(json.loads(self.manifest["schema"]))

    def read(self, cutoff: float | None = None, sites: list | None = None) -> DataFrame:
        """The stored cores; cutoff and sites are literals, so row groups and partitions are skipped."""
        parts, replaced, schema = [], [], self._schema()
        for layer in reversed(self.manifest["layers"]):
            rows = self.spark.read.schema(schema).parquet(f"{self.path}/{layer['folder']}").select(*schema.names)
            if sites is not None:
                rows = rows.where(F.col("site_id").isin(sites))
            if cutoff is not None:
                rows = rows.where(F.col(KEY) <= F.lit(float(cutoff)))
            parts.append(rows.where(~F.col("site_id").isin(replaced)) if replaced else rows)
            replaced += layer["sites"] or []
        return reduce(DataFrame.unionByName, parts)

    def admit(self, newcomer: DataFrame, batch: int | None = None) -> CoreStore:
        """A new version with the newcomer's rows; only the sites it touches are merged and written."""
        arrived = shard_core(newcomer, self.space, self.scaling)
        touched = [r[0] for r in newcomer.select("site_id").distinct().collect()]  # at most one a site
        if not touched:
            write_manifest(self.spark, self.path, self.manifest | {"version": self.manifest["version"] + 1, "batch": batch})
            return CoreStore(self.spark, self.path)
        names, version = self._schema().names, self.manifest["version"] + 1
        again = site_core(self.read(sites=touched).unionByName(arrived.select(*names)), self.space, self.scaling)
        if len(self.manifest["layers"]) < LAYERS:
            return self.write(again.select(*names), self.space, self.scaling, self.path, version, below=self.manifest["layers"], sites=touched, batch=batch)
        whole = self.read().where(~F.col("site_id").isin(touched)).unionByName(again.select(*names))
        return self.write(whole, self.space, self.scaling, self.path, version, batch=batch)

    def selectivity(self, n_rows: int) -> float:
        return self.read().count() / n_rows
