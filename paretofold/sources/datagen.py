"""Points as the experiments use them, shard by shard and site by site."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

ROWS_PER_SHARD, SHARDS_PER_SITE, VARIANCE = 250, 20, 0.025


def _ids(spark: SparkSession, n: int, per_shard: int, per_site: int) -> DataFrame:
    shard = F.floor(F.col("id") / per_shard).cast("int")
    return spark.range(n).select("id", shard.alias("shard_id"), F.floor(shard / per_site).cast("int").alias("site_id"))


def uniform(spark: SparkSession, n: int, d: int, seed: int = 1, per_shard: int = ROWS_PER_SHARD, per_site: int = SHARDS_PER_SITE) -> DataFrame:
    """Independent points of the unit cube."""
    return _ids(spark, n, per_shard, per_site).select("*", *[F.rand(seed + i).alias(f"x{i}") for i in range(d)])


def clustered(spark: SparkSession, n: int, d: int, seed: int = 1, per_shard: int = ROWS_PER_SHARD, per_site: int = SHARDS_PER_SITE, variance: float = VARIANCE) -> DataFrame:
    """One random centre per site, Gaussian around it on every axis."""
    centre = lambda i: F.pmod(F.xxhash64("site_id", F.lit(seed), F.lit(i)), F.lit(1 << 30)) / float(1 << 30)
    return _ids(spark, n, per_shard, per_site).select("*", *[(centre(i) + F.randn(seed + i) * variance**0.5).alias(f"x{i}") for i in range(d)])


def grid(spark: SparkSession, n: int, d: int, side: int = 5, seed: int = 1, per_shard: int = ROWS_PER_SHARD, per_site: int = SHARDS_PER_SITE) -> DataFrame:
    """Whole coordinates 0..side-1: many ties and repeated rows."""
    return _ids(spark, n, per_shard, per_site).select("*", *[F.floor(F.rand(seed + i) * side).cast("double").alias(f"x{i}") for i in range(d)])
