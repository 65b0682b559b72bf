"""The given tables as points: spaces, shards and sites of the experiments."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .functions.space import Dim, Scaling, Space

LINE = Space(Dim("qty", "l_quantity"), Dim("price", "l_extendedprice"), Dim("disc", "l_discount"), Dim("tax", "l_tax"))
WIDE_DIMS = (
    Dim("qty", "l_quantity"), Dim("price", "l_extendedprice"), Dim("disc", "l_discount"), Dim("tax", "l_tax"), Dim("ship_day", "datediff(l_shipdate, date'1970-01-01')"),
    Dim("total", "o_totalprice"), Dim("order_day", "datediff(o_orderdate, date'1970-01-01')"), Dim("size", "p_size"), Dim("retail", "p_retailprice"), Dim("acctbal", "s_acctbal"),
)
PART = Space(Dim("size", "p_size"), Dim("retail", "p_retailprice"))
ORDERS = Space(Dim("total", "o_totalprice"), Dim("day", "datediff(o_orderdate, date'1970-01-01')"))


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def assignment(spark: SparkSession, sf_dir: str) -> DataFrame:
    """shard_id (supplier) and site_id (its nation)."""
    return table(spark, sf_dir, "supplier").select(F.col("s_suppkey").alias("shard_id"), F.col("s_nationkey").cast("int").alias("site_id"))


def line_offers(spark: SparkSession, sf_dir: str) -> DataFrame:
    """lineitem with its shard and site, bound to ``LINE``."""
    rows = table(spark, sf_dir, "lineitem").select("l_orderkey", "l_suppkey", "l_quantity", "l_extendedprice", "l_discount", "l_tax")
    return LINE.bind(rows.join(assignment(spark, sf_dir), rows["l_suppkey"] == F.col("shard_id")))


def wide_space(d: int) -> Space:
    return Space(*WIDE_DIMS[:d])


#: Parts that a task may hold all of.
PARTS = 1 << 21


def wide_offers(spark: SparkSession, sf_dir: str, d: int = 8) -> DataFrame:
    """lineitem with its order, part and supplier, bound to the first d of ten dimensions.

    Up to ``PARTS`` parts, three numbers each, are broadcast, so that lineitem is shuffled once.
    """
    t = lambda n: table(spark, sf_dir, n)
    parts = t("part").select("p_partkey", "p_size", "p_retailprice")
    if parts.count() <= PARTS:
        parts = F.broadcast(parts)
    rows = (
        t("lineitem").select("l_orderkey", "l_partkey", "l_suppkey", "l_quantity", "l_extendedprice", "l_discount", "l_tax", "l_shipdate")
        .join(t("orders").select("o_orderkey", "o_totalprice", "o_orderdate"), F.col("l_orderkey") == F.col("o_orderkey"))
        .join(parts, F.col("l_partkey") == F.col("p_partkey"))
        .join(t("supplier").select("s_suppkey", "s_acctbal", F.col("s_nationkey").cast("int").alias("site_id")), F.col("l_suppkey") == F.col("s_suppkey"))
        .withColumn("shard_id", F.col("l_suppkey"))
    )
    return wide_space(d).bind(rows)


def embedding_space(k: int) -> Space:
    return Space(*[Dim(f"e{i}", f"embedding[{i}]") for i in range(k)])


def embedding_points(spark: SparkSession, sf_dir: str, k: int, sites: str = "anchor") -> DataFrame:
    """The first k components; the site is the nearest of the vectors 0 to 9 (ties: the least id), or the label as a control."""
    rows = table(spark, sf_dir, "embeddings").select("vec_id", "embedding", "label").withColumn("shard_id", F.col("vec_id") % 5)
    if sites == "label":
        return embedding_space(k).bind(rows.withColumn("site_id", F.col("label").cast("int")))
    anchors = rows.where("vec_id < 10").select(F.collect_list(F.struct("vec_id", F.slice("embedding", 1, k).alias("e"))).alias("anchors"))  # ten vectors
    distance = lambda a: F.aggregate(F.zip_with(a["e"], F.slice("embedding", 1, k), lambda x, y: (x.cast("double") - y.cast("double")) ** 2), F.lit(0.0), lambda s, x: s + x)
    nearest = F.array_min(F.transform("anchors", lambda a: F.struct(distance(a).alias("d"), a["vec_id"].alias("id"))))["id"]
    return embedding_space(k).bind(rows.join(F.broadcast(anchors)).withColumn("site_id", nearest.cast("int")).drop("anchors"))


def dealt_embeddings(spark: SparkSession, sf_dir: str, shards: int, per_site: int) -> DataFrame:
    """All vectors, dealt to shards by their id, ``per_site`` shards a site."""
    rows = table(spark, sf_dir, "embeddings").select("vec_id", "embedding")
    shard = F.pmod("vec_id", F.lit(shards)).cast("int")
    return rows.withColumns({"shard_id": shard, "site_id": F.floor(shard / per_site).cast("int")})


def region_links(spark: SparkSession, sf_dir: str) -> tuple[list[tuple[int, int]], int]:
    """A two-level overlay: each region's least nation heads it, the least nation is the origin."""
    nations = [(r[0], r[1]) for r in table(spark, sf_dir, "nation").select("n_nationkey", "n_regionkey").orderBy("n_nationkey").collect()]  # a fixed table
    heads = {region: min(n for n, r in nations if r == region) for _, region in nations}
    origin = min(n for n, _ in nations)
    links = [(heads[r], n) for n, r in nations if n != heads[r]] + [(origin, h) for h in heads.values() if h != origin]
    return links, origin


def line_scaling(rows: DataFrame) -> Scaling:
    return Scaling.bounds(rows, LINE)
