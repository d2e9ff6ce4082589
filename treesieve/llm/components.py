"""Connected components of a link table."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import drop_path, new_path, shuffles_given_back


def _least(links: DataFrame, by: str, other: str) -> DataFrame:
    return links.groupBy(by).agg(F.least(F.min(other), F.col(by)).alias("__m"))


def _large_star(links: DataFrame) -> DataFrame:
    """Every neighbour above a node is linked to the least of the node's neighbourhood."""
    both = links.select(F.col("a").alias("u"), F.col("b").alias("v")).union(links.select(F.col("b").alias("u"), F.col("a").alias("v")))
    least = _least(both, "u", "v")
    met = both.where("v > u").join(least, "u")
    return met.where("v <> __m").select(F.col("v").alias("a"), F.col("__m").alias("b")).distinct()


def _small_star(links: DataFrame) -> DataFrame:
    """Every neighbour below a node, and the node, are linked to the least of them."""
    down = links.select(F.greatest("a", "b").alias("u"), F.least("a", "b").alias("v")).where("u <> v")
    least = down.groupBy("u").agg(F.min("v").alias("__m"))
    met = down.join(least, "u").where("v <> __m").select(F.col("v").alias("a"), F.col("__m").alias("b"))
    return met.union(least.select(F.col("u").alias("a"), F.col("__m").alias("b"))).distinct()


def connected_components(links: DataFrame, a: str = "a", b: str = "b", *, most_rounds: int = 60) -> DataFrame:
    """(node, component): for each node of a link, the least node it can reach.

    Alternates two rewritings that keep components and pull every link towards
    the least node, until the links are stars.  Minima are aggregated before
    they are joined back, so a node with any number of links is never gathered
    in one place; the links do not grow.  Each round's links are written to the
    shared folder, which cuts the lineage.

    Cases: links from a node to itself and repeated links are harmless; null
    ends are left out.  No links give no rows.
    """
    spark = links.sparkSession
    path = new_path(spark, "links")
    with shuffles_given_back(spark):
        links.select(F.col(a).cast("bigint").alias("a"), F.col(b).cast("bigint").alias("b")).where("a <> b").distinct().write.parquet(path)
    now = spark.read.schema("a bigint, b bigint").parquet(path)
    mark = None
    for _ in range(most_rounds):
        following = new_path(spark, "links")
        with shuffles_given_back(spark):
            _small_star(_large_star(now)).write.parquet(following)
        drop_path(spark, path)
        path, now = following, spark.read.schema("a bigint, b bigint").parquet(following)
        seen = now.agg(F.count("*"), F.sum(F.xxhash64("a", "b").cast("decimal(38,0)"))).first()
        if seen == mark:
            break
        mark = seen
    else:
        raise RuntimeError(f"components not settled after {most_rounds} rounds")
    stars = now.select(F.col("a").alias("node"), F.col("b").alias("component"))
    return stars.union(now.select(F.col("b").alias("node"), F.col("b").alias("component")).distinct())
