"""Connected components of a table of links, by alternating large and small stars; nothing is collected."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import cut, drop


def _sides(links: DataFrame) -> DataFrame:
    return links.select("u", "v").unionByName(links.select(F.col("v").alias("u"), F.col("u").alias("v")))


def _star(pairs: DataFrame) -> DataFrame:
    """pairs (u, v) with the least of u and all its v; the least is found with partial aggregation."""
    least = pairs.groupBy("u").agg(F.min("v").alias("_m")).select(F.col("u").alias("_u"), F.least("u", "_m").alias("m"))
    return pairs.join(least, F.col("u") == F.col("_u")).select("u", "v", "m")


def _mark(links: DataFrame):
    return links.agg(F.count("*"), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)"))).first()


def components(links: DataFrame) -> DataFrame:
    """node, label of every linked node, label being the least node it reaches. links: u, v (bigint)."""
    links = cut(links.where("u <> v").select(F.greatest("u", "v").alias("u"), F.least("u", "v").alias("v")).distinct())
    mark = _mark(links)
    while True:
        large = _star(_sides(links)).where("v > u").select(F.col("v").alias("u"), F.col("m").alias("v")).where("u <> v").distinct()
        small = _star(large)
        old, links = links, small.select(F.col("v").alias("u"), F.col("m").alias("v")).unionByName(small.select("u", F.col("m").alias("v")))
        links = cut(links.where("u <> v").distinct())
        drop(old)
        now = _mark(links)
        if now == mark:
            break
        mark = now
    labels = links.select(F.col("u").alias("node"), F.col("v").alias("label"))
    out = cut(labels.unionByName(links.select(F.col("v").alias("node"), F.col("v").alias("label"))).distinct())
    drop(links)
    return out
