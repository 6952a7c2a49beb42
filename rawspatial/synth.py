"""Synthetic polygons of a fixed total size whose vertex counts are log-normal."""

from __future__ import annotations

import math

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .carriers import point

#: Bytes of one rendered vertex, about.
VERTEX_BYTES = 16


def uniform(column, salt: int):
    """A hash of whole numbers to (0, 1), the same in any engine."""
    x = (column * 48271 + salt * 16807 + 11) % 2147483647
    x = (x * 40692 + salt) % 2147483399
    x = (x * 48271 + 7) % 2147483647
    return (x + 1) / 2147483648.0


def vertices(n: int, sigma: float, total_bytes: int):
    """Column: vertex count of object `id`: max(3, round(exp(mu + sigma z))), mu set for the total size."""
    mean = max(3.0, total_bytes / VERTEX_BYTES / n)
    mu = math.log(mean) - sigma * sigma / 2
    z = F.sqrt(-2 * F.log(uniform(F.col("id"), 1))) * F.cos(2 * math.pi * uniform(F.col("id"), 2))
    return F.greatest(F.lit(3), F.least(F.floor(F.exp(mu + sigma * z) + 0.5), F.lit(200_000))).cast("int")


def synth(spark: SparkSession, n: int, sigma: float, total_bytes: int) -> DataFrame:
    """id, status, priority, ring: regular polygons on a grid of centres, coordinates rounded to 1/1000."""
    k = vertices(n, sigma, total_bytes)
    rows = spark.range(n).withColumn("k", k)
    cx, cy = (F.col("id") * 7919) % 358000 - 179000, (F.col("id") * 6007) % 160000 - 80000
    angle = lambda i: 2 * math.pi * i / F.col("k")
    ring = F.transform(F.sequence(F.lit(0), F.col("k") - 1), lambda i: point(F.round(cx + 200 * F.cos(angle(i)), 3), F.round(cy + 200 * F.sin(angle(i)), 3)))
    return rows.select("id", F.lit("O").alias("status"), F.lit("1").alias("priority"), ring.alias("ring"))


def vertices_sql(n: int, sigma: float, total_bytes: int) -> str:
    mean = max(3.0, total_bytes / VERTEX_BYTES / n)
    mu = math.log(mean) - sigma * sigma / 2

    def u(salt):
        x = f"((id * 48271 + {salt * 16807 + 11}) % 2147483647)"
        x = f"(({x} * 40692 + {salt}) % 2147483399)"
        return f"((({x} * 48271 + 7) % 2147483647) + 1) / 2147483648.0"

    z = f"sqrt(-2 * ln({u(1)})) * cos({2 * math.pi!r} * ({u(2)}))"
    return f"SELECT id, greatest(3, least(floor(exp({mu!r} + {sigma!r} * {z}) + 0.5), 200000))::BIGINT AS k FROM (SELECT unnest(range({n}))::BIGINT AS id)"
