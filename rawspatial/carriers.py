"""Geometry carriers over the given tables, as DataFrames and as DuckDB common table expressions.

Coordinates are whole numbers (thousandths of a degree), so predicates and doubled areas are exact.
"""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

#: The seven directions of the fan that polygon vertices lie on (fixed values).
FAN = ((10, 0), (6, 8), (-2, 10), (-9, 4), (-9, -4), (-2, -10), (6, -8))
#: The default reference box.
REF = (-45000, -30000, 45000, 30000)
REF_RING = ((-45000, -30000), (45000, -30000), (45000, 30000), (-45000, 30000))


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def point(x: Column, y: Column) -> Column:
    return F.struct(x.cast("double").alias("x"), y.cast("double").alias("y"))


def polygons(spark: SparkSession, sf_dir: str) -> DataFrame:
    """G1: id, custkey, status, priority, ring. One shuffle of line items on their order, one join with orders."""
    items = table(spark, sf_dir, "lineitem").where("l_linenumber between 1 and 7")
    # the largest quantity of each line number; seven conditional maxima aggregate partially, without collecting rows
    best = items.groupBy("l_orderkey").agg(*[F.max(F.when(F.col("l_linenumber") == k, F.col("l_quantity"))).alias(f"r{k}") for k in range(1, 8)])
    radii = F.filter(F.array(*[f"r{k}" for k in range(1, 8)]), lambda r: r.isNotNull())
    shapes = best.select("l_orderkey", radii.alias("radii")).where(F.size("radii") >= 3)
    orders = table(spark, sf_dir, "orders").select("o_orderkey", "o_custkey", "o_orderstatus", "o_orderpriority")
    fan = F.array(*[F.struct(F.lit(float(dx)).alias("dx"), F.lit(float(dy)).alias("dy")) for dx, dy in FAN])
    cx = (F.col("o_orderkey") * 7919 + F.col("o_custkey") * 104729) % 358000 - 179000
    cy = (F.col("o_orderkey") * 6007 + F.col("o_custkey") * 15013) % 160000 - 80000
    joined = shapes.join(orders, F.col("l_orderkey") == F.col("o_orderkey"))
    joined = joined.select(
        F.col("o_orderkey").alias("id"), F.col("o_custkey").alias("custkey"), F.col("o_orderstatus").alias("status"),
        F.col("o_orderpriority").alias("priority"), "radii", cx.alias("cx"), cy.alias("cy"), fan.alias("fan"),
    )
    direction = lambda j: F.get("fan", F.floor(F.lit(7) * j / F.size("radii")).cast("int"))
    ring = F.transform("radii", lambda r, j: F.struct((F.col("cx") + r * direction(j)["dx"]).alias("x"), (F.col("cy") + r * direction(j)["dy"]).alias("y")))
    return joined.select("id", "custkey", "status", "priority", ring.alias("ring"))


def linestrings(spark: SparkSession, sf_dir: str) -> DataFrame:
    """G2 as vertices: user_id, j, x, y in time order."""
    e = table(spark, sf_dir, "events")
    ts = F.col("ts").cast("timestamp_ntz")
    x = F.datediff(ts.cast("date"), F.lit("2024-01-01").cast("date")) * 24 + F.hour(ts)
    order = Window.partitionBy("user_id").orderBy("ts", "event_id")
    return e.select(
        "user_id", (F.row_number().over(order) - 1).cast("bigint").alias("j"), x.cast("double").alias("x"),
        F.floor(F.col("value") * 100).cast("double").alias("y"),
    )


def multipoints(spark: SparkSession, sf_dir: str) -> DataFrame:
    """G3: vec_id, points (array of points)."""
    whole = lambda v: F.floor(v.cast("double") * 1e4 + 0.5)
    at = lambda i: F.get("embedding", i)
    points = F.transform(F.sequence(F.lit(0), F.floor(F.size("embedding") / 2).cast("int") - 1), lambda i: point(whole(at(i * 2)), whole(at(i * 2 + 1))))
    return table(spark, sf_dir, "embeddings").select("vec_id", points.alias("points"))


def boxes(spark: SparkSession, sf_dir: str) -> DataFrame:
    """G4: p_partkey, p_brand, x0, y0, w, h."""
    k = F.col("p_partkey")
    return table(spark, sf_dir, "part").select(
        "p_partkey", "p_brand", ((k * 7919) % 10000).alias("x0"), ((k * 6007) % 10000).alias("y0"),
        (F.col("p_size") * 20).cast("bigint").alias("w"), (100 + (k % 37) * 20).alias("h"),
    )


def customer_points(spark: SparkSession, sf_dir: str) -> DataFrame:
    """G5 of customers: c_custkey, x, y."""
    k, n = F.col("c_custkey"), F.col("c_nationkey").cast("bigint")
    return table(spark, sf_dir, "customer").select("c_custkey", ((k * 15013 + n * 7919) % 358000 - 179000).alias("x"), ((k * 6007 + n * 104729) % 160000 - 80000).alias("y"))


def multipolygons(spark: SparkSession, sf_dir: str) -> DataFrame:
    """G6: custkey, parts (array of single-ring polygons in order of id). A customer's orders bound the group."""
    g = polygons(spark, sf_dir).groupBy("custkey").agg(F.array_sort(F.collect_list(F.struct("id", "ring"))).alias("all"))
    return g.select("custkey", F.transform("all", lambda s: F.array(s["ring"])).alias("parts"))


def dealt(spark: SparkSession, sf_dir: str, n: int) -> DataFrame:
    """id, status, priority, ring: customers dealt to n rings by their key. Each gives three neighbouring vertices, whose
    distance from the centre is its nation's."""
    rows = table(spark, sf_dir, "customer").groupBy((F.col("c_custkey") % n).alias("id")).agg(F.array_sort(F.collect_list(F.struct("c_custkey", "c_nationkey"))).alias("all"))
    k = F.size("all") * 3
    cx, cy = (F.col("id") * 7919) % 358000 - 179000, (F.col("id") * 6007) % 160000 - 80000
    far = lambda j: F.get("all", F.floor(j / 3).cast("int"))["c_nationkey"] * 4 + 100
    angle = lambda j: 2 * math.pi * j / k
    ring = F.transform(F.sequence(F.lit(0), k - 1), lambda j: point(F.round(cx + far(j) * F.cos(angle(j)), 3), F.round(cy + far(j) * F.sin(angle(j)), 3)))
    return rows.select("id", F.lit("O").alias("status"), F.lit("1").alias("priority"), ring.alias("ring"))


def dealt_sql(n: int) -> str:
    """dealt: id, k (vertices) and area of those rings."""
    at = lambda f, step, side: f"round((id * {step}) % {side[0]} - {side[1]} + (c_nationkey * 4 + 100) * {f}({2 * math.pi!r} * (3 * i + s) / k), 3)"
    return f"""
g AS (SELECT c_custkey % {n} AS id, c_nationkey, row_number() OVER (PARTITION BY c_custkey % {n} ORDER BY c_custkey) - 1 AS i, 3 * count(*) OVER (PARTITION BY c_custkey % {n}) AS k FROM customer),
p AS (SELECT id, k, 3 * i + s AS j, {at('cos', 7919, (358000, 179000))} AS x, {at('sin', 6007, (160000, 80000))} AS y FROM g, (VALUES (0), (1), (2)) AS t(s)),
dealt AS (SELECT a.id, any_value(a.k) AS k, abs(sum(a.x * b.y - b.x * a.y)) / 2 AS area FROM p a JOIN p b ON b.id = a.id AND b.j = (a.j + 1) % a.k GROUP BY a.id)"""


def box_ring(x0, y0, x1, y1) -> Column:
    return F.array(*[point(F.lit(x) if not isinstance(x, Column) else x, F.lit(y) if not isinstance(y, Column) else y) for x, y in ((x0, y0), (x1, y0), (x1, y1), (x0, y1))])


G1_SQL = """
items AS (SELECT l_orderkey, l_linenumber, max(l_quantity) AS r FROM lineitem WHERE l_linenumber BETWEEN 1 AND 7 GROUP BY 1, 2),
ranked AS (SELECT l_orderkey, r, row_number() OVER (PARTITION BY l_orderkey ORDER BY l_linenumber) - 1 AS j, count(*) OVER (PARTITION BY l_orderkey) AS n FROM items),
fan(k, dx, dy) AS (VALUES (0, 10, 0), (1, 6, 8), (2, -2, 10), (3, -9, 4), (4, -9, -4), (5, -2, -10), (6, 6, -8)),
v AS (SELECT o_orderkey AS id, o_custkey AS custkey, o_orderstatus AS status, o_orderpriority AS priority, CAST(j AS BIGINT) AS j, CAST(n AS BIGINT) AS n,
  (o_orderkey * 7919 + o_custkey * 104729) % 358000 - 179000 + r * dx AS x, (o_orderkey * 6007 + o_custkey * 15013) % 160000 - 80000 + r * dy AS y
  FROM ranked JOIN orders ON o_orderkey = l_orderkey JOIN fan ON k = CAST(floor(7.0 * j / n) AS BIGINT) WHERE n >= 3),
e AS (SELECT a.id, a.j, a.n, a.x AS x1, a.y AS y1, b.x AS x2, b.y AS y2 FROM v a JOIN v b ON a.id = b.id AND b.j = (a.j + 1) % a.n),
m AS (SELECT id, any_value(custkey) AS custkey, any_value(status) AS status, any_value(priority) AS priority, count(*) AS n, min(x) AS xmin, min(y) AS ymin, max(x) AS xmax, max(y) AS ymax FROM v GROUP BY id),
meas AS (SELECT id, abs(sum(x1 * y2 - x2 * y1)) / 2 AS area, round(sum(sqrt((x2 - x1) * (x2 - x1) + (y2 - y1) * (y2 - y1))), 6) AS perimeter FROM e GROUP BY id)
"""
G2_SQL = """
w AS (SELECT user_id, CAST(row_number() OVER (PARTITION BY user_id ORDER BY ts, event_id) - 1 AS BIGINT) AS j,
  CAST(datediff('day', DATE '2024-01-01', CAST(ts AS DATE)) * 24 + hour(ts) AS DOUBLE) AS x, floor(value * 100) AS y FROM events)
"""
G3_SQL = """
p AS (SELECT vec_id, i, floor(CAST(embedding[2 * i + 1] AS DOUBLE) * 1e4 + 0.5) AS x, floor(CAST(embedding[2 * i + 2] AS DOUBLE) * 1e4 + 0.5) AS y
  FROM embeddings, (SELECT unnest(range(32)) AS i))
"""
G4_SQL = """
b AS (SELECT p_partkey AS id, p_brand, (p_partkey * 7919) % 10000 AS x0, (p_partkey * 6007) % 10000 AS y0, 20 * p_size AS w, 100 + (p_partkey % 37) * 20 AS h FROM part)
"""
G5_SQL = """
c AS (SELECT c_custkey, (c_custkey * 15013 + c_nationkey * 7919) % 358000 - 179000 AS px, (c_custkey * 6007 + c_nationkey * 104729) % 160000 - 80000 AS py FROM customer)
"""
