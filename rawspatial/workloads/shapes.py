"""Operators on single shapes against closed forms and other algorithms in SQL."""

from __future__ import annotations

import math

from pyspark.sql import functions as F

from .. import carriers
from ..carriers import G2_SQL, G3_SQL, G4_SQL
from ..functions import columns as C
from ..operators import overlay, select
from ..registry import query
from .common import G1, crosses, with_


@query("st_area", f"{with_(G1)} SELECT id, area FROM meas")
def _(spark, sf_dir):
    return carriers.polygons(spark, sf_dir).select("id", C.st_area("ring").alias("area"))


@query("st_perimeter", f"{with_(G1)} SELECT id, perimeter FROM meas")
def _(spark, sf_dir):
    return carriers.polygons(spark, sf_dir).select("id", F.round(C.st_perimeter("ring"), 6).alias("perimeter"))


@query("st_area_edges", f"{with_(G1)} SELECT id, area FROM meas")
def _(spark, sf_dir):
    """The edge grain: a sum over edge rows."""
    e = select.edge_rows(carriers.polygons(spark, sf_dir))
    return e.groupBy("id").agg((F.abs(F.sum(F.col("x1") * F.col("y2") - F.col("x2") * F.col("y1"))) / 2).alias("area"))


@query("st_perimeter_window", f"{with_(G1)} SELECT id, perimeter FROM meas")
def _(spark, sf_dir):
    """Edges from points by window functions."""
    e = select.edges_by_window(select.point_rows(carriers.polygons(spark, sf_dir)))
    return e.groupBy("id").agg(F.round(F.sum(C.segment_length(F.struct("x1", "y1", "x2", "y2"))), 6).alias("perimeter"))


@query("st_grains", f"{with_(G1)} SELECT m.id, CAST(n AS BIGINT) AS n, area FROM m JOIN meas USING (id)")
def _(spark, sf_dir):
    """Shapes to points and back to rings."""
    back = select.rings_of(select.point_rows(carriers.polygons(spark, sf_dir)))
    return back.select("id", F.size("ring").cast("bigint").alias("n"), C.st_area("ring").alias("area"))


@query("st_envelope", f"{with_(G1)} SELECT id, xmin, ymin, xmax, ymax FROM m")
def _(spark, sf_dir):
    m = C.st_envelope("ring")
    return carriers.polygons(spark, sf_dir).select("id", *[m[c].alias(c) for c in ("xmin", "ymin", "xmax", "ymax")])


@query("st_npoints", f"{with_(G1)} SELECT id, CAST(n AS BIGINT) AS n FROM m")
def _(spark, sf_dir):
    return carriers.polygons(spark, sf_dir).select("id", C.st_npoints("ring").cast("bigint").alias("n"))


@query("st_isempty", f"{with_(G1)} SELECT id, id % 4 = 0 AS empty FROM m")
def _(spark, sf_dir):
    """Every fourth shape is written as an empty one, and read back from its text."""
    from ..formats import wkt

    text = F.when(F.col("id") % 4 == 0, F.lit("POLYGON EMPTY")).otherwise(C.st_astext("ring"))
    back = wkt.parsed(carriers.polygons(spark, sf_dir).select("id", text.alias("wkt")), "id", "wkt")
    return back.select("id", C.st_isempty(F.flatten("parts")).alias("empty"))


@query("st_centroid", f"{with_(G1)} SELECT id, round(sum((x1 + x2) * (x1 * y2 - x2 * y1)) / (3 * sum(x1 * y2 - x2 * y1)), 4) AS x, round(sum((y1 + y2) * (x1 * y2 - x2 * y1)) / (3 * sum(x1 * y2 - x2 * y1)), 4) AS y FROM e GROUP BY id")
def _(spark, sf_dir):
    c = C.st_centroid("ring")
    return carriers.polygons(spark, sf_dir).select("id", F.round(c["x"], 4).alias("x"), F.round(c["y"], 4).alias("y"))


@query("st_boundary", f"{with_(G1)} SELECT id, CAST(n + 1 AS BIGINT) AS n, perimeter AS length FROM m JOIN meas USING (id)")
def _(spark, sf_dir):
    b = C.st_boundary("ring")
    return carriers.polygons(spark, sf_dir).select("id", F.size(b).cast("bigint").alias("n"), F.round(C.st_length(b), 6).alias("length"))


@query("st_issimple", f"{with_(G1)} SELECT m.id, NOT EXISTS (SELECT 1 FROM e p JOIN e q ON p.id = q.id AND p.j < q.j WHERE p.id = m.id AND {crosses('p', 'q')}) AS simple FROM m")
def _(spark, sf_dir):
    return overlay.simple(carriers.polygons(spark, sf_dir), "id", "ring", True)


HULLS = f"""{with_(G3_SQL)},
u AS (SELECT DISTINCT vec_id, x, y FROM p),
side AS (SELECT a.vec_id, a.x AS ax, a.y AS ay, b.x AS bx, b.y AS by_ FROM u a JOIN u b ON a.vec_id = b.vec_id AND (a.x <> b.x OR a.y <> b.y)
  WHERE NOT EXISTS (SELECT 1 FROM u c WHERE c.vec_id = a.vec_id AND ((b.x - a.x) * (c.y - a.y) - (b.y - a.y) * (c.x - a.x) < 0
    OR ((b.x - a.x) * (c.y - a.y) - (b.y - a.y) * (c.x - a.x) = 0 AND (c.x - b.x) * (b.x - a.x) + (c.y - b.y) * (b.y - a.y) > 0)
    OR ((b.x - a.x) * (c.y - a.y) - (b.y - a.y) * (c.x - a.x) = 0 AND (a.x - c.x) * (b.x - a.x) + (a.y - c.y) * (b.y - a.y) > 0))))
SELECT vec_id, count(*) AS n_vertices, sum(ax * by_ - bx * ay) / 2 AS area FROM side GROUP BY vec_id"""  # fmt: skip


@query("st_convexhull", HULLS)
def _(spark, sf_dir):
    return overlay.hulls(carriers.multipoints(spark, sf_dir), "vec_id", "points")


@query("st_length", f"{with_(G2_SQL)}, s AS (SELECT user_id, x, y, lead(x) OVER o AS x2, lead(y) OVER o AS y2 FROM w WINDOW o AS (PARTITION BY user_id ORDER BY j)) SELECT user_id, round(sum(sqrt(pow(x2 - x, 2) + pow(y2 - y, 2))), 3) AS length FROM s GROUP BY user_id")
def _(spark, sf_dir):
    w = carriers.linestrings(spark, sf_dir).groupBy("user_id").agg(F.array_sort(F.collect_list(F.struct("j", "x", "y"))).alias("v"))
    points = F.transform("v", lambda p: F.struct(p["x"].alias("x"), p["y"].alias("y")))
    return w.select("user_id", F.round(C.st_length(points), 3).alias("length"))


@query("st_buffer_square", f"{with_(G4_SQL)} SELECT id, CAST((w + 200) * (h + 200) AS DOUBLE) AS area FROM b")
def _(spark, sf_dir):
    return overlay.buffer_areas(box_rings(spark, sf_dir), "id", "ring", 100, square_caps=True)


@query("st_buffer", f"{with_(G4_SQL)} SELECT id, round(w * h + 200 * (w + h) + 80000 * sin({2 * math.pi / 16!r}), 1) AS area FROM b")
def _(spark, sf_dir):
    areas = overlay.buffer_areas(box_rings(spark, sf_dir), "id", "ring", 100, k=16)
    return areas.select("id", F.round("area", 1).alias("area"))


def box_rings(spark, sf_dir):
    b = carriers.boxes(spark, sf_dir)
    return b.select(F.col("p_partkey").alias("id"), "p_brand", carriers.box_ring(F.col("x0"), F.col("y0"), F.col("x0") + F.col("w"), F.col("y0") + F.col("h")).alias("ring"))


UNION_BOXES = f"""{with_(G4_SQL)},
xs AS (SELECT p_brand, x, lead(x) OVER (PARTITION BY p_brand ORDER BY x) AS x2 FROM (SELECT p_brand, x0 AS x FROM b UNION SELECT p_brand, x0 + w FROM b)),
strip AS (SELECT xs.p_brand, x, x2, y0 AS lo, y0 + h AS hi FROM xs JOIN b ON b.p_brand = xs.p_brand AND b.x0 <= x AND b.x0 + b.w >= x2 WHERE x2 IS NOT NULL),
o AS (SELECT *, max(hi) OVER (PARTITION BY p_brand, x ORDER BY lo, hi ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING) AS top FROM strip)
SELECT p_brand, CAST(sum((x2 - x) * greatest(0, hi - greatest(lo, coalesce(top, lo)))) AS DOUBLE) AS area FROM o GROUP BY p_brand"""


@query("q_union_agg_area", UNION_BOXES)
def _(spark, sf_dir):
    return overlay.union_agg(box_rings(spark, sf_dir), "p_brand")


@query("q_union_agg_serial", UNION_BOXES)
def _(spark, sf_dir):
    return overlay.union_agg(box_rings(spark, sf_dir), "p_brand", mode="serial")


@query("st_project", f"{with_(G1)} SELECT id, round(sum(x * {math.pi / 180 / 1000 * C.ELLIPSOID_RADIUS!r}), 2) AS sx, round(sum(ln(tan({math.pi / 4!r} + y * {math.pi / 360 / 1000!r})) * {C.ELLIPSOID_RADIUS!r}), 2) AS sy FROM v GROUP BY id")
def _(spark, sf_dir):
    p = C.project("ring", "mercator", 1000.0)
    total = lambda c: F.aggregate(F.transform(p, lambda q: q[c]), F.lit(0.0), lambda s, v: s + v)
    return carriers.polygons(spark, sf_dir).select("id", F.round(total("x"), 2).alias("sx"), F.round(total("y"), 2).alias("sy"))


RAD = f"{math.pi / 180 / 1000!r}"


@query("st_spherical_area", f"{with_(G1)} SELECT id, round(abs(sum(2 * atan(tan((x2 - x1) * {RAD} / 2) * (tan(y1 * {RAD} / 2) + tan(y2 * {RAD} / 2)) / (1 + tan(y1 * {RAD} / 2) * tan(y2 * {RAD} / 2))))) * {C.EARTH_RADIUS ** 2!r} / 1e4) AS hectares FROM e GROUP BY id")
def _(spark, sf_dir):
    return carriers.polygons(spark, sf_dir).select("id", F.round(C.st_spherical_area("ring", 1000.0) / 1e4).alias("hectares"))


@query("st_spherical_area_bounds", f"{with_(G1)} SELECT id, area > 0 AS plausible FROM meas")
def _(spark, sf_dir):
    """On the sphere an area lies below the plane's at the equator and above none."""
    plane = C.st_area("ring") * (math.pi / 180 / 1000 * C.EARTH_RADIUS) ** 2
    s = C.st_spherical_area("ring", 1000.0)
    return carriers.polygons(spark, sf_dir).select("id", ((s > 0) & (s <= plane * 1.001)).alias("plausible"))


@query("st_text_roundtrip", f"{with_(G1)} SELECT id, area FROM meas")
def _(spark, sf_dir):
    g = carriers.polygons(spark, sf_dir)
    return g.select("id", C.st_area(C.polygon_from_wkt(C.st_astext("ring"))).alias("area"))


@query("mbr_functions", f"{with_(G4_SQL)} SELECT a.id, CAST(a.w * a.h AS DOUBLE) AS area, a.x0 <= b.x0 + b.w AND b.x0 <= a.x0 + a.w AND a.y0 <= b.y0 + b.h AND b.y0 <= a.y0 + a.h AS meets, CAST((greatest(a.x0 + a.w, b.x0 + b.w) - least(a.x0, b.x0)) * (greatest(a.y0 + a.h, b.y0 + b.h) - least(a.y0, b.y0)) AS DOUBLE) AS both_area FROM b a JOIN b ON b.id = a.id + 1")
def _(spark, sf_dir):
    r = box_rings(spark, sf_dir).select("id", C.st_envelope("ring").alias("m"))
    nxt = r.select((F.col("id") - 1).alias("id"), F.col("m").alias("n"))
    return r.join(nxt, "id").select("id", C.mbr_area("m").alias("area"), C.mbr_intersects("m", "n").alias("meets"), C.mbr_area(C.mbr_union("m", "n")).alias("both_area"))


@query("g6_multipolygons", f"{with_(G1)} SELECT custkey, count(*) AS n_parts, sum(area) AS area FROM m JOIN meas USING (id) GROUP BY custkey")
def _(spark, sf_dir):
    p = carriers.multipolygons(spark, sf_dir)
    return p.select("custkey", F.size("parts").cast("bigint").alias("n_parts"), C.st_parts_area("parts").alias("area"))
