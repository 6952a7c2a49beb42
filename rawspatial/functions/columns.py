"""Geometry as column expressions. A ring is an array of points (struct x, y), closed implicitly."""

from __future__ import annotations

import math

from pyspark.sql import Column
from pyspark.sql import functions as F

EARTH_RADIUS = 6371008.8
#: The reference ellipsoid: equatorial radius and flattening (fixed values).
ELLIPSOID_RADIUS, FLATTENING = 6378137.0, 1 / 298.257223563


def col(c) -> Column:
    return F.col(c) if isinstance(c, str) else c


def literal_ring(points) -> Column:
    return F.array(*[F.struct(F.lit(float(x)).alias("x"), F.lit(float(y)).alias("y")) for x, y in points])


def rotated(ring) -> Column:
    """The ring from its second vertex on."""
    ring = col(ring)
    return F.concat(F.slice(ring, 2, F.greatest(F.size(ring) - 1, F.lit(0))), F.slice(ring, 1, F.least(F.size(ring), F.lit(1))))


def edges(ring) -> Column:
    return F.zip_with(col(ring), rotated(ring), lambda a, b: F.struct(a["x"].alias("x1"), a["y"].alias("y1"), b["x"].alias("x2"), b["y"].alias("y2")))


def path_edges(points) -> Column:
    """Edges of an open path."""
    points = col(points)
    n = F.greatest(F.size(points) - 1, F.lit(0))
    return F.zip_with(F.slice(points, 1, n), F.slice(points, 2, n), lambda a, b: F.struct(a["x"].alias("x1"), a["y"].alias("y1"), b["x"].alias("x2"), b["y"].alias("y2")))


def _sum(array: Column, f) -> Column:
    return F.aggregate(array, F.lit(0.0), lambda s, e: s + f(e))


def signed_area2(ring) -> Column:
    return _sum(edges(ring), lambda e: e["x1"] * e["y2"] - e["x2"] * e["y1"])


def st_area(ring) -> Column:
    return F.abs(signed_area2(ring)) / 2


def st_parts_area(parts) -> Column:
    """Area of polygon parts: first ring less the holes, summed over parts."""
    one = lambda p: F.aggregate(p, F.struct(F.lit(0.0).alias("s"), F.lit(0).alias("i")), lambda a, r: F.struct((a["s"] + F.when(a["i"] == 0, st_area(r)).otherwise(-st_area(r))).alias("s"), (a["i"] + 1).alias("i")), lambda a: a["s"])
    return F.aggregate(col(parts), F.lit(0.0), lambda s, p: s + one(p))


def segment_length(e: Column, method: str = "planar", units: float = 1.0) -> Column:
    if method == "planar":
        return F.sqrt((e["x2"] - e["x1"]) * (e["x2"] - e["x1"]) + (e["y2"] - e["y1"]) * (e["y2"] - e["y1"]))
    return dist(e["x1"] / units, e["y1"] / units, e["x2"] / units, e["y2"] / units, method)


def st_perimeter(ring, method: str = "planar", units: float = 1.0) -> Column:
    return _sum(edges(ring), lambda e: segment_length(e, method, units))


def st_length(points, method: str = "planar", units: float = 1.0) -> Column:
    return _sum(path_edges(points), lambda e: segment_length(e, method, units))


def dist(x1: Column, y1: Column, x2: Column, y2: Column, method: str = "spherical") -> Column:
    """Metres between longitudes and latitudes in degrees; planar in the given units."""
    if method == "planar":
        return F.sqrt((x2 - x1) * (x2 - x1) + (y2 - y1) * (y2 - y1))
    rad = math.pi / 180
    if method == "spherical":
        u, w = F.sin((y2 - y1) * rad / 2), F.sin((x2 - x1) * rad / 2)
        return 2 * EARTH_RADIUS * F.asin(F.least(F.lit(1.0), F.sqrt(u * u + F.cos(y1 * rad) * F.cos(y2 * rad) * w * w)))
    if method != "andoyer":
        raise ValueError(f"unknown distance method {method}")
    f, g, half = (y1 + y2) * rad / 2, (y1 - y2) * rad / 2, (x1 - x2) * rad / 2
    s = F.pow(F.sin(g) * F.cos(half), 2) + F.pow(F.cos(f) * F.sin(half), 2)
    c = F.pow(F.cos(g) * F.cos(half), 2) + F.pow(F.sin(f) * F.sin(half), 2)
    w = F.atan(F.sqrt(s / c))
    r = F.sqrt(s * c) / w
    first = (3 * r - 1) / (2 * c) * F.pow(F.sin(f) * F.cos(g), 2)
    second = (3 * r + 1) / (2 * s) * F.pow(F.cos(f) * F.sin(g), 2)
    return F.when((s == 0) | (c == 0), F.lit(0.0)).otherwise(2 * w * ELLIPSOID_RADIUS * (1 + FLATTENING * (first - second)))


def st_spherical_area(ring, units: float = 1.0) -> Column:
    """Square metres on the sphere: the excess of each edge's strip to the equator, summed."""
    rad = math.pi / 180 / units
    strip = lambda e: 2 * F.atan(F.tan((e["x2"] - e["x1"]) * rad / 2) * (F.tan(e["y1"] * rad / 2) + F.tan(e["y2"] * rad / 2)) / (1 + F.tan(e["y1"] * rad / 2) * F.tan(e["y2"] * rad / 2)))
    return F.abs(_sum(edges(ring), strip)) * EARTH_RADIUS * EARTH_RADIUS


def st_envelope(points) -> Column:
    points = col(points)
    xs, ys = F.transform(points, lambda p: p["x"]), F.transform(points, lambda p: p["y"])
    return F.struct(F.array_min(xs).alias("xmin"), F.array_min(ys).alias("ymin"), F.array_max(xs).alias("xmax"), F.array_max(ys).alias("ymax"))


def st_npoints(points) -> Column:
    return F.size(col(points))


def st_isempty(points) -> Column:
    return F.size(col(points)) == 0


def st_boundary(ring) -> Column:
    """A ring as a closed line."""
    return F.concat(col(ring), F.slice(col(ring), 1, 1))


def st_path_boundary(points) -> Column:
    """End points of an open path; none for a closed one."""
    points = col(points)
    ends = F.array(F.get(points, F.lit(0)), F.get(points, F.size(points) - 1))
    return F.when((F.size(points) > 0) & (ends[0] != ends[1]), ends).otherwise(F.slice(points, 1, 0))


def st_centroid(ring) -> Column:
    """Area centroid of a ring."""
    cross = lambda e: e["x1"] * e["y2"] - e["x2"] * e["y1"]
    a = signed_area2(ring) * 3
    return F.struct((_sum(edges(ring), lambda e: (e["x1"] + e["x2"]) * cross(e)) / a).alias("x"), (_sum(edges(ring), lambda e: (e["y1"] + e["y2"]) * cross(e)) / a).alias("y"))


def project(points, kind: str = "mercator", units: float = 1.0) -> Column:
    """Longitude and latitude to plane coordinates: mercator, equirectangular, radians or degrees."""
    rad = math.pi / 180 / units
    forms = {
        "mercator": lambda p: (p["x"] * rad * ELLIPSOID_RADIUS, F.log(F.tan(math.pi / 4 + p["y"] * rad / 2)) * ELLIPSOID_RADIUS),
        "equirectangular": lambda p: (p["x"] * rad * EARTH_RADIUS, p["y"] * rad * EARTH_RADIUS),
        "radians": lambda p: (p["x"] * rad, p["y"] * rad),
        "degrees": lambda p: (p["x"] / rad, p["y"] / rad),
    }
    if kind not in forms:
        raise ValueError(f"unknown projection {kind}")
    return F.transform(col(points), lambda p: F.struct(forms[kind](p)[0].alias("x"), forms[kind](p)[1].alias("y")))


def mbr_intersects(a, b) -> Column:
    a, b = col(a), col(b)
    return (a["xmin"] <= b["xmax"]) & (b["xmin"] <= a["xmax"]) & (a["ymin"] <= b["ymax"]) & (b["ymin"] <= a["ymax"])


def mbr_contains(a, b) -> Column:
    a, b = col(a), col(b)
    return (a["xmin"] <= b["xmin"]) & (b["xmax"] <= a["xmax"]) & (a["ymin"] <= b["ymin"]) & (b["ymax"] <= a["ymax"])


def mbr_union(a, b) -> Column:
    a, b = col(a), col(b)
    return F.struct(F.least(a["xmin"], b["xmin"]).alias("xmin"), F.least(a["ymin"], b["ymin"]).alias("ymin"), F.greatest(a["xmax"], b["xmax"]).alias("xmax"), F.greatest(a["ymax"], b["ymax"]).alias("ymax"))


def mbr_area(a) -> Column:
    a = col(a)
    return (a["xmax"] - a["xmin"]) * (a["ymax"] - a["ymin"])


def mbr_literal(box) -> Column:
    return F.struct(*[F.lit(float(v)).alias(n) for v, n in zip(box, ("xmin", "ymin", "xmax", "ymax"), strict=True)])


def turn(ax, ay, bx, by, cx, cy) -> Column:
    """Sign of the turn a, b, c."""
    return F.signum((bx - ax) * (cy - ay) - (by - ay) * (cx - ax))


def segments_meet(e: Column, f: Column) -> Column:
    """Whether two closed segments share a point; exact for whole coordinates."""
    o1, o2 = turn(e["x1"], e["y1"], e["x2"], e["y2"], f["x1"], f["y1"]), turn(e["x1"], e["y1"], e["x2"], e["y2"], f["x2"], f["y2"])
    o3, o4 = turn(f["x1"], f["y1"], f["x2"], f["y2"], e["x1"], e["y1"]), turn(f["x1"], f["y1"], f["x2"], f["y2"], e["x2"], e["y2"])
    boxed = (
        (F.least(e["x1"], e["x2"]) <= F.greatest(f["x1"], f["x2"])) & (F.least(f["x1"], f["x2"]) <= F.greatest(e["x1"], e["x2"]))
        & (F.least(e["y1"], e["y2"]) <= F.greatest(f["y1"], f["y2"])) & (F.least(f["y1"], f["y2"]) <= F.greatest(e["y1"], e["y2"]))
    )
    return boxed & (o1 * o2 <= 0) & (o3 * o4 <= 0)


def segments_cross(e: Column, f: Column) -> Column:
    """Whether two segments cross inside both."""
    o1, o2 = turn(e["x1"], e["y1"], e["x2"], e["y2"], f["x1"], f["y1"]), turn(e["x1"], e["y1"], e["x2"], e["y2"], f["x2"], f["y2"])
    o3, o4 = turn(f["x1"], f["y1"], f["x2"], f["y2"], e["x1"], e["y1"]), turn(f["x1"], f["y1"], f["x2"], f["y2"], e["x2"], e["y2"])
    return (o1 * o2 < 0) & (o3 * o4 < 0)


def toggles(px: Column, py: Column, e: Column) -> Column:
    """Whether a ray from the point to the right crosses the edge; ends count half-open."""
    side = turn(e["x1"], e["y1"], e["x2"], e["y2"], px, py)
    return ((e["y1"] <= py) & (py < e["y2"]) & (side > 0)) | ((e["y2"] <= py) & (py < e["y1"]) & (side < 0))


def point_in_ring(p, ring) -> Column:
    """Parity of crossings: exact inside and outside; boundary points by the half-open rule."""
    p = col(p)
    return F.aggregate(edges(ring), F.lit(False), lambda s, e: s != toggles(p["x"], p["y"], e))


def point_on_ring(p, ring) -> Column:
    p = col(p)
    return F.exists(edges(ring), lambda e: (turn(e["x1"], e["y1"], e["x2"], e["y2"], p["x"], p["y"]) == 0) & p["x"].between(F.least(e["x1"], e["x2"]), F.greatest(e["x1"], e["x2"])) & p["y"].between(F.least(e["y1"], e["y2"]), F.greatest(e["y1"], e["y2"])))


def edges_meet(a, b) -> Column:
    ea, eb = edges(a), edges(b)
    return F.exists(ea, lambda e: F.exists(eb, lambda f: segments_meet(e, f)))


def st_intersects(a, b) -> Column:
    """Two rings: edges meet, or a vertex of either lies in the other."""
    a, b = col(a), col(b)
    return edges_meet(a, b) | point_in_ring(F.get(a, F.lit(0)), b) | point_in_ring(F.get(b, F.lit(0)), a)


def st_within(a, b) -> Column:
    """Whether ring a lies in ring b, boundaries included, for any simple rings.

    Its vertices do, its edges cross none of b's, and its edges, cut where they pass b's vertices, lie in b piece by piece.
    """
    a, b = col(a), col(b)
    lies = lambda p: point_in_ring(p, b) | point_on_ring(p, b)

    def pieces(e):
        along = lambda p: (p["x"] - e["x1"]) * (e["x2"] - e["x1"]) + (p["y"] - e["y1"]) * (e["y2"] - e["y1"])
        on = lambda p: (turn(e["x1"], e["y1"], e["x2"], e["y2"], p["x"], p["y"]) == 0) & (along(p) > 0) & (along(p) < along(F.struct(e["x2"].alias("x"), e["y2"].alias("y"))))
        seat = lambda t, x, y: F.struct(t.alias("t"), x.alias("x"), y.alias("y"))
        stops = F.array_sort(F.concat(
            F.array(seat(F.lit(0.0), e["x1"], e["y1"]), seat(along(F.struct(e["x2"].alias("x"), e["y2"].alias("y"))), e["x2"], e["y2"])), F.transform(F.filter(b, on), lambda p: seat(along(p), p["x"], p["y"]))
        ))
        n = F.size(stops) - 1
        return F.zip_with(F.slice(stops, 1, n), F.slice(stops, 2, n), lambda p, q: F.struct(((p["x"] + q["x"]) / 2).alias("x"), ((p["y"] + q["y"]) / 2).alias("y")))

    whole = F.forall(edges(a), lambda e: ~F.exists(edges(b), lambda f: segments_cross(e, f)) & F.forall(pieces(e), lies))
    return F.forall(a, lies) & whole


def is_convex(points) -> bool:
    """Whether a ring of numbers is convex."""
    turns = [(q[0] - p[0]) * (r[1] - q[1]) - (q[1] - p[1]) * (r[0] - q[0]) for p, q, r in zip(points, [*points[1:], points[0]], [*points[2:], *points[:2]], strict=True)]
    sides = {t > 0 for t in turns if t}
    return len(sides) <= 1 and (math.isclose(abs(sum(math.copysign(1, t) for t in turns if t)), sum(1 for t in turns if t)))


def st_disjoint(a, b) -> Column:
    return ~st_intersects(a, b)


def st_within_box(points, box) -> Column:
    """Every vertex inside or on a box: then the shape is within it."""
    return mbr_contains(mbr_literal(box), st_envelope(points))


def point_segment_distance(px: Column, py: Column, e: Column) -> Column:
    dx, dy = e["x2"] - e["x1"], e["y2"] - e["y1"]
    length2 = dx * dx + dy * dy
    t = F.when(length2 == 0, F.lit(0.0)).otherwise(F.greatest(F.lit(0.0), F.least(F.lit(1.0), ((px - e["x1"]) * dx + (py - e["y1"]) * dy) / length2)))
    qx, qy = px - (e["x1"] + t * dx), py - (e["y1"] + t * dy)
    return F.sqrt(qx * qx + qy * qy)


def st_distance_point(p, ring) -> Column:
    """Distance from a point to a polygon ring; 0 inside."""
    p = col(p)
    least = F.array_min(F.transform(edges(ring), lambda e: point_segment_distance(p["x"], p["y"], e)))
    return F.when(point_in_ring(p, ring), F.lit(0.0)).otherwise(least)


def st_astext(ring) -> Column:
    """WKT of a single-ring polygon."""
    number = lambda v: F.when(v == F.floor(v), F.floor(v).cast("string")).otherwise(v.cast("string"))
    text = F.array_join(F.transform(st_boundary(ring), lambda p: F.concat(number(p["x"]), F.lit(" "), number(p["y"]))), ", ")
    return F.concat(F.lit("POLYGON (("), text, F.lit("))"))


def polygon_from_wkt(text) -> Column:
    """Ring of a flat POLYGON with one ring, without leaving the JVM; null for other text."""
    inner = F.regexp_extract(col(text), r"(?i)^\s*POLYGON\s*\(\s*\(([^()]*)\)\s*\)\s*$", 1)
    number = lambda s, i: F.get(F.split(F.trim(s), r"\s+"), F.lit(i)).cast("double")
    closed = F.transform(F.split(inner, ","), lambda s: F.struct(number(s, 0).alias("x"), number(s, 1).alias("y")))
    return F.when(inner != "", F.slice(closed, 1, F.greatest(F.size(closed) - 1, F.lit(0))))
