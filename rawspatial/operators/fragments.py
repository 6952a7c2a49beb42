"""Relations to a reference ring folded over edge rows, in any order: each edge gives flags, and flags fold by max and xor.

An edge that cuts no side of the ring inside both is parted where it passes the ring's corners; every piece then lies
inside, outside or along the ring. A corner and an inner point of the ring are tested by parity, which folds by xor.
The nine cells of the matrix follow from the folded flags. Shapes and the ring are simple and without holes.
"""

from __future__ import annotations

from collections.abc import Sequence

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions import columns as C
from ..functions import kernels as K


def inner_point(ring: Sequence) -> tuple[float, float]:
    """A point inside a simple ring: the middle of the longest stretch of a horizontal line between the corners' heights."""
    ys = sorted({float(p[1]) for p in ring})
    best = (-1.0, 0.0, 0.0)
    for lo, hi in zip(ys, ys[1:], strict=False):
        y = (lo + hi) / 2
        xs = sorted(p[0] + (y - p[1]) / (q[1] - p[1]) * (q[0] - p[0]) for p, q in zip(ring, [*ring[1:], ring[0]], strict=True) if (p[1] <= y) != (q[1] <= y))
        best = max([best, *((b - a, (a + b) / 2, y) for a, b in zip(xs[::2], xs[1::2], strict=True))])
    return best[1], best[2]


def _pieces(e: Column, ring: Column) -> Column:
    """Middles of the pieces of an edge between the ring's corners on it."""
    dx, dy = e["x2"] - e["x1"], e["y2"] - e["y1"]
    along = lambda p: (p["x"] - e["x1"]) * dx + (p["y"] - e["y1"]) * dy
    whole = dx * dx + dy * dy
    on = lambda p: (C.turn(e["x1"], e["y1"], e["x2"], e["y2"], p["x"], p["y"]) == 0) & (along(p) > 0) & (along(p) < whole)
    seat = lambda t, x, y: F.struct(t.alias("t"), x.alias("x"), y.alias("y"))
    stops = F.array_sort(F.concat(F.array(seat(F.lit(0.0), e["x1"], e["y1"]), seat(whole, e["x2"], e["y2"])), F.transform(F.filter(ring, on), lambda p: seat(along(p), p["x"], p["y"]))))
    n = F.size(stops) - 1
    return F.zip_with(F.slice(stops, 1, n), F.slice(stops, 2, n), lambda p, q: F.struct(((p["x"] + q["x"]) / 2).alias("x"), ((p["y"] + q["y"]) / 2).alias("y")))


def flags(edges: DataFrame, ring: Sequence, key: str = "id") -> DataFrame:
    """key and the folded flags of its edges (x1, y1, x2, y2): inner, outer, along (pieces inside, outside, on the ring),
    contact (the ring is met), holds (an inner point of the ring lies in the shape)."""
    ref, px, py = C.literal_ring(ring), *map(F.lit, inner_point(ring))
    e = F.struct(*[F.col(c).cast("double").alias(c) for c in ("x1", "y1", "x2", "y2")])
    rows = edges.select(key, e.alias("_e"))
    e, sides = F.col("_e"), C.edges(ref)
    cross = F.exists(sides, lambda f: C.segments_cross(e, f))
    placed = rows.select(
        key, cross.alias("cross"), F.exists(sides, lambda f: C.segments_meet(e, f)).alias("contact"), C.toggles(px, py, e).cast("int").alias("odd"),
        F.transform(_pieces(e, ref), lambda p: F.when(C.point_on_ring(p, ref), F.lit(0)).when(C.point_in_ring(p, ref), F.lit(1)).otherwise(F.lit(2))).alias("at"),
    )
    some = lambda k: F.max(F.col("cross") if k is None else ~F.col("cross") & F.array_contains("at", k))
    folded = placed.groupBy(key).agg(
        (some(None) | some(1)).alias("inner"), (some(None) | some(2)).alias("outer"), some(0).alias("along"), F.max("contact").alias("contact"), (F.bit_xor("odd") == 1).alias("_odd"),
    )
    # without a piece of the boundary inside the ring, the ring's inside lies wholly in the shape or out of it
    return folded.select(key, "inner", "outer", "along", "contact", (F.col("_odd") & ~F.col("inner")).alias("holds"))


def relate(edges: DataFrame, ring: Sequence, key: str = "id") -> DataFrame:
    """key, matrix: the nine cells, row by row interior, boundary, exterior of the shape against those of the ring."""
    f = flags(edges, ring, key)
    cell = lambda cond, yes: F.when(cond, F.lit(yes)).otherwise(F.lit("F"))
    within = ~F.col("outer")
    meet = F.col("inner") | F.col("holds") | within
    border = F.when(F.col("along"), F.lit("1")).when(F.col("contact"), F.lit("0")).otherwise(F.lit("F"))
    return f.select(key, F.concat(
        cell(meet, "2"), cell(meet & ~within, "1"), cell(~within, "2"), cell(F.col("inner"), "1"), border, cell(F.col("outer"), "1"),
        cell(~F.col("holds"), "2"), cell(~F.col("holds"), "1"), F.lit("2"),
    ).alias("matrix"))


PATTERNS = {"touches": ("FT.......", "F..T.....", "F...T...."), "within": ("T.F..F...",), "contains": ("T.....FF.",), "overlaps": ("T.T...T..",), "disjoint": ("FF.FF....",), "equals": ("T.F..FFF.",)}


def related(edges: DataFrame, ring: Sequence, name: str, key: str = "id") -> DataFrame:
    """key, matrix of the shapes that stand in a relation to the ring."""
    forms = "|".join("^" + p.replace("T", "[012]") + "$" for p in PATTERNS[name])
    return relate(edges, ring, key).where(F.col("matrix").rlike(forms))


def distance(edges: DataFrame, ring: Sequence, key: str = "id") -> DataFrame:
    """key and the least distance to the ring's area, 0 where they meet: a fold by min, with the flags that tell meeting."""
    ref, (cx, cy) = C.literal_ring(ring), ring[0]
    e = F.struct(*[F.col(c).cast("double").alias(c) for c in ("x1", "y1", "x2", "y2")])
    corners = F.array_min(F.transform(ref, lambda p: C.point_segment_distance(p["x"], p["y"], e)))
    ends = F.array_min(F.transform(C.edges(ref), lambda f: F.least(C.point_segment_distance(e["x1"], e["y1"], f), C.point_segment_distance(e["x2"], e["y2"], f))))
    hit = F.exists(C.edges(ref), lambda f: C.segments_meet(e, f)) | C.point_in_ring(F.struct(e["x1"].alias("x"), e["y1"].alias("y")), ref)
    odd = C.toggles(F.lit(float(cx)), F.lit(float(cy)), e).cast("int")
    folded = edges.groupBy(key).agg(F.min(F.least(corners, ends)).alias("_d"), F.max(hit).alias("_hit"), F.bit_xor(odd).alias("_odd"))
    return folded.select(key, F.when(F.col("_hit") | (F.col("_odd") == 1), F.lit(0.0)).otherwise(F.col("_d")).alias("distance"))


def hulls(points: DataFrame, key: str) -> DataFrame:
    """key, n_vertices, area of the convex hull of point rows (x, y): hulls of each batch's points, then the hull of those."""
    name = points.schema[key].dataType.simpleString()

    def partial(batches):
        for b in batches:
            rows: dict = {}
            for k, x, y in zip(*(b.column(c).to_pylist() for c in (key, "x", "y")), strict=True):
                rows.setdefault(k, []).append((x, y))
            out = [(k, p) for k, v in rows.items() for p in K.hull(v)]
            yield pa.RecordBatch.from_arrays([pa.array([k for k, _ in out], b.column(key).type), pa.array([p[0] for _, p in out], pa.float64()), pa.array([p[1] for _, p in out], pa.float64())], names=[key, "x", "y"])

    def last(t: pa.Table) -> pa.Table:
        h = K.hull(list(zip(t.column("x").to_pylist(), t.column("y").to_pylist(), strict=True)))
        return pa.table({key: t.column(key)[:1], "n_vertices": pa.array([len(h)], pa.int64()), "area": pa.array([float(np.abs(K.signed_area2(h))) / 2 if len(h) > 2 else 0.0])})

    return points.select(key, "x", "y").mapInArrow(partial, f"{key} {name}, x double, y double").groupBy(key).applyInArrow(last, f"{key} {name}, n_vertices bigint, area double")
