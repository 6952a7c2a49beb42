"""Containment, aggregation, filter placement and grains."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions import columns as C


def ref_box(ring: Sequence) -> tuple:
    xs, ys = [p[0] for p in ring], [p[1] for p in ring]
    return min(xs), min(ys), max(xs), max(ys)


def containment(df: DataFrame, ring: Sequence, predicate: str = "intersects", shape: str = "ring") -> DataFrame:
    """Rows whose shape stands in the relation to one reference polygon: box test first, then the exact one."""
    box = C.mbr_literal(ref_box(ring))
    own = C.st_envelope(shape)
    ref = C.literal_ring(ring)
    if predicate == "intersects":
        return df.where(C.mbr_intersects(own, box)).where(C.st_intersects(shape, ref))
    if predicate == "within":
        inner = df.where(C.mbr_contains(box, own))
        if C.is_convex(ring):  # then a shape lies inside if all its vertices do
            return inner.where(F.forall(shape, lambda p: C.point_in_ring(p, ref) | C.point_on_ring(p, ref)))
        return inner.where(C.st_within(shape, ref))
    if predicate == "disjoint":
        return df.where(~C.mbr_intersects(own, box) | C.st_disjoint(shape, ref))
    raise ValueError(f"unknown predicate {predicate}")


#: Reference shapes broadcast at most; beyond, use the grid join.
MOST_REFS = 10_000


def containment_set(df: DataFrame, refs: DataFrame) -> DataFrame:
    """(ref_id, id) for a small set of references (ref_id, ref_ring); its size is checked before it is broadcast."""
    if refs.limit(MOST_REFS + 1).count() > MOST_REFS:
        raise ValueError(f"more than {MOST_REFS} references: use gridjoin.grid_join")
    r = F.broadcast(refs.select("ref_id", "ref_ring", C.st_envelope("ref_ring").alias("_box")))
    joined = df.withColumn("_mbr", C.st_envelope("ring")).join(r, C.mbr_intersects("_mbr", "_box"))
    return joined.where(C.st_intersects("ring", "ref_ring")).drop("_mbr", "_box")


def measures(shape: str = "ring") -> list[Column]:
    return [C.st_area(shape).alias("area"), F.round(C.st_perimeter(shape), 6).alias("perimeter")]


def agg_rows(df: DataFrame) -> DataFrame:
    return df.select("id", *measures())


def agg_total(df: DataFrame) -> DataFrame:
    m = agg_rows(df)
    return m.agg(F.count("*").alias("n"), F.round(F.sum("area"), 3).alias("total_area"), F.round(F.sum("perimeter"), 3).alias("total_perimeter"))


def edge_rows(df: DataFrame, shape: str = "ring") -> DataFrame:
    """The edge grain: one row an edge, with its place in the ring."""
    return df.select("id", F.posexplode(C.edges(shape)).alias("j", "e")).select("id", F.col("j").cast("bigint").alias("j"), "e.x1", "e.y1", "e.x2", "e.y2")


def point_rows(df: DataFrame, shape: str = "ring") -> DataFrame:
    return df.select("id", F.posexplode(shape).alias("j", "p")).select("id", F.col("j").cast("bigint").alias("j"), "p.x", "p.y")


def rings_of(points: DataFrame) -> DataFrame:
    """The ring grain from points in order; a ring's points bound the group."""
    g = points.groupBy("id").agg(F.array_sort(F.collect_list(F.struct("j", "x", "y"))).alias("v"))
    return g.select("id", F.transform("v", lambda p: F.struct(p["x"].alias("x"), p["y"].alias("y"))).alias("ring"))


def edges_by_window(points: DataFrame) -> DataFrame:
    """Edges from points with lead() and the closing vertex by first_value()."""
    w = Window.partitionBy("id").orderBy("j")
    nxt = lambda c: F.coalesce(F.lead(c).over(w), F.first(c).over(w.rowsBetween(Window.unboundedPreceding, 0)))
    return points.select("id", "j", F.col("x").alias("x1"), F.col("y").alias("y1"), nxt("x").alias("x2"), nxt("y").alias("y2"))


def filter_buffered(df: DataFrame, ring: Sequence, method: str = "planar", units: float = 1.0) -> DataFrame:
    """Keeps the shape until the predicate is known, then measures what passed."""
    return containment(df, ring).select("id", F.round(C.st_perimeter("ring", method, units), 6 if method == "planar" else 3).alias("perimeter"))


def filter_streaming(df: DataFrame, ring: Sequence, method: str = "planar", units: float = 1.0) -> DataFrame:
    """Measures and tests every edge as it passes and drops shapes afterwards; no shape is assembled again."""
    ref, first = C.literal_ring(ring), ring[0]
    e = F.struct("x1", "y1", "x2", "y2")
    meets = F.exists(C.edges(ref), lambda f: C.segments_meet(e, f))
    inside = (F.col("j") == 0) & C.point_in_ring(F.struct(F.col("x1").alias("x"), F.col("y1").alias("y")), ref)
    parity = C.toggles(F.lit(float(first[0])), F.lit(float(first[1])), e).cast("int")
    digits = 6 if method == "planar" else 3
    sums = edge_rows(df).groupBy("id").agg(
        F.round(F.sum(C.segment_length(e, method, units)), digits).alias("perimeter"),
        F.max(meets | inside).alias("_hit"), F.bit_xor(parity).alias("_odd"),
    )
    return sums.where(F.col("_hit") | (F.col("_odd") == 1)).select("id", "perimeter")


#: Selected share from which streaming filters pay.
CROSSING = 0.25


def selectivity(df: DataFrame, ring: Sequence, share: float = 0.1, seed: int = 7) -> float:
    """Share of a sample of shapes whose box touches the reference."""
    box = C.mbr_literal(ref_box(ring))
    row = df.sample(share, seed).agg(F.avg(C.mbr_intersects(C.st_envelope("ring"), box).cast("double"))).first()
    return float(row[0] or 0.0)


def filter_auto(df: DataFrame, ring: Sequence, method: str = "planar", units: float = 1.0) -> DataFrame:
    low = selectivity(df, ring) < CROSSING
    return (filter_buffered if low else filter_streaming)(df, ring, method, units)
