"""Grid joins with every variant, overlay of the pairs, relations and comparison joins."""

from __future__ import annotations

from pyspark.sql import functions as F

from .. import carriers
from ..baselines import systems
from ..carriers import G4_SQL as G4
from ..formats import geojson
from ..functions import columns as C
from ..operators import gridjoin as G
from ..operators import overlay
from ..plans import tree
from ..registry import query
from ..sources.folders import cut, folder
from .common import G1, meets, overlap_sql, pairs_sql, read, sides, source, toggles, turn, with_
from .spatial import COMBINED, JOIN_ALL, T1, T2, combined

VARIANTS = {
    "q_join": {}, "q_join_sort": {"dedup": "sort"}, "q_join_refpoint": {"dedup": "refpoint"}, "q_join_sweep": {"algo": "sweep"},
    "q_join_inline": {"partition_mode": "inline"}, "q_join_separate": {"partition_mode": "separate"}, "q_join_packed": {"store": "packed"},
    "q_join_chained": {"store": "chained"}, "q_join_integer_cells": {"integer": True}, "q_join_joinback": {"fetch_how": "joinback"},
    "q_join_ordered": {"ordered": True}, **{f"q_join_cells_{s}": {"size": s} for s in (500, 1000, 2000, 8000)},
}
for _name, _kw in VARIANTS.items():

    @query(_name, JOIN_ALL)
    def _(spark, sf_dir, kw=_kw):
        a, b = sides(carriers.polygons(spark, sf_dir))
        return tree.join_plan(lambda: a, lambda: b, lambda p, q: G.grid_join(p, q, **kw), lambda d: d).build()


for _name, _kw in (("q_join_raw", {}), ("q_join_raw_sort", {"dedup": "sort"}), ("q_join_raw_speculate", {"mode": "speculate"})):

    @query(_name, JOIN_ALL)
    def _(spark, sf_dir, kw=_kw):
        """Both sides straight from raw text; the parse is written once, since the threshold and both sides read it."""
        shapes = cut(read(spark, sf_dir, "geojson", kw.get("mode", "resync")))
        return G.grid_join(*sides(shapes), dedup=kw.get("dedup", "refpoint"))


@query("q_join_sampled_cells", JOIN_ALL)
def _(spark, sf_dir):
    a, b = sides(carriers.polygons(spark, sf_dir))
    return G.grid_join(a, b, size=G.sampled_cell_size(a, share=0.1))


@query("q_join_reread", JOIN_ALL)
def _(spark, sf_dir):
    """Boxes and offsets alone go through the join; every shape of a pair is read again from the raw text once, ordered by offset."""
    root = source(spark, sf_dir, "geojson")
    kept = geojson.materialize(geojson.read(spark, root), folder(spark, sf_dir, "boxes-of-text"), "mbr")
    t = kept.agg(F.max("id")).first()[0] // 2
    a, b = kept.where(F.col("id") < t), kept.where(F.col("id") > t)
    pairs = cut(G.candidates(a.select("id", "mbr"), b.select("id", "mbr")))
    for side, rows in (("a", a), ("b", b)):
        pairs = pairs.join(shapes_again(rows, pairs, f"id_{side}", root).withColumnRenamed("ring", f"ring_{side}"), f"id_{side}")
    return G.refine(pairs, keep=False)


def shapes_again(rows, pairs, key: str, root: str):
    """key and ring of the rows (id, path, off, len) that occur in pairs, each read once from the text."""
    seats = rows.select(F.col("id").alias(key), "path", "off", "len").join(pairs.select(key).distinct(), key, "left_semi")
    read_ = geojson.reparse(seats.repartitionByRange("path", "off").sortWithinPartitions("path", "off"), root)
    ring = F.from_json(F.get_json_object(F.col("data").cast("string"), "$.geometry.coordinates"), "array<array<array<double>>>")
    return read_.select(key, geojson._ring(F.get(ring, F.lit(0))).alias("ring"))


@query("q_join_compact", JOIN_ALL)
def _(spark, sf_dir):
    """A compact copy, written in the first pass, serves the join."""
    kept = geojson.materialize(read(spark, sf_dir, "geojson").select("id", "ring", F.lit("").alias("path"), F.lit(0).alias("off"), F.lit(0).alias("len")), folder(spark, sf_dir, "compact-copy"), "compact")
    return G.grid_join(*sides(kept.select("id", "ring")))


@query("baseline_nested_loop_join", JOIN_ALL)
def _(spark, sf_dir):
    # made once: the largest id and the two sides are three passes over the shapes
    return systems.nested_loop_join(*sides(cut(carriers.polygons(spark, sf_dir).select("id", "ring"))))


@query("baseline_local_index_join", JOIN_ALL)
def _(spark, sf_dir):
    return systems.local_index_join(*sides(carriers.polygons(spark, sf_dir)))


@query("baseline_clustered_join", JOIN_ALL)
def _(spark, sf_dir):
    loaded = systems.clustered_table(carriers.polygons(spark, sf_dir), folder(spark, sf_dir, "clustered-join"))
    return G.grid_join(*sides(loaded.select("id", "ring")))


@query("q_join_boxes_only", f"{with_(G1, pairs_sql())} SELECT id_a, id_b FROM boxed")
def _(spark, sf_dir):
    a, b = sides(carriers.polygons(spark, sf_dir))
    return G.candidates(G.bound(a, False), G.bound(b, False))


@query("q_selfjoin", f"{with_(G1, pairs_sql().replace('a.id < t AND b.id > t', 'a.id < b.id AND t IS NOT NULL'))} SELECT id_a, id_b FROM found")
def _(spark, sf_dir):
    g = carriers.polygons(spark, sf_dir)
    pairs = G.candidates(G.bound(g), G.bound(g), extra=F.col("a.id") < F.col("b.id"))
    return G.refine(pairs, keep=False)


@query("grid_counts", f"""{with_(G1, pairs_sql())},
side AS (SELECT m.*, id < t AS first FROM m, (SELECT max(id) // 2 AS t FROM m) WHERE id <> t),
cell AS (SELECT id, first, cx, cy FROM (SELECT *, unnest(range(CAST(floor(xmin / 1000) AS BIGINT), CAST(floor(xmax / 1000) AS BIGINT) + 1)) AS cx FROM side) s, LATERAL (SELECT unnest(range(CAST(floor(s.ymin / 1000) AS BIGINT), CAST(floor(s.ymax / 1000) AS BIGINT) + 1)) AS cy))
SELECT (SELECT count(DISTINCT (cx, cy)) FROM cell) AS cells, (SELECT count(*) FROM cell) AS replicas,
(SELECT count(*) FROM cell p JOIN cell q USING (cx, cy) JOIN boxed ON id_a = p.id AND id_b = q.id) AS candidates,
(SELECT count(*) FROM boxed) AS distinct_candidates, (SELECT count(*) FROM found) AS results""")  # fmt: skip
def _(spark, sf_dir):
    return G.counts(*sides(carriers.polygons(spark, sf_dir)))


@query("grid_cells", f"""{with_(G1)}
SELECT cx, cy, count(*) AS n FROM (SELECT *, unnest(range(CAST(floor(xmin / 1000) AS BIGINT), CAST(floor(xmax / 1000) AS BIGINT) + 1)) AS cx FROM m) s, LATERAL (SELECT unnest(range(CAST(floor(s.ymin / 1000) AS BIGINT), CAST(floor(s.ymax / 1000) AS BIGINT) + 1)) AS cy) GROUP BY cx, cy""")  # fmt: skip
def _(spark, sf_dir):
    return G.assign_cells(G.bound(carriers.polygons(spark, sf_dir), False)).groupBy("cx", "cy").agg(F.count("*").alias("n"))


@query("grid_replication", f"{with_(G1)} SELECT count(*) AS shapes, CAST(sum((floor(xmax / 1000) - floor(xmin / 1000) + 1) * (floor(ymax / 1000) - floor(ymin / 1000) + 1)) AS BIGINT) AS replicas FROM m")
def _(spark, sf_dir):
    rows = G.assign_cells(G.bound(carriers.polygons(spark, sf_dir), False))
    return rows.agg(F.count_distinct("id").alias("shapes"), F.count("*").alias("replicas"))


@query("q_combined", COMBINED)
def _(spark, sf_dir):
    """From raw text, by both filters, the join and the areas of the unions."""
    return combined(cut(read(spark, sf_dir, "geojson")))


@query("q_combined_table", COMBINED)
def _(spark, sf_dir):
    return combined(carriers.polygons(spark, sf_dir))


for _post in ("inline", "after"):

    @query(f"q_combined_{_post}", COMBINED)
    def _(spark, sf_dir, post=_post):
        """Union areas before copies of a pair are dropped, or as a phase of its own afterwards."""
        a, b = sides(carriers.polygons(spark, sf_dir))
        long = lambda side, t: side.where(F.round(C.st_perimeter("ring"), 6) > t)
        found = G.refine(G.candidates(G.bound(long(a, T1)), G.bound(long(b, T2)), dedup="sort"))
        if post == "inline":
            return overlay.pair_areas(found, "union").dropDuplicates(["id_a", "id_b"])
        return overlay.pair_areas(found.dropDuplicates(["id_a", "id_b"]), "union")


@query("q_combined_total", f"WITH c AS ({COMBINED}) SELECT count(*) AS n, round(sum(union_area), 2) AS union_area_sum FROM c".replace("WITH c AS (WITH", "WITH c AS (WITH"))
def _(spark, sf_dir):
    return combined(carriers.polygons(spark, sf_dir)).agg(F.count("*").alias("n"), F.round(F.sum("union_area"), 2).alias("union_area_sum"))


OVERLAPS = with_(G1, pairs_sql(), overlap_sql())
FORMS = {
    "intersection": "coalesce(inter, 0)", "union": "ma.area + mb.area - coalesce(inter, 0)", "difference": "ma.area - coalesce(inter, 0)",
    "symdifference": "ma.area + mb.area - 2 * coalesce(inter, 0)",
}
for _op, _form in FORMS.items():

    @query(f"st_{_op}", f"{OVERLAPS} SELECT f.id_a, f.id_b, round({_form}, 3) AS {_op}_area FROM found f JOIN meas ma ON ma.id = f.id_a JOIN meas mb ON mb.id = f.id_b LEFT JOIN overlap o ON o.id_a = f.id_a AND o.id_b = f.id_b")
    def _(spark, sf_dir, op=_op):
        return overlay.pair_areas(G.grid_join(*sides(carriers.polygons(spark, sf_dir)), keep=True), op)


@query("st_overlay_shapes", f"{OVERLAPS} SELECT f.id_a, f.id_b, round(coalesce(inter, 0), 3) AS area FROM found f LEFT JOIN overlap o ON o.id_a = f.id_a AND o.id_b = f.id_b")
def _(spark, sf_dir):
    """The shapes themselves, measured again as columns."""
    shapes = overlay.pair_shapes(G.grid_join(*sides(carriers.polygons(spark, sf_dir)), keep=True), "intersection")
    return shapes.select("id_a", "id_b", F.round(C.st_parts_area("parts"), 3).alias("area"))


@query("q_similarity_jaccard", f"{OVERLAPS} SELECT f.id_a, f.id_b, round(coalesce(inter, 0) / (ma.area + mb.area - coalesce(inter, 0)), 6) AS jaccard FROM found f JOIN meas ma ON ma.id = f.id_a JOIN meas mb ON mb.id = f.id_b LEFT JOIN overlap o ON o.id_a = f.id_a AND o.id_b = f.id_b")
def _(spark, sf_dir):
    found = G.grid_join(*sides(carriers.polygons(spark, sf_dir)), keep=True)
    areas = found.select("id_a", "id_b", (C.st_area("ring_a") + C.st_area("ring_b")).alias("_both"))
    inter = overlay.pair_areas(found, "intersection", digits=9)
    return inter.join(areas, ["id_a", "id_b"]).select("id_a", "id_b", F.round(F.col("intersection_area") / (F.col("_both") - F.col("intersection_area")), 6).alias("jaccard"))


# boxes: closed forms
def box_pairs(spark, sf_dir):
    """Every pair of boxes that meet, the smaller id first."""
    b = carriers.boxes(spark, sf_dir)
    rings = b.select(F.col("p_partkey").alias("id"), carriers.box_ring(F.col("x0"), F.col("y0"), F.col("x0") + F.col("w"), F.col("y0") + F.col("h")).alias("ring"))
    # a ring here is its own box, so the box test is exact
    return G.candidates(G.boxed(G.bound(rings)), G.boxed(G.bound(rings)), 500, extra=F.col("a.id") < F.col("b.id"))


BOX_PAIRS = f"""{with_(G4)}, q AS (SELECT a.id AS id_a, b.id AS id_b, a.w * a.h AS aa, b.w * b.h AS ab,
least(a.x0 + a.w, b.x0 + b.w) - greatest(a.x0, b.x0) AS ow, least(a.y0 + a.h, b.y0 + b.h) - greatest(a.y0, b.y0) AS oh FROM b a JOIN b ON a.id < b.id)"""


@query("q_combined_boxes", f"{BOX_PAIRS} SELECT id_a, id_b, CAST(aa + ab - ow * oh AS DOUBLE) AS union_area FROM q WHERE ow >= 0 AND oh >= 0")
def _(spark, sf_dir):
    return overlay.pair_areas(box_pairs(spark, sf_dir), "union")


MATRIX_NAMES = ("touches", "within", "contains", "overlaps", "equals", "disjoint", "intersects")
BOX_RELATIONS = f"""{with_(G4)}, q AS (SELECT a.id AS id_a, b.id AS id_b, a.x0 AS ax0, a.y0 AS ay0, a.x0 + a.w AS ax1, a.y0 + a.h AS ay1, b.x0 AS bx0, b.y0 AS by0, b.x0 + b.w AS bx1, b.y0 + b.h AS by1
FROM b a JOIN b ON a.id < b.id),
r AS (SELECT *, ax0 <= bx1 AND bx0 <= ax1 AND ay0 <= by1 AND by0 <= ay1 AS meet, ax0 < bx1 AND bx0 < ax1 AND ay0 < by1 AND by0 < ay1 AS inner_,
bx0 <= ax0 AND ax1 <= bx1 AND by0 <= ay0 AND ay1 <= by1 AS win, ax0 <= bx0 AND bx1 <= ax1 AND ay0 <= by0 AND by1 <= ay1 AS con FROM q)"""


@query("q_pred_boxes", f"{BOX_RELATIONS} SELECT id_a, id_b, NOT inner_ AS touches, win AS within, con AS contains, inner_ AND NOT win AND NOT con AS overlaps, win AND con AS equals, NOT meet AS disjoint, meet AS intersects FROM r WHERE meet")
def _(spark, sf_dir):
    return overlay.pair_predicates(box_pairs(spark, sf_dir), MATRIX_NAMES)


REFBOX = "ax0 <= 45000"
for _name, _cond in (("touches", "meet AND NOT inner_"), ("within", "win"), ("contains", "con"), ("overlaps", "inner_ AND NOT win AND NOT con")):

    @query(f"q_pred_{_name}", f"{BOX_RELATIONS} SELECT id_a, id_b FROM r WHERE {_cond}")
    def _(spark, sf_dir, name=_name):
        return overlay.pair_predicates(box_pairs(spark, sf_dir), (name,)).where(name).select("id_a", "id_b")


#: The nine cells of two boxes that meet, from how their sides lie.
BOX_MATRIX = f"""{BOX_RELATIONS},
s AS (SELECT *, (ax0 IN (bx0, bx1) OR ax1 IN (bx0, bx1)) AND least(ay1, by1) > greatest(ay0, by0) OR (ay0 IN (by0, by1) OR ay1 IN (by0, by1)) AND least(ax1, bx1) > greatest(ax0, bx0) AS side,
  (bx0 < ax0 AND ax1 < bx1 AND by0 < ay0 AND ay1 < by1) OR (ax0 < bx0 AND bx1 < ax1 AND ay0 < by0 AND by1 < ay1) AS apart FROM r WHERE meet)
SELECT id_a, id_b, CASE WHEN inner_ THEN '2' ELSE 'F' END || CASE WHEN inner_ AND NOT win THEN '1' ELSE 'F' END || CASE WHEN win THEN 'F' ELSE '2' END
  || CASE WHEN inner_ AND NOT con THEN '1' ELSE 'F' END || CASE WHEN side THEN '1' WHEN apart THEN 'F' ELSE '0' END || CASE WHEN win THEN 'F' ELSE '1' END
  || CASE WHEN con THEN 'F' ELSE '2' END || CASE WHEN con THEN 'F' ELSE '1' END || '2' AS matrix FROM s"""


@query("q_pred_relate", BOX_MATRIX)
def _(spark, sf_dir):
    """The whole matrix of every pair of boxes that meet."""
    return overlay.pair_predicates(box_pairs(spark, sf_dir), ("relate",)).withColumnRenamed("relate", "matrix")


#: Polygons are no boxes: their matrix by clipped edges. Midpoints of edges between crossings tell which cells are filled.
POLYGON_CELLS = with_(G1, pairs_sql(), overlap_sql())


@query("q_pred_relate_polygons", f"""{POLYGON_CELLS},
cell AS (SELECT id_a, id_b, coalesce(inter, 0) > 0.0001 AS ii, ma.area - coalesce(inter, 0) > 0.0001 AS ie, mb.area - coalesce(inter, 0) > 0.0001 AS ei FROM boxed LEFT JOIN overlap USING (id_a, id_b) JOIN meas ma ON ma.id = id_a JOIN meas mb ON mb.id = id_b)
SELECT id_a, id_b, ii AS interiors, ie AS interior_exterior, ei AS exterior_interior FROM cell""")  # fmt: skip
def _(spark, sf_dir):
    """Three cells of the matrix of polygons whose boxes meet, against areas of their overlap."""
    a, b = sides(carriers.polygons(spark, sf_dir))
    m = overlay.pair_predicates(G.candidates(G.bound(a), G.bound(b)), ("relate",))
    cell = lambda k: F.substring("relate", k, 1) != "F"
    return m.select("id_a", "id_b", cell(1).alias("interiors"), cell(3).alias("interior_exterior"), cell(7).alias("exterior_interior"))


@query("q_pred_intersects", f"{with_(G1, pairs_sql())} SELECT id_a, id_b FROM found")
def _(spark, sf_dir):
    """The exact matrix kernel on the candidates of the grid."""
    a, b = sides(carriers.polygons(spark, sf_dir))
    return overlay.pair_predicates(G.candidates(G.bound(a), G.bound(b)), ("intersects",)).where("intersects").select("id_a", "id_b")


@query("q_pred_disjoint", f"{with_(G1, pairs_sql())} SELECT id_a, id_b FROM boxed EXCEPT SELECT id_a, id_b FROM found")
def _(spark, sf_dir):
    a, b = sides(carriers.polygons(spark, sf_dir))
    return G.candidates(G.bound(a), G.bound(b)).where(C.st_disjoint("ring_a", "ring_b")).select("id_a", "id_b")


POINTS_IN = f"""{with_(G1, carriers.G5_SQL)} SELECT c_custkey, e.id FROM c JOIN m ON px BETWEEN xmin AND xmax AND py BETWEEN ymin AND ymax JOIN e ON e.id = m.id
GROUP BY c_custkey, e.id HAVING sum({toggles('px', 'py', 'e')}) % 2 = 1"""


def points_by_polygons(spark, sf_dir):
    """Points and polygon boxes that meet in a cell; a point lies in one cell, so nothing is found twice."""
    p = carriers.customer_points(spark, sf_dir).withColumn("cx", G.cell_of(F.col("x"), 1000)).withColumn("cy", G.cell_of(F.col("y"), 1000))
    g = G.assign_cells(G.bound(carriers.polygons(spark, sf_dir)))
    inside = F.col("x").between(F.col("mbr.xmin"), F.col("mbr.xmax")) & F.col("y").between(F.col("mbr.ymin"), F.col("mbr.ymax"))
    point = F.struct(F.col("x").cast("double").alias("x"), F.col("y").cast("double").alias("y"))
    return p.join(g, ["cx", "cy"]).where(inside).withColumn("p", point)


@query("q_points_in_polygons", POINTS_IN)
def _(spark, sf_dir):
    return points_by_polygons(spark, sf_dir).where(C.point_in_ring("p", "ring")).select("c_custkey", "id")


_D = "sqrt(pow(px - (x1 + t * (x2 - x1)), 2) + pow(py - (y1 + t * (y2 - y1)), 2))"


@query("q_pred_distance", f"""{with_(G1, carriers.G5_SQL)},
w AS (SELECT c_custkey, e.id, px, py, x1, y1, x2, y2, greatest(0, least(1, ((px - x1) * (x2 - x1) + (py - y1) * (y2 - y1)) / ((x2 - x1) * (x2 - x1) + (y2 - y1) * (y2 - y1)))) AS t FROM c, e),
d AS (SELECT c_custkey, id, round(CASE WHEN sum({toggles('px', 'py', 'w')}) % 2 = 1 THEN 0 ELSE min({_D}) END, 3) AS distance FROM w GROUP BY c_custkey, id)
SELECT c_custkey, id, distance FROM (SELECT *, min(distance) OVER (PARTITION BY c_custkey) AS least FROM d) WHERE distance = least""")  # fmt: skip
def _(spark, sf_dir):
    """Every customer's nearest polygons among all, with their distance; equal distances to a thousandth are all kept.

    What lies within one cell's width of a point meets the nine cells around it, so a distance up to the width is final.
    Points that find none nearer look again in cells twice as wide.
    """
    g = cut(G.bound(carriers.polygons(spark, sf_dir)))
    left = carriers.customer_points(spark, sf_dir).select("c_custkey", F.struct(F.col("x").cast("double").alias("x"), F.col("y").cast("double").alias("y")).alias("p"))
    size, done = G.CELL, None
    far = g.agg(F.max(F.greatest(*[F.abs(f"mbr.{n}") for n in ("xmin", "ymin", "xmax", "ymax")]))).first()[0] or 0
    while True:
        last = size > 4 * max(far, 179000)  # the nine cells hold everything
        near = left.withColumn("cx", F.explode(_around("p.x", size))).withColumn("cy", F.explode(_around("p.y", size)))
        pairs = near.join(G.assign_cells(g, size), ["cx", "cy"])
        dx = F.greatest(F.col("mbr.xmin") - F.col("p.x"), F.col("p.x") - F.col("mbr.xmax"), F.lit(0.0))
        dy = F.greatest(F.col("mbr.ymin") - F.col("p.y"), F.col("p.y") - F.col("mbr.ymax"), F.lit(0.0))
        pairs = pairs.where((dx <= size) & (dy <= size)).select("c_custkey", "id", F.round(C.st_distance_point("p", "ring"), 3).alias("distance"))
        least = pairs.groupBy("c_custkey").agg(F.min("distance").alias("least")).where(F.lit(last) | (F.col("least") < size))
        found = cut(pairs.join(least, "c_custkey").where("distance = least").select("c_custkey", "id", "distance").distinct())
        done = found if done is None else done.unionByName(found)
        left = cut(left.join(found.select("c_custkey").distinct(), "c_custkey", "left_anti"))
        if last or left.isEmpty():
            return done
        size *= 2


def _around(v: str, size: int):
    c = G.cell_of(F.col(v), size)
    return F.sequence(c - 1, c + 1)


@query("q_pred_crosses", f"""{with_(G1, carriers.G2_SQL)},
s AS (SELECT user_id, j, x * 400 - 143600 AS x1, y * 100 - 80000 AS y1, lead(x) OVER o * 400 - 143600 AS x2, lead(y) OVER o * 100 - 80000 AS y2 FROM w WINDOW o AS (PARTITION BY user_id ORDER BY j)),
l AS (SELECT * FROM s WHERE x2 IS NOT NULL AND (x1 <> x2 OR y1 <> y2)),
k AS (SELECT user_id, count(*) AS edges FROM l GROUP BY user_id),
box AS (SELECT l.user_id, l.j, l.x1, l.y1, l.x2, l.y2, m.id FROM l JOIN m ON least(l.x1, l.x2) <= m.xmax AND m.xmin <= greatest(l.x1, l.x2) AND least(l.y1, l.y2) <= m.ymax AND m.ymin <= greatest(l.y1, l.y2)
  AND least((l.x2 - l.x1) * (m.ymin - l.y1) - (l.y2 - l.y1) * (m.xmin - l.x1), (l.x2 - l.x1) * (m.ymax - l.y1) - (l.y2 - l.y1) * (m.xmin - l.x1), (l.x2 - l.x1) * (m.ymin - l.y1) - (l.y2 - l.y1) * (m.xmax - l.x1), (l.x2 - l.x1) * (m.ymax - l.y1) - (l.y2 - l.y1) * (m.xmax - l.x1)) <= 0
  AND greatest((l.x2 - l.x1) * (m.ymin - l.y1) - (l.y2 - l.y1) * (m.xmin - l.x1), (l.x2 - l.x1) * (m.ymax - l.y1) - (l.y2 - l.y1) * (m.xmin - l.x1), (l.x2 - l.x1) * (m.ymin - l.y1) - (l.y2 - l.y1) * (m.xmax - l.x1), (l.x2 - l.x1) * (m.ymax - l.y1) - (l.y2 - l.y1) * (m.xmax - l.x1)) >= 0),
stops AS (SELECT DISTINCT user_id, id, j, t FROM (
  SELECT user_id, id, j, unnest([0.0, 1.0])::DOUBLE AS t FROM box
  UNION ALL SELECT box.user_id, box.id, box.j, ((e.x1 - box.x1) * (e.y2 - e.y1) - (e.y1 - box.y1) * (e.x2 - e.x1)) / ((box.x2 - box.x1) * (e.y2 - e.y1) - (box.y2 - box.y1) * (e.x2 - e.x1)) FROM box JOIN e ON e.id = box.id WHERE {meets('box', 'e')} AND (box.x2 - box.x1) * (e.y2 - e.y1) <> (box.y2 - box.y1) * (e.x2 - e.x1)
  UNION ALL SELECT box.user_id, box.id, box.j, ((e.x1 - box.x1) * (box.x2 - box.x1) + (e.y1 - box.y1) * (box.y2 - box.y1)) / ((box.x2 - box.x1) * (box.x2 - box.x1) + (box.y2 - box.y1) * (box.y2 - box.y1)) FROM box JOIN e ON e.id = box.id WHERE {turn(('box.x1', 'box.y1'), ('box.x2', 'box.y2'), ('e.x1', 'e.y1'))} = 0) WHERE t BETWEEN 0 AND 1),
run AS (SELECT *, lead(t) OVER (PARTITION BY user_id, id, j ORDER BY t) AS u FROM stops),
mid AS (SELECT run.user_id, run.id, run.j, t, l.x1 + (t + u) / 2 * (l.x2 - l.x1) AS px, l.y1 + (t + u) / 2 * (l.y2 - l.y1) AS py FROM run JOIN l ON l.user_id = run.user_id AND l.j = run.j WHERE u - t > 1e-12),
seat AS (SELECT mid.user_id, mid.id, mid.j, mid.t, sum({toggles('px', 'py', 'e')}) % 2 = 1 AS inside FROM mid JOIN e ON e.id = mid.id GROUP BY ALL)
SELECT user_id, id FROM seat JOIN k USING (user_id) GROUP BY user_id, id HAVING bool_or(inside) AND (bool_or(NOT inside) OR count(DISTINCT j) < any_value(edges))""")  # fmt: skip
def _(spark, sf_dir):
    """Every path and polygon where the path crosses the polygon."""
    from pyspark.sql import Window

    w = carriers.linestrings(spark, sf_dir)
    o = Window.partitionBy("user_id").orderBy("j")
    px, py = F.col("x") * 400 - 143600, F.col("y") * 100 - 80000
    s = w.select(F.col("user_id").cast("bigint").alias("user_id"), "j", px.alias("x1"), py.alias("y1"), F.lead(px).over(o).alias("x2"), F.lead(py).over(o).alias("y2")).where("x2 is not null")
    return overlay.path_crossings(s, carriers.polygons(spark, sf_dir))
