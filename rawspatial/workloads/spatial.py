"""Containment, aggregation, filter placement, formats, skew and parser modes."""

from __future__ import annotations

import math
import re

from pyspark.sql import functions as F

from .. import carriers, metrics, synth
from ..baselines import systems
from ..formats import geofused, geojson, osmxml, wkt
from ..functions import columns as C
from ..operators import gridjoin as G
from ..operators import overlay, select
from ..plans import tree
from ..registry import query
from ..sources.folders import folder, once
from .common import G1, hits_sql, overlap_sql, pairs_sql, read, sides, source, with_

RING = carriers.REF_RING
HITS = with_(G1, hits_sql(RING))
BOX = "xmin >= -45000 AND ymin >= -30000 AND xmax <= 45000 AND ymax <= 30000"
TOTAL = "count(*) AS n, round(sum(area), 3) AS total_area, round(sum(perimeter), 3) AS total_perimeter"

for _mode in ("resync", "speculate", "serial", "auto"):
    _name = "q_containment" if _mode == "resync" else f"q_containment_{_mode}"

    @query(_name, f"{HITS} SELECT id FROM hits")
    def _(spark, sf_dir, mode=_mode):
        return tree.containment_plan(lambda: read(spark, sf_dir, "geojson", mode), lambda d: select.containment(d, RING), lambda d: d.select("id")).build()


@query("q_containment_within", f"{with_(G1)} SELECT id FROM m WHERE {BOX}")
def _(spark, sf_dir):
    return select.containment(read(spark, sf_dir, "geojson"), RING, "within").select("id")


#: A reference with a narrow gap from above: shapes that stand across it have no vertex in it.
NOTCHED = ((-45000, -30000), (45000, -30000), (45000, 30000), (50, 30000), (50, -10000), (-50, -10000), (-50, 30000), (-45000, 30000))


@query("q_containment_within_notched", f"""{with_(G1)},
t AS (SELECT id, x1, y1, x2, y2, x2 - x1 AS dx, y2 - y1 AS dy FROM e),
g AS (SELECT id, greatest(0, CASE WHEN dx = 0 THEN CASE WHEN abs(x1) < 50 THEN 0 ELSE 2 END ELSE least((-50 - x1) / dx, (50 - x1) / dx) END, CASE WHEN dy > 0 THEN (-10000 - y1) / dy WHEN dy = 0 AND y1 <= -10000 THEN 2 ELSE 0 END) AS lo,
  least(1, CASE WHEN dx = 0 THEN 1 ELSE greatest((-50 - x1) / dx, (50 - x1) / dx) END, CASE WHEN dy < 0 THEN (-10000 - y1) / dy ELSE 1 END) AS hi FROM t)
SELECT id FROM m WHERE {BOX} AND id NOT IN (SELECT id FROM g WHERE lo < hi)""")  # fmt: skip
def _(spark, sf_dir):
    """A reference that is not convex."""
    return select.containment(read(spark, sf_dir, "geojson"), NOTCHED, "within").select("id")


@query("q_containment_props", f"{HITS} SELECT hits.id FROM hits JOIN m ON m.id = hits.id WHERE status = 'F'")
def _(spark, sf_dir):
    """The metadata filter runs on the raw properties, before geometry is built."""
    only = F.get_json_object("properties", "$.status") == "F"
    return select.containment(geojson.read(spark, source(spark, sf_dir, "geojson"), props=only), RING).select("id")


REFS = [(1, (-45000, -30000, 0, 0)), (2, (0, 0, 45000, 30000)), (3, (-10000, -10000, 10000, 10000))]


def _box_hits(k: int, b) -> str:
    x0, y0, x1, y1 = b
    return numbered(hits_sql(((x0, y0), (x1, y0), (x1, y1), (x0, y1))), k)


def numbered(text: str, k: int) -> str:
    """The pieces ref and hits under numbered names."""
    return re.sub(r"\bhits\b", f"hits{k}", re.sub(r"\bref\b", f"ref{k}", text))


@query("q_containment_set", with_(G1, *[_box_hits(k, b) for k, b in REFS]) + " " + " UNION ALL ".join(f"SELECT CAST({k} AS BIGINT) AS ref_id, id FROM hits{k}" for k, _ in REFS))
def _(spark, sf_dir):
    refs = spark.createDataFrame([(k, *map(float, b)) for k, b in REFS], "ref_id bigint, x0 double, y0 double, x1 double, y1 double")
    ring = carriers.box_ring(F.col("x0"), F.col("y0"), F.col("x1"), F.col("y1"))
    return select.containment_set(carriers.polygons(spark, sf_dir), refs.select("ref_id", ring.alias("ref_ring"))).select("ref_id", "id")


@query("q_agg_rows", f"{HITS} SELECT id, area, perimeter FROM meas WHERE id IN (SELECT id FROM hits)")
def _(spark, sf_dir):
    return select.agg_rows(select.containment(read(spark, sf_dir, "geojson"), RING))


@query("q_agg_total", f"{HITS} SELECT {TOTAL} FROM meas WHERE id IN (SELECT id FROM hits)")
def _(spark, sf_dir):
    return tree.containment_plan(lambda: read(spark, sf_dir, "geojson"), lambda d: select.containment(d, RING), select.agg_total).build()


@query("q_agg_total_speculate", f"{HITS} SELECT {TOTAL} FROM meas WHERE id IN (SELECT id FROM hits)")
def _(spark, sf_dir):
    return select.agg_total(select.containment(read(spark, sf_dir, "geojson", "speculate"), RING))


@query("q_agg_group", f"""{HITS}
SELECT r_name, count(*) AS n, round(sum(area), 3) AS total_area, round(avg(area), 3) AS avg_area, min(area) AS min_area, max(area) AS max_area, round(sum(perimeter), 3) AS total_perimeter
FROM meas JOIN m USING (id) JOIN customer ON c_custkey = custkey JOIN nation ON n_nationkey = c_nationkey JOIN region ON r_regionkey = n_regionkey
WHERE id IN (SELECT id FROM hits) GROUP BY r_name""")  # fmt: skip
def _(spark, sf_dir):
    t = lambda n: carriers.table(spark, sf_dir, n)
    hit = select.containment(carriers.polygons(spark, sf_dir), RING).select("custkey", *select.measures())
    joined = hit.join(t("customer").select("c_custkey", "c_nationkey"), F.col("custkey") == F.col("c_custkey")).join(t("nation"), F.col("c_nationkey") == F.col("n_nationkey")).join(t("region"), F.col("n_regionkey") == F.col("r_regionkey"))
    return joined.groupBy("r_name").agg(
        F.count("*").alias("n"), F.round(F.sum("area"), 3).alias("total_area"), F.round(F.avg("area"), 3).alias("avg_area"), F.min("area").alias("min_area"),
        F.max("area").alias("max_area"), F.round(F.sum("perimeter"), 3).alias("total_perimeter"),
    )


@query("q_agg_minmaxavg", f"{with_(G1)} SELECT count(*) AS n, min(area) AS min_area, max(area) AS max_area, round(avg(area), 3) AS avg_area, sum(n) AS vertices FROM meas JOIN m USING (id)".replace("sum(n)", "CAST(sum(m.n) AS BIGINT)"))
def _(spark, sf_dir):
    g = carriers.polygons(spark, sf_dir).select(C.st_area("ring").alias("area"), F.size("ring").alias("k"))
    return g.agg(F.count("*").alias("n"), F.min("area").alias("min_area"), F.max("area").alias("max_area"), F.round(F.avg("area"), 3).alias("avg_area"), F.sum("k").alias("vertices"))


# filter placement: boxes that select about s percent
def _growing(s: int):
    x, y = math.floor(179700 * math.sqrt(s / 100)), math.floor(80700 * math.sqrt(s / 100))
    return ((-x, -y), (x, -y), (x, y), (-x, y))


HOW = {"buffered": select.filter_buffered, "streaming": select.filter_streaming, "auto": select.filter_auto}
for _s in (1, 5, 25, 50, 100):
    for _how in HOW:

        @query(f"q_filter_{_how}_{_s}", f"{with_(G1, hits_sql(_growing(_s)))} SELECT id, perimeter FROM meas WHERE id IN (SELECT id FROM hits)")
        def _(spark, sf_dir, how=_how, s=_s):
            return HOW[how](carriers.polygons(spark, sf_dir), _growing(s))


def _sphere_sql(method: str) -> str:
    rad = repr(math.pi / 180)
    p = {k: f"({v} / 1000.0)" for k, v in (("x1", "x1"), ("y1", "y1"), ("x2", "x2"), ("y2", "y2"))}
    if method == "spherical":
        u, w = f"sin(({p['y2']} - {p['y1']}) * {rad} / 2)", f"sin(({p['x2']} - {p['x1']}) * {rad} / 2)"
        return f"2 * {C.EARTH_RADIUS} * asin(least(1.0, sqrt({u} * {u} + cos({p['y1']} * {rad}) * cos({p['y2']} * {rad}) * {w} * {w})))"
    f, g, h = f"(({p['y1']} + {p['y2']}) * {rad} / 2)", f"(({p['y1']} - {p['y2']}) * {rad} / 2)", f"(({p['x1']} - {p['x2']}) * {rad} / 2)"
    s = f"(pow(sin({g}) * cos({h}), 2) + pow(cos({f}) * sin({h}), 2))"
    c = f"(pow(cos({g}) * cos({h}), 2) + pow(sin({f}) * sin({h}), 2))"
    w = f"atan(sqrt({s} / {c}))"
    r = f"(sqrt({s} * {c}) / {w})"
    first = f"((3 * {r} - 1) / (2 * {c}) * pow(sin({f}) * cos({g}), 2))"
    second = f"((3 * {r} + 1) / (2 * {s}) * pow(cos({f}) * sin({g}), 2))"
    return f"2 * {w} * {C.ELLIPSOID_RADIUS} * (1 + {C.FLATTENING!r} * ({first} - {second}))"


for _s in (1, 25, 100):
    for _how in ("buffered", "streaming"):

        @query(f"q_filter_raw_{_how}_{_s}", f"{with_(G1, hits_sql(_growing(_s)))} SELECT id, perimeter FROM meas WHERE id IN (SELECT id FROM hits)")
        def _(spark, sf_dir, how=_how, s=_s):
            """The same straight from raw text."""
            return HOW[how](read(spark, sf_dir, "geojson"), _growing(s))


for _method in ("spherical", "andoyer"):
    for _how in ("buffered", "streaming"):

        @query(f"q_filter_{_how}_25_{_method}", f"{with_(G1, hits_sql(_growing(25)))} SELECT id, round(sum({_sphere_sql(_method)}), 3) AS perimeter FROM e WHERE id IN (SELECT id FROM hits) GROUP BY id")
        def _(spark, sf_dir, how=_how, method=_method):
            return HOW[how](carriers.polygons(spark, sf_dir), _growing(25), method, 1000.0)


@query("q_filter_selectivity", with_(G1, *[numbered(hits_sql(_growing(s)), s) for s in (1, 5, 25, 50, 100)]) + " " + " UNION ALL ".join(f"SELECT {s} AS percent, count(*) AS selected FROM hits{s}" for s in (1, 5, 25, 50, 100)))
def _(spark, sf_dir):
    g = carriers.polygons(spark, sf_dir)
    out = None
    for s in (1, 5, 25, 50, 100):
        one = select.containment(g, _growing(s)).agg(F.count("*").alias("selected")).select(F.lit(s).alias("percent"), "selected")
        out = one if out is None else out.unionByName(one)
    return out


# formats
JOIN_ALL = f"{with_(G1, pairs_sql())} SELECT id_a, id_b FROM found"
T1, T2 = 1400, 1600
COMBINED = f"""{with_(G1, pairs_sql(f'a.id IN (SELECT id FROM meas WHERE perimeter > {T1})', f'b.id IN (SELECT id FROM meas WHERE perimeter > {T2})'), overlap_sql())}
SELECT f.id_a, f.id_b, round(ma.area + mb.area - coalesce(inter, 0), 3) AS union_area FROM found f JOIN meas ma ON ma.id = f.id_a JOIN meas mb ON mb.id = f.id_b LEFT JOIN overlap o ON o.id_a = f.id_a AND o.id_b = f.id_b"""


def combined(shapes):
    a, b = sides(shapes)
    long = lambda side, t: side.where(F.round(C.st_perimeter("ring"), 6) > t)
    return overlay.pair_areas(G.grid_join(long(a, T1), long(b, T2), keep=True), "union")


for _form in ("geojson", "wkt", "wkb", "osmxml"):

    @query(f"q_format_{_form}_containment", f"{HITS} SELECT id FROM hits")
    def _(spark, sf_dir, form=_form):
        return select.containment(read(spark, sf_dir, form), RING).select("id")

    @query(f"q_format_{_form}_aggregation", f"{HITS} SELECT {TOTAL} FROM meas WHERE id IN (SELECT id FROM hits)")
    def _(spark, sf_dir, form=_form):
        return select.agg_total(select.containment(read(spark, sf_dir, form), RING))

    @query(f"q_format_{_form}_join", JOIN_ALL)
    def _(spark, sf_dir, form=_form):
        return G.grid_join(*sides(read(spark, sf_dir, form)))

    @query(f"q_format_{_form}_combined", COMBINED)
    def _(spark, sf_dir, form=_form):
        return combined(read(spark, sf_dir, form))


MODES = f"{with_(G1)} SELECT mode, count(*) AS n, CAST(sum(id) AS BIGINT) AS ids, round(sum(area), 3) AS total_area FROM meas, (VALUES ('resync'), ('speculate'), ('serial'), ('speculate_64k')) AS t(mode) GROUP BY mode"
for _style in ("spaced", "compact", "mixed", "lines"):

    @query("q_modes_equal" if _style == "spaced" else f"q_modes_{_style}", MODES)
    def _(spark, sf_dir, style=_style):
        """All readers over one rendering: spaced, without white space, by turns, or features without a collection."""
        path, out = source(spark, sf_dir, "geojson" if style == "spaced" else f"geojson-{style}"), None
        for mode, size in (("resync", 1 << 18), ("speculate", 1 << 20), ("serial", 1 << 26), ("speculate_64k", 1 << 16)):
            rows = geojson.read(spark, path, mode.split("_")[0], size)
            one = rows.select("id", C.st_area("ring").alias("area")).agg(F.count("*").alias("n"), F.sum("id").alias("ids"), F.round(F.sum("area"), 3).alias("total_area")).select(F.lit(mode).alias("mode"), "n", "ids", "total_area")
            out = one if out is None else out.unionByName(one)
        return out


@query("q_resync_repairs", f"{with_(G1)} SELECT count(*) AS kept, count_if(id % 15 = 0) > 0 AS wrong_guesses FROM m")
def _(spark, sf_dir):
    """Inner objects before the marker are guessed wrong and dropped in the merge: features must come out whole."""
    r = geojson.repairs(spark, source(spark, sf_dir, "geojson"), 1 << 18)
    return r.select("kept", (F.col("markers") > F.col("kept")).alias("wrong_guesses"))


@query("q_reparse_roundtrip", f"{with_(G1)} SELECT id, CAST(n AS BIGINT) AS n, CAST(sum(x) AS DOUBLE) AS sx, CAST(sum(y) AS DOUBLE) AS sy FROM v GROUP BY id, n")
def _(spark, sf_dir):
    """Shapes read again from the source text by their offsets."""
    path = source(spark, sf_dir, "geojson")
    refs = geojson.read(spark, path).select("path", "off", "len").repartitionByRange("path", "off").sortWithinPartitions("path", "off")
    g = geojson.parse(geojson.reparse(refs, path))
    total = lambda c: F.aggregate(F.transform("ring", lambda p: p[c]), F.lit(0.0), lambda s, v: s + v)
    return g.select("id", F.size("ring").cast("bigint").alias("n"), total("x").alias("sx"), total("y").alias("sy"))


@query("q_osm_relations", f"{with_(G1)} SELECT custkey AS rel, count(DISTINCT id) AS n_parts, CAST(sum(x) AS DOUBLE) AS sx FROM v GROUP BY custkey")
def _(spark, sf_dir):
    rel = osmxml.read_relations(spark, source(spark, sf_dir, "osmxml"))
    xs = F.transform(F.flatten(F.flatten("parts")), lambda p: p["x"])
    return rel.select("rel", F.size("parts").cast("bigint").alias("n_parts"), F.aggregate(xs, F.lit(0.0), lambda s, v: s + v).alias("sx"))


@query("osm_nodes_ways", f"{with_(G1)} SELECT id, CAST(n AS BIGINT) AS n, xmin, ymax FROM m")
def _(spark, sf_dir):
    w = osmxml.read(spark, source(spark, sf_dir, "osmxml"), folder(spark, sf_dir, "kept-nodes"))
    m = C.st_envelope("ring")
    return w.select("id", F.size("ring").cast("bigint").alias("n"), m["xmin"].alias("xmin"), m["ymax"].alias("ymax"))


@query("q_replicated_10x", f"{HITS} SELECT CAST(k AS BIGINT) AS copy, count(*) AS n, round(sum(area), 3) AS total_area FROM meas, (SELECT unnest(range(10)) AS k) WHERE id IN (SELECT id FROM hits) GROUP BY k")
def _(spark, sf_dir):
    copies = carriers.polygons(spark, sf_dir).withColumn("copy", F.explode(F.sequence(F.lit(0), F.lit(9)))).withColumn("id", F.col("id") * 10 + F.col("copy"))
    hit = select.containment(copies, RING).select(F.col("copy").cast("bigint").alias("copy"), C.st_area("ring").alias("area"))
    return hit.groupBy("copy").agg(F.count("*").alias("n"), F.round(F.sum("area"), 3).alias("total_area"))


SKEW_BYTES = 400_000
#: Objects, vertices and the area of regular polygons, in hundred thousands, since vertices are rounded.
SKEW_SQL = "SELECT count(*) AS n_objects, CAST(sum(k) AS BIGINT) AS n_vertices, max(k) AS max_vertices, round(sum(k * 20000.0 * sin({tau} / k)) / 1e5) AS area FROM ({rows})"


def _skew_sql(n: int, sigma: float) -> str:
    return SKEW_SQL.format(tau=repr(2 * math.pi), rows=synth.vertices_sql(n, sigma, SKEW_BYTES))


def _skew(spark, n, sigma, size, mode):
    """Objects, vertices and area of synthetic shapes from raw text in a mode."""
    return _skew_sums(spark, once(spark, lambda p: geojson.write(synth.synth(spark, n, sigma, size), p, 1), "synth", f"{n}-{sigma}-{size}"), mode)


def _skew_sums(spark, path, mode):
    """The fused fragments count a ring's closing point too."""
    if mode == "fused":
        rows = geofused.measures(spark, path, block_bytes=1 << 17).select((F.col("n") - 1).alias("k"), "area")
    else:
        rows = geojson.read(spark, path, mode, 1 << 17).select(F.size("ring").cast("bigint").alias("k"), C.st_area("ring").alias("area"))
    return rows.agg(F.count("*").alias("n_objects"), F.sum("k").alias("n_vertices"), F.max("k").alias("max_vertices"), F.round(F.sum("area") / 1e5).alias("area"))


#: The sweep over the table: its customers dealt to n objects, so that the size is the table's and an object's is that over n.
DEALT = {(20, "auto"), (200, "auto"), (200, "resync"), (2000, "auto"), (2000, "resync"), (2000, "speculate")}
for _n in (20, 200, 2000):
    for _mode in ("auto", "resync", "speculate", "fused"):
        _name = f"q_skew_objects_{_n}" + ("" if _mode == "auto" else f"_{_mode}")
        if (_n, _mode) in DEALT:

            @query(_name, f"{with_(carriers.dealt_sql(_n))} SELECT count(*) AS n_objects, CAST(sum(k) AS BIGINT) AS n_vertices, max(k) AS max_vertices, round(sum(area) / 1e5) AS area FROM dealt")
            def _(spark, sf_dir, n=_n, mode=_mode):
                path = once(spark, lambda p: geojson.write(carriers.dealt(spark, sf_dir, n), p, 1), sf_dir, f"dealt-{n}-{mode}")
                return _skew_sums(spark, path, mode)

            continue

        @query(_name, _skew_sql(_n, 0.0))
        def _(spark, sf_dir, n=_n, mode=_mode):
            return _skew(spark, n, 0.0, SKEW_BYTES, mode)


for _sigma in (0, 1, 2, 3, 4, 5, 6):
    for _mode in ("auto", "resync", "speculate", "fused") if _sigma % 3 == 0 else ("auto",):

        @query(f"q_skew_sigma_{_sigma}" + ("" if _mode == "auto" else f"_{_mode}"), _skew_sql(500, float(_sigma)))
        def _(spark, sf_dir, sigma=_sigma, mode=_mode):
            return _skew(spark, 500, float(sigma), SKEW_BYTES, mode)


@query("q_distance_error", f"{with_(G1)}, d AS (SELECT CAST(floor(abs(y1) / 1000.0 / 10) * 10 AS BIGINT) AS band, {_sphere_sql('spherical')} AS s, {_sphere_sql('andoyer')} AS a FROM e) SELECT band, count(*) AS n, round(avg((s - a) / a), 6) AS gap FROM d WHERE a > 0 GROUP BY band")
def _(spark, sf_dir):
    return metrics.distance_error(select.edge_rows(carriers.polygons(spark, sf_dir)))


# baselines with the same answers
@query("baseline_packed_tree", f"{HITS} SELECT id FROM hits")
def _(spark, sf_dir):
    return systems.packed_tree_scan(systems.packed_tree(carriers.polygons(spark, sf_dir)), RING).select("id")


@query("baseline_packed_tree_sharded", f"{HITS} SELECT id FROM hits")
def _(spark, sf_dir):
    return systems.packed_tree_scan(systems.packed_tree(carriers.polygons(spark, sf_dir), shards=64), RING).select("id")


@query("baseline_packed_tree_boxes", f"{with_(G1)} SELECT id FROM m WHERE xmin <= 45000 AND xmax >= -45000 AND ymin <= 30000 AND ymax >= -30000")
def _(spark, sf_dir):
    return systems.packed_tree_scan(systems.packed_tree(carriers.polygons(spark, sf_dir)), RING, refine=False).select("id")


@query("baseline_box_columns", f"{HITS} SELECT id FROM hits")
def _(spark, sf_dir):
    return systems.mbr_column_scan(systems.mbr_columns(carriers.polygons(spark, sf_dir)), RING).select("id")


@query("baseline_box_columns_only", f"{with_(G1)} SELECT id FROM m WHERE xmin <= 45000 AND xmax >= -45000 AND ymin <= 30000 AND ymax >= -30000")
def _(spark, sf_dir):
    return systems.mbr_column_scan(systems.mbr_columns(carriers.polygons(spark, sf_dir)), RING, refine=False)


@query("baseline_clustered", f"{HITS} SELECT id FROM hits")
def _(spark, sf_dir):
    path = folder(spark, sf_dir, "clustered")
    return systems.mbr_column_scan(systems.clustered_table(carriers.polygons(spark, sf_dir), path), RING).select("id")


@query("baseline_doc_filter", f"{HITS} SELECT id FROM hits")
def _(spark, sf_dir):
    docs = carriers.polygons(spark, sf_dir).select(geojson.feature().alias("data"))
    return systems.doc_filter(docs, RING).select("id")


@query("baseline_stagewise", f"{HITS} SELECT {TOTAL} FROM meas WHERE id IN (SELECT id FROM hits)")
def _(spark, sf_dir):
    return systems.run_stagewise(spark, geojson.objects_resync(spark, source(spark, sf_dir, "geojson")), geojson.parse, RING)


@query("baseline_line_split", f"{HITS} SELECT id FROM hits")
def _(spark, sf_dir):
    return select.containment(systems.line_split(spark, source(spark, sf_dir, "wkt")), RING).select("id")


@query("quadtree_leaves", f"""{with_(G1)},
k AS (SELECT l, CAST(floor(((xmin + xmax) / 2 + 180000) / (360000 / pow(2, l))) AS BIGINT) AS qx, CAST(floor(((ymin + ymax) / 2 + 90000) / (360000 / pow(2, l))) AS BIGINT) AS qy FROM m, (SELECT unnest(range(9)) AS l)),
n AS (SELECT l, qx, qy, count(*) AS n FROM k GROUP BY ALL)
SELECT CAST(c.l AS INT) AS level, c.qx, c.qy, c.n FROM n c LEFT JOIN n p ON p.l = c.l - 1 AND p.qx = c.qx // 2 AND p.qy = c.qy // 2 WHERE (c.n <= 64 OR c.l = 8) AND (c.l = 0 OR p.n > 64)""")  # fmt: skip
def _(spark, sf_dir):
    return systems.quadtree_cells(carriers.polygons(spark, sf_dir), 64).select("level", "qx", "qy", "n")


@query("wkt_collections", "SELECT 1::BIGINT AS id, * FROM (VALUES (0, 'POINT', 1), (1, 'LINESTRING', 1), (2, 'POLYGON', 1), (3, 'MULTIPOLYGON', 2)) AS t(path, kind, n_parts) UNION ALL SELECT 2, 0, 'POLYGON', 0 UNION ALL SELECT 3, 0, NULL, NULL")
def _(spark, sf_dir):
    """Nested collections, empty geometry and malformed text."""
    rows = [
        (1, "geometrycollection(Point(1 2), GEOMETRYCOLLECTION (LINESTRING (0 0, 1 1), POLYGON ((0 0, 4 0, 4 4, 0 0), (1 .5, 2 .5, 2 1, 1 .5))), MULTIPOLYGON (((0 0, 1 0, 1 1, 0 0)), ((5 5, 6 5, 6 6, 5 5))))"),
        (2, "POLYGON EMPTY"), (3, "POLYGON ((0 0, 1"),
    ]
    frame = spark.createDataFrame(rows, "id bigint, wkt string")
    return wkt.parsed(frame, "id", "wkt", errors="quarantine").select("id", "path", "kind", F.size("parts").alias("n_parts"))
