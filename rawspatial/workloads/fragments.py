"""Fragment forms: whole pipelines fused over raw text, and the operators whose partial states merge, at point and edge grain."""

from __future__ import annotations

from pyspark.sql import functions as F

from .. import carriers
from ..carriers import G2_SQL
from ..formats import geofused
from ..operators import fragments as R
from ..operators import select
from ..registry import query
from .common import G1, hits_sql, meets, source, with_
from .shapes import HULLS
from .spatial import TOTAL

RING = carriers.REF_RING
HITS = with_(G1, hits_sql(RING))
TOTALS = f"{HITS} SELECT {TOTAL} FROM meas WHERE id IN (SELECT id FROM hits)"
#: Bytes of a small block, of some tens of features.
SMALL = 1 << 14


def measures(spark, sf_dir, size=None, form="geojson"):
    return geofused.measures(spark, source(spark, sf_dir, form), RING, size)


@query("q_containment_fused", f"{HITS} SELECT id FROM hits")
def _(spark, sf_dir):
    """Lexer, parser, edges and predicate in one fragment a block; the text is read once."""
    return measures(spark, sf_dir).where("intersects").select("id")


for _name, _size, _form in (("q_agg_total_fused", None, "geojson"), ("q_agg_total_fused_16k", SMALL, "geojson"), ("q_agg_total_fused_compact", SMALL, "geojson-compact"), ("q_agg_total_fused_lines", SMALL, "geojson-lines")):

    @query(_name, TOTALS)
    def _(spark, sf_dir, size=_size, form=_form):
        hit = measures(spark, sf_dir, size, form).where("intersects").select("area", F.round("perimeter", 6).alias("perimeter"))
        return hit.agg(F.count("*").alias("n"), F.round(F.sum("area"), 3).alias("total_area"), F.round(F.sum("perimeter"), 3).alias("total_perimeter"))


FORMS = {
    "fm_flush_mbr": ("id, xmin, ymin, xmax, ymax FROM m", "id, xmin, ymin, xmax, ymax"), "fm_flush_perimeter": ("id, perimeter FROM meas", "id, round(perimeter, 6) AS perimeter"),
    "st_area_fm": ("id, area FROM meas", "id, area"), "st_npoints_fm": ("id, CAST(n + 1 AS BIGINT) AS n FROM m", "id, n"), "st_isempty_fm": ("id, false AS empty FROM m", "id, n = 0 AS empty"),
    "st_intersects_fm": ("m.id, hits.id IS NOT NULL AS intersects FROM m LEFT JOIN hits USING (id)", "id, intersects"), "st_disjoint_fm": ("m.id, hits.id IS NULL AS disjoint FROM m LEFT JOIN hits USING (id)", "id, not intersects AS disjoint"),
}
for _name, (_sql, _columns) in FORMS.items():

    @query(_name, f"{HITS} SELECT {_sql}")
    def _(spark, sf_dir, columns=_columns):
        """A flushing fold over raw points: the end of a feature is the symbol that flushes."""
        return measures(spark, sf_dir, SMALL).selectExpr(*columns.split(", ") if "round" not in columns else ("id", columns[4:]))


# edges on their own, as rows: flags that fold by max and xor
X0, Y0, X1, Y1 = -45000, -30000, 45000, 30000
RELATED = f"""{with_(G1)},
t AS (SELECT id, x1, y1, x2, y2, x2 - x1 AS dx, y2 - y1 AS dy FROM e),
g AS (SELECT id, x1, y1, x2, y2, greatest(0, CASE WHEN dx = 0 THEN CASE WHEN x1 > {X0} AND x1 < {X1} THEN 0 ELSE 2 END ELSE least(({X0} - x1) / dx, ({X1} - x1) / dx) END, CASE WHEN dy = 0 THEN CASE WHEN y1 > {Y0} AND y1 < {Y1} THEN 0 ELSE 2 END ELSE least(({Y0} - y1) / dy, ({Y1} - y1) / dy) END) AS lo,
  least(1, CASE WHEN dx = 0 THEN 1 ELSE greatest(({X0} - x1) / dx, ({X1} - x1) / dx) END, CASE WHEN dy = 0 THEN 1 ELSE greatest(({Y0} - y1) / dy, ({Y1} - y1) / dy) END) AS hi,
  (dx = 0 AND x1 IN ({X0}, {X1}) AND greatest(least(y1, y2), {Y0}) < least(greatest(y1, y2), {Y1})) OR (dy = 0 AND y1 IN ({Y0}, {Y1}) AND greatest(least(x1, x2), {X0}) < least(greatest(x1, x2), {X1})) AS along FROM t),
f AS (SELECT id, bool_or(lo < hi) AS inner_, bool_or(x1 < {X0} OR x1 > {X1} OR y1 < {Y0} OR y1 > {Y1}) AS outer_, bool_or(along) AS along FROM g GROUP BY id),
b AS (SELECT DISTINCT h.id FROM hits h JOIN e ON e.id = h.id JOIN ref ON {{meet}}),
r AS (SELECT f.*, f.id IN (SELECT id FROM b) AS contact FROM f JOIN hits USING (id))"""


RELATED = RELATED.replace(with_(G1), with_(G1, hits_sql(RING)), 1).replace("{meet}", meets("e", "ref"))


@query("st_relate_fm", f"""{RELATED}
SELECT id, CASE WHEN inner_ OR NOT outer_ THEN '2' ELSE 'F' END || CASE WHEN inner_ AND outer_ THEN '1' ELSE 'F' END || CASE WHEN outer_ THEN '2' ELSE 'F' END
  || CASE WHEN inner_ THEN '1' ELSE 'F' END || CASE WHEN along THEN '1' WHEN contact THEN '0' ELSE 'F' END || CASE WHEN outer_ THEN '1' ELSE 'F' END || '212' AS matrix FROM r""")
def _(spark, sf_dir):
    """The whole matrix against the reference of every shape that meets it, from edge rows; no shape holds the reference here."""
    e = select.edge_rows(carriers.polygons(spark, sf_dir))
    return R.relate(e, RING).where("matrix not like 'FF_FF%'").select("id", "matrix")


for _name in ("touches", "within", "contains", "overlaps"):

    @query(f"st_{_name}_fm", {
        "touches": f"{with_(G1, hits_sql(RING))}, s AS (SELECT id FROM m WHERE xmax <= {X0} OR xmin >= {X1} OR ymax <= {Y0} OR ymin >= {Y1}) SELECT id FROM hits WHERE id IN (SELECT id FROM s)",
        "within": f"{with_(G1)} SELECT id FROM m WHERE xmin >= {X0} AND ymin >= {Y0} AND xmax <= {X1} AND ymax <= {Y1}", "contains": f"{with_(G1)} SELECT id FROM m WHERE xmin <= {X0} AND ymin <= {Y0} AND xmax >= {X1} AND ymax >= {Y1}",
        "overlaps": f"{RELATED} SELECT id FROM r WHERE inner_ AND outer_",
    }[_name])
    def _(spark, sf_dir, name=_name):
        return R.related(select.edge_rows(carriers.polygons(spark, sf_dir)), RING, name).select("id")


def _apart(p: str, k: int, q: str) -> str:
    """Distance of an end of one edge from the other edge."""
    dx, dy = f"CAST({q}.x2 - {q}.x1 AS DOUBLE)", f"CAST({q}.y2 - {q}.y1 AS DOUBLE)"
    t = f"greatest(0, least(1, (({p}.x{k} - {q}.x1) * {dx} + ({p}.y{k} - {q}.y1) * {dy}) / ({dx} * {dx} + {dy} * {dy})))"
    return f"sqrt(pow({p}.x{k} - ({q}.x1 + {t} * {dx}), 2) + pow({p}.y{k} - ({q}.y1 + {t} * {dy}), 2))"


@query("st_distance_fm", f"""{HITS},
d AS (SELECT e.id, min(least({', '.join(_apart(p, k, q) for p, q in (('e', 'ref'), ('ref', 'e')) for k in (1, 2))})) AS d FROM e, ref GROUP BY e.id)
SELECT d.id, round(CASE WHEN hits.id IS NOT NULL THEN 0 ELSE d END, 3) AS distance FROM d LEFT JOIN hits ON hits.id = d.id""")
def _(spark, sf_dir):
    """Least distance to the reference, folded by min over edge rows."""
    return R.distance(select.edge_rows(carriers.polygons(spark, sf_dir)), RING).select("id", F.round("distance", 3).alias("distance"))


CROSSING = with_(G2_SQL) + f""",
s AS (SELECT user_id, j, x * 400 - 143600 AS x1, y * 100 - 80000 AS y1, lead(x) OVER o * 400 - 143600 AS x2, lead(y) OVER o * 100 - 80000 AS y2 FROM w WINDOW o AS (PARTITION BY user_id ORDER BY j)),
g AS (SELECT user_id, greatest(0, CASE WHEN x2 = x1 THEN CASE WHEN x1 > {X0} AND x1 < {X1} THEN 0 ELSE 2 END ELSE least(({X0} - x1) / (x2 - x1), ({X1} - x1) / (x2 - x1)) END, CASE WHEN y2 = y1 THEN CASE WHEN y1 > {Y0} AND y1 < {Y1} THEN 0 ELSE 2 END ELSE least(({Y0} - y1) / (y2 - y1), ({Y1} - y1) / (y2 - y1)) END) AS lo,
  least(1, CASE WHEN x2 = x1 THEN 1 ELSE greatest(({X0} - x1) / (x2 - x1), ({X1} - x1) / (x2 - x1)) END, CASE WHEN y2 = y1 THEN 1 ELSE greatest(({Y0} - y1) / (y2 - y1), ({Y1} - y1) / (y2 - y1)) END) AS hi, least(x1, x2) < {X0} OR greatest(x1, x2) > {X1} OR least(y1, y2) < {Y0} OR greatest(y1, y2) > {Y1} AS outer_ FROM s WHERE x2 IS NOT NULL AND (x1 <> x2 OR y1 <> y2))
SELECT user_id FROM g GROUP BY user_id HAVING bool_or(lo < hi) AND bool_or(outer_)"""


@query("st_crosses_fm", CROSSING)
def _(spark, sf_dir):
    """Paths that cross the reference: some piece inside, some outside."""
    from pyspark.sql import Window

    w = carriers.linestrings(spark, sf_dir)
    o = Window.partitionBy("user_id").orderBy("j")
    px, py = F.col("x") * 400 - 143600, F.col("y") * 100 - 80000
    e = w.select(F.col("user_id").cast("bigint").alias("id"), px.alias("x1"), py.alias("y1"), F.lead(px).over(o).alias("x2"), F.lead(py).over(o).alias("y2")).where("x2 is not null and (x1 <> x2 or y1 <> y2)")
    return R.flags(e, RING).where("inner and outer").select(F.col("id").alias("user_id"))


@query("st_convexhull_fm", HULLS)
def _(spark, sf_dir):
    """Hulls of blocks of points, then hulls of those hulls."""
    points = carriers.multipoints(spark, sf_dir).select("vec_id", F.posexplode("points").alias("j", "p")).select("vec_id", "p.x", "p.y")
    return R.hulls(points, "vec_id")
