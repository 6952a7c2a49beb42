"""Rendered sources and SQL pieces that several workloads share."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .. import carriers
from ..carriers import G1_SQL as G1
from ..formats import geojson, osmxml, wkt
from ..sources.folders import folder, once


def source(spark: SparkSession, sf_dir: str, form: str) -> str:
    """Path of G1 as raw text in a format, written once a session."""
    shapes = lambda: carriers.polygons(spark, sf_dir)
    write = {
        "geojson": lambda p: geojson.write(shapes(), p), **{f"geojson-{y}": lambda p, y=y: geojson.write(shapes(), p, style=y) for y in ("compact", "mixed", "lines")}, "wkt": lambda p: wkt.write_text(shapes(), p), "osmxml": lambda p: osmxml.write(shapes(), p),
        "wkb": lambda p: wkt.rendered(shapes().select("id", F.lit("POLYGON").alias("kind"), F.array(F.array("ring")).alias("parts")), "id", "kind", "parts", "wkb").write.mode("overwrite").parquet(p),
    }
    return once(spark, write[form], sf_dir, form)


def read(spark: SparkSession, sf_dir: str, form: str, mode: str = "resync") -> DataFrame:
    """id, ring parsed from raw text."""
    path = source(spark, sf_dir, form)
    if form == "geojson":
        return geojson.read(spark, path, mode).select("id", "ring")
    if form == "wkt":
        return wkt.read_text(spark, path).select("id", "ring")
    if form == "osmxml":
        return osmxml.read(spark, path, folder(spark, sf_dir, "nodes") if mode == "temp" else None).select("id", "ring")
    return wkt.parsed(spark.read.schema("id bigint, wkb binary").parquet(path), "id", "wkb", "wkb").select("id", F.get(F.get("parts", F.lit(0)), F.lit(0)).alias("ring"))


def sides(shapes: DataFrame) -> tuple[DataFrame, DataFrame]:
    """Two disjoint sides by half of the largest id."""
    t = shapes.agg(F.max("id")).first()[0] // 2
    return shapes.where(F.col("id") < t), shapes.where(F.col("id") > t)


def turn(a, b, c) -> str:
    return f"sign(({b[0]} - {a[0]}) * ({c[1]} - {a[1]}) - ({b[1]} - {a[1]}) * ({c[0]} - {a[0]}))"


def ends(t: str):
    return (f"{t}.x1", f"{t}.y1"), (f"{t}.x2", f"{t}.y2")


def meets(s: str, t: str) -> str:
    a, b = ends(s)
    c, d = ends(t)
    box = " AND ".join(f"least({p[k]}, {q[k]}) <= greatest({r[k]}, {u[k]})" for k in (0, 1) for p, q, r, u in ((a, b, c, d), (c, d, a, b)))
    return f"({box} AND {turn(a, b, c)} * {turn(a, b, d)} <= 0 AND {turn(c, d, a)} * {turn(c, d, b)} <= 0)"


def crosses(s: str, t: str) -> str:
    a, b = ends(s)
    c, d = ends(t)
    return f"({turn(a, b, c)} * {turn(a, b, d)} < 0 AND {turn(c, d, a)} * {turn(c, d, b)} < 0)"


def toggles(px: str, py: str, t: str) -> str:
    a, b = ends(t)
    side = turn(a, b, (px, py))
    return f"(CASE WHEN ({a[1]} <= {py} AND {py} < {b[1]} AND {side} > 0) OR ({b[1]} <= {py} AND {py} < {a[1]} AND {side} < 0) THEN 1 ELSE 0 END)"


def ref_sql(ring) -> str:
    rows = ", ".join(f"({a[0]}, {a[1]}, {b[0]}, {b[1]})" for a, b in zip(ring, [*ring[1:], ring[0]], strict=True))
    return f"ref(x1, y1, x2, y2) AS (VALUES {rows})"


def hits_sql(ring) -> str:
    """ref and hits: ids of shapes (v, e) that intersect the reference ring."""
    x, y = ring[0]
    return f"""{ref_sql(ring)},
hits AS (SELECT DISTINCT e.id FROM e, ref WHERE {meets('e', 'ref')}
  UNION SELECT v.id FROM v, ref WHERE v.j = 0 GROUP BY v.id HAVING sum({toggles('v.x', 'v.y', 'ref')}) % 2 = 1
  UNION SELECT e.id FROM e GROUP BY e.id HAVING sum({toggles(str(x), str(y), 'e')}) % 2 = 1)"""


def pairs_sql(where_a: str = "true", where_b: str = "true") -> str:
    """boxed: candidate pairs of the two sides; found: pairs that intersect."""
    return f"""
boxed AS (SELECT a.id AS id_a, b.id AS id_b FROM m a, m b, (SELECT max(id) // 2 AS t FROM m)
  WHERE a.id < t AND b.id > t AND a.xmin <= b.xmax AND b.xmin <= a.xmax AND a.ymin <= b.ymax AND b.ymin <= a.ymax AND {where_a} AND {where_b}),
found AS (SELECT DISTINCT id_a, id_b FROM boxed JOIN e ea ON ea.id = id_a JOIN e eb ON eb.id = id_b WHERE {meets('ea', 'eb')}
  UNION SELECT id_a, id_b FROM boxed JOIN v ON v.id = id_a AND v.j = 0 JOIN e ON e.id = id_b GROUP BY 1, 2 HAVING sum({toggles('v.x', 'v.y', 'e')}) % 2 = 1
  UNION SELECT id_a, id_b FROM boxed JOIN v ON v.id = id_b AND v.j = 0 JOIN e ON e.id = id_a GROUP BY 1, 2 HAVING sum({toggles('v.x', 'v.y', 'e')}) % 2 = 1)"""


def _clip(one: str, other: str) -> str:
    """Boundary of one side inside the other: cross products of the stretches between crossings."""
    rx, ry, sx, sy = "(p.x2 - p.x1)", "(p.y2 - p.y1)", "(q.x2 - q.x1)", "(q.y2 - q.y1)"
    t = f"((q.x1 - p.x1) * {sy} - (q.y1 - p.y1) * {sx}) / ({rx} * {sy} - {ry} * {sx})"
    return f"""
cut_{one} AS (SELECT id_a, id_b, p.j, p.x1, p.y1, p.x2, p.y2, 0.0::DOUBLE AS t FROM found JOIN e p ON p.id = id_{one}
  UNION SELECT id_a, id_b, p.j, p.x1, p.y1, p.x2, p.y2, 1.0 FROM found JOIN e p ON p.id = id_{one}
  UNION SELECT id_a, id_b, p.j, p.x1, p.y1, p.x2, p.y2, {t} FROM found JOIN e p ON p.id = id_{one} JOIN e q ON q.id = id_{other} WHERE {crosses('p', 'q')}),
run_{one} AS (SELECT *, lead(t) OVER (PARTITION BY id_a, id_b, j ORDER BY t) AS u FROM cut_{one}),
mid_{one} AS (SELECT id_a, id_b, j, t, x1 + t * (x2 - x1) AS ax, y1 + t * (y2 - y1) AS ay, x1 + u * (x2 - x1) AS bx, y1 + u * (y2 - y1) AS by_, x1 + (t + u) / 2 * (x2 - x1) AS mx, y1 + (t + u) / 2 * (y2 - y1) AS my FROM run_{one} WHERE u > t),
in_{one} AS (SELECT g.id_a, g.id_b, g.j, g.t, any_value(ax * by_ - bx * ay) AS c FROM mid_{one} g JOIN e ON e.id = id_{other} GROUP BY 1, 2, 3, 4 HAVING sum({toggles('g.mx', 'g.my', 'e')}) % 2 = 1)"""


def overlap_sql() -> str:
    """overlap: id_a, id_b and the area of the intersection of each pair in found, by Green's formula over clipped edges."""
    return f"""{_clip('a', 'b')}, {_clip('b', 'a')},
overlap AS (SELECT id_a, id_b, sum(c) / 2 AS inter FROM (SELECT id_a, id_b, c FROM in_a UNION ALL SELECT id_a, id_b, c FROM in_b) GROUP BY 1, 2)"""


def with_(*parts: str) -> str:
    return "WITH " + ",\n".join(p.strip().strip(",") for p in parts)
