"""Streaming queries, each run over what is there and compared with its batch form."""

from __future__ import annotations

from pyspark.sql import functions as F

from .. import carriers
from ..formats import geojson
from ..functions import columns as C
from ..operators import gridjoin as G
from ..operators import select
from ..registry import query
from ..sources.folders import once
from ..streaming import events as S
from .common import G1, pairs_sql, sides, source, with_
from .spatial import HITS, RING


def stream(spark, sf_dir):
    """The events table as a folder of one file, as file streams need."""
    path = once(spark, lambda p: carriers.table(spark, sf_dir, "events").coalesce(1).write.mode("overwrite").parquet(p), sf_dir, "event-stream")
    return S.events(spark, path)


@query("str_tumbling", "SELECT date_trunc('day', ts) AS start, event_type, count(*) AS n, round(sum(value), 2) AS total FROM events GROUP BY 1, 2")
def _(spark, sf_dir):
    return S.finish(S.tumbling(stream(spark, sf_dir)), "complete")


@query("str_sliding", "SELECT start, count(*) AS n FROM (SELECT date_trunc('day', ts) - INTERVAL (k) DAY AS start FROM events, (SELECT unnest(range(2)) AS k)) GROUP BY start".replace("INTERVAL (k) DAY", "to_days(CAST(k AS INTEGER))"))
def _(spark, sf_dir):
    return S.finish(S.sliding(stream(spark, sf_dir), "2 days", "1 day"), "complete")


@query("str_session", """
WITH g AS (SELECT user_id, ts, CASE WHEN lag(ts) OVER o IS NULL OR ts >= lag(ts) OVER o + INTERVAL 1 DAY THEN 1 ELSE 0 END AS cut FROM events WINDOW o AS (PARTITION BY user_id ORDER BY ts)),
s AS (SELECT *, sum(cut) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS k FROM g)
SELECT user_id, min(ts) AS start, count(*) AS n FROM s GROUP BY user_id, k""")  # fmt: skip
def _(spark, sf_dir):
    return S.finish(S.sessions(stream(spark, sf_dir)), "complete")


@query("str_dedup", "SELECT count(DISTINCT event_id) AS n, round(sum(value), 2) AS total FROM events")
def _(spark, sf_dir):
    twice = stream(spark, sf_dir).withColumn("_k", F.explode(F.array(F.lit(1), F.lit(2)))).drop("_k")
    return S.finish(S.dedup(twice)).agg(F.count("*").alias("n"), F.round(F.sum("value"), 2).alias("total"))


@query("str_interval_join", "SELECT v.event_id AS view_id, p.event_id AS purchase_id FROM events v JOIN events p ON v.user_id = p.user_id AND v.event_type = 'view' AND p.event_type = 'purchase' AND v.ts <= p.ts AND v.ts >= p.ts - INTERVAL 6 HOUR")
def _(spark, sf_dir):
    return S.finish(S.interval_join(stream(spark, sf_dir)))


@query("str_running_totals", "SELECT user_id, count(*) AS n, round(sum(value), 2) AS total FROM events GROUP BY user_id")
def _(spark, sf_dir):
    return S.finish(S.running_totals(stream(spark, sf_dir)), "update").select("user_id", "n", F.round("total", 2).alias("total"))


@query("str_flush_sessions", """
WITH g AS (SELECT user_id, ts, event_id, CASE WHEN epoch(date_trunc('second', ts)) - epoch(date_trunc('second', lag(ts) OVER o)) > 86400 THEN 1 ELSE 0 END AS cut FROM events WINDOW o AS (PARTITION BY user_id ORDER BY ts, event_id)),
s AS (SELECT *, sum(cut) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS UNBOUNDED PRECEDING) AS k FROM g),
n AS (SELECT user_id, k, count(*) AS n FROM s GROUP BY 1, 2)
SELECT user_id, n FROM n WHERE k < (SELECT max(k) FROM n b WHERE b.user_id = n.user_id)""")  # fmt: skip
def _(spark, sf_dir):
    return S.finish(S.flush_sessions(stream(spark, sf_dir)))


@query("str_containment", f"{HITS} SELECT id FROM hits")
def _(spark, sf_dir):
    """Raw GeoJSON as files arrive: cut at line ends of a rendering with one feature a line."""
    path = once(spark, lambda p: carriers.polygons(spark, sf_dir).select(F.regexp_replace(geojson.feature(), "\n", " ").alias("value")).write.mode("overwrite").text(p), sf_dir, "feature-lines")
    lines = spark.readStream.text(path)
    objects = lines.select(F.lit("").alias("path"), F.lit(0).cast("bigint").alias("off"), F.length("value").cast("bigint").alias("len"), F.col("value").alias("data"))
    return S.finish(select.containment(geojson.parse(objects), RING).select("id"))


@query("str_static_join", f"{with_(G1, pairs_sql())} SELECT id_a, id_b FROM found")
def _(spark, sf_dir):
    """A stream of shapes against a static side by cells; the corner rule needs no state."""
    a, b = sides(carriers.polygons(spark, sf_dir))
    path = once(spark, lambda p: a.select("id", "ring").write.mode("overwrite").parquet(p), sf_dir, "left-shapes")
    left = spark.readStream.schema("id bigint, ring array<struct<x:double,y:double>>").parquet(path)
    return S.finish(G.refine(G.candidates(G.bound(left), G.bound(b))).select("id_a", "id_b"))


@query("str_latest_versions", f"{with_(G1)} SELECT id, area + (id % 3) AS area FROM meas")
def _(spark, sf_dir):
    def write(p):
        g = carriers.polygons(spark, sf_dir).select("id", C.st_area("ring").alias("area"))
        versions = g.select("id", F.explode(F.sequence(F.lit(0), (F.col("id") % 3).cast("int"))).alias("version"), "area")
        versions.select("id", "version", (F.col("area") + F.col("version")).alias("area")).coalesce(2).write.mode("overwrite").parquet(p)

    path = once(spark, write, sf_dir, "versions")
    rows = spark.readStream.schema("id bigint, version int, area double").parquet(path)
    return S.finish(S.latest_versions(rows, "id", "version"), "complete").select("id", "area")


@query("str_marker_count", f"{with_(G1)} SELECT count(*) AS n FROM m")
def _(spark, sf_dir):
    """Pieces between markers of a FeatureCollection without line structure: one a feature, inner objects aside."""
    pieces = S.marker_stream(spark, source(spark, sf_dir, "geojson"), geojson.MARKER)
    features = pieces.where("value rlike '\"coordinates\"' and not value rlike '^, \"geometry\": null'")
    return S.finish(features.select(F.size(F.regexp_extract_all("value", F.lit('"coordinates"'), F.lit(0))).alias("k"))).agg(F.sum("k").alias("n"))


@query("str_late_rows", "SELECT date_trunc('day', ts) AS start, count(*) AS n FROM events WHERE NOT (event_id % 100 = 7 AND ts < (SELECT max(ts) FROM events) - INTERVAL 15 DAY) GROUP BY 1")
def _(spark, sf_dir):
    """Rows that come batches later, far behind the watermark, are dropped; it takes effect one batch after it is known."""
    def write(p):
        e = carriers.table(spark, sf_dir, "events")
        late = (F.col("event_id") % 100 == 7) & (F.col("ts") < e.agg(F.max("ts")).first()[0] - F.expr("interval 15 days"))
        last = F.col("ts") >= e.agg(F.max("ts")).first()[0] - F.expr("interval 1 hour")
        for k, rows in enumerate((~late & ~last, ~late & last, late)):
            e.where(rows).coalesce(1).write.mode("overwrite").parquet(f"{p}/part={k}")

    path = once(spark, write, sf_dir, "late-events")
    schema = "event_id bigint, ts timestamp_ntz, user_id bigint, event_type string, value double, props string, part int"
    rows = spark.readStream.schema(schema).option("maxFilesPerTrigger", 1).option("latestFirst", False).parquet(path).withColumn("ts", F.col("ts").cast("timestamp"))
    w = F.window("ts", "1 day")
    return S.finish(rows.withWatermark("ts", "1 day").groupBy(w.alias("w")).agg(F.count("*").alias("n")).select(F.col("w.start").cast("timestamp_ntz").alias("start"), "n"), "update").groupBy("start").agg(F.max("n").alias("n"))
