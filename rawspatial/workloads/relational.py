"""Relational operators around the spatial ones, the SQL surface, and indexes."""

from __future__ import annotations

from pyspark.sql import Window
from pyspark.sql import functions as F

from .. import carriers
from ..functions import columns as C
from ..operators import gridjoin as G
from ..operators import select
from ..plans import sqlapi
from ..registry import query
from .common import G1, pairs_sql, sides, with_
from .spatial import HITS, JOIN_ALL, RING, TOTAL


def t(spark, sf_dir, name):
    return carriers.table(spark, sf_dir, name)


def measured(spark, sf_dir):
    return carriers.polygons(spark, sf_dir).select("id", "custkey", "status", "priority", *select.measures())


NATION = f"{with_(G1)}, j AS (SELECT id, area, perimeter, status, priority, n_nationkey, n_name, r_name FROM meas JOIN m USING (id) JOIN customer ON c_custkey = custkey JOIN nation ON n_nationkey = c_nationkey JOIN region ON r_regionkey = n_regionkey)"


def by_nation(spark, sf_dir, hint=None):
    c = t(spark, sf_dir, "customer").select("c_custkey", "c_nationkey")
    g = measured(spark, sf_dir)
    g = g.join(c.hint(hint) if hint else c, F.col("custkey") == F.col("c_custkey"))
    # nation and region are fixed tables of 25 and 5 rows
    return g.join(F.broadcast(t(spark, sf_dir, "nation")), F.col("c_nationkey") == F.col("n_nationkey")).join(F.broadcast(t(spark, sf_dir, "region")), F.col("n_regionkey") == F.col("r_regionkey"))


for _hint in ("broadcast", "merge", "shuffle_hash"):

    @query(f"rel_join_{'smj' if _hint == 'merge' else 'shj' if _hint == 'shuffle_hash' else _hint}", f"{NATION} SELECT n_name, count(*) AS n, sum(area) AS area FROM j GROUP BY n_name")
    def _(spark, sf_dir, hint=_hint):
        return by_nation(spark, sf_dir, hint).groupBy("n_name").agg(F.count("*").alias("n"), F.sum("area").alias("area"))


@query("rel_range_join", "SELECT a.event_id, count(*) AS n FROM events a JOIN events b ON b.ts >= a.ts AND b.ts < a.ts + INTERVAL 6 HOUR WHERE a.event_type = 'signup' GROUP BY a.event_id")
def _(spark, sf_dir):
    """Interval join by one-day slabs: each interval lies in one or two of them."""
    day = lambda c: F.floor(F.unix_timestamp(c.cast("timestamp")) / 86400)
    e = t(spark, sf_dir, "events")
    o = e.where("event_type = 'signup'").select("event_id", F.col("ts").alias("a"), (F.col("ts") + F.expr("interval 6 hours")).alias("b"))
    o = o.withColumn("slab", F.explode(F.sequence(day(F.col("a")), day(F.col("b")))))
    other = e.select("ts", day(F.col("ts")).alias("slab"))
    return o.join(other, "slab").where("ts >= a and ts < b").groupBy("event_id").agg(F.count("*").alias("n"))


@query("rel_asof", "SELECT a.event_id, (SELECT max(b.event_id) FROM events b WHERE b.user_id = a.user_id AND b.event_type = 'view' AND b.ts = (SELECT max(c.ts) FROM events c WHERE c.user_id = a.user_id AND c.event_type = 'view' AND (c.ts < a.ts))) AS last_view FROM events a WHERE a.event_type = 'purchase'")
def _(spark, sf_dir):
    """The last view strictly before each purchase: one ordered pass a user over both kinds of rows."""
    e = t(spark, sf_dir, "events").where("event_type in ('view', 'purchase')")
    kind = (F.col("event_type") == "view").cast("int")
    before = Window.partitionBy("user_id").orderBy("ts", kind, "event_id").rowsBetween(Window.unboundedPreceding, -1)
    found = e.withColumn("last_view", F.last(F.when(kind == 1, F.col("event_id")), ignorenulls=True).over(before))
    return found.where("event_type = 'purchase'").select("event_id", "last_view")


@query("rel_semi", f"{with_(G1, pairs_sql())} SELECT DISTINCT id_a AS id FROM found")
def _(spark, sf_dir):
    a, b = sides(carriers.polygons(spark, sf_dir))
    return a.join(G.grid_join(a, b), F.col("id") == F.col("id_a"), "left_semi").select("id")


@query("rel_anti", f"{with_(G1, pairs_sql())} SELECT id FROM m, (SELECT max(id) // 2 AS t FROM m) WHERE id < t AND id NOT IN (SELECT id_a FROM found)")
def _(spark, sf_dir):
    a, b = sides(carriers.polygons(spark, sf_dir))
    return a.join(G.grid_join(a, b), F.col("id") == F.col("id_a"), "left_anti").select("id")


@query("rel_outer_counts", f"{with_(G1, pairs_sql())} SELECT m.id, count(id_b) AS neighbours FROM m JOIN (SELECT max(id) // 2 AS t FROM m) ON m.id < t LEFT JOIN found ON id_a = m.id GROUP BY m.id")
def _(spark, sf_dir):
    a, b = sides(carriers.polygons(spark, sf_dir))
    return a.join(G.grid_join(a, b), F.col("id") == F.col("id_a"), "left").groupBy("id").agg(F.count("id_b").alias("neighbours"))


@query("q_changes", f"{with_(G1)} SELECT id, CASE WHEN id % 10 = 0 THEN 'deleted' WHEN id % 10 = 1 THEN 'changed' ELSE 'new' END AS kind FROM m WHERE id % 10 IN (0, 1) UNION ALL SELECT id + 10000000, 'new' FROM m WHERE id % 10 = 2")
def _(spark, sf_dir):
    """Two versions of a dataset by a full outer join."""
    old = carriers.polygons(spark, sf_dir).select("id", C.st_area("ring").alias("area"))
    new = old.where("id % 10 <> 0").select("id", F.when(F.col("id") % 10 == 1, F.col("area") + 1).otherwise(F.col("area")).alias("area2"))
    new = new.unionByName(old.where("id % 10 = 2").select((F.col("id") + 10000000).alias("id"), F.col("area").alias("area2")))
    kind = F.when(F.col("area2").isNull(), "deleted").when(F.col("area").isNull(), "new").when(F.col("area") != F.col("area2"), "changed")
    return old.join(new, "id", "full").select("id", kind.alias("kind")).where("kind is not null")


@query("agg_distinct", f"{with_(G1)} SELECT status, count(DISTINCT custkey) AS customers, count(DISTINCT n) AS sizes FROM m GROUP BY status")
def _(spark, sf_dir):
    return carriers.polygons(spark, sf_dir).groupBy("status").agg(F.count_distinct("custkey").alias("customers"), F.count_distinct(F.size("ring")).alias("sizes"))


@query("agg_sizes", f"{with_(G1)} SELECT CAST(n AS BIGINT) AS n, count(*) AS shapes FROM m GROUP BY n")
def _(spark, sf_dir):
    return carriers.polygons(spark, sf_dir).groupBy(F.size("ring").cast("bigint").alias("n")).agg(F.count("*").alias("shapes"))


for _kind in ("rollup", "cube"):

    @query(f"agg_{_kind}", f"{NATION} SELECT r_name, status, count(*) AS n, sum(area) AS area FROM j GROUP BY {_kind}(r_name, status)")
    def _(spark, sf_dir, kind=_kind):
        return getattr(by_nation(spark, sf_dir), kind)("r_name", "status").agg(F.count("*").alias("n"), F.sum("area").alias("area"))


@query("agg_grouping_sets", f"{NATION} SELECT r_name, priority, count(*) AS n FROM j GROUP BY GROUPING SETS ((r_name), (priority), ())")
def _(spark, sf_dir):
    by_nation(spark, sf_dir).select("r_name", "priority").createOrReplaceTempView("_by_nation")
    return spark.sql("SELECT r_name, priority, count(*) AS n FROM _by_nation GROUP BY GROUPING SETS ((r_name), (priority), ())")


@query("agg_pivot", f"{NATION} SELECT r_name, count_if(status = 'F') AS F, count_if(status = 'O') AS O, count_if(status = 'P') AS P FROM j GROUP BY r_name")
def _(spark, sf_dir):
    return by_nation(spark, sf_dir).groupBy("r_name").pivot("status", ["F", "O", "P"]).agg(F.count(F.lit(1))).na.fill(0)


@query("win_edges", f"{with_(G1)} SELECT id, j, x1, y1, x2, y2 FROM e")
def _(spark, sf_dir):
    return select.edges_by_window(select.point_rows(carriers.polygons(spark, sf_dir)))


@query("win_rank_area", f"{NATION} SELECT * FROM (SELECT id, n_name, rank() OVER (PARTITION BY n_name ORDER BY area DESC) AS r FROM j) WHERE r <= 5")
def _(spark, sf_dir):
    w = Window.partitionBy("n_name").orderBy(F.desc("area"))
    return by_nation(spark, sf_dir).select("id", "n_name", F.rank().over(w).cast("bigint").alias("r")).where("r <= 5")


@query("win_moving", "SELECT event_id, round(avg(value) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN 3 PRECEDING AND CURRENT ROW), 4) AS moving FROM events")
def _(spark, sf_dir):
    w = Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(-3, 0)
    return t(spark, sf_dir, "events").select("event_id", F.round(F.avg("value").over(w), 4).alias("moving"))


@query("win_lag_gap", "SELECT event_id, date_diff('second', lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id), ts) AS gap FROM events")
def _(spark, sf_dir):
    w = Window.partitionBy("user_id").orderBy("ts", "event_id")
    seconds = lambda c: F.unix_timestamp(c.cast("timestamp"))
    return t(spark, sf_dir, "events").select("event_id", (seconds(F.col("ts")) - seconds(F.lag("ts").over(w))).alias("gap"))


@query("topk_area", f"{with_(G1)} SELECT id, area FROM meas ORDER BY area DESC, id LIMIT 10")
def _(spark, sf_dir):
    return measured(spark, sf_dir).select("id", "area").orderBy(F.desc("area"), "id").limit(10)


@query("topk_per_nation", f"{NATION} SELECT id, n_name FROM (SELECT id, n_name, row_number() OVER (PARTITION BY n_name ORDER BY area DESC, id) AS r FROM j) WHERE r <= 3")
def _(spark, sf_dir):
    w = Window.partitionBy("n_name").orderBy(F.desc("area"), "id")
    return by_nation(spark, sf_dir).withColumn("r", F.row_number().over(w)).where("r <= 3").select("id", "n_name")


@query("knn", f"{with_(G1)}, c AS (SELECT id, (xmin + xmax) / 2 AS x, (ymin + ymax) / 2 AS y FROM m) SELECT id FROM c ORDER BY x * x + y * y, id LIMIT 20")
def _(spark, sf_dir):
    m = C.st_envelope("ring")
    x, y = (m["xmin"] + m["xmax"]) / 2, (m["ymin"] + m["ymax"]) / 2
    return carriers.polygons(spark, sf_dir).select("id", (x * x + y * y).alias("d")).orderBy("d", "id").limit(20).select("id")


def two_refs(spark, sf_dir):
    g = carriers.polygons(spark, sf_dir)
    m = C.st_envelope("ring")
    return g.where((m["xmin"] > -50000) & (m["xmax"] < 50000)).select("id"), g.where((m["ymin"] > -30000) & (m["ymax"] < 30000)).select("id")


A_SQL, B_SQL = "SELECT id FROM m WHERE xmin > -50000 AND xmax < 50000", "SELECT id FROM m WHERE ymin > -30000 AND ymax < 30000"
for _op, _f in (("union", lambda a, b: a.unionByName(b).distinct()), ("intersect", lambda a, b: a.intersectAll(b)), ("except", lambda a, b: a.exceptAll(b))):

    @query(f"set_{_op}", f"{with_(G1)} {A_SQL} {_op.upper()} {B_SQL}")
    def _(spark, sf_dir, f=_f):
        return f(*two_refs(spark, sf_dir))


@query("fn_string", "SELECT doc_id, upper(replace(substr(text, 1, 10), 'ß', 'ss')) AS head, CAST(length(regexp_replace(text, '[aeiou]', '', 'g')) AS BIGINT) AS n, CAST(len(string_split(text, ' ')) AS BIGINT) AS words FROM documents WHERE text IS NOT NULL")
def _(spark, sf_dir):
    d = t(spark, sf_dir, "documents").where("text is not null")
    return d.select("doc_id", F.upper(F.substring("text", 1, 10)).alias("head"), F.length(F.regexp_replace("text", "[aeiou]", "")).cast("bigint").alias("n"), F.size(F.split("text", " ", -1)).cast("bigint").alias("words"))


@query("fn_json", "SELECT event_id, CAST(json_extract(props, '$.k') AS BIGINT) AS k FROM events")
def _(spark, sf_dir):
    return t(spark, sf_dir, "events").select("event_id", F.from_json("props", "k bigint")["k"].alias("k"))


@query("fn_date", "SELECT CAST(date_trunc('day', ts) AS DATE) AS day, count(*) AS n, CAST(min(hour(ts)) AS INT) AS first_hour FROM events GROUP BY 1")
def _(spark, sf_dir):
    e = t(spark, sf_dir, "events").withColumn("day", F.col("ts").cast("date"))
    return e.groupBy("day").agg(F.count("*").alias("n"), F.min(F.hour("ts")).alias("first_hour"))


@query("fn_math", "SELECT c_custkey, round(sqrt(abs(c_acctbal)), 4) AS r, floor(c_acctbal / 100) AS f, CAST(c_custkey % 7 AS BIGINT) AS m FROM customer")
def _(spark, sf_dir):
    return t(spark, sf_dir, "customer").select("c_custkey", F.round(F.sqrt(F.abs("c_acctbal")), 4).alias("r"), F.floor(F.col("c_acctbal") / 100).cast("double").alias("f"), (F.col("c_custkey") % 7).alias("m"))


@query("fn_array", "SELECT vec_id, CAST(len(list_filter(embedding, lambda x: x > 0)) AS BIGINT) AS positive, CAST(list_max(embedding) AS DOUBLE) AS top FROM embeddings")
def _(spark, sf_dir):
    return t(spark, sf_dir, "embeddings").select("vec_id", F.size(F.filter("embedding", lambda x: x > 0)).cast("bigint").alias("positive"), F.array_max("embedding").cast("double").alias("top"))


@query("fn_map", "SELECT user_id, count(*) FILTER (event_type = 'view') AS views, count(DISTINCT event_type) AS kinds FROM events GROUP BY user_id")
def _(spark, sf_dir):
    n = t(spark, sf_dir, "events").groupBy("user_id", "event_type").agg(F.count("*").alias("n"))
    m = n.groupBy("user_id").agg(F.map_from_entries(F.collect_list(F.struct("event_type", "n"))).alias("m"))
    return m.select("user_id", F.coalesce(F.try_element_at("m", F.lit("view")), F.lit(0)).alias("views"), F.size("m").cast("bigint").alias("kinds"))


@query("sample_hash", f"{with_(G1)} SELECT id FROM m WHERE (id * 2654435761) % 1000 < 100")
def _(spark, sf_dir):
    """A sample that repeats: by arithmetic on the key."""
    return carriers.polygons(spark, sf_dir).where("(id * 2654435761) % 1000 < 100").select("id")


@query("sql_containment", f"{HITS} SELECT id FROM hits")
def _(spark, sf_dir):
    carriers.polygons(spark, sf_dir).select("id", "ring").createOrReplaceTempView("g1")
    return sqlapi.sql(spark, f"SELECT id FROM g1 WHERE st_intersects(ring, {sqlapi.polygon(RING)})")


@query("sql_aggregation", f"{HITS} SELECT {TOTAL} FROM meas WHERE id IN (SELECT id FROM hits)")
def _(spark, sf_dir):
    carriers.polygons(spark, sf_dir).select("id", "ring").createOrReplaceTempView("g1")
    return sqlapi.sql(spark, f"SELECT count(*) AS n, round(sum(st_area(ring)), 3) AS total_area, round(sum(round(st_perimeter(ring), 6)), 3) AS total_perimeter FROM g1 WHERE st_intersects(ring, {sqlapi.polygon(RING)})")


@query("sql_join", JOIN_ALL)
def _(spark, sf_dir):
    a, b = sides(carriers.polygons(spark, sf_dir))
    G.assign_cells(G.bound(a)).createOrReplaceTempView("cells_a")
    G.assign_cells(G.bound(b)).createOrReplaceTempView("cells_b")
    return sqlapi.sql(spark, """
SELECT a.id AS id_a, b.id AS id_b FROM cells_a a JOIN cells_b b ON a.cx = b.cx AND a.cy = b.cy AND mbr_intersects(a.mbr, b.mbr)
WHERE floor(greatest(a.mbr.xmin, b.mbr.xmin) / 1000) = a.cx AND floor(greatest(a.mbr.ymin, b.mbr.ymin) / 1000) = a.cy AND st_meet(a.ring, b.ring)""")


@query("udtf_explode_geometry", f"{with_(G1)} SELECT id, CAST(j AS INT) AS position, x, y FROM v")
def _(spark, sf_dir):
    sqlapi.register_udtfs(spark)
    carriers.polygons(spark, sf_dir).select("id", C.st_astext("ring").alias("wkt")).createOrReplaceTempView("shapes_as_text")
    return spark.sql("SELECT id, position, x, y FROM shapes_as_text, LATERAL explode_geometry(wkt)")


@query("udtf_cells", f"{with_(G1)} SELECT count(*) AS shapes, CAST(sum((floor(xmax / 1000) - floor(xmin / 1000) + 1) * (floor(ymax / 1000) - floor(ymin / 1000) + 1)) AS BIGINT) AS replicas FROM m")
def _(spark, sf_dir):
    sqlapi.register_udtfs(spark)
    m = C.st_envelope("ring")
    carriers.polygons(spark, sf_dir).select("id", *[m[c].alias(c) for c in ("xmin", "ymin", "xmax", "ymax")]).createOrReplaceTempView("boxes_g1")
    return spark.sql("SELECT count(DISTINCT id) AS shapes, count(*) AS replicas FROM boxes_g1, LATERAL cells_of(xmin, ymin, xmax, ymax, 1000)")
