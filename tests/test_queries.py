"""Registered queries against DuckDB over the smallest tables, plan shapes, and guards."""

import duckdb
import pytest
from pyspark.sql import functions as F

from rawspatial import carriers, metrics, registry
from rawspatial.baselines import systems
from rawspatial.operators import gridjoin as G
from rawspatial.operators import select

SF = "/root/testdata/sf0.001"
TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()
#: Slow ones at this size run in the driver's own comparison.
SKIP = {"q_union_agg_serial", "st_buffer"}
QUERIES, SQL = registry.queries(), registry.oracle_sql()


@pytest.fixture(scope="module")
def db():
    con = duckdb.connect()
    con.execute("SET TimeZone='UTC'")
    for t in TABLES:
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{SF}/{t}.parquet'")
    return con


def plain(v):
    return round(v, 5) if isinstance(v, float) else v


@pytest.mark.parametrize("name", sorted(n for n in SQL if n not in SKIP))
def test_against_sql(spark, db, name):
    df = QUERIES[name](spark, SF)
    columns = sorted(df.columns)
    got = sorted(str([plain(v) for v in r]) for r in df.select(columns).collect())
    found = db.sql(SQL[name])
    assert sorted(found.columns) == columns
    at = [found.columns.index(c) for c in columns]
    assert got == sorted(str([plain(r[i]) for i in at]) for r in found.fetchall())


def plan(df):
    return df._jdf.queryExecution().executedPlan().toString()


def test_plans(spark):
    g = carriers.polygons(spark, SF)
    columns_only = plan(select.agg_total(select.containment(g, carriers.REF_RING)))
    assert "Python" not in columns_only and "Arrow" not in columns_only
    assert "ReadSchema: struct<l_orderkey:bigint,l_linenumber:int,l_quantity:double>" in columns_only
    joined = plan(G.grid_join(*[g.where(c) for c in ("id < 500", "id > 500")]))
    assert "CartesianProduct" not in joined and "BroadcastNestedLoopJoin" not in joined


def test_box_columns_reach_the_reader(spark, tmp_path):
    t = systems.clustered_table(carriers.polygons(spark, SF), str(tmp_path / "t"))
    assert "PushedFilters: [IsNotNull(xmin)" in plan(systems.mbr_column_scan(t, carriers.REF_RING))


def test_guards(spark):
    g = carriers.polygons(spark, SF)
    with pytest.raises(ValueError, match="pairs exceed"):
        systems.cross_join_candidates(g, g, max_pairs=10)
    with pytest.raises(ValueError, match="more than"):
        select.containment_set(g, spark.range(select.MOST_REFS + 1).select(F.col("id").alias("ref_id"), F.lit(None).cast("array<struct<x:double,y:double>>").alias("ref_ring")))


def test_metrics(spark):
    assert metrics.mbps(2_000_000, 2.0) == 1.0 and metrics.core_seconds(4, 2.0) == 8.0
    assert metrics.phase_share({"a": 1.0, "b": 3.0}) == {"a": 0.25, "b": 0.75}
    t = metrics.timed(lambda: spark.range(10), 2)
    assert t["min"] <= t["median"] <= t["max"]
    assert set(metrics.data_to_query(None, lambda _: spark.range(3))) == {"load", "query", "data_to_query"}
    assert metrics.planning_seconds(spark.range(3)) >= 0
    assert metrics.skew(spark.createDataFrame([(1,), (1,), (2,)], "k int"), "k").first().largest == 2


def test_nested_loop_has_no_bound(spark, monkeypatch):
    """Every block of one side meets every block of the other: the same pairs for blocks of any size, past the old bound too."""
    from pyspark.sql import functions as F

    from rawspatial.operators import gridjoin

    box = carriers.box_ring(*(F.col("x").cast("double") + d for d in (0, 0)), *(F.col("x").cast("double") + d for d in (2, 1)))
    side = lambda lo, hi: spark.range(lo, hi).select("id", (F.col("id") % 50 * 5).alias("x")).select("id", box.alias("ring"))
    pairs = lambda df: sorted((r.id_a, r.id_b) for r in df.collect())
    want = pairs(gridjoin.grid_join(side(0, 120), side(200, 300)))
    assert len(want) == 240
    for loop in (16_384, 37):
        monkeypatch.setattr(systems, "LOOP", loop)
        assert pairs(systems.nested_loop_join(side(0, 120), side(200, 300))) == want
    assert pairs(systems.nested_loop_join(side(0, 0), side(200, 300))) == []
    monkeypatch.setattr(systems, "LOOP", 4096)
    assert systems.nested_loop_join(side(0, 8000), side(10_000, 18_000)).count() == 8000 * 160  # 64,000,000 pairs


def test_nested_loop_shuffles_no_copies(spark, monkeypatch):
    """Blocks are read again for each meeting; rows are not dealt out in copies. A very wide box among small ones meets all that it should."""
    monkeypatch.setattr(systems, "LOOP", 50)
    ring = lambda x, w: [{"x": float(i), "y": float(j)} for i, j in ((x, 0), (x + w, 0), (x + w, 1), (x, 1))]
    shapes = lambda boxes: spark.createDataFrame([(i, ring(x, w)) for i, x, w in boxes], "id bigint, ring array<struct<x:double,y:double>>")
    one, two = [(i, i * 37 % 200 * 3, 5 if i else 900) for i in range(170)], [(1000 + i, i * 53 % 210 * 3, 7 if i % 60 else 400) for i in range(190)]
    joined = systems.nested_loop_join(shapes(one), shapes(two))
    tree = joined._jdf.queryExecution().executedPlan().toString()
    assert "FlatMapCoGroups" not in tree and "hashpartitioning" not in tree and "Generate" not in tree
    assert sorted((r.id_a, r.id_b) for r in joined.collect()) == sorted((i, j) for i, x, w in one for j, u, v in two if x <= u + v and u <= x + w)


def test_reread_reads_a_shape_once(spark, tmp_path):
    """A shape of many pairs has one row to read, and shapes of none have none."""
    from rawspatial.formats import geojson
    from rawspatial.workloads import joins

    g = carriers.polygons(spark, "/root/testdata/sf0.001").where("id < 60")
    geojson.write(g, str(tmp_path), 1)
    kept = geojson.read(spark, str(tmp_path)).select("id", "path", "off", "len")
    ids = sorted(r.id for r in kept.collect())[:3]
    pairs = spark.createDataFrame([(i, k) for i in ids for k in range(20)], "id_a bigint, id_b bigint")
    got = joins.shapes_again(kept, pairs, "id_a", str(tmp_path)).collect()
    want = {r.id: r.ring for r in g.collect()}
    assert sorted(r.id_a for r in got) == ids and all(r.ring == want[r.id_a] for r in got)


@pytest.mark.parametrize("name", ["q_skew_objects_20", "q_skew_objects_200_resync", "q_skew_objects_2000_speculate"])
def test_skewed_objects_come_from_the_table(spark, tmp_path, name):
    """More customers give more vertices in the same number of objects; what was made up had one size."""
    one = spark.read.parquet(f"{SF}/customer.parquet")
    one.unionByName(one.withColumn("c_custkey", F.col("c_custkey") + 100_000)).write.parquet(str(tmp_path / "customer.parquet"))
    n = int(name.split("_")[3])
    for folder in (SF, str(tmp_path)):
        own = spark.read.parquet(f"{folder}/customer.parquet")
        got = QUERIES[name](spark, folder).first()
        sizes = [3 * r["count"] for r in own.groupBy(F.col("c_custkey") % n).count().collect()]
        assert (got.n_objects, got.n_vertices, got.max_vertices) == (len(sizes), sum(sizes), max(sizes))
        db = duckdb.connect()
        db.execute(f"CREATE VIEW customer AS SELECT * FROM read_parquet('{folder}/customer.parquet{'/*.parquet' if folder != SF else ''}')")
        assert db.execute(SQL[name]).fetchall() == [tuple(got)]
