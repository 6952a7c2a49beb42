"""Whole jobs against brute force over the smallest tables: no pair, row or document is left out."""

import csv
import io

import pytest
from pyspark.sql import functions as F

from rawspatial import carriers, registry
from rawspatial.functions import kernels as K
from rawspatial.operators import gridjoin as G
from rawspatial.operators import overlay
from rawspatial.workloads.machines import csv_machine

SF = "/root/testdata/sf0.001"
QUERIES = registry.queries()


def rows(df, *columns):
    return sorted(tuple(r) for r in df.select(*columns).collect())


@pytest.fixture(scope="module")
def boxes(spark):
    return sorted((r.p_partkey, r.x0, r.y0, r.x0 + r.w, r.y0 + r.h) for r in carriers.boxes(spark, SF).collect())


def box_pairs(boxes):
    for i, a in enumerate(boxes):
        for b in boxes[i + 1 :]:
            if a[1] <= b[3] and b[1] <= a[3] and a[2] <= b[4] and b[2] <= a[4]:
                yield a, b


def box_relations(a, b):
    inner = a[1] < b[3] and b[1] < a[3] and a[2] < b[4] and b[2] < a[4]
    within = b[1] <= a[1] and a[3] <= b[3] and b[2] <= a[2] and a[4] <= b[4]
    contains = a[1] <= b[1] and b[3] <= a[3] and a[2] <= b[2] and b[4] <= a[4]
    return {"touches": not inner, "within": within, "contains": contains, "overlaps": inner and not within and not contains, "equals": within and contains, "disjoint": False, "intersects": True}


def test_box_relations_of_all_pairs(spark, boxes):
    names = ("touches", "within", "contains", "overlaps", "equals", "disjoint", "intersects")
    want = sorted((a[0], b[0], *(box_relations(a, b)[n] for n in names)) for a, b in box_pairs(boxes))
    assert any(w[0] % 7 for w in want)
    assert rows(QUERIES["q_pred_boxes"](spark, SF), "id_a", "id_b", *names) == want
    for k, n in enumerate(names[:4]):
        assert rows(QUERIES[f"q_pred_{n}"](spark, SF), "id_a", "id_b") == [w[:2] for w in want if w[2 + k]]
    ring = lambda x: [(x[1], x[2]), (x[3], x[2]), (x[3], x[4]), (x[1], x[4])]
    matrices = sorted((a[0], b[0], K.relate(K.Shape("POLYGON", [[ring(a)]]), K.Shape("POLYGON", [[ring(b)]]))) for a, b in box_pairs(boxes))
    assert rows(QUERIES["q_pred_relate"](spark, SF), "id_a", "id_b", "matrix") == matrices


def test_box_unions_of_all_pairs(spark, boxes):
    area = lambda x: (x[3] - x[1]) * (x[4] - x[2])
    shared = lambda a, b: (min(a[3], b[3]) - max(a[1], b[1])) * (min(a[4], b[4]) - max(a[2], b[2]))
    want = sorted((a[0], b[0], float(area(a) + area(b) - shared(a, b))) for a, b in box_pairs(boxes))
    assert rows(QUERIES["q_combined_boxes"](spark, SF), "id_a", "id_b", "union_area") == want


@pytest.fixture(scope="module")
def polygons(spark):
    return {r.id: [(p.x, p.y) for p in r.ring] for r in carriers.polygons(spark, SF).select("id", "ring").collect()}


def test_nearest_polygons_of_all_customers(spark, polygons):
    shapes = {i: K.Shape("POLYGON", [[r]]) for i, r in polygons.items()}
    want = []
    for c in carriers.customer_points(spark, SF).collect():
        p = (c.x, c.y)
        found = {i: 0.0 if s.locate(p) < 2 else round(min(K.point_segment(p, *e) for e in s.segments), 3) for i, s in shapes.items()}
        least = min(found.values())
        want += [(c.c_custkey, i, d) for i, d in found.items() if d == least]
    got = rows(QUERIES["q_pred_distance"](spark, SF), "c_custkey", "id", "distance")
    assert [r[:2] for r in got] == [w[:2] for w in sorted(want)]
    assert [r[2] for r in got] == pytest.approx([w[2] for w in sorted(want)], abs=0.002)
    assert {r[0] for r in got} == {c.c_custkey for c in carriers.customer_points(spark, SF).collect()}


def test_crossings_of_all_paths_and_polygons(spark, polygons):
    paths = {}
    for r in sorted(carriers.linestrings(spark, SF).collect(), key=lambda r: (r.user_id, r.j)):
        paths.setdefault(r.user_id, []).append((r.x * 400 - 143600, r.y * 100 - 80000))
    shapes = [(i, K.Shape("POLYGON", [[r]]), min(x for x, _ in r), max(x for x, _ in r), min(y for _, y in r), max(y for _, y in r)) for i, r in polygons.items()]
    want = []
    for user, path in paths.items():
        edges = [(a, b) for a, b in zip(path, path[1:], strict=False) if a != b]
        for i, shape, x0, x1, y0, y1 in shapes:
            near = [(a, b) for a, b in edges if min(a[0], b[0]) <= x1 and x0 <= max(a[0], b[0]) and min(a[1], b[1]) <= y1 and y0 <= max(a[1], b[1])]
            found = [K.relate(K.Shape("LINESTRING", [[list(e)]]), shape) for e in near]
            if any(m[0] != "F" for m in found) and (any(m[2] != "F" for m in found) or len(near) < len(edges)):
                want.append((user, i))
    assert len({i for _, i in want}) > 1
    assert rows(QUERIES["q_pred_crosses"](spark, SF), "user_id", "id") == sorted(want)


def test_crossings_that_touch(spark):
    square = [(0.0, 0.0), (10.0, 0.0), (10.0, 10.0), (0.0, 10.0)]
    paths = {
        1: [(2, 2), (8, 8), (3, 4)], 2: [(-5, -5), (15, 15)], 3: [(-5, 5), (5, -5)], 4: [(0, 2), (0, 8)], 5: [(5, 5), (10, 10), (20, 20)],
        6: [(0, 0), (10, 10)], 7: [(-5, 0), (15, 0)], 8: [(2, 2), (5, 5), (5, 5), (5000, 5)], 9: [(5, 5), (10, 5), (10, 8), (20, 8)], 10: [(0, 0), (10, 10), (10, 9000)],
    }
    edges = [(u, j, *map(float, (*a, *b))) for u, p in paths.items() for j, (a, b) in enumerate(zip(p, p[1:], strict=False))]
    shapes = spark.createDataFrame([(1, [{"x": x, "y": y} for x, y in square])], "id bigint, ring array<struct<x:double,y:double>>")
    got = rows(overlay.path_crossings(spark.createDataFrame(edges, "user_id bigint, j bigint, x1 double, y1 double, x2 double, y2 double"), shapes), "user_id", "id")
    assert got == sorted((u, 1) for u, p in paths.items() if K.predicate("crosses", K.Shape("LINESTRING", [[p]]), K.Shape("POLYGON", [[square]])))


@pytest.fixture
def documents(spark, tmp_path):
    """Texts with tabs, quotes, line ends, no language, and none at all."""
    texts = [(1, "plain", "en"), (2, 'a "quoted\tword" here\nand "one\tmore', "en"), (3, '"', None), (4, "\t\n\t", "fr"), (5, "", "en"), (6, None, "en"), (7, "Äpfel und Öl " * 40 + '"\n"', "de")]
    spark.createDataFrame(texts, "doc_id bigint, text string, lang string").write.parquet(str(tmp_path / "documents.parquet"))
    return str(tmp_path), [x[:2] for x in texts if x[1] is not None]


def test_fields_of_all_documents(spark, documents):
    where, texts = documents
    assert rows(QUERIES["fm_csv_fields"](spark, where), "key", "separators") == [(k, 2 * len(x.split("\n"))) for k, x in texts]


def test_fields_are_read_back(documents):
    machine = csv_machine()
    for _, text in documents[1]:
        out = io.StringIO()
        csv.writer(out, delimiter="\t", quoting=csv.QUOTE_ALL, lineterminator="\n").writerows([x, "1"] for x in text.split("\n"))
        assert len(machine.serial(out.getvalue().encode())[1]) == sum(len(r) for r in csv.reader(io.StringIO(out.getvalue()), delimiter="\t"))


def test_strings_of_all_languages(spark, documents):
    where, texts = documents
    want = [(k, x[:10].upper(), sum(c not in "aeiou" for c in x), len(x.split(" "))) for k, x in texts]
    assert rows(QUERIES["fn_string"](spark, where), "doc_id", "head", "n", "words") == want


def test_depth_with_long_self_closing_tags(spark, tmp_path):
    path = '<path d="' + "M0 0 " * 400 + '"/>'
    pages = [
        (1, "<div><svg>" + path * 5 + "</svg><p>x</p></div>", 2), (2, path, 0), (3, "<div>" + path + "<b><i></i></b></div>", 3), (4, "<div><br/><x/><y /></div><p>", 1),
        (5, '<div><use href="a/b"></use><input type="' + "z" * 300 + '"></div>', 2), (6, "<script>" + "var a = '<b/>';" * 30 + "</script><p/>", 1), (7, "</p></p><q/>", -1), (8, "<a>1 > 0 /></a>", 1),
    ]
    spark.createDataFrame([p[:2] for p in pages], "page_id bigint, html string").write.parquet(str(tmp_path / "pages.parquet"))
    assert rows(QUERIES["fm_depth_max"](spark, str(tmp_path)), "page_id", "depth") == [(p[0], p[2]) for p in pages]


def test_edges_in_cells_are_not_broadcast(spark, monkeypatch):
    """A small table of edges becomes a large one of cells: it goes through a shuffle, not through the driver."""
    plans = []

    def noted(df, cut=overlay.cut):
        plans.append(df._jdf.queryExecution().executedPlan().toString())
        return cut(df)

    monkeypatch.setattr(overlay, "cut", noted)
    edges = spark.createDataFrame([(1, 0, -170000.0, -70000.0, 170000.0, 70000.0)], "user_id bigint, j bigint, x1 double, y1 double, x2 double, y2 double")
    shapes = spark.createDataFrame([(7, [{"x": -500.0, "y": -500.0}, {"x": 500.0, "y": -500.0}, {"x": 0.0, "y": 700.0}])], "id bigint, ring array<struct<x:double,y:double>>")
    assert [tuple(r) for r in overlay.path_crossings(edges, shapes).collect()] == [(1, 7)]
    assert "SortMergeJoin" in plans[1] and "Broadcast" not in plans[1]


def test_areas_of_boxes_are_settled_as_columns(spark):
    """Boxes that touch, nest, turn either way or begin anywhere need no exact kernel; all other rings still go through it."""
    box = lambda x0, y0, x1, y1: [(x0, y0), (x1, y0), (x1, y1), (x0, y1)]
    whole = [box(0, 0, 10, 10), box(10, 0, 20, 10), box(10, 10, 30, 30), box(2, 2, 8, 8), box(0, 0, 10, 10)[::-1], box(5, -5, 15, 5)[2:] + box(5, -5, 15, 5)[:2], box(0, 3, 10, 6), box(-40, -40, 900, 900)]
    other = [box(0.5, 0.5, 9.5, 9.5), [(0, 0), (10, 0), (0, 10)], [(0, 0), (5, 0), (10, 0), (10, 10), (0, 10)], [(5, 0), (10, 5), (5, 10), (0, 5)]]
    rings = dict(enumerate([[(float(x), float(y)) for x, y in r] for r in whole + other]))
    shapes = spark.createDataFrame([(i, [{"x": x, "y": y} for x, y in r]) for i, r in rings.items()], "id bigint, ring array<struct<x:double,y:double>>")
    side = G.boxed(G.bound(shapes))
    assert [r.id for r in side.where("box is not null").orderBy("id").collect()] == list(range(len(whole)))
    pairs = G.candidates(side, G.boxed(G.bound(shapes)), 500, extra=F.col("a.id") < F.col("b.id"))
    met = rows(pairs, "id_a", "id_b")
    assert len(met) > 50
    for op in overlay.OPS:
        want = [(i, j, round(float(K.overlay_area_rings(rings[i], rings[j], op)), 3)) for i, j in met]
        assert rows(overlay.pair_areas(pairs, op), "id_a", "id_b", f"{op}_area") == want
        assert rows(overlay.pair_areas(pairs.drop("box_a", "box_b"), op), "id_a", "id_b", f"{op}_area") == want


def test_pairs_of_a_small_table_are_dealt_out(spark):
    """The boxes are one small file, but their pairs grow with its square: no task may hold all of them."""
    plan = QUERIES["q_combined_boxes"](spark, SF)._jdf.queryExecution().executedPlan().toString()
    assert "SortMergeJoin" in plan and "Broadcast" not in plan
