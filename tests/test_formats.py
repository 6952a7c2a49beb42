import json

import pytest
from pyspark.sql import functions as F

from rawspatial import carriers, synth
from rawspatial.formats import geojson, osmxml, wkt
from rawspatial.plans import tree

SF = "/root/testdata/sf0.001"


@pytest.fixture(scope="module")
def shapes(spark):
    return carriers.polygons(spark, SF).where("id < 60").cache()


@pytest.fixture(scope="module")
def want(shapes):
    return rows(shapes)


def rows(df):
    return sorted((r.id, tuple((p.x, p.y) for p in r.ring)) for r in df.select("id", "ring").collect())


@pytest.fixture(scope="module")
def path(shapes, tmp_path_factory):
    p = str(tmp_path_factory.mktemp("geo") / "json")
    geojson.write(shapes, p, 2)
    return p


@pytest.mark.parametrize(("mode", "size"), [("serial", 1), ("resync", 1 << 20), ("resync", 3000), ("resync", 601), ("speculate", 1 << 20), ("speculate", 4096), ("speculate", 333), ("auto", 1 << 20)])
def test_modes_agree_for_any_blocks(spark, path, want, mode, size):
    assert rows(geojson.read(spark, path, mode, size)) == want


def test_every_cut_of_a_small_file(spark, shapes, tmp_path):
    p = str(tmp_path / "small")
    few = shapes.where("id < 4")
    geojson.write(few, p, 1)
    for size in (3, 64):
        assert rows(geojson.read(spark, p, "speculate", size)) == rows(few)


def test_wrong_guesses_are_repaired(spark, path, want):
    r = geojson.repairs(spark, path, 3000).first()
    assert r.kept == len(want) < r.markers


MODES = [("serial", 1), ("resync", 1 << 20), ("resync", 700), ("resync", 90), ("speculate", 1 << 20), ("speculate", 300), ("speculate", 41)]


@pytest.mark.parametrize("style", ["compact", "mixed", "lines"])
def test_renderings(spark, shapes, tmp_path, style):
    few = shapes.where("id < 12")
    geojson.write(few, str(tmp_path / style), 2, style)
    for mode, size in MODES:
        assert rows(geojson.read(spark, str(tmp_path / style), mode, size)) == rows(few), (mode, size)


SHAPES = [
    ("Point", [1, 2], [[[(1, 2)]]]), ("MultiPoint", [[1, 2], [3, 4]], [[[(1, 2), (3, 4)]]]), ("LineString", [[0, 0], [2, 2]], [[[(0, 0), (2, 2)]]]),
    ("Polygon", [[[0, 0], [4, 0], [4, 4], [0, 0]]], [[[(0, 0), (4, 0), (4, 4)]]]), ("Point", [], []),
]


def test_files_as_users_have_them(spark, tmp_path):
    """Bare features, further members, points, collections, text and missing ids, empty collections: every mode alike."""
    whole = [{"type": "Feature", "id": i, "geometry": {"type": k, "coordinates": c}, "properties": None} for i, (k, c, _) in enumerate(SHAPES)]
    gathered = {"type": "GeometryCollection", "geometries": [{"type": k, "coordinates": c} for k, c, _ in SHAPES[:4]]}
    whole += [{"properties": {"a": [1, {"b": 2}]}, "geometry": gathered, "type": "Feature", "id": "node/7"}, {"type": "Feature", "id": "12", "geometry": {"type": "GeometryCollection", "geometries": [gathered, whole[0]["geometry"]]}}]
    whole += [{"geometry": whole[0]["geometry"], "type": "Feature"}, {"type": "Feature", "id": 40, "geometry": None}]
    members = [(str(f.get("id")) if "id" in f else None) for f in whole if f["geometry"]]
    files = {
        "bare.json": json.dumps(whole[0]), "behind.json": json.dumps({"geometry": whole[3]["geometry"], "properties": {"x": 1}, "type": "Feature", "id": 3}) + "\n", "empty.json": '{"type":"FeatureCollection","features":[ ]}',
        "more.json": json.dumps({"name": "x", "bbox": [0, 0, 1, 1], "links": [{"href": "a"}], "type": "FeatureCollection", "features": whole, "crs": {"type": "name"}}, separators=(",", ":")), "none.json": "",
    }
    for name, text in files.items():
        (tmp_path / name).write_text(text)
    gather = [p for *_, parts in SHAPES[:4] for p in parts]
    want = sorted(((k, parts) for k, parts in [*zip(map(str, range(5)), [s[2] for s in SHAPES], strict=True), ("node/7", gather), ("12", [*gather, [[(1, 2)]]]), (None, SHAPES[0][2]), ("0", SHAPES[0][2]), ("3", SHAPES[3][2])]), key=str)
    assert len(members) == len(want) - 2
    for mode, size in MODES:
        got = geojson.read(spark, str(tmp_path), mode, size).collect()
        assert sorted(((r.key, [[[(p.x, p.y) for p in q] for q in part] for part in r.parts]) for r in got), key=str) == want, (mode, size)
        assert {r.key: r.id for r in got}["node/7"] is None and {r.key: r.id for r in got}["12"] == 12


def test_markers_that_are_not_seen(spark, shapes, tmp_path):
    """A letter of some markers is escaped: the gaps show it, and the file is read by speculation."""
    few = shapes.where("id < 20")
    geojson.write(few, str(tmp_path / "a"), 1)
    text = next((tmp_path / "a").glob("part-*")).read_text()
    for places in ((0,), (3,), (7, 8), tuple(range(24)), (len(text),)):
        marks = [m.start() for m in geojson.re.finditer(geojson.FEATURE, text)]
        changed = list(text)
        for k in places:
            if k < len(marks):
                changed[marks[k] + 2] = "\\u0079"
        (tmp_path / "b.json").write_text("".join(changed))
        for size in (1 << 20, 500, 64):
            assert rows(geojson.read(spark, str(tmp_path / "b.json"), "resync", size)) == rows(few), (places, size)
    assert geojson.objects_resync(spark, str(tmp_path / "b.json"), 500, check=False).count() >= len(rows(few))


def plan(df):
    return df._jdf.queryExecution().executedPlan().toString()


def test_no_text_is_shuffled(spark, path):
    """Above the scan of whole blocks only fragments are exchanged; what carries text is not exchanged at all."""
    text = plan(geojson.objects_speculate(spark, path, 4096))
    carried = [line for line in text.splitlines() if "data#" in line]
    assert carried and not any("Exchange" in line or "Sort" in line for line in carried)
    assert "SortMergeJoin" not in text and text.count("BatchScan") == 2
    below = text[: text.index("BroadcastHashJoin")]
    assert "Exchange" not in below and "MapInArrow" in below
    assert "Exchange" not in plan(geojson.objects_resync(spark, path, 4096)).replace("BroadcastExchange", "")


@pytest.mark.parametrize("size", [1 << 20, 400, 120])
def test_nested_features_with_geometry(spark, tmp_path, size):
    """Whole features inside properties, before and behind the outer one's marker, in any blocks."""
    point = '"geometry": {"type": "LineString", "coordinates": [[1, 2], [3, 4]]}'
    inner = lambda i: f'{{{geojson.MARKER}, "id": {900 + i}, {point}}}'
    features = [
        f'{{"properties": {{"a": {inner(i)}, "b": [{inner(i)}, {{"c": "x"}}]}}, {geojson.MARKER}, "id": {i}, {point}}}' if i % 2 else f'{{{geojson.MARKER}, {point}, "id": {i}, "properties": {{"a": {inner(i)}}}}}'
        for i in range(12)
    ]
    (tmp_path / "f.json").write_text('{"type": "FeatureCollection", "features": [' + ",\n ".join(features) + "]}")
    for mode in ("resync", "speculate"):
        assert sorted(r.id for r in geojson.read(spark, str(tmp_path / "f.json"), mode, size).collect()) == list(range(12))


def test_anchored_blocks(spark, path, want):
    assert rows(geojson.parse(geojson.objects_speculate(spark, path, 5000, anchor=","))) == want


def test_metadata_filter_and_errors(spark, path, want):
    only = F.get_json_object("properties", "$.status") == "F"
    assert 0 < geojson.read(spark, path, props=only).count() < len(want)
    bad = spark.createDataFrame([("p", 5, 9, '{"type": "Feature", "geometry": {"type": "Polygon"'), ("p", 20, 9, '{"type": "Feature", "id": 1, "geometry": null}')], "path string, off bigint, len bigint, data string")
    assert geojson.parse(bad).count() == 0
    kept = geojson.parse(bad, errors="quarantine").collect()
    assert [r.off for r in kept] == [5, 20] and all(r.ring is None for r in kept)
    with pytest.raises(Exception, match="no feature at byte"):
        geojson.parse(bad, errors="raise").collect()


def test_kinds_of_geojson(spark):
    kinds = [
        ("MultiPolygon", [[[[0, 0], [1, 0], [1, 1], [0, 0]]], [[[5, 5], [6, 5], [6, 6], [5, 5]]]], 2), ("LineString", [[0, 0], [2, 2]], 1),
        ("MultiLineString", [[[0, 0], [1, 1]], [[2, 2], [3, 3]]], 2), ("MultiPoint", [[1, 2]], 1), ("Polygon", [[[0, 0], [4, 0], [4, 4], [0, 0]], [[1, 1], [2, 1], [2, 2], [1, 1]]], 1),
    ]
    data = [("p", i, 1, json.dumps({"type": "Feature", "id": i, "geometry": {"type": k, "coordinates": c}})) for i, (k, c, _) in enumerate(kinds)]
    got = geojson.parse(spark.createDataFrame(data, "path string, off bigint, len bigint, data string")).orderBy("id").collect()
    assert [len(r.parts) for r in got] == [n for *_, n in kinds] and len(got[4].parts[0]) == 2


def test_wkt_wkb_and_map_xml(spark, shapes, want, tmp_path):
    wkt.write_text(shapes, str(tmp_path / "wkt"))
    assert rows(wkt.read_text(spark, str(tmp_path / "wkt"))) == want
    plain = shapes.select("id", F.lit("POLYGON").alias("kind"), F.array(F.array("ring")).alias("parts"))
    for form in ("wkt", "wkb"):
        back = wkt.parsed(wkt.rendered(plain, "id", "kind", "parts", form), "id", form, form)
        assert rows(back.select("id", F.col("parts")[0][0].alias("ring"))) == want
    osmxml.write(shapes, str(tmp_path / "osm"))
    assert rows(osmxml.read(spark, str(tmp_path / "osm"))) == want
    assert osmxml.read_relations(spark, str(tmp_path / "osm")).select(F.sum(F.size("parts"))).first()[0] == len(want)


@pytest.mark.parametrize("little", [True, False])
def test_wkb_kinds(little):
    for kind, parts in (("POINT", [[[(1.0, 2.0)]]]), ("LINESTRING", [[[(0.0, 0.0), (1.0, 1.0)]]]), ("MULTIPOINT", [[[(1.0, 2.0), (3.0, 4.0)]]]), ("MULTIPOLYGON", [[[(0.0, 0.0), (1.0, 0.0), (1.0, 1.0)]]]), ("MULTILINESTRING", [[[(0.0, 0.0), (1.0, 1.0)]], [[(2.0, 2.0), (3.0, 3.0)]]])):
        assert wkt.parse_binary(wkt.binary(kind, parts, little)) == [(kind, parts)]
        assert wkt.parse(wkt.text(kind, parts)) == [(kind, parts)]


def test_synthetic_sizes(spark):
    even = synth.synth(spark, 100, 0.0, 160_000).select(F.size("ring").alias("k")).agg(F.min("k"), F.max("k")).first()
    assert tuple(even) == (100, 100)
    wide = synth.synth(spark, 400, 2.0, 640_000).select(F.max(F.size("ring"))).first()[0]
    assert wide > 500


def test_plan_tree(spark, shapes):
    p = tree.containment_plan(lambda: shapes, lambda d: d.where("id < 50"), lambda d: d.select("id"))
    assert p.pipelines() == [["parse", "filter", "aggregate"]] and p.root.grain(p.root.inputs[0]) == "edge"
    assert p.build().count() == shapes.where("id < 50").count()
    j = tree.join_plan(lambda: shapes, lambda: shapes, lambda a, b: a.join(b, "id"), lambda d: d)
    assert j.pipelines() == [["parse left"], ["parse right"], ["grid join", "finish"]]


@pytest.mark.parametrize("style", ["spaced", "lines"])
def test_serial_holds_a_piece_and_one_feature(spark, shapes, tmp_path, style):
    """The serial reader never asks for more than a step, and features come out before the file is read."""
    import io

    geojson.write(shapes.where("id < 40"), str(tmp_path / style), 1, style)
    data = next((tmp_path / style).glob("part-*")).read_bytes()
    level = geojson.feature_depth(lambda n: data[:n])
    want = None
    for step in (len(data), 4096, 777, 64, 3):
        asked = []

        class File(io.BytesIO):
            def read(self, n=-1):
                asked.append(n)
                return super().read(n)

        f, got, early = File(data), [], 0
        for found in geojson.in_order(f, level, step):
            got += found
            early += f.tell() < len(data)
        assert set(asked) == {step} and (early or step == len(data))
        assert all(data[o : o + len(d)] == d for o, d in got)
        want = want or got
        assert got == want and len(got) == len(rows(shapes.where("id < 40")))
    with pytest.raises(ValueError, match="breaks off"):
        list(geojson.in_order(io.BytesIO(data[: len(data) // 2]), level, 100))
