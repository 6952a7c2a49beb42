"""The fused fragment against json and plain sums, for every cut and any choice of cuts."""

import json
import math
import random

import pytest

from rawspatial.formats import geofused, geojson
from rawspatial.machine import fused

RING = [(-4, -3), (4, -3), (4, 3), (-4, 3)]
SUMS = ("xmin", "ymin", "xmax", "ymax")


def ring(rng, k):
    cx, cy = rng.randint(-9, 9), rng.randint(-9, 9)
    points = [[round(cx + rng.randint(1, 5) * math.cos(2 * math.pi * i / k), 2), round(cy + rng.randint(1, 5) * math.sin(2 * math.pi * i / k), 2)] for i in range(k)]
    return [*points, points[0]]


def feature(rng, i):
    """Members in any order, strings that look like structure, arrays and objects that look like geometry."""
    rings = [ring(rng, rng.randint(3, 6)) for _ in range(rng.choice([1, 1, 2]))]
    geometry = {"type": "Polygon", "coordinates": rings} if rng.random() < 0.8 else {"type": "MultiPolygon", "coordinates": [rings, [ring(rng, 4)]]}
    props = {"note": rng.choice(["a ] b", 'q"uo]te', "[1, 2]", '"geometry": {', "\\ ]"]), "arr": [[1, 2], [3, 4]], "o": {"geometry": {"x": [5, 6]}, "id": 77}}
    if rng.random() < 0.3:
        props["inner"] = {"type": "Feature", "id": 5, "geometry": {"type": "Point", "coordinates": [1, 2]}}
    members = [("type", "Feature"), ("geometry", None if rng.random() < 0.1 else geometry), ("properties", props)]
    if rng.random() < 0.9:
        members.append(("id", i if rng.random() < 0.8 else f"s]{i}"))
    rng.shuffle(members)
    return dict(members)


def plain(features):
    out = []
    for f in features:
        if f["geometry"]:
            c = f["geometry"]["coordinates"]
            rings = c if f["geometry"]["type"] == "Polygon" else [r for p in c for r in p]
            edges = [(p, q) for r in rings for p, q in zip(r, r[1:])]
            xs, ys = [p[0] for r in rings for p in r], [p[1] for r in rings for p in r]
            ident = f.get("id")
            out.append((ident if isinstance(ident, int) else None, sum(map(len, rings)), sum(p[0] * q[1] - q[0] * p[1] for p, q in edges), sum(math.dist(p, q) for p, q in edges), min(xs), min(ys), max(xs), max(ys)))
    return tidy(out)


def tidy(rows):
    return sorted((tuple(round(v, 5) + 0.0 if isinstance(v, float) else v for v in r) for r in rows), key=str)


def by_blocks(data, cuts):
    ref, state, rows = fused.Reference(RING), fused.State(), []
    level = geojson.feature_depth(lambda n: data[:n])
    for a, b in zip([0, *cuts], [*cuts, len(data)]):
        lifted = fused.lift(data[a:b], ref)
        before = state.lexer
        state, r, done = fused.step(state, lifted[before], level, ref)
        o = lifted[before].outs.get(r)
        for k in range(len(o["n"]) if o else 0):
            rows.append((int(o["id"][k]) if o["known"][k] else None, int(o["n"][k]), float(o["area2"][k]), float(o["perimeter"][k]), *(float(o[c][k]) for c in SUMS)))
        rows += [(i, f.n, f.area2, f.perimeter, *f.box) for i, f in done]
    return tidy(rows)


@pytest.mark.parametrize("seed", range(4))
def test_every_cut(seed):
    rng = random.Random(seed)
    for _ in range(12):
        features = [feature(rng, i) for i in range(rng.randint(0, 4))]
        tight = rng.choice([(",", ":"), (", ", ": ")])
        if features and rng.random() < 0.2:
            data = "\n".join(json.dumps(f, separators=tight) for f in features).encode()
        else:
            data = json.dumps({"type": "FeatureCollection", "bbox": [1, 2], "features": features}, separators=tight).encode()
        want = plain(features)
        places = [i + 1 for i, b in enumerate(data[:-1]) if b == 93]
        for cuts in [[], places, *([p] for p in places), *(sorted(rng.sample(places, rng.randint(0, len(places)))) for _ in range(8))]:
            assert by_blocks(data, cuts) == want, (cuts, data)


@pytest.mark.parametrize("size", [1 << 20, 300, 40, 7])
def test_measures_of_files(spark, tmp_path, size):
    rng = random.Random(7)
    features = [feature(rng, i) for i in range(40)]
    (tmp_path / "a.json").write_text(json.dumps({"type": "FeatureCollection", "features": features[:25]}))
    (tmp_path / "b.json").write_text("\n".join(json.dumps(f, separators=(",", ":")) for f in features[25:]))
    (tmp_path / "c.json").write_text('{"type":"FeatureCollection","features":[]}')
    rows = geofused.measures(spark, str(tmp_path), RING, size).collect()
    got = tidy((r.id, r.n, r.area, r.perimeter, r.xmin, r.ymin, r.xmax, r.ymax) for r in rows)
    assert got == tidy((i, n, abs(a) / 2, *rest) for i, n, a, *rest in plain(features))
    shapes = {r.id: r.ring for r in geojson.read(spark, str(tmp_path)).where("kind = 'POLYGON' and size(parts[0]) = 1").collect() if r.id is not None}
    hits = {r.id: r.intersects for r in rows}
    from rawspatial.functions import kernels as K

    ref = K.Shape("POLYGON", [[[(float(x), float(y)) for x, y in RING]]])
    for ident, points in shapes.items():
        assert hits[ident] == K.predicate("intersects", K.Shape("POLYGON", [[[(p.x, p.y) for p in points]]]), ref)


def test_text_is_read_once(spark, tmp_path):
    (tmp_path / "a.json").write_text(json.dumps({"type": "FeatureCollection", "features": [feature(random.Random(1), 1)]}))
    text = geofused.measures(spark, str(tmp_path), RING, 64)._jdf.queryExecution().executedPlan().toString()
    assert "BatchScan rawblocks" not in text and "SortMergeJoin" not in text


def test_small_blocks_share_tasks(spark, tmp_path):
    """Tasks grow with the text, not with the number of blocks; every block keeps its number and bytes."""
    from pyspark.sql import functions as F

    from rawspatial.sources import rawblocks

    text = bytes(range(32, 127)) * 3000
    for name, size in (("a", len(text)), ("b", 1000), ("c", 0)):
        (tmp_path / name).write_bytes(text[:size])
    got = rawblocks.read_blocks(spark, str(tmp_path), 1 << 10)
    assert got.rdd.getNumPartitions() == 2
    rows = got.orderBy("path", "block_id").collect()
    assert [r.block_id for r in rows] == [*range(-(-len(text) // 1024)), 0]
    assert b"".join(bytes(r.data) for r in rows[:-1]) == text and bytes(rows[-1].data) == text[:1000]
    many = rawblocks.Reader({"path": str(tmp_path), "blockBytes": str(rawblocks.TASK // 2)}).partitions()
    assert [[(r.start, r.stop) for r in p] for p in many] == [[(0, len(text))], [(0, 1000)]]
    assert rawblocks.read_blocks(spark, str(tmp_path / "c")).agg(F.count("*")).first()[0] == 0
