import math
import random

from pyspark.sql import functions as F

from rawspatial.functions import columns as C
from rawspatial.functions import kernels as K


def polygon(*rings):
    return K.Shape("POLYGON", [list(rings)])


def box(x0, y0, x1, y1):
    return [(x0, y0), (x1, y0), (x1, y1), (x0, y1)]


def star(rng):
    while True:
        n, c = rng.randint(3, 8), (rng.randint(-5, 5), rng.randint(-5, 5))
        turns = sorted(rng.random() * 2 * math.pi for _ in range(n))
        ring = K.exact_ring([(c[0] + round(rng.randint(2, 9) * math.cos(t)), c[1] + round(rng.randint(2, 9) * math.sin(t))) for t in turns])
        if len(ring) > 2 and K.is_simple(ring, True) and K.signed_area2(ring):
            return ring


def test_hand_cases():
    outer, inner = polygon(box(0, 0, 10, 10)), polygon(box(2, 2, 4, 4))
    assert K.relate(outer, inner) == "212FF1FF2" and K.predicate("contains", outer, inner) and K.predicate("within", inner, outer)
    assert K.predicate("touches", polygon(box(0, 0, 1, 1)), polygon(box(1, 0, 2, 1)))
    assert not K.predicate("overlaps", polygon(box(0, 0, 1, 1)), polygon(box(1, 1, 2, 2)))
    turned = polygon(box(0, 0, 10, 10)[2:] + box(0, 0, 10, 10)[:2])
    assert K.predicate("equals", outer, turned) and K.predicate("equals", outer, polygon(box(0, 0, 10, 10)[::-1]))
    holed = polygon(box(0, 0, 10, 10), box(3, 3, 6, 6))
    assert not K.predicate("within", K.Shape("POINT", [[[(4, 4)]]]), holed) and K.predicate("within", K.Shape("POINT", [[[(1, 1)]]]), holed)
    line = K.Shape("LINESTRING", [[[(-5, 5), (5, 5)]]])
    assert K.predicate("crosses", line, outer) and K.relate(line, outer) == "1010F0212"
    assert K.hull([(0, 0), (1, 1), (2, 2)]) == [(0, 0), (2, 2)] and K.hull([(3, 3)]) == [(3, 3)]
    assert K.predicate("disjoint", K.Shape("POLYGON", []), outer)
    assert K.distance(polygon(box(0, 0, 1, 1)), polygon(box(4, 5, 6, 6))) == 5.0


def test_overlay_against_inclusion_and_exclusion():
    rng = random.Random(1)
    for _ in range(300):
        a, b = polygon(star(rng)), polygon(star(rng))
        i, u, d, s = (K.overlay_area(a, b, o) for o in ("intersection", "union", "difference", "symdifference"))
        assert i + u == K.area(a) + K.area(b) and d == K.area(a) - i and s == u - i
        for op, want in (("intersection", i), ("union", u), ("difference", d)):
            parts = K.overlay(a, b, op)
            assert sum(K.signed_area2(p[0]) + sum(K.signed_area2(h) for h in p[1:]) for p in parts) == 2 * want
        m = K.relate(a, b)
        assert (m[0] != "F") == (i > 0) and (m[2] != "F") == (d > 0)
        assert K.relate(b, a) == "".join(m[3 * c + r] for r in range(3) for c in range(3))


def test_unions_agree_and_monte_carlo():
    rng = random.Random(2)
    shapes = [polygon(star(rng)) for _ in range(7)]
    tree, serial = K.union_all(shapes), K.union_serial(shapes)
    assert K.area(tree) == K.area(serial)
    hits = sum(any(s.locate(p) < 2 for s in shapes) for p in ((rng.uniform(-15, 15), rng.uniform(-15, 15)) for _ in range(4000)))
    assert abs(hits / 4000 * 900 - float(K.area(tree))) < 45


def test_buffer():
    parts = K.buffer("POLYGON", [[box(0, 0, 10, 20)]], 2, square_caps=True)
    assert K.area(K.Shape("MULTIPOLYGON", parts)) == 14 * 24
    bent = K.buffer("LINESTRING", [[[(0, 0), (10, 0), (10, 10)]]], 1, k=64)
    assert abs(float(K.area(K.Shape("MULTIPOLYGON", bent))) - (20 * 2 + math.pi + 1 - (1 - math.pi / 4) - 1 + 0)) < 0.6


def test_columns_equal_kernels(spark):
    rng = random.Random(3)
    rows = [(i, [{"x": float(x), "y": float(y)} for x, y in star(rng)], [{"x": float(x), "y": float(y)} for x, y in star(rng)]) for i in range(120)]
    ring = "array<struct<x:double,y:double>>"
    frame = spark.createDataFrame(rows, f"id bigint, a {ring}, b {ring}")
    got = frame.select("id", C.st_intersects("a", "b").alias("hit"), C.st_area("a").alias("area"), C.st_area(C.polygon_from_wkt(C.st_astext("a"))).alias("again")).collect()
    shape = lambda r: polygon([(p["x"], p["y"]) for p in r])
    for r in got:
        a, b = shape(rows[r.id][1]), shape(rows[r.id][2])
        assert r.hit == K.predicate("intersects", a, b) and r.area == r.again == float(K.area(a))


def test_known_distances(spark):
    row = spark.range(1).select(*[C.dist(F.lit(x1), F.lit(y1), F.lit(x2), F.lit(y2), m) for x1, y1, x2, y2 in ((0.0, 0.0, 1.0, 0.0), (0.0, 0.0, 0.0, 1.0), (5.0, 5.0, 5.0, 5.0)) for m in ("spherical", "andoyer")]).first()
    want = (111195.08, 111319.49, 111195.08, 110574.39, 0.0, 0.0)
    assert all(abs(a - b) < 3 for a, b in zip(row, want))


def test_areas_of_many_pairs(monkeypatch):
    """Pairs side by side give what the exact kernel gives, whole or not, apart, nested, touching; the kernel sees few of them."""
    import math
    import random

    import pyarrow as pa

    from rawspatial.operators import overlay

    r = random.Random(5)

    def star(n, x, y, size, whole=True):
        ring = [(x + r.uniform(0.2, 1) * size * math.cos(2 * math.pi * i / n), y + r.uniform(0.2, 1) * size * math.sin(2 * math.pi * i / n)) for i in range(n)]
        ring = [(float(round(p)), float(round(q))) for p, q in ring] if whole else ring
        return ring[::-1] if r.random() < 0.3 else ring

    box = lambda x, y, w, h: [(x, y), (x + w, y), (x + w, y + h), (x, y + h)]
    free = [(star(r.randint(4, 8), 100000, -70000, 500), star(r.randint(4, 8), 100000 + r.randint(-600, 600), -70000 + r.randint(-600, 600), 500)) for _ in range(300)]
    odd = [(box(*(float(r.randint(0, 4)) for _ in range(2)), r.randint(1, 4), r.randint(1, 4)), box(*(float(r.randint(0, 4)) for _ in range(2)), r.randint(1, 4), r.randint(1, 4))) for _ in range(200)]
    odd += [(star(5, 0, 0, 3), star(6, 1, 1, 3)) for _ in range(60)] + [(star(5, 0, 0, 300, False), star(6, 90, 80, 300, False)) for _ in range(20)]
    odd += [(free[0][0], free[0][0]), (box(0.0, 0.0, 100, 100), box(10.0, 10.0, 5, 5)), (box(0.0, 0.0, 1e7, 1e7), star(7, 0, 0, 9e6)), ([(0.0, 0.0), (1.0, 1.0)], box(0.0, 0.0, 2, 2))]
    kind = pa.list_(pa.struct([("x", pa.float64()), ("y", pa.float64())]))
    column = lambda rings: pa.array([[{"x": x, "y": y} for x, y in ring] for ring in rings], kind)
    exact, calls = overlay.K.overlay_area_rings, []
    monkeypatch.setattr(overlay.K, "overlay_area_rings", lambda *a: calls.append(1) or exact(*a))
    for op in overlay.OPS:
        for pairs in (free, free + odd, odd[:1] + free[:2]):
            calls.clear()
            got = overlay.areas(column([a for a, _ in pairs]), column([b for _, b in pairs]), op, 3)
            assert len(calls) < len(pairs) / 10 or pairs is not free
            assert got == [round(float(exact(a, b, op)), 3) for a, b in pairs], op


def test_meeting_of_many_pairs(spark, monkeypatch):
    """Side by side as by the column expression, for rings apart, nested, touching, of one point, and long ones in steps."""
    import random

    from rawspatial.functions import columns as C
    from rawspatial.operators import gridjoin

    r = random.Random(9)
    ring = lambda n, at, size: [(float(at + r.randint(-size, size)), float(at + r.randint(-size, size))) for _ in range(n)]
    pairs = [(ring(r.randint(1, 7), 0, s), ring(r.randint(1, 7), r.randint(0, 5), s)) for s in (2, 5, 40) for _ in range(150)]
    pairs += [([(0.0, 0.0), (9.0, 0.0), (9.0, 9.0), (0.0, 9.0)], [(2.0, 2.0), (3.0, 2.0), (3.0, 3.0)]), ([(0.5, 0.25), (0.75, 0.5), (0.5, 1.0)], [(0.5, 1.0), (2.0, 2.0), (0.0, 2.0)])]
    rows = spark.createDataFrame([(i, -i, *([{"x": x, "y": y} for x, y in p] for p in both)) for i, both in enumerate(pairs)], "id_a bigint, id_b bigint, ring_a array<struct<x:double,y:double>>, ring_b array<struct<x:double,y:double>>")
    want = {x.id_a for x in rows.where(C.st_intersects("ring_a", "ring_b")).collect()}
    table = rows.toArrow().combine_chunks()
    for edges in (1 << 20, 50, 1):
        monkeypatch.setattr(gridjoin, "EDGES", edges)
        hit = gridjoin.meeting(*(table.column(c).combine_chunks() for c in ("ring_a", "ring_b")))
        assert {i for i, h in enumerate(hit) if h} == want and 50 < len(want) < len(pairs)
    kept = gridjoin.refine(rows)
    assert kept.schema == rows.schema and {x.id_a for x in kept.collect()} == want
    assert gridjoin.refine(rows, keep=False).columns == ["id_a", "id_b"]
