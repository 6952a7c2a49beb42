"""Set operations on pairs and on columns, through the exact kernels, in Arrow batches."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions import kernels as K
from ..schema import PARTS
from ..sources.folders import cut
from .gridjoin import EDGES, WHOLE, alike, assign_cells, bound, cell_of, points_of

OPS = ("intersection", "union", "difference", "symdifference")


def _ring(points) -> list:
    return [(p["x"], p["y"]) for p in points]


def _rings(column: pa.Array) -> list:
    """The rings of a column as lists of points, without a Python object a struct."""
    flat, lengths = column.flatten(), column.value_lengths().to_pylist()
    points, out, at = list(zip(flat.field("x").to_pylist(), flat.field("y").to_pylist(), strict=True)), [], 0
    for n in lengths:
        out.append(points[at : at + n])
        at += n
    return out


def _shares(cross, t, starts_in):
    """What share of each edge lies inside the other ring: between its crossings inside and outside take turns."""
    stops = np.sort(np.where(cross, t, 1.0), axis=-1)
    ends = np.ones((*stops.shape[:-1], 1))
    between = np.diff(np.concatenate([0 * ends, stops, ends], axis=-1), axis=-1)
    return np.where(starts_in, between[..., ::2].sum(axis=-1), between[..., 1::2].sum(axis=-1))


def _plain_areas(ax, ay, bx, by):
    """Areas of two rings and of their intersection, a row a pair, a bound of the error, and whether they hold: rings that
    only touch somewhere, or whose coordinates are not whole, are left to the exact kernel.

    The part of an edge that lies inside the other ring, times the cross product of its ends, is its part in Green's formula.
    """
    fits = np.ones(len(ax), bool)
    for v in (ax, ay, bx, by):
        fits &= ((np.abs(v) < WHOLE) & (v == np.floor(v))).all(axis=1)
    ox, oy = ax[:, :1], ay[:, :1]
    ax, ay, bx, by = ax - ox, ay - oy, bx - ox, by - oy
    after = lambda v: np.roll(v, -1, axis=1)
    px, py, qx, qy = ax[:, :, None], ay[:, :, None], after(ax)[:, :, None], after(ay)[:, :, None]
    cx, cy, dx, dy = bx[:, None, :], by[:, None, :], after(bx)[:, None, :], after(by)[:, None, :]
    o1, o3 = (qx - px) * (cy - py) - (qy - py) * (cx - px), (dx - cx) * (py - cy) - (dy - cy) * (px - cx)
    o2, o4 = np.roll(o1, -1, axis=2), np.roll(o3, -1, axis=1)
    cross = (np.sign(o1) * np.sign(o2) < 0) & (np.sign(o3) * np.sign(o4) < 0)
    lies = lambda p, q, r, s: (np.minimum(p, q) <= np.maximum(r, s)) & (np.minimum(r, s) <= np.maximum(p, q))
    touch = ~cross & (np.sign(o1) * np.sign(o2) <= 0) & (np.sign(o3) * np.sign(o4) <= 0) & lies(px, qx, cx, dx) & lies(py, qy, cy, dy)
    fits &= ~touch.any(axis=(1, 2))
    odd = lambda y, v, w, o: ((v <= y) & (y < w) & (o > 0)) | ((w <= y) & (y < v) & (o < 0))
    share = lambda o, u: o / np.where(cross, o - u, 1.0)
    in_a = _shares(cross, share(o3, o4), np.logical_xor.reduce(odd(py, cy, dy, o3), axis=2))
    in_b = _shares(cross.swapaxes(1, 2), share(o1, o2).swapaxes(1, 2), np.logical_xor.reduce(odd(cy, py, qy, o1), axis=1))
    parts_a, parts_b = ax * after(ay) - after(ax) * ay, bx * after(by) - after(bx) * by
    twice_a, twice_b = parts_a.sum(axis=1), parts_b.sum(axis=1)
    inter = np.sign(twice_a) * (parts_a * in_a).sum(axis=1) + np.sign(twice_b) * (parts_b * in_b).sum(axis=1)
    error = 64 * np.finfo(float).eps * (np.abs(parts_a).sum(axis=1) + np.abs(parts_b).sum(axis=1))
    return np.abs(twice_a) / 2, np.abs(twice_b) / 2, inter / 2, error, fits


def areas(left: pa.Array, right: pa.Array, op: str, digits: int) -> list[float]:
    """The area of a set operation on each pair of rings. Pairs with rings of equal length are reckoned side by side;
    where a rounded result is not certain, the exact kernel gives it."""
    (ax, ay, na, fa), (bx, by, nb, fb) = points_of(left), points_of(right)
    out, sure = np.zeros(len(na)), np.zeros(len(na), bool)
    for n, m, k in alike(na, nb, 3):
        if n * m <= EDGES:
            a, b = fa[k][:, None] + np.arange(n), fb[k][:, None] + np.arange(m)
            one, two, both, error, fits = _plain_areas(ax[a], ay[a], bx[b], by[b])
            v = {"intersection": both, "union": one + two - both, "difference": one - both, "symdifference": one + two - 2 * both}[op]
            scaled = np.abs(v) * 10.0**digits
            # no rounding border may lie within the error
            sure[k] = fits & (np.abs(scaled - np.floor(scaled) - 0.5) > 2 * error * 10.0**digits + 1e-6)
            out[k] = v
    found = [round(v, digits) for v in out.tolist()]
    rest = np.flatnonzero(~sure)
    if len(rest):
        for i, x, y in zip(rest.tolist(), _rings(left.take(pa.array(rest))), _rings(right.take(pa.array(rest))), strict=True):
            found[i] = round(float(K.overlay_area_rings(x, y, op)), digits)
    return found


def _box_area(op: str) -> Column:
    """The area of a set operation on box_a and box_b: a closed form, exact in doubles, also where sides touch."""
    a, b = F.col("box_a"), F.col("box_b")
    one, two = ((c["xmax"] - c["xmin"]) * (c["ymax"] - c["ymin"]) for c in (a, b))
    shared = lambda v: F.greatest(F.least(a[f"{v}max"], b[f"{v}max"]) - F.greatest(a[f"{v}min"], b[f"{v}min"]), F.lit(0.0))
    both = shared("x") * shared("y")
    return {"intersection": both, "union": one + two - both, "difference": one - both, "symdifference": one + two - 2 * both}[op]


def pair_areas(pairs: DataFrame, op: str, digits: int = 3) -> DataFrame:
    """id_a, id_b and the area of a set operation on ring_a and ring_b.

    Pairs that come with box_a and box_b, neither null, are settled as columns. The others are picked by one side at a time,
    so that the filters sink below the join of the pairs, and their rings go through the kernel.
    """
    name = f"{op}_area"

    def run(batches):
        for b in batches:
            out = areas(b.column("ring_a"), b.column("ring_b"), op, digits)
            yield pa.RecordBatch.from_arrays([b.column("id_a"), b.column("id_b"), pa.array(out, pa.float64())], names=["id_a", "id_b", name])

    rings, settled = pairs.select("id_a", "id_b", "ring_a", "ring_b"), None
    if "box_a" in pairs.columns:
        a, b = F.col("box_a").isNotNull(), F.col("box_b").isNotNull()
        settled = pairs.where(a & b).select("id_a", "id_b", _box_area(op).alias(name))
        rings = pairs.where(~a).unionByName(pairs.where(a & ~b)).select("id_a", "id_b", "ring_a", "ring_b")
    reckoned = rings.mapInArrow(run, f"id_a bigint, id_b bigint, {name} double")
    return reckoned if settled is None else settled.unionByName(reckoned)


def pair_shapes(pairs: DataFrame, op: str) -> DataFrame:
    """id_a, id_b and the parts of the result of a set operation."""
    kind = pa.list_(pa.list_(pa.list_(pa.struct([("x", pa.float64()), ("y", pa.float64())]))))

    def run(batches):
        for b in batches:
            out = []
            for x, y in zip(b.column("ring_a").to_pylist(), b.column("ring_b").to_pylist(), strict=True):
                parts = K.overlay(K.Shape("POLYGON", [[_ring(x)]]), K.Shape("POLYGON", [[_ring(y)]]), op)
                out.append([[[{"x": float(px), "y": float(py)} for px, py in r] for r in p] for p in parts])
            yield pa.RecordBatch.from_arrays([b.column("id_a"), b.column("id_b"), pa.array(out, kind)], names=["id_a", "id_b", "parts"])

    return pairs.select("id_a", "id_b", "ring_a", "ring_b").mapInArrow(run, f"id_a bigint, id_b bigint, parts {PARTS}")


def pair_predicates(pairs: DataFrame, names: tuple[str, ...]) -> DataFrame:
    """id_a, id_b and a column for each named relation; relate gives the matrix, distance a number."""

    def run(batches):
        for b in batches:
            rings = list(zip(_rings(b.column("ring_a")), _rings(b.column("ring_b")), strict=True))
            # one matrix a pair serves all relations
            found = [K.relate_rings(x, y) for x, y in rings] if set(names) - {"distance"} else []
            columns = []
            for n in names:
                if n == "relate":
                    columns.append(pa.array(found, pa.string()))
                elif n == "distance":
                    columns.append(pa.array([round(K.distance(K.Shape("POLYGON", [[x]]), K.Shape("POLYGON", [[y]])), 6) for x, y in rings], pa.float64()))
                else:
                    held = {m: K.holds(n, m, 2, 2) for m in set(found)}
                    columns.append(pa.array([held[m] for m in found], pa.bool_()))
            yield pa.RecordBatch.from_arrays([b.column("id_a"), b.column("id_b"), *columns], names=["id_a", "id_b", *names])

    kinds = {"relate": "string", "distance": "double"}
    return pairs.select("id_a", "id_b", "ring_a", "ring_b").mapInArrow(run, "id_a bigint, id_b bigint, " + ", ".join(f"{n} {kinds.get(n, 'boolean')}" for n in names))


def path_crossings(paths: DataFrame, shapes: DataFrame, size: int = 2000) -> DataFrame:
    """user_id, id of every path (edges: user_id, j, x1, y1, x2, y2) that crosses a polygon (id, ring).

    Edges go to the cells that they pass, polygons to those of their boxes. One edge that cuts a side inside both
    settles a pair; what only touches, or has an end inside, is left to the exact matrix.
    """
    e = paths.where("x1 <> x2 or y1 <> y2")
    g = cut(bound(shapes))
    low, high = g.agg(F.min("mbr.ymin"), F.max("mbr.ymax")).first()
    row = lambda v: cell_of(v, size)
    lo, hi = F.greatest(F.least("y1", "y2"), F.lit(low)), F.least(F.greatest("y1", "y2"), F.lit(high))
    rows = e.where(lo <= hi).withColumn("cy", F.explode(F.sequence(row(lo), row(hi))))
    # x of the edge where it enters and leaves the row; one more unit on either side than the rounding can take
    flat = F.col("y1") == F.col("y2")
    at = lambda y: F.col("x1") + (y - F.col("y1")) / F.when(flat, F.lit(1.0)).otherwise(F.col("y2") - F.col("y1")) * (F.col("x2") - F.col("x1"))
    within = lambda y: F.greatest(F.least("y1", "y2"), F.least(F.greatest("y1", "y2"), y))
    xa = F.when(flat, F.col("x1")).otherwise(at(within(F.col("cy").cast("double") * size)))
    xb = F.when(flat, F.col("x2")).otherwise(at(within((F.col("cy") + 1).cast("double") * size)))
    rows = rows.withColumn("cx", F.explode(F.sequence(row(F.least(xa, xb) - 1), row(F.greatest(xa, xb) + 1))))
    # estimates know nothing of the cells that an edge passes, so a side that looks small is not to be broadcast
    near = rows.join(assign_cells(g, size).hint("merge"), ["cx", "cy"])
    boxed = (F.least("x1", "x2") <= F.col("mbr.xmax")) & (F.col("mbr.xmin") <= F.greatest("x1", "x2")) & (F.least("y1", "y2") <= F.col("mbr.ymax")) & (F.col("mbr.ymin") <= F.greatest("y1", "y2"))
    sides = [(F.col("x2") - F.col("x1")) * (F.col(f"mbr.{y}") - F.col("y1")) - (F.col("y2") - F.col("y1")) * (F.col(f"mbr.{x}") - F.col("x1")) for x in ("xmin", "xmax") for y in ("ymin", "ymax")]
    near = near.where(boxed & (F.least(*sides) <= 0) & (F.greatest(*sides) >= 0))
    seen = cut(near.select("user_id", "id", "j", "x1", "y1", "x2", "y2", "ring").mapInArrow(_contacts, "user_id bigint, id bigint, j bigint, proper boolean"))
    sure = seen.where("proper").select("user_id", "id").distinct()
    rest = seen.where("not proper").select("user_id", "id", "j").distinct().join(sure, ["user_id", "id"], "left_anti")
    lines = rest.join(e, ["user_id", "j"]).groupBy("user_id", "id").agg(F.collect_list(F.array(*[F.struct(F.col(f"x{k}").alias("x"), F.col(f"y{k}").alias("y")) for k in (1, 2)])).alias("lines"))
    lines = lines.join(e.groupBy("user_id").agg(F.count("*").alias("n")), "user_id").join(g.select("id", "ring"), "id")
    exact = lines.select("user_id", "id", (F.col("n") > F.size("lines")).alias("far"), "lines", "ring").mapInArrow(_crossing, "user_id bigint, id bigint")
    return sure.unionByName(exact)


def _contacts(batches):
    """Edges that meet a ring or begin in it, and whether they cut a side inside both."""
    for b in batches:
        b = b.filter(pc.greater(pc.list_value_length(b.column("ring")), 0))
        if not b.num_rows:
            continue
        flat, n = b.column("ring").flatten(), b.column("ring").value_lengths().to_numpy()
        first = np.cumsum(n) - n
        after = np.arange(len(flat)) + 1
        after[first + n - 1] = first
        cx, cy = flat.field("x").to_numpy(), flat.field("y").to_numpy()
        dx, dy = cx[after], cy[after]
        ax, ay, bx, by = (np.repeat(b.column(c).to_numpy(), n) for c in ("x1", "y1", "x2", "y2"))
        turn = lambda px, py, qx, qy, rx, ry: np.sign((qx - px) * (ry - py) - (qy - py) * (rx - px))
        o1 = turn(ax, ay, bx, by, cx, cy)
        o2, o3, o4 = o1[after], turn(cx, cy, dx, dy, ax, ay), turn(cx, cy, dx, dy, bx, by)
        lies = lambda p, q, r, s: (np.minimum(p, q) <= np.maximum(r, s)) & (np.minimum(r, s) <= np.maximum(p, q))
        meet = lies(ax, bx, cx, dx) & lies(ay, by, cy, dy) & (o1 * o2 <= 0) & (o3 * o4 <= 0)
        odd = ((cy <= ay) & (ay < dy) & (o3 > 0)) | ((dy <= ay) & (ay < cy) & (o3 < 0))
        proper = np.logical_or.reduceat((o1 * o2 < 0) & (o3 * o4 < 0), first)
        kept = np.logical_or.reduceat(meet, first) | (np.add.reduceat(odd.astype(np.int64), first) % 2 == 1)
        yield pa.RecordBatch.from_arrays([b.column("user_id"), b.column("id"), b.column("j"), pa.array(proper)], names=["user_id", "id", "j", "proper"]).filter(pa.array(kept))


def _crossing(batches):
    """The crosses relation by the exact matrix; far: edges that do not meet the polygon lie in its exterior."""
    for b in batches:
        held = []
        for far, lines, ring in zip(b.column("far").to_pylist(), b.column("lines").to_pylist(), _rings(b.column("ring")), strict=True):
            m = K.relate(K.Shape("MULTILINESTRING", [[_ring(x) for x in lines]]), K.Shape("POLYGON", [[ring]]))
            held.append(K.holds("crosses", m[:2] + "1" + m[3:] if far else m, 1, 2))
        yield pa.RecordBatch.from_arrays([b.column("user_id"), b.column("id")], names=["user_id", "id"]).filter(pa.array(held, pa.bool_()))


def union_agg(df: DataFrame, group: str, mode: str = "tree", buckets: int = 16) -> DataFrame:
    """group and the area of the union of its rings. tree: buckets of a group unite first, then their unions.

    serial: one ordered phase a group after the pipeline, as where no associative form is used.
    """
    name = df.schema[group].dataType.simpleString()
    kind = pa.list_(pa.list_(pa.list_(pa.struct([("x", pa.float64()), ("y", pa.float64())]))))
    plain = lambda parts: [[[(p["x"], p["y"]) for p in r] for r in part] for part in parts]

    def unite(rows, how):
        shape = how([K.Shape("MULTIPOLYGON", plain(p)) for p in rows])
        return shape, [[[{"x": float(x), "y": float(y)} for x, y in r] for r in p] for p in K.stitch(shape.segments)]

    def partly(t: pa.Table) -> pa.Table:
        return pa.table({group: t.column(group)[:1], "parts": pa.array([unite(t.column("parts").to_pylist(), K.union_all)[1]], kind)})

    def last(t: pa.Table) -> pa.Table:
        how = K.union_serial if mode == "serial" else K.union_all
        return pa.table({group: t.column(group)[:1], "area": pa.array([float(K.area(unite(t.column("parts").to_pylist(), how)[0]))])})

    rows = df.select(group, F.array(F.array("ring")).alias("parts"), "id")
    if mode == "tree":
        rows = rows.groupBy(group, F.pmod(F.xxhash64("id"), F.lit(buckets)).alias("_b")).applyInArrow(partly, f"{group} {name}, parts {PARTS}")
    else:
        rows = rows.select(group, "parts")
    return rows.groupBy(group).applyInArrow(last, f"{group} {name}, area double")


def hulls(df: DataFrame, key: str, points: str) -> DataFrame:
    """key, n_vertices, area of the convex hull of each row's points."""

    def run(batches):
        for b in batches:
            h = [K.hull(_ring(p)) for p in b.column(1).to_pylist()]
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array([len(x) for x in h], pa.int64()), pa.array([abs(K.signed_area2(x)) / 2 if len(x) > 2 else 0.0 for x in h], pa.float64())], names=[key, "n_vertices", "area"])

    return df.select(F.col(key).cast("bigint").alias(key), points).mapInArrow(run, f"{key} bigint, n_vertices bigint, area double")


def simple(df: DataFrame, key: str, shape: str, closed: bool) -> DataFrame:
    def run(batches):
        for b in batches:
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array([K.is_simple(_ring(p), closed) for p in b.column(1).to_pylist()], pa.bool_())], names=[key, "simple"])

    return df.select(F.col(key).cast("bigint").alias(key), shape).mapInArrow(run, f"{key} bigint, simple boolean")


def buffer_areas(df: DataFrame, key: str, shape: str, d: float, k: int = 16, square_caps: bool = False) -> DataFrame:
    def run(batches):
        for b in batches:
            out = []
            for p in b.column(1).to_pylist():
                parts = K.buffer("POLYGON", [[_ring(p)]], d, k, square_caps)
                out.append(round(float(K.area(K.Shape("MULTIPOLYGON", parts))), 3))
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(out, pa.float64())], names=[key, "area"])

    return df.select(F.col(key).cast("bigint").alias(key), shape).mapInArrow(run, f"{key} bigint, area double")
