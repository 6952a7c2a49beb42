"""Grid join: boxes go to all cells that they touch, cells join, candidates are refined exactly.

A cell wider than `STRIP` is cut into strips, each a key of its own. Every pair is found in each cell that both boxes touch. `refpoint` keeps it only in the cell of the
lower left corner of the boxes' overlap, before anything is shuffled; `sort` drops copies afterwards.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..functions import columns as C
from ..sources.folders import cut

CELL = 1000
#: Width of the strips that larger cells are cut into, so that a cell's boxes meet only those at about their own x.
STRIP = 1000


def bound(df: DataFrame, carry: bool = True) -> DataFrame:
    """id, box and, with carry, the ring."""
    return df.select("id", C.st_envelope("ring").alias("mbr"), *(["ring"] if carry else []))


#: Coordinates below it that are whole numbers give exact turns in doubles.
WHOLE = float(1 << 25)


def boxed(df: DataFrame) -> DataFrame:
    """With the column box: mbr, where the ring goes round it with four whole corners and has an area; null for any other ring."""
    (x0, y0), (x1, y1), (x2, y2), (x3, y3) = ((F.get("ring", F.lit(i))["x"], F.get("ring", F.lit(i))["y"]) for i in range(4))
    turns = ((x0 == x3) & (x1 == x2) & (y0 == y1) & (y2 == y3)) | ((x0 == x1) & (x2 == x3) & (y0 == y3) & (y1 == y2))
    fits = (F.size("ring") == 4) & turns & (x0 != x2) & (y0 != y2)
    for v in (x0, y0, x2, y2):
        fits = fits & (F.abs(v) < WHOLE) & (F.rint(v) == v)
    return df.withColumn("box", F.when(fits, F.col("mbr")))


def cell_of(v: Column, size: int, integer: bool = False) -> Column:
    """Floor division; `integer` uses whole-number arithmetic, which truncates, so negatives are shifted."""
    if integer:
        whole = F.floor(v).cast("bigint")
        return F.floor((whole - F.pmod(whole, F.lit(size))) / size).cast("bigint")
    return F.floor(v / size).cast("bigint")


def assign_cells(df: DataFrame, size: int = CELL, integer: bool = False, strip: int | None = None) -> DataFrame:
    """One row for each cell that a box touches; with `strip`, for each strip of that width in a cell, cx being the strip's number."""
    span = lambda a, b, s: F.sequence(cell_of(F.col(f"mbr.{a}"), s, integer), cell_of(F.col(f"mbr.{b}"), s, integer))
    return df.withColumn("cx", F.explode(span("xmin", "xmax", strip or size))).withColumn("cy", F.explode(span("ymin", "ymax", size)))


def refpoint(size: int, integer: bool = False, strip: int | None = None) -> Column:
    at = lambda a, s: cell_of(F.greatest(F.col(f"a.{a}"), F.col(f"b.{a}")), s, integer)
    return (at("xmin", strip or size) == F.col("a.cx")) & (at("ymin", size) == F.col("a.cy"))


def candidates(a: DataFrame, b: DataFrame, size: int = CELL, algo: str = "hash", dedup: str = "refpoint", integer: bool = False, extra: Column | None = None) -> DataFrame:
    """Pairs whose boxes meet: id_a, id_b and, where they travel, ring_a, ring_b, box_a, box_b."""
    strip = STRIP if algo == "hash" and dedup == "refpoint" and size > STRIP else None
    a, b = assign_cells(a, size, integer, strip), assign_cells(b, size, integer, strip)
    if algo == "sweep":
        b = b.select([F.col(c).alias(c) for c in b.columns])  # both sides may stem from one frame
        pairs = a.groupBy("cx", "cy").cogroup(b.groupBy("cx", "cy")).applyInArrow(_sweep(size, dedup), "id_a bigint, id_b bigint")
        return pairs if extra is None else pairs.where(extra)
    # sides of the boxes as plain columns: a condition on fields of structs makes a method so long that the JVM does not compile it
    a, b = (df.select("*", "mbr.*").drop("mbr") for df in (a, b))
    kept = (F.col("a.xmin") <= F.col("b.xmax")) & (F.col("b.xmin") <= F.col("a.xmax")) & (F.col("a.ymin") <= F.col("b.ymax")) & (F.col("b.ymin") <= F.col("a.ymax"))
    if dedup == "refpoint":
        kept = kept & refpoint(size, integer, strip)
    if extra is not None:
        kept = extra & kept
    rings = [F.col(f"{s}.{c}").alias(f"{c}_{s}") for c in ("ring", "box") if c in a.columns for s in ("a", "b")]
    # estimates know nothing of the cells of a box or of the pairs in a cell: a side that looks small is dealt out, not broadcast to one task
    joined = a.alias("a").join(b.alias("b").hint("merge"), (F.col("a.cx") == F.col("b.cx")) & (F.col("a.cy") == F.col("b.cy")) & kept)
    return joined.select(F.col("a.id").alias("id_a"), F.col("b.id").alias("id_b"), *rings)


def _sweep(size: int, dedup: str):
    """Plane sweep over the boxes of one cell."""

    def run(key, left: pa.Table, right: pa.Table) -> pa.Table:
        box = lambda t: np.array([[v[c] for c in ("xmin", "ymin", "xmax", "ymax")] for v in t.column("mbr").to_pylist()]).reshape(-1, 4)
        p, q, ids, jds = box(left), box(right), left.column("id").to_numpy(), right.column("id").to_numpy()
        order = np.argsort(q[:, 0], kind="stable")
        q, jds, out_a, out_b = q[order], jds[order], [], []
        widest = (q[:, 2] - q[:, 0]).max(initial=0)
        for i in range(len(p)):
            lo, hi = np.searchsorted(q[:, 0], p[i, 0] - widest), np.searchsorted(q[:, 0], p[i, 2], side="right")
            near = q[lo:hi]
            fits = (near[:, 2] >= p[i, 0]) & (near[:, 1] <= p[i, 3]) & (near[:, 3] >= p[i, 1])
            if dedup == "refpoint":
                fits &= (np.floor(np.maximum(near[:, 0], p[i, 0]) / size) == key[0].as_py()) & (np.floor(np.maximum(near[:, 1], p[i, 1]) / size) == key[1].as_py())
            hit = jds[lo:hi][fits]
            out_a.append(np.full(len(hit), ids[i]))
            out_b.append(hit)
        join = lambda x: pa.array(np.concatenate(x).astype(np.int64) if x else np.zeros(0, np.int64))
        return pa.table({"id_a": join(out_a), "id_b": join(out_b)})

    return run


def packed_candidates(a: DataFrame, b: DataFrame, size: int, chained: bool = False) -> DataFrame:
    """Cells stored as arrays (packed), or as lists of the chunks that tasks wrote, flattened only when read (chained)."""

    def store(df, name):
        rows = assign_cells(df, size).withColumn("o", F.struct("id", "mbr", "ring"))
        if chained:
            chunks = rows.groupBy("cx", "cy", F.spark_partition_id().alias("_block")).agg(F.collect_list("o").alias("_chunk"))
            return chunks.groupBy("cx", "cy").agg(F.collect_list("_chunk").alias("_list")).select("cx", "cy", F.flatten("_list").alias(name))
        return rows.groupBy("cx", "cy").agg(F.collect_list("o").alias(name))

    both = store(a, "pa").join(store(b, "pb"), ["cx", "cy"])
    pairs = both.select("cx", "cy", F.explode("pa").alias("a"), "pb").select("cx", "cy", "a", F.explode("pb").alias("b")).where(C.mbr_intersects("a.mbr", "b.mbr"))
    at = lambda n: cell_of(F.greatest(F.col(f"a.mbr.{n}"), F.col(f"b.mbr.{n}")), size)
    pairs = pairs.where((at("xmin") == F.col("cx")) & (at("ymin") == F.col("cy")))
    return pairs.select(F.col("a.id").alias("id_a"), F.col("b.id").alias("id_b"), F.col("a.ring").alias("ring_a"), F.col("b.ring").alias("ring_b"))


def order_candidates(pairs: DataFrame, larger: str = "id_a", smaller: str = "id_b") -> DataFrame:
    """Candidates by source position of the larger side, so that each of its objects is fetched once in a row."""
    return pairs.repartitionByRange(larger).sortWithinPartitions(larger, smaller)


def fetch(pairs: DataFrame, a: DataFrame, b: DataFrame) -> DataFrame:
    """Joins geometry back by id."""
    left = a.select(F.col("id").alias("id_a"), F.col("ring").alias("ring_a"))
    right = b.select(F.col("id").alias("id_b"), F.col("ring").alias("ring_b"))
    return pairs.join(left, "id_a").join(right, "id_b")


def refine(pairs: DataFrame, keep: bool = True) -> DataFrame:
    """Pairs whose rings meet, with all columns or, without keep, id_a and id_b; tested side by side in Arrow batches."""
    names = pairs.columns if keep else ["id_a", "id_b"]

    def run(batches):
        for b in batches:
            yield b.filter(pa.array(meeting(b.column("ring_a"), b.column("ring_b")), pa.bool_())).select(names)

    return pairs.mapInArrow(run, T.StructType([pairs.schema[n] for n in names]))


#: Pairs of edges that are tested at a time.
EDGES = 1 << 20


def points_of(column: pa.Array):
    """x and y of all points of a column of rings, points of each ring and where they begin."""
    flat, n = column.flatten(), column.value_lengths().fill_null(0).to_numpy(zero_copy_only=False).astype(np.int64)
    return flat.field("x").to_numpy(zero_copy_only=False), flat.field("y").to_numpy(zero_copy_only=False), n, np.cumsum(n) - n


def alike(na: np.ndarray, nb: np.ndarray, least: int = 1):
    """Rows whose rings have equal lengths, some at a time: the lengths and the rows."""
    kinds = na * (nb.max(initial=0) + 1) + nb
    for kind in np.unique(kinds[(na >= least) & (nb >= least)]):
        mine = np.flatnonzero(kinds == kind)
        n, m = int(na[mine[0]]), int(nb[mine[0]])
        most = max(1, EDGES // (n * m))
        yield from ((n, m, mine[i : i + most]) for i in range(0, len(mine), most))


def meeting(left: pa.Array, right: pa.Array) -> np.ndarray:
    """Whether two rings intersect, as `columns.st_intersects` has it: edges meet, or a first vertex lies in the other."""
    (ax, ay, na, fa), (bx, by, nb, fb) = points_of(left), points_of(right)
    out = np.zeros(len(na), bool)
    for n, m, k in alike(na, nb):
        a, b = fa[k][:, None] + np.arange(n), fb[k][:, None] + np.arange(m)
        x, y, u, v = ax[a], ay[a], bx[b], by[b]
        hit, step = _holds(x[:, :1], y[:, :1], u, v) | _holds(u[:, :1], v[:, :1], x, y), max(1, EDGES // (m * len(k)))
        for i in range(0, n, step):
            p = np.arange(i, min(n, i + step))
            hit |= _edges_meet(*(w[:, q][:, :, None] for q in (p, (p + 1) % n) for w in (x, y)), u, v)
        out[k] = hit
    return out


def _turn(ax, ay, bx, by, cx, cy):
    return np.sign((bx - ax) * (cy - ay) - (by - ay) * (cx - ax))


def _holds(px, py, x, y) -> np.ndarray:
    """Whether a point, one a row, lies in a ring by the parity of crossings; its bounds count half-open."""
    x2, y2 = np.roll(x, -1, axis=1), np.roll(y, -1, axis=1)
    side = _turn(x, y, x2, y2, px, py)
    return np.logical_xor.reduce(((y <= py) & (py < y2) & (side > 0)) | ((y2 <= py) & (py < y) & (side < 0)), axis=1)


def _edges_meet(px, py, qx, qy, x, y) -> np.ndarray:
    """Whether any of some edges pq of a row meets an edge of its ring."""
    after = lambda v: np.roll(v, -1, axis=-1)
    cx, cy = x[:, None, :], y[:, None, :]
    dx, dy = after(cx), after(cy)
    lies = lambda p, q, r, s: (np.minimum(p, q) <= np.maximum(r, s)) & (np.minimum(r, s) <= np.maximum(p, q))
    o1 = _turn(px, py, qx, qy, cx, cy)
    apart = (o1 * after(o1) <= 0) & (_turn(cx, cy, dx, dy, px, py) * _turn(cx, cy, dx, dy, qx, qy) <= 0)
    return (apart & lies(px, qx, cx, dx) & lies(py, qy, cy, dy)).any(axis=(1, 2))


def grid_join(
    a: DataFrame, b: DataFrame, size: int = CELL, dedup: str = "refpoint", algo: str = "hash", fetch_how: str = "carry",
    partition_mode: str = "inline", store: str | None = None, integer: bool = False, keep: bool = False, ordered: bool = False,
) -> DataFrame:
    """(id_a, id_b) of intersecting shapes of two sides (id, ring); keep: with their rings.

    partition_mode: inline assigns cells in the parse pipeline, separate after boxes were written out.
    store: packed or chained keep each cell as arrays. fetch_how: carry the rings or join them back.
    """
    carry = fetch_how == "carry" and algo == "hash"
    ba, bb = bound(a, carry), bound(b, carry)
    if partition_mode == "separate":
        ba, bb = cut(ba), cut(bb)
    if store:
        pairs = packed_candidates(bound(a), bound(b), size, store == "chained")
        carry = True
    else:
        pairs = candidates(ba, bb, size, algo, dedup, integer)
    if ordered:
        pairs = order_candidates(pairs)
    found = refine(pairs if carry else fetch(pairs, a, b), keep)
    return found.dropDuplicates(["id_a", "id_b"]) if dedup == "sort" else found


def counts(a: DataFrame, b: DataFrame, size: int = CELL) -> DataFrame:
    """cells, replicas, candidates, distinct candidates, results: the measures of a join."""
    ca, cb = assign_cells(bound(a, False), size), assign_cells(bound(b, False), size)
    cells = ca.select("cx", "cy").union(cb.select("cx", "cy"))
    one = cells.agg(F.count_distinct("cx", "cy").alias("cells"), F.count("*").alias("replicas"))
    two = candidates(bound(a, False), bound(b, False), size, dedup="sort").agg(F.count("*").alias("candidates"), F.count_distinct("id_a", "id_b").alias("distinct_candidates"))
    three = grid_join(a, b, size).agg(F.count("*").alias("results"))
    return one.crossJoin(two).crossJoin(three)  # three rows of one


def sampled_cell_size(df: DataFrame, per_cell: int = 1000, share: float = 0.01, seed: int = 3) -> int:
    """A cell size from a sample: at least the mean box width, and about `per_cell` boxes a cell in dense parts."""
    s = df.sample(share, seed).select(C.st_envelope("ring").alias("m"))
    row = s.agg(F.avg(F.col("m.xmax") - F.col("m.xmin")), F.count("*"), F.max("m.xmax") - F.min("m.xmin"), F.max("m.ymax") - F.min("m.ymin")).first()
    if not row[1]:
        return CELL
    area, n = float(row[2]) * float(row[3]), row[1] / share
    return max(1, int(max(float(row[0]), (area * per_cell / max(n, 1)) ** 0.5)))
