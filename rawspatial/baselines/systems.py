"""Stand-ins for the compared kinds of systems; each gives the same rows as the main path."""

from __future__ import annotations

from collections.abc import Sequence

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions import columns as C
from ..functions import kernels as K
from ..operators import gridjoin as G
from ..operators import select as S
from ..sources.folders import cut

#: Leaves whose boxes are broadcast at most; more leaves are joined by shuffle.
MOST_LEAVES = 100_000


def packed_tree(df: DataFrame, leaf: int = 256, shards: int | None = None) -> DataFrame:
    """Load step of an index of packed leaves: rows sort-tiled by x strips, then y, with leaf numbers, written as a table.

    Strips are cut at sampled bounds, so another run would cut them elsewhere: only the written rows are a tree.
    Without `shards` there is a strip for every thousand leaves.
    """
    strips = shards or max(32, -(-df.count() // (1000 * leaf)))
    placed = df.withColumn("mbr", C.st_envelope("ring"))
    sorted_ = placed.repartitionByRange(strips, "mbr.xmin").sortWithinPartitions("mbr.ymin", "mbr.xmin")
    # the strip's number in the upper bits, the place in the strip in the lower 33
    numbered = sorted_.withColumn("_i", F.monotonically_increasing_id())
    low = F.col("_i").bitwiseAND(F.lit((1 << 33) - 1))
    return cut(numbered.withColumn("leaf", F.col("_i") - low + F.floor(low / leaf).cast("bigint")).drop("_i"))


def packed_tree_scan(loaded: DataFrame, ring: Sequence, refine: bool = True) -> DataFrame:
    """Leaves whose box meets the reference's, then their rows, then (refine) the exact test."""
    box = C.mbr_literal(S.ref_box(ring))
    leaves = loaded.groupBy("leaf").agg(F.struct(F.min("mbr.xmin").alias("xmin"), F.min("mbr.ymin").alias("ymin"), F.max("mbr.xmax").alias("xmax"), F.max("mbr.ymax").alias("ymax")).alias("b"))
    hit = leaves.where(C.mbr_intersects("b", box)).select("leaf")
    few = hit.limit(MOST_LEAVES + 1).count() <= MOST_LEAVES
    rows = loaded.join(F.broadcast(hit) if few else hit, "leaf", "left_semi").where(C.mbr_intersects("mbr", box))
    return rows.where(C.st_intersects("ring", C.literal_ring(ring))) if refine else rows


def quadtree_cells(df: DataFrame, most: int = 512, depth: int = 8, world: tuple = (-180000, -90000, 360000)) -> DataFrame:
    """level, qx, qy, n of leaf cells over box centres: a cell with more than `most` rows is split, down to `depth`.

    Rows are counted once, in the finest cells; the counts of the coarser ones are sums of those, 4^depth rows at most.
    """
    x0, y0, side = world
    c = df.select(((F.col("mbr.xmin") + F.col("mbr.xmax")) / 2 - x0).alias("x"), ((F.col("mbr.ymin") + F.col("mbr.ymax")) / 2 - y0).alias("y")) if "mbr" in df.columns else quadtree_points(df, x0, y0)
    fine = c.groupBy(*[F.floor(F.col(v) / (side / 2**depth)).cast("bigint").alias(f"q{v}") for v in ("x", "y")]).agg(F.count("*").alias("n"))
    up = lambda v, n: F.floor(F.col(v) / F.pow(F.lit(2.0), n)).cast("bigint")
    levels = fine.withColumn("level", F.explode(F.sequence(F.lit(0), F.lit(depth))))
    counts = levels.groupBy("level", *[up(v, depth - F.col("level")).alias(v) for v in ("qx", "qy")]).agg(F.sum("n").alias("n"))
    parents = counts.where(F.col("n") > most).select((F.col("level") + 1).alias("level"), F.col("qx").alias("px"), F.col("qy").alias("py"))
    kept = counts.where((F.col("n") <= most) | (F.col("level") == depth)).withColumns({"px": up("qx", F.lit(1)), "py": up("qy", F.lit(1))})
    below = kept.where("level > 0").join(parents, ["level", "px", "py"], "left_semi")
    return kept.where("level = 0").unionByName(below).select("level", "qx", "qy", "n")


def quadtree_points(df: DataFrame, x0: float, y0: float) -> DataFrame:
    m = C.st_envelope("ring")
    return df.select(((m["xmin"] + m["xmax"]) / 2 - x0).alias("x"), ((m["ymin"] + m["ymax"]) / 2 - y0).alias("y"))


def mbr_columns(df: DataFrame) -> DataFrame:
    """Load step of a column store: box columns beside the shape."""
    m = C.st_envelope("ring")
    return df.select("id", m["xmin"].alias("xmin"), m["ymin"].alias("ymin"), m["xmax"].alias("xmax"), m["ymax"].alias("ymax"), "ring")


def mbr_column_scan(loaded: DataFrame, ring: Sequence, refine: bool = True) -> DataFrame:
    """A scan of four box columns; comparisons reach the parquet reader's row-group filters."""
    x0, y0, x1, y1 = S.ref_box(ring)
    rows = loaded.where((F.col("xmin") <= x1) & (F.col("xmax") >= x0) & (F.col("ymin") <= y1) & (F.col("ymax") >= y0))
    return rows.where(C.st_intersects("ring", C.literal_ring(ring))) if refine else rows.select("id")


def cross_join_candidates(a: DataFrame, b: DataFrame, max_pairs: int = 50_000_000) -> DataFrame:
    """Box pairs through the whole cross product, refused beyond a size."""
    pairs = a.count() * b.count()
    if pairs > max_pairs:
        raise ValueError(f"{pairs} pairs exceed {max_pairs}")
    ba = a.select(F.col("id").alias("id_a"), C.st_envelope("ring").alias("ma"), F.col("ring").alias("ring_a"))
    bb = b.select(F.col("id").alias("id_b"), C.st_envelope("ring").alias("mb"), F.col("ring").alias("ring_b"))
    return ba.crossJoin(bb).where(C.mbr_intersects("ma", "mb"))


#: Rows of a block of a nested loop at most, and of the tiles that a block is compared in.
LOOP = 1 << 16
TILE = 64
_PAIRS = "id_a bigint, id_b bigint"


def nested_loop_join(a: DataFrame, b: DataFrame) -> DataFrame:
    """A block nested loop: each block of one side meets each block of the other. Blocks are written once, as a row each, and
    read again for every meeting: nothing is shuffled, so the disk holds each side once however many blocks there are."""
    left, right = (cut(_blocks(side, name), maxRecordsPerFile=1) for side, name in ((a, "left"), (b, "right")))
    return left.crossJoin(right).mapInArrow(_meetings, _PAIRS)


def _blocks(side: DataFrame, name: str) -> DataFrame:
    """Blocks of a side (id, ring), each the bytes of an Arrow stream."""
    most = LOOP

    def block(t: pa.Table) -> pa.RecordBatch:
        sink = pa.BufferOutputStream()
        with pa.ipc.new_stream(sink, t.schema) as out:
            out.write_table(t.combine_chunks())
        return pa.RecordBatch.from_arrays([pa.array([sink.getvalue().to_pybytes()], pa.binary())], names=[name])

    def pack(batches):
        held, n = [], 0
        for b in batches:
            while n + b.num_rows >= most:
                held.append(b.slice(0, most - n))
                b, n = b.slice(most - n), 0
                yield block(pa.Table.from_batches(held))
                held = []
            held.append(b)
            n += b.num_rows
        if n:
            yield block(pa.Table.from_batches(held))

    return side.select("id", "ring").mapInArrow(pack, f"{name} binary")


def _meetings(batches):
    for b in batches:
        for one, two in zip(b.column("left"), b.column("right"), strict=True):
            for found in _loop(*(pa.ipc.open_stream(x.as_buffer()).read_all() for x in (one, two))):
                yield pa.RecordBatch.from_arrays([pa.array(v, pa.int64()) for v in found], names=["id_a", "id_b"])


def _loop(left: pa.Table, right: pa.Table):
    """Pairs of two blocks whose rings meet, some at a time: boxes against boxes, then rings.

    Both blocks are put in the order of their left sides. All boxes of a tile are compared with all of the other block that
    lie within its reach in that order; the rest of the block is too far on either side.
    """
    rings = [t.column("ring").combine_chunks() for t in (left, right)]
    (one, p), (two, q) = (_ordered(*_boxes(r)) for r in rings)
    if not len(one) or not len(two):
        return
    ids, jds = (t.column("id").to_numpy() for t in (left, right))
    widest, held, n = (q[2] - q[0]).max(), [], 0
    for k in range(0, len(one), TILE):
        x0, y0, x1, y1 = (v[k : k + TILE, None] for v in p)
        lo, hi = np.searchsorted(q[0], x0[0, 0] - widest), np.searchsorted(q[0], x1.max(), side="right")
        i, j = np.nonzero((q[0][lo:hi] <= x1) & (q[2][lo:hi] >= x0) & (q[1][lo:hi] <= y1) & (q[3][lo:hi] >= y0))
        held.append((one[k + i], two[lo + j]))
        n += len(i)
        if n >= LOOP or k + TILE >= len(one):
            at, to = (np.concatenate(v) for v in zip(*held, strict=True))
            for m in range(0, n, LOOP):
                i, j = at[m : m + LOOP], to[m : m + LOOP]
                hit = G.meeting(rings[0].take(pa.array(i)), rings[1].take(pa.array(j)))
                yield ids[i[hit]], jds[j[hit]]
            held, n = [], 0


def _ordered(rows, box):
    """Rows and their boxes in the order of the left sides."""
    order = np.argsort(box[0], kind="stable")
    return rows[order], tuple(v[order] for v in box)


def _boxes(rings: pa.Array):
    """Rows whose ring has points, and their boxes."""
    x, y, n, first = G.points_of(rings)
    rows = np.flatnonzero(n > 0)
    fold = lambda op, v: op.reduceat(v, first[rows]) if len(rows) else np.zeros(0)
    return rows, (fold(np.minimum, x), fold(np.minimum, y), fold(np.maximum, x), fold(np.maximum, y))


def clustered_table(df: DataFrame, path: str, cells: int = 1024) -> DataFrame:
    """Load step of a clustered store: `cells` range partitions sorted by position, written as parquet."""
    loaded = mbr_columns(df)
    loaded.repartitionByRange(cells, "xmin", "ymin").sortWithinPartitions("xmin", "ymin").write.mode("overwrite").parquet(path)
    return df.sparkSession.read.schema(loaded.schema).parquet(path)


def local_index_join(a: DataFrame, b: DataFrame, size: int = 8000) -> DataFrame:
    """Objects copied to cells, an index on demand in each cell, copies of results pruned at the end."""

    def run(left: pa.Table, right: pa.Table) -> pa.Table:
        box = lambda t: np.array([[v[c] for c in ("xmin", "ymin", "xmax", "ymax")] for v in t.column("mbr").to_pylist()]).reshape(-1, 4)
        shape = lambda t: [K.Shape("POLYGON", [[[(p["x"], p["y"]) for p in r]]]) for r in t.column("ring").to_pylist()]
        if not left.num_rows or not right.num_rows:
            return pa.table({"id_a": pa.array([], pa.int64()), "id_b": pa.array([], pa.int64())})
        p, q, sa, sb = box(left), box(right), shape(left), shape(right)
        ids, jds = left.column("id").to_pylist(), right.column("id").to_pylist()
        order = np.argsort(q[:, 0])
        leaves = [order[i : i + 16] for i in range(0, len(order), 16)]
        bounds = [(q[l, 0].min(), q[l, 1].min(), q[l, 2].max(), q[l, 3].max()) for l in leaves]
        out = []
        for i, m in enumerate(p):
            for leaf, (x0, y0, x1, y1) in zip(leaves, bounds, strict=True):
                if m[0] <= x1 and x0 <= m[2] and m[1] <= y1 and y0 <= m[3]:
                    near = leaf[(q[leaf, 0] <= m[2]) & (m[0] <= q[leaf, 2]) & (q[leaf, 1] <= m[3]) & (m[1] <= q[leaf, 3])]
                    out += [(ids[i], jds[j]) for j in near if K.predicate("intersects", sa[i], sb[j])]
        return pa.table({"id_a": pa.array([o[0] for o in out], pa.int64()), "id_b": pa.array([o[1] for o in out], pa.int64())})

    ca, cb = G.assign_cells(G.bound(a), size), G.assign_cells(G.bound(b), size)
    cb = cb.select([F.col(c).alias(c) for c in cb.columns])
    return ca.groupBy("cx", "cy").cogroup(cb.groupBy("cx", "cy")).applyInArrow(run, "id_a bigint, id_b bigint").distinct()


def doc_filter(docs: DataFrame, ring: Sequence) -> DataFrame:
    """A document store: geometry read from each JSON document by path at query time. docs: id, data (JSON text)."""
    coords = F.from_json(F.get_json_object("data", "$.geometry.coordinates"), "array<array<array<double>>>")
    points = F.transform(F.get(coords, F.lit(0)), lambda p: F.struct(F.get(p, F.lit(0)).alias("x"), F.get(p, F.lit(1)).alias("y")))
    shaped = docs.select(F.get_json_object("data", "$.id").cast("bigint").alias("id"), F.slice(points, 1, F.greatest(F.size(points) - 1, F.lit(0))).alias("ring"))
    return S.containment(shaped, ring)


def run_stagewise(spark: SparkSession, objects: DataFrame, parse, ring: Sequence) -> DataFrame:
    """Every stage is written out before the next one starts, instead of one pipeline a block."""
    raw = cut(objects)
    parsed = cut(parse(raw).select("id", "ring"))
    hit = cut(S.containment(parsed, ring))
    return S.agg_total(hit)


def line_split(spark: SparkSession, path: str) -> DataFrame:
    """Blocks cut at newlines only, each line parsed with the general kernel instead of the JVM path."""
    from ..formats import wkt

    fields = F.split("value", "\t", 3)
    rows = spark.read.text(path).select(F.get(fields, F.lit(0)).cast("bigint").alias("id"), F.get(fields, F.lit(1)).alias("wkt"))
    return wkt.parsed(rows, "id", "wkt").select("id", F.get(F.get("parts", F.lit(0)), F.lit(0)).alias("ring"))
