"""Minimum-cost-flow resharding: the fewest bytes move from old shards into new ones of near equal size.

Rows of an old shard fall into hashed blocks. Block sizes, a table bounded by shards x blocks, go to the
driver, where a minimum-cost flow from old shard sizes to new capacities (staying costs nothing,
moving costs one a byte) says how many bytes each pair of shards exchanges. Blocks then fill the
flows, largest first; slots follow from block offsets and ranks within blocks, so nothing is sorted globally.

Null text has no bytes; a row's size is its text's bytes plus 8. Repeated rows are rows of their own.
Null ids and sources hash like any value. An empty table gives an empty plan.
"""

from __future__ import annotations

import heapq

import numpy as np
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from . import common

NEW_SHARDS, OLD_SHARDS, BLOCKS = 24, 16, 1024
OVERHEAD = 8


def flow(supply: list[int], capacity: list[int]) -> np.ndarray:
    """Bytes from each old to each new shard at least cost, by successive shortest paths with potentials.

    Old shard i keeps its bytes at no cost in new shard i; any other arc costs one. Supply fits into capacity.
    """
    n, m = len(supply), len(capacity)
    s, t, size = n + m, n + m + 1, n + m + 2
    room: dict[tuple[int, int], int] = {}
    cost: dict[tuple[int, int], int] = {}
    near: list[list[int]] = [[] for _ in range(size)]

    def arc(a, b, cap, c):
        room[a, b], room[b, a] = cap, 0
        cost[a, b], cost[b, a] = c, -c
        near[a].append(b)
        near[b].append(a)

    for i, x in enumerate(supply):
        arc(s, i, x, 0)
        for j in range(m):
            arc(i, n + j, x, int(i != j))
    for j, x in enumerate(capacity):
        arc(n + j, t, x, 0)
    lift = [0] * size
    while True:
        far, came, heap = [None] * size, [-1] * size, [(0, s)]
        far[s] = 0
        while heap:
            d, a = heapq.heappop(heap)
            if d > far[a]:
                continue
            for b in near[a]:
                if room[a, b] > 0 and (far[b] is None or d + cost[a, b] + lift[a] - lift[b] < far[b]):
                    far[b] = d + cost[a, b] + lift[a] - lift[b]
                    came[b] = a
                    heapq.heappush(heap, (far[b], b))
        if far[t] is None:
            break
        for v in range(size):
            lift[v] += far[v] if far[v] is not None else 0
        path, v = [], t
        while v != s:
            path.append((came[v], v))
            v = came[v]
        push = min(room[e] for e in path)
        for a, b in path:
            room[a, b] -= push
            room[b, a] += push
    return np.array([[room[n + j, i] for j in range(m)] for i in range(n)], dtype=np.int64)


def capacities(total: int, shards: int) -> list[int]:
    return [total * (j + 1) // shards - total * j // shards for j in range(shards)]


def place(blocks: list[tuple[int, int, int, int]], shards: int, olds: int) -> list[tuple[int, int, int, int]]:
    """(old, block, shard, first slot) from (old, block, rows, bytes): blocks fill the flows, the largest first."""
    supply = [0] * olds
    for old, _, _, size in blocks:
        supply[old] += size
    target = capacities(sum(supply), shards)
    moved = flow(supply, target)
    left = moved.astype(np.int64)
    free = np.array(target, np.int64)
    out, rows_in = [], [0] * shards
    for old, block, rows, size in sorted(blocks, key=lambda b: (-b[3], b[0], b[1])):
        own = left[old]
        j = int(own.argmax())
        if own[j] < size:  # no flow holds it whole: the shard with most room takes it
            fits = np.flatnonzero((own > 0) & (free >= size))
            j = int(fits[free[fits].argmax()]) if len(fits) else int(free.argmax())
        left[old, j] -= size
        free[j] -= size
        out.append([old, block, j, rows])
    level(out, {(o, b): size for o, b, _, size in blocks}, free)
    for x in sorted(out):
        x[3], rows_in[x[2]] = rows_in[x[2]], rows_in[x[2]] + x[3]
    return [tuple(x) for x in out]


def level(placed: list[list[int]], size: dict, free: np.ndarray) -> None:
    """Moves single blocks from the fullest to the emptiest shard while that makes them more equal."""
    held: dict[int, list] = {}
    for x in placed:
        held.setdefault(x[2], []).append(x)
    for _ in range(4 * len(free)):
        hi, lo = int(free.argmin()), int(free.argmax())
        gap = int(free[lo] - free[hi])
        options = [x for x in held.get(hi, ()) if 0 < size[x[0], x[1]] < gap]
        if not options:
            return
        x = min(options, key=lambda x: (abs(gap - 2 * size[x[0], x[1]]), x[0], x[1]))
        held[hi].remove(x)
        held.setdefault(lo, []).append(x)
        free[hi] += size[x[0], x[1]]
        free[lo] -= size[x[0], x[1]]
        x[2] = lo


def sized(docs: DataFrame, olds: int = OLD_SHARDS, blocks: int = BLOCKS) -> DataFrame:
    """doc_id, size, text_crc32, and the old shard and block of every row."""
    data = F.coalesce(F.col("text").cast("binary"), F.lit(b""))
    return docs.select(
        F.col("doc_id").cast("bigint").alias("doc_id"),
        (F.octet_length(data) + OVERHEAD).cast("bigint").alias("size"),
        F.crc32(data).alias("text_crc32"),
        F.pmod(F.crc32(F.coalesce(F.col("source"), F.lit("")).cast("binary")), F.lit(olds)).cast("int").alias("old_shard"),
        F.pmod(F.xxhash64("doc_id"), F.lit(blocks)).cast("int").alias("block"),
    )


def plan(rows: DataFrame, shards: int = NEW_SHARDS, olds: int = OLD_SHARDS) -> DataFrame:
    """old_shard, block, shard, first_slot of every block; at most olds x blocks rows."""
    sums = rows.groupBy("old_shard", "block").agg(F.count("*").alias("n"), F.sum("size").alias("b")).collect()
    placed = place([tuple(map(int, r)) for r in sums], shards, olds) if sums else []
    return rows.sparkSession.createDataFrame(placed, "old_shard int, block int, shard int, first_slot bigint")


def assign(docs: DataFrame, shards: int = NEW_SHARDS, olds: int = OLD_SHARDS, blocks: int = BLOCKS) -> DataFrame:
    """Every row with its shard and slot. The plan is broadcast: it has at most olds x blocks rows."""
    rows = sized(docs, olds, blocks)
    order = Window.partitionBy("old_shard", "block").orderBy("doc_id", "text_crc32", "size")
    ranked = rows.withColumn("_rank", F.row_number().over(order))
    joined = ranked.join(F.broadcast(plan(rows, shards, olds)), ["old_shard", "block"])
    return joined.select(
        "doc_id", "size", "text_crc32", F.lit("bytes").alias("law"), "shard",
        (F.col("first_slot") + F.col("_rank") - 1).cast("bigint").alias("slot"),
        F.lit(None).cast("int").alias("grown_shard"), "old_shard",
    )


def rewrite(docs: DataFrame, path: str, shards: int = NEW_SHARDS, olds: int = OLD_SHARDS, blocks: int = BLOCKS) -> DataFrame:
    """Writes the rows of new shards that gain rows, one folder a shard, and returns shard, n_rows, n_moved, rewritten.

    A shard that only keeps or loses rows is written too where it lost some; one that neither gained nor
    lost is left alone. A column named shard, old_shard, block or first_slot is written under a longer name.
    """
    clash = {c: common.fresh(docs, c)[0] for c in ("shard", "old_shard", "block", "first_slot") if c in {x.lower() for x in docs.columns}}
    docs = docs.withColumnsRenamed({c: clash[c.lower()] for c in docs.columns if c.lower() in clash})
    keys = [F.pmod(F.crc32(F.coalesce(F.col("source"), F.lit("")).cast("binary")), F.lit(olds)).cast("int").alias("old_shard"), F.pmod(F.xxhash64("doc_id"), F.lit(blocks)).cast("int").alias("block")]
    steps = plan(sized(docs, olds, blocks), shards, olds)
    moves = steps.select("old_shard", "shard").where("old_shard <> shard").distinct()
    touched = moves.select(F.col("shard")).union(moves.select(F.col("old_shard").alias("shard"))).distinct()
    full = docs.select("*", *keys).join(F.broadcast(steps), ["old_shard", "block"])
    full.join(F.broadcast(touched), "shard").drop("old_shard", "block", "first_slot").write.mode("overwrite").partitionBy("shard").parquet(path)
    counts = full.groupBy("shard").agg(F.count("*").alias("n_rows"), F.count_if(F.col("old_shard") != F.col("shard")).alias("n_moved"))
    return counts.join(F.broadcast(touched.withColumn("rewritten", F.lit(True))), "shard", "left").na.fill(False, ["rewritten"])
