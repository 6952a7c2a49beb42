"""Fragments as DataFrames: lifting blocks, resolving their start states, selecting what they put out."""

from __future__ import annotations

import functools
import json
import pickle

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .core import PIECE, Machine, lift, lift_arrays, lift_many

#: which: for each start state the number of its list in outs, where starts with equal outputs share one.
FRAGMENT = "key bigint, block bigint, length bigint, ends array<bigint>, which array<int>, outs array<array<bigint>>"
#: Bytes of blocks that are lifted side by side.
SIDE_BY_SIDE = 1 << 21


def cut_column(df: DataFrame, key: str, text: str, size: int) -> DataFrame:
    """key, block, data: the UTF-8 bytes of a column in blocks of `size` bytes, cut anywhere; no block for empty text."""
    data = F.col(text).cast("binary")
    n = F.ceil(F.octet_length(data) / size).cast("int")
    return (
        df.select(F.col(key).cast("bigint").alias("key"), data.alias("_d"), F.explode(F.when(n > 0, F.sequence(F.lit(0), n - 1))).alias("_b"))
        .select("key", F.col("_b").cast("bigint").alias("block"), F.substring("_d", F.col("_b") * size + 1, F.lit(size)).alias("data"))
    )


def lift_blocks(blocks: DataFrame, machine: Machine) -> DataFrame:
    """One fragment a block; the machine's table is small and of fixed size."""
    held = blocks.sparkSession.sparkContext.broadcast(machine)
    kinds = (pa.int64(), pa.int64(), pa.int64(), pa.list_(pa.int64()), pa.list_(pa.int32()), pa.list_(pa.list_(pa.int64())))
    schema = pa.schema(list(zip(("key", "block", "length", "ends", "which", "outs"), kinds, strict=True)))

    def run(batches):
        for whole in batches:
            sizes = np.asarray(pc.binary_length(whole.column("data"))).astype(np.int64)
            marks = np.cumsum(sizes) // SIDE_BY_SIDE
            edges = [0, *(np.flatnonzero(np.diff(marks)) + 1).tolist(), whole.num_rows]
            for a, z in zip(edges, edges[1:], strict=False):
                b = whole.slice(a, z - a)
                data = b.column("data").to_pylist()
                if max(map(len, data), default=0) <= PIECE:
                    yield pa.RecordBatch.from_arrays([b.column("key"), b.column("block"), *_columns(lift_arrays(held.value, data))], schema=schema)
                    continue
                found, lists, which = [lift(held.value, d) for d in data], [], []
                for f in found:
                    number: dict[tuple, int] = {}
                    which.append([number.setdefault(o, len(number)) for o in f.outs])
                    lists.append(list(number))
                yield pa.RecordBatch.from_arrays(
                    [b.column("key"), b.column("block"), *(pa.array(x, t) for x, t in zip(([f.length for f in found], [f.ends for f in found], which, lists), kinds[2:], strict=True))],
                    schema=schema,
                )

    return blocks.select("key", "block", "data").mapInArrow(run, FRAGMENT)


def _columns(x) -> list[pa.Array]:
    """length, ends, which and outs of lifted blocks, without a Python object a value."""
    n, k = x.ends.shape
    rows = pa.array(np.arange(n + 1) * k, pa.int32())
    lists = pa.ListArray.from_arrays(pa.array(x.edges, pa.int32()), pa.array(x.values, pa.int64()))
    return [
        pa.array(x.sizes, pa.int64()), pa.ListArray.from_arrays(rows, pa.array(x.ends.ravel(), pa.int64())), pa.ListArray.from_arrays(rows, pa.array(x.which.ravel(), pa.int32())),
        pa.ListArray.from_arrays(pa.array(x.first, pa.int32()), lists),
    ]


def _scan(starts: int) -> callable:
    """Column function: the blocks of one key, in order, with start state and offset of each."""

    def f(frags):
        step = lambda acc, x: F.struct(
            F.get(x["ends"], acc["state"].cast("int")).alias("state"), (acc["off"] + x["length"]).alias("off"),
            F.concat(acc["done"], F.array(F.struct(x["block"].alias("block"), acc["state"].alias("start"), acc["off"].alias("off")))).alias("done"),
        )
        zero = F.struct(F.lit(starts).cast("bigint").alias("state"), F.lit(0).cast("bigint").alias("off"), F.slice(F.array(F.struct(F.lit(0).cast("bigint").alias("block"), F.lit(0).cast("bigint").alias("start"), F.lit(0).cast("bigint").alias("off"))), 1, 0).alias("done"))
        return F.aggregate(frags, zero, step)

    return f


def resolve_starts(fragments: DataFrame, start: int, strategy: str = "scan", fan: int = 256) -> DataFrame:
    """key, block, start, off: each block's true start state and byte offset.

    scan: one ordered pass over a key's fragments, which are small whatever the block size. tree: an
    up-sweep that merges `fan` neighbours a level, and a down-sweep that gives each child the merge of its
    left siblings; no step sees more than `fan` fragments, for keys of very many blocks.
    """
    slim = fragments.select("key", "block", "length", "ends")
    if strategy == "scan":
        grouped = slim.groupBy("key").agg(F.array_sort(F.collect_list(F.struct("block", "length", "ends"))).alias("all"))
        return grouped.select("key", F.explode(_scan(start)("all")["done"]).alias("r")).select("key", "r.block", "r.start", "r.off")
    if strategy != "tree":
        raise ValueError(f"unknown strategy {strategy}")
    join = lambda a, b: F.transform(a, lambda s: F.get(b, s.cast("int")))
    levels = [slim]
    while True:
        top = levels[-1]
        if (top.agg(F.max("block")).first()[0] or 0) == 0:
            break
        grouped = top.groupBy("key", F.floor(F.col("block") / fan).cast("bigint").alias("parent")).agg(F.array_sort(F.collect_list(F.struct("block", "length", "ends"))).alias("all"))
        ends = F.aggregate(F.slice("all", 2, F.lit(fan)), F.get("all", F.lit(0))["ends"], lambda acc, x: join(acc, x["ends"]))
        levels.append(grouped.select("key", F.col("parent").alias("block"), F.aggregate("all", F.lit(0).cast("bigint"), lambda s, x: s + x["length"]).alias("length"), ends.alias("ends")))
    known = levels[-1].select("key", "block", F.lit(start).cast("bigint").alias("start"), F.lit(0).cast("bigint").alias("off"))
    for level in reversed(levels[:-1]):
        grouped = level.withColumn("parent", F.floor(F.col("block") / fan).cast("bigint")).groupBy("key", "parent").agg(F.array_sort(F.collect_list(F.struct("block", "length", "ends"))).alias("all"))
        seated = grouped.join(known.toDF("key", "parent", "start", "off"), ["key", "parent"])
        step = lambda acc, x: F.struct(
            F.get(x["ends"], acc["state"].cast("int")).alias("state"), (acc["off"] + x["length"]).alias("off"),
            F.concat(acc["done"], F.array(F.struct(x["block"].alias("block"), acc["state"].alias("start"), acc["off"].alias("off")))).alias("done"),
        )
        zero = F.struct(F.col("start").alias("state"), F.col("off").alias("off"), F.slice(F.array(F.struct(F.lit(0).cast("bigint").alias("block"), F.lit(0).cast("bigint").alias("start"), F.lit(0).cast("bigint").alias("off"))), 1, 0).alias("done"))
        known = seated.select("key", F.explode(F.aggregate("all", zero, step)["done"]).alias("r")).select("key", "r.block", "r.start", "r.off")
    return known


def select(fragments: DataFrame, starts: DataFrame) -> DataFrame:
    """key, off: positions that the true start states put out, counted in the whole text."""
    joined = fragments.join(starts, ["key", "block"])
    return joined.select("key", "off", F.explode(F.get("outs", F.get("which", F.col("start").cast("int")))).alias("p")).select("key", (F.col("off") + F.col("p")).alias("off"))


def rerun(blocks: DataFrame, starts: DataFrame, machine: Machine) -> DataFrame:
    """As `select`, by reading the blocks again from their known start states instead of keeping every hypothesis."""
    held = blocks.sparkSession.sparkContext.broadcast(machine)
    schema = pa.schema([("key", pa.int64()), ("off", pa.int64())])

    def run(batches):
        for b in batches:
            keys, offs = [], []
            rows = list(zip(*(b.column(n).to_pylist() for n in ("key", "data", "start", "off")), strict=True))
            for s in {r[2] for r in rows}:  # blocks of equal start run side by side
                mine = [r for r in rows if r[2] == s]
                for (k, _, _, o), f in zip(mine, lift_many(held.value, [r[1] for r in mine], [s]), strict=True):
                    keys += [k] * len(f.outs[s])
                    offs += [o + p for p in f.outs[s]]
            yield pa.RecordBatch.from_arrays([pa.array(keys, pa.int64()), pa.array(offs, pa.int64())], schema=schema)

    return blocks.join(starts, ["key", "block"]).select("key", "data", "start", "off").mapInArrow(run, "key bigint, off bigint")


def count(fragments: DataFrame, start: int) -> DataFrame:
    """key, n: how many positions are put out, as an associative fold of (state map, counts by start state)."""
    small = fragments.select("key", F.struct("block", "ends", F.transform("which", lambda k: F.size(F.get("outs", k))).alias("n")).alias("f"))
    grouped = small.groupBy("key").agg(F.array_sort(F.collect_list("f")).alias("all"))
    zero = F.struct(F.lit(start).cast("bigint").alias("s"), F.lit(0).cast("bigint").alias("n"))
    total = F.aggregate("all", zero, lambda a, x: F.struct(F.get(x["ends"], a["s"].cast("int")).alias("s"), (a["n"] + F.get(x["n"], a["s"].cast("int"))).alias("n")))
    return grouped.select("key", total["n"].alias("n"))


def live_states(fragments: DataFrame) -> DataFrame:
    """key, block, live: distinct end states of each block, the measure of speculation."""
    return fragments.select("key", "block", F.size(F.array_distinct("ends")).alias("live"))


def as_numpy(machine: Machine) -> tuple[np.ndarray, np.ndarray]:
    return machine.table, machine.emit


def fold_rows(df: DataFrame, key: str, symbols: list[str], machine, order: list[str] | None = None) -> DataFrame:
    """key, result: a fold or flush machine over the rows of each key, by fragments of batches that are then merged.

    Without `order` a fragment is taken wherever rows lie. With it, rows are dealt by ranges of that order, so a
    batch is a block of each of its keys, and a key's fragments merge by block. result: the machine's, as JSON.
    """
    if order:
        df = df.repartitionByRange(*order).sortWithinPartitions(*order)
    name, kind = df.schema[key].name, df.schema[key].dataType.simpleString()

    def run(batches):
        from pyspark import TaskContext

        for seq, b in enumerate(batches):
            rows: dict = {}
            for k, *own in zip(*(b.column(c).to_pylist() for c in (key, *symbols)), strict=True):
                rows.setdefault(k, []).append(own[0] if len(own) == 1 else tuple(own))
            at = (TaskContext.get().partitionId() << 32) + seq
            done = [pickle.dumps(machine.fragment(v)) for v in rows.values()]
            yield pa.RecordBatch.from_arrays([pa.array(list(rows), b.column(key).type), pa.array([at] * len(rows), pa.int64()), pa.array(done, pa.binary())], names=[name, "block", "fragment"])

    def last(t: pa.Table) -> pa.Table:
        parts = [pickle.loads(r["fragment"]) for r in sorted(t.select(["block", "fragment"]).to_pylist(), key=lambda r: r["block"])]
        return pa.table({name: t.column(name)[:1], "result": pa.array([json.dumps(machine.result(functools.reduce(machine.merge, parts)))])})

    return df.select(key, *symbols).mapInArrow(run, f"{name} {kind}, block bigint, fragment binary").groupBy(name).applyInArrow(last, f"{name} {kind}, result string")
