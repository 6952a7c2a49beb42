"""Measures of GeoJSON features in one pass over raw blocks: every block is read once, lifted to a fragment, and merged."""

from __future__ import annotations

import dataclasses
import pickle
from collections.abc import Sequence

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..machine import fused
from ..sources.folders import cut
from ..sources.rawblocks import block_count, block_size, read_blocks, read_range
from .geojson import MOST_BLOCKS, feature_depth

_FEATURE = "id bigint, n bigint, area2 double, perimeter double, xmin double, ymin double, xmax double, ymax double, hit boolean, odd boolean"
_KINDS = pa.struct([(c, k) for c, k in zip(("id", *fused._SUMS), (pa.int64(), pa.int64(), *[pa.float64()] * 6, pa.bool_(), pa.bool_()), strict=True)])
_OUT = pa.struct([("state", pa.int64()), ("level", pa.int64()), *[(f.name, f.type) for f in _KINDS]])


def fragments(blocks: DataFrame, ring: Sequence = ()) -> DataFrame:
    """path, block_id, fragment (what merges, some hundred bytes), outs (whole features by start state and level)."""
    ref = fused.Reference(ring)
    schema = f"path string, block_id bigint, fragment binary, outs array<struct<state:bigint,level:bigint,{_FEATURE.replace(' ', ':').replace(',:', ',')}>>"

    def run(batches):
        for b in batches:
            for path, block, data in zip(b.column("path").to_pylist(), b.column("block_id").to_pylist(), b.column("data").to_pylist(), strict=True):
                lifted = fused.lift(data, ref)
                columns: dict[str, list] = {f.name: [] for f in _OUT}
                for s, fragment in lifted.items():
                    for r, out in fragment.outs.items():
                        m = len(out["n"])
                        columns["state"].append(pa.array(np.full(m, s)))
                        columns["level"].append(pa.array(np.full(m, r)))
                        columns["id"].append(pa.array(out["id"], pa.int64(), mask=~out["known"]))
                        for name in fused._SUMS:
                            columns[name].append(pa.array(out[name], _OUT.field(name).type))
                flat = [pa.concat_arrays(v) if v else pa.array([], _OUT.field(n).type) for n, v in columns.items()]
                rows = pa.StructArray.from_arrays(flat, fields=list(_OUT))
                slim = pickle.dumps({s: dataclasses.replace(f, outs={}) for s, f in lifted.items()})
                yield pa.RecordBatch.from_arrays([pa.array([path]), pa.array([block], pa.int64()), pa.array([slim], pa.binary()), pa.ListArray.from_arrays(pa.array([0, len(rows)], pa.int32()), rows)], names=["path", "block_id", "fragment", "outs"])

    return blocks.select("path", "block_id", "data").mapInArrow(run, schema)


def merged(frags: DataFrame, root: str, ring: Sequence = ()) -> DataFrame:
    """By file and in order: path, block_id, state, level of every block, and the features that cuts part (block_id null)."""
    ref = fused.Reference(ring)
    schema = pa.schema([("path", pa.string()), ("block_id", pa.int64()), ("state", pa.int64()), ("level", pa.int64()), *[(f.name, f.type) for f in _KINDS]])

    def scan(table: pa.Table) -> pa.Table:
        path = table.column("path")[0].as_py()
        level = feature_depth(lambda n: read_range(path, root, 0, n))
        state, rows = fused.State(), []
        for r in sorted(table.select(["block_id", "fragment"]).to_pylist(), key=lambda r: r["block_id"]):
            lifted = pickle.loads(r["fragment"])
            if state.lexer not in lifted:
                raise ValueError(f"{path}: no feature text at block {r['block_id']}")
            before = state.lexer
            state, at, done = fused.step(state, lifted[before], level, ref)
            rows.append((path, r["block_id"], before, at, *[None] * len(_KINDS)))
            rows += [(path, None, None, None, ident, f.n, f.area2, f.perimeter, *f.box, f.hit, f.odd) for ident, f in done]
        return pa.Table.from_arrays([pa.array([x[k] for x in rows], field.type) for k, field in enumerate(schema)], schema=schema)

    return frags.select("path", "block_id", "fragment").groupBy("path").applyInArrow(scan, f"path string, block_id bigint, state bigint, level bigint, {_FEATURE}")


def measures(spark: SparkSession, path: str, ring: Sequence = (), block_bytes: int | None = None) -> DataFrame:
    """id, n (points as written, a ring's closing one included), area, perimeter, box and intersects of every feature.

    The text is read once and never shuffled; what is written between the passes are the fragments and the
    measures of whole features, under every start that is possible.
    """
    block_bytes = block_bytes or block_size(spark, path)
    frags = cut(fragments(read_blocks(spark, path, block_bytes, anchor=fused.ANCHOR), ring))
    found = cut(merged(frags, path, ring))
    seats = found.where("block_id is not null").select("path", "block_id", "state", "level")
    seated = frags.select("path", "block_id", "outs").join(F.broadcast(seats) if block_count(path, block_bytes) <= MOST_BLOCKS else seats, ["path", "block_id"])
    whole = seated.select(F.explode(F.filter("outs", lambda o: (o["state"] == F.col("state")) & (o["level"] == F.col("level")))).alias("o")).select("o.*").drop("state", "level")
    rows = whole.unionByName(found.where("block_id is null").drop("path", "block_id", "state", "level"))
    return rows.select("id", "n", (F.abs("area2") / 2).alias("area"), "perimeter", "xmin", "ymin", "xmax", "ymax", (F.col("hit") | F.col("odd")).alias("intersects"))
