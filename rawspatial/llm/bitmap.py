"""Partition sketches of saturating counters, merged block by block into a bitmap of bounded size."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from . import common

_SCHEMA = "block int, ones binary, more binary"
_FLUSH = 1 << 22


class Shape:
    """depth rows of 2^bits counters, each row in 2^block_bits blocks."""

    def __init__(self, bits: int, depth: int, block_bits: int = 5):
        self.bits, self.depth, self.block_bits = bits, depth, min(block_bits, bits - 3)
        self.cells = 1 << (bits - self.block_bits)
        self.blocks = depth << self.block_bits

    def cell(self, keys: np.ndarray, row: int) -> np.ndarray:
        return common.mix(keys + np.uint64(0x632BE59BD9B4E019) * np.uint64(row + 1)) >> np.uint64(64 - self.bits)


#: Bits of a sketch row at least and at most: a row of counters becomes a bitmap of 128 kB to 64 MB.
LEAST_BITS, MOST_BITS = 20, 29


def shape_for(keys: float | None, depth: int, default: int = 26) -> Shape:
    """Eight counters a key, within the bounds; the default where the number of keys cannot be told."""
    bits = default if keys is None else int(np.ceil(np.log2(max(keys, 1) * 8)))
    return Shape(min(max(bits, LEAST_BITS), MOST_BITS), depth)


def partial_counts(keys: np.ndarray, shape: Shape) -> dict:
    """Rows of one partition's sketch: for each block its cells counted once and those counted more."""
    out = {"block": [], "ones": [], "more": []}
    for row in range(shape.depth):
        cells, counts = np.unique(shape.cell(keys, row), return_counts=True)
        block = (cells >> np.uint64(shape.bits - shape.block_bits)).astype(np.int64)
        inner = (cells & np.uint64(shape.cells - 1)).astype(np.uint32)
        edges = np.searchsorted(block, np.arange((1 << shape.block_bits) + 1))
        for b, (i, j) in enumerate(zip(edges, edges[1:], strict=False)):
            if j > i:
                once = counts[i:j] == 1
                out["block"].append((row << shape.block_bits) + b)
                out["ones"].append(inner[i:j][once].tobytes())
                out["more"].append(inner[i:j][~once].tobytes())
    return out


def sketch(df: DataFrame, keys_of, shape: Shape, text: str | None = None) -> DataFrame:
    """One sketch a partition. keys_of(batch) gives 64-bit keys, each counted once."""
    schema = common.arrow_schema(_SCHEMA)

    def run(batches):
        held, size = [], 0
        for part in common.slices(batches, text) if text else batches:
            keys = keys_of(part)
            held.append(keys)
            size += len(keys)
            if size >= _FLUSH:
                yield common.as_batch(partial_counts(np.concatenate(held), shape), schema)
                held, size = [], 0
        if size:
            yield common.as_batch(partial_counts(np.concatenate(held), shape), schema)
            held = []
        common.trim()

    return df.mapInArrow(run, _SCHEMA)


def merged(sketches: DataFrame, shape: Shape, least: int = 2) -> np.ndarray:
    """Adds the sketches up and packs into bits which counters reach `least`; the size is the shape's."""
    schema = common.arrow_schema("block int, bits binary")

    def run(batches):
        held: dict[int, np.ndarray] = {}
        for b in batches:
            for block, ones, more in zip(b.column(0).to_pylist(), common.binary_list(b.column(1)), common.binary_list(b.column(2)), strict=True):
                if block not in held:
                    held[block] = np.zeros(shape.cells, np.uint8)
                at = np.frombuffer(ones, np.uint32)
                held[block][at] = np.minimum(held[block][at] + 1, 2)
                held[block][np.frombuffer(more, np.uint32)] = 2
        bits = [np.packbits(x >= least, bitorder="little").tobytes() for x in held.values()]
        yield pa.RecordBatch.from_arrays([pa.array(list(held), pa.int32()), pa.array(bits, pa.binary())], schema=schema)

    rows = sketches.repartition(shape.blocks, "block").mapInArrow(run, "block int, bits binary").collect()
    out = np.zeros((shape.blocks, shape.cells // 8), np.uint8)
    for block, bits in rows:
        out[block] = np.frombuffer(bits, np.uint8)
    return out.reshape(shape.depth, -1)


def test(keys: np.ndarray, bitmap: np.ndarray, shape: Shape) -> np.ndarray:
    """Whether every counter of a key reached the count that `merged` asked for: never falsely no."""
    out = np.ones(len(keys), bool)
    for row in range(shape.depth):
        cells = shape.cell(keys, row)
        out &= (bitmap[row][(cells >> np.uint64(3)).astype(np.int64)] >> (cells & np.uint64(7)).astype(np.uint8)) & 1 > 0
    return out
