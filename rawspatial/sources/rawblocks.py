"""Python data source of raw byte ranges.

options: path (file or folder), blockBytes, mode, marker (a pattern), anchor.
cut: path, block_id, start, stop, data of every range, cut anywhere, or behind the first anchor byte.
seats: the same without data, for readers that know more about a block before they read it.
objects: path, block_id, off, len, data of every JSON object found around a marker whose bytes begin in the range.
summary: of those objects, where the first begins and the last ends, the bytes behind that, and the gaps between
neighbours that hold more than a comma.
"""

from __future__ import annotations

import re

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

from ..machine import jsonlex

CUT = "path string, block_id bigint, start bigint, stop bigint, data binary"
SEATS = "path string, block_id bigint, start bigint, stop bigint"
OBJECTS = "path string, block_id bigint, off bigint, len bigint, data binary"
SUMMARY = "path string, block_id bigint, stop bigint, first bigint, last bigint, behind binary, gap_from array<bigint>, gap_to array<bigint>"
#: The marker of a feature, with any white space that JSON allows.
FEATURE = r'"type"\s*:\s*"Feature"'
#: Bytes behind a block's last object that its summary keeps.
BEHIND = 64
#: Bytes read at a time before and behind a range to complete an object.
REACH = 1 << 16
#: Bytes of neighbouring small blocks that one task reads, so that tasks grow with the text and not with the cut.
TASK = 1 << 22


class Range:
    def __init__(self, path: str, block: int, start: int, stop: int, size: int):
        self.path, self.block, self.start, self.stop, self.size = path, block, start, stop, size


class Ranges(InputPartition):
    """Neighbouring blocks of a file."""

    def __init__(self, path: str, blocks: range, each: int, size: int):
        self.path, self.blocks, self.each, self.size = path, blocks, each, size

    def __iter__(self):
        return (Range(self.path, k, k * self.each, min(self.size, (k + 1) * self.each), self.size) for k in self.blocks)


def _files(path: str) -> list[tuple[str, int]]:
    from pyarrow import fs

    store, inner = fs.FileSystem.from_uri(path if "://" in path or path.startswith("file:") else f"file://{path}")
    info = store.get_file_info(inner)
    if info.type == fs.FileType.File:
        return [(inner, info.size)]
    found = store.get_file_info(fs.FileSelector(inner, recursive=True))
    return sorted((f.path, f.size) for f in found if f.type == fs.FileType.File and not f.base_name.startswith(("_", ".")))


def open_file(path: str, like: str):
    from pyarrow import fs

    store, _ = fs.FileSystem.from_uri(like if "://" in like or like.startswith("file:") else f"file://{like}")
    return store.open_input_file(path)


class Reader(DataSourceReader):
    def __init__(self, options):
        self.path = options["path"]
        self.size = int(options.get("blockBytes", options.get("blockbytes", 1 << 26)))
        self.mode = options.get("mode", "cut")
        self.marker = re.compile(options.get("marker", FEATURE).encode())
        self.anchor = options.get("anchor", "").encode()

    def partitions(self):
        out, most = [], max(1, TASK // self.size)
        for path, size in _files(self.path):
            blocks = range(-(-size // self.size))
            out += [Ranges(path, blocks[k : k + most], self.size, size) for k in blocks[::most]]
        return out or [Ranges("", range(0), self.size, 0)]

    def read(self, parts):
        if not parts.path:
            return
        with open_file(parts.path, self.path) as f:
            for part in parts:
                yield from self._read(f, part)

    def _read(self, f, part):
        if self.mode == "objects":
            yield from self._objects(f, part)
        elif self.mode == "summary":
            yield self._summary(f, part)
        elif self.mode == "seats":
            yield _batch(SEATS, [part.path], [part.block], [self._edge(f, part.start, part)], [self._edge(f, part.stop, part)])
        else:
            start, stop = self._edge(f, part.start, part), self._edge(f, part.stop, part)
            f.seek(start)
            yield _batch(CUT, [part.path], [part.block], [start], [stop], [f.read(max(0, stop - start))])

    def _edge(self, f, at: int, part) -> int:
        """The cut itself, or the byte behind the next anchor."""
        if not self.anchor or at in (0, part.size):
            return at
        f.seek(at)
        while True:
            data = f.read(REACH)
            if not data:
                return part.size
            if (p := data.find(self.anchor)) >= 0:
                return at + p + 1
            at += len(data)

    def _objects(self, f, part):
        low, data, kept = self._outermost(f, part)
        if kept:
            yield _batch(OBJECTS, [part.path] * len(kept), [part.block] * len(kept), [low + x for x, _ in kept], [y - x for x, y in kept], [data[x:y] for x, y in kept])

    def _summary(self, f, part):
        low, data, kept = self._outermost(f, part)
        loose = [(low + a, low + b) for (_, a), (b, _) in zip(kept, kept[1:], strict=False) if data[a:b].strip() not in (b"", b",")]
        first, last, behind = (low + kept[0][0], low + kept[-1][1], b"") if kept else (None, None, None)
        if kept:
            f.seek(last)
            behind = f.read(BEHIND)
        return _batch(SUMMARY, [part.path], [part.block], [part.stop], [first], [last], [behind], [[a for a, _ in loose]], [[b for _, b in loose]])

    def _outermost(self, f, part):
        """Outermost objects around the markers of a range: one vectorised pass over its bytes, widened while an object sticks out."""
        low, high = max(0, part.start - REACH), min(part.size, part.stop + REACH)
        while True:
            f.seek(low)
            data = f.read(high - low)
            marks = np.array([m.start() for m in self.marker.finditer(data)], np.int64)
            marks = marks[(marks >= part.start - low) & (marks < part.stop - low)]
            if not len(marks):
                return low, data, []
            begin, end = _around(data, marks, low == 0)
            if low > 0 and (begin < 0).any():
                low = max(0, low - 2 * (high - low))
            elif high < part.size and (end < 0).any():
                high = min(part.size, high + 2 * (high - low))
            else:
                break
        found = {(int(x), int(y)) for x, y in zip(begin, end, strict=True) if x >= 0 and y > x}
        last, kept = -1, []
        for x, y in sorted(found, key=lambda o: (o[0], -o[1])):
            if x >= last:  # else it lies within the one before
                kept.append((x, y))
                last = y
        return low, data, kept


def _batch(ddl: str, *columns: list) -> pa.RecordBatch:
    kinds = {"string": pa.string(), "bigint": pa.int64(), "binary": pa.binary(), "array<bigint>": pa.list_(pa.int64())}
    names = [c.split() for c in ddl.split(", ")]
    return pa.RecordBatch.from_arrays([pa.array(c, kinds[k]) for c, (_, k) in zip(columns, names, strict=True)], names=[n for n, _ in names])


def _around(data: bytes, marks: np.ndarray, first: bool) -> tuple[np.ndarray, np.ndarray]:
    """Where the objects that hold the marks begin and end; -1 if outside these bytes. Marks stand outside strings."""
    buf = np.frombuffer(data, np.uint8)
    for start in (jsonlex.OUTSIDE,) if first else (jsonlex.OUTSIDE, jsonlex.STRING, jsonlex.ESCAPE):
        at, depth, lexed = jsonlex.structure(data, start)
        if lexed.alive and lexed.outside[np.maximum(marks - 1, 0)].all():
            break
    else:
        return np.full(len(marks), -1), np.full(len(marks), -1)
    i = np.searchsorted(at, marks) - 1
    level = np.where(i >= 0, depth[i], 0)
    opens = np.isin(buf[at], (123, 91))
    begin, end = np.full(len(marks), -1), np.full(len(marks), -1)
    for d in np.unique(level):
        mine = np.flatnonzero(level == d)
        up, down = at[opens & (depth == d)], at[~opens & (depth == d - 1)]
        k = np.searchsorted(up, marks[mine]) - 1
        j = np.searchsorted(down, marks[mine])
        begin[mine] = np.where(k >= 0, up[k] if len(up) else -1, -1)
        end[mine] = np.where(j < len(down), down[np.minimum(j, len(down) - 1)] + 1 if len(down) else -1, -1)
    # an array around a mark is no object
    listed = (begin >= 0) & (buf[np.maximum(begin, 0)] != 123)
    return np.where(listed, 0, begin), np.where(listed, 0, end)


class RawBlocks(DataSource):
    @classmethod
    def name(cls):
        return "rawblocks"

    def schema(self):
        return {"objects": OBJECTS, "summary": SUMMARY, "seats": SEATS}.get(self.options.get("mode"), CUT)

    def reader(self, schema):
        return Reader(dict(self.options))


def read_blocks(spark: SparkSession, path: str, block_bytes: int = 1 << 26, mode: str = "cut", marker: str = FEATURE, anchor: str = "") -> DataFrame:
    spark.dataSource.register(RawBlocks)
    return spark.read.format("rawblocks").options(path=path, blockBytes=str(block_bytes), mode=mode, marker=marker, anchor=anchor).load()


def read_range(path: str, root: str, start: int, stop: int) -> bytes:
    with open_file(path, root) as f:
        f.seek(start)
        return f.read(max(0, stop - start))


def head_of(path: str, size: int) -> bytes:
    """The first bytes of the first file that has any."""
    for name, length in _files(path):
        if length:
            return read_range(name, path, 0, min(size, length))
    return b""


def block_size(spark: SparkSession, path: str, least: int = 1 << 20, most: int = 1 << 26) -> int:
    """Bytes a block that give every core a few blocks, within bounds."""
    total = sum(size for _, size in _files(path))
    return max(least, min(most, total // (2 * spark.sparkContext.defaultParallelism)))


def block_count(path: str, block_bytes: int) -> int:
    return sum(-(-size // block_bytes) for _, size in _files(path))


def marker_pieces(spark: SparkSession, path: str, marker: str) -> DataFrame:
    """Text between markers by the JVM's record reader, which splits inside files; no offsets."""
    return spark.read.option("lineSep", marker).text(path)
