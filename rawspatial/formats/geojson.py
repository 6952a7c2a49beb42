"""GeoJSON: rendering, the two ways to find features in raw bytes, and parsing them in the JVM.

A file is a collection, whose features are objects in an array that its object holds, or features one after
the other, a single one included. White space, key order and further members are free.
"""

from __future__ import annotations

import json
import re
from bisect import bisect_right

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..functions import columns as C
from ..machine import jsonlex
from ..machine.pushdown import Brackets
from ..sources.folders import cut
from ..sources.rawblocks import BEHIND, FEATURE, block_count, block_size, head_of, open_file, read_blocks, read_range

MARKER = '"type": "Feature"'
#: Notes that imitate structure inside strings.
HOSTILE = ("plain", 'a "quoted" {brace', "back\\slash \\", '[1, 2] "type": "Feature"', "}] end", "é ü ñ 漢", "", '"type": "Feature"}')


def numbers(v: Column) -> Column:
    return F.when(v == F.floor(v), F.floor(v).cast("string")).otherwise(v.cast("string"))


def coordinates(ring, comma: str = ", ") -> Column:
    pairs = F.transform(C.st_boundary(ring), lambda p: F.concat(F.lit("["), numbers(p["x"]), F.lit(comma), numbers(p["y"]), F.lit("]")))
    return F.concat(F.lit("[["), F.array_join(pairs, comma), F.lit("]]"))


def feature(ring="ring", style: str = "spaced") -> Column:
    """Text of one feature from id, status, priority and a ring; key order, inner objects and notes vary with the id.

    style: spaced, compact (no white space between tokens) or mixed (by the id).
    """
    if style == "mixed":
        return F.when(F.col("id") % 2 == 0, feature(ring, "compact")).otherwise(feature(ring, "spaced"))
    tight = (lambda t: t.replace(", ", ",").replace(": ", ":")) if style == "compact" else (lambda t: t)
    lit = lambda t: F.lit(tight(t))
    note = F.get(F.array(*[F.lit(json.dumps(n, ensure_ascii=False)) for n in HOSTILE]), (F.col("id") % len(HOSTILE)).cast("int"))
    inner = F.when(F.col("id") % 5 == 0, lit(f', "inner": {{{MARKER}, "geometry": null}}')).otherwise(F.lit(""))
    props = F.concat(lit('"properties": {"status": "'), F.col("status"), lit('", "priority": "'), F.col("priority"), lit('", "note": '), note, inner, F.lit("}"))
    geometry = F.concat(lit('"geometry": {"type": "Polygon", "coordinates": '), coordinates(ring, tight(", ")), F.lit("}"))
    ident = F.concat(lit('"id": '), F.col("id").cast("string"))
    first = F.concat(lit("{" + MARKER + ", "), ident, lit(", "), geometry, lit(", "), props, F.lit("}"))
    second = F.concat(F.lit("{"), props, F.lit("," if style == "compact" else ",\n "), lit(MARKER + ","), geometry, F.lit("," if style == "compact" else " , "), ident, F.lit("}" if style == "compact" else " }"))
    return F.when(F.col("id") % 3 == 0, second).otherwise(first)


def write(shapes: DataFrame, path: str, files: int = 4, style: str = "spaced") -> None:
    """One FeatureCollection a file, without any line structure between features; style `lines`: a feature a line, no collection."""
    alone = style == "lines"
    between = "\n" if alone else "," if style == "compact" else ", "

    def run(batches):
        first = True
        yield pa.RecordBatch.from_arrays([pa.array(["" if alone else '{"type": "FeatureCollection", "features": ['])], names=["value"])
        for b in batches:
            values = [("" if first and i == 0 else between) + t for i, t in enumerate(b.column(0).to_pylist())]
            first = first and not values
            yield pa.RecordBatch.from_arrays([pa.array(values, pa.string())], names=["value"])
        yield pa.RecordBatch.from_arrays([pa.array(["" if alone else "]}"])], names=["value"])

    text = shapes.select(feature(style="spaced" if alone else style).alias("value"))
    text.coalesce(files).mapInArrow(run, "value string").write.mode("overwrite").option("lineSep", " ").text(path)


#: Blocks whose summaries or start states are broadcast at most, some bytes each; with more, they are dealt by a shuffle.
MOST_BLOCKS = 1_000_000
#: Bytes of a gap that are read to see whether it may hold a feature; a longer one counts as if it did.
GAP = 1 << 20


def objects_resync(spark: SparkSession, path: str, block_bytes: int | None = None, check: bool = True) -> DataFrame:
    """path, off, len, data of features by marker; objects nested in an object of another block are dropped.

    Within a block the reader keeps outermost objects. Across blocks one summary row a block (first beginning,
    last end) tells: objects nest or lie apart, so one that ends before an earlier block's last end, or begins
    behind a later block's first beginning, was a wrong guess. The summaries take a scan of their own, which
    costs less than shuffling the text.

    With `check`, the bytes between the objects that are left must be commas and white space, and the bytes before
    and behind them the collection's own. Where they are not, a feature's marker was not seen (escaped letters in it,
    say), and the whole path is read by speculation, which needs no marker.
    """
    block_bytes = block_bytes or block_size(spark, path)
    bounds = cut(checked(read_blocks(spark, path, block_bytes, "summary", FEATURE), path))
    if check and not bounds.where("loose").isEmpty():
        return objects_speculate(spark, path, block_bytes)
    few = block_count(path, block_bytes) <= MOST_BLOCKS
    joined = read_blocks(spark, path, block_bytes, "objects", FEATURE).join(F.broadcast(bounds) if few else bounds, ["path", "block_id"])
    return joined.where((F.col("off") + F.col("len") > F.col("earlier")) & (F.col("later").isNull() | (F.col("off") < F.col("later")))).select("path", "off", "len", "data")


def checked(found: DataFrame, root: str) -> DataFrame:
    """path, block_id, earlier, later, loose: the last end of an object in an earlier block, the first beginning in a
    later one, and whether a gap at this block may hold a feature. found: block summaries."""
    whole = Window.partitionBy("path")
    order = whole.orderBy("block_id")
    upto = F.max(F.struct("last", "behind")).over(order.rowsBetween(Window.unboundedPreceding, 0))
    w = found.select(
        "path", "block_id", F.coalesce(F.max("last").over(order.rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)).alias("earlier"),
        F.min("first").over(order.rowsBetween(1, Window.unboundedFollowing)).alias("later"), F.max("stop").over(whole).alias("size"),
        F.coalesce(F.min("first").over(whole), F.max("stop").over(whole)).alias("head"), F.when(F.col("first").isNotNull(), upto).alias("end"), F.arrays_zip("gap_from", "gap_to").alias("inner"),
    )
    gap = lambda a, b: F.struct(a.cast("bigint").alias("a"), b.cast("bigint").alias("b"))
    after = F.coalesce("later", "size")
    # neighbours a few bytes apart need no reading
    near = (after - F.col("end.last") <= BEHIND) & F.col("later").isNotNull()
    between = F.regexp_replace(F.substring("end.behind", F.lit(1), (after - F.col("end.last")).cast("int")).cast("string"), r"\s+", "")
    edge = F.when(F.col("end").isNotNull() & ~F.coalesce(near & between.isin("", ","), F.lit(False)), F.array(gap(F.col("end.last"), after))).otherwise(F.array().cast("array<struct<a:bigint,b:bigint>>"))
    head = F.when(F.col("block_id") == 0, F.array(gap(F.lit(0), F.col("head")))).otherwise(F.array().cast("array<struct<a:bigint,b:bigint>>"))
    inner = F.transform("inner", lambda g: gap(F.greatest(g["gap_from"], F.col("earlier")), F.least(g["gap_to"], F.coalesce("later", g["gap_to"]))))
    rows = w.select("path", "block_id", "earlier", "later", "size", F.filter(F.concat(edge, head, inner), lambda g: g["a"] < g["b"]).alias("gaps"))

    def run(batches):
        for batch in batches:
            loose = []
            for name, size, gaps in zip(*(batch.column(n).to_pylist() for n in ("path", "size", "gaps")), strict=True):
                spans = [(g["a"], g["b"]) for g in gaps]
                loose.append(any(_may_hold(read_range(name, root, a, min(b, a + GAP)), a == 0, b == size, b - a > GAP) for a, b in spans))
            yield pa.RecordBatch.from_arrays([*(batch.column(n) for n in ("path", "block_id", "earlier", "later")), pa.array(loose, pa.bool_())], names=["path", "block_id", "earlier", "later", "loose"])

    return rows.mapInArrow(run, "path string, block_id bigint, earlier bigint, later bigint, loose boolean")


def _may_hold(data: bytes, head: bool, tail: bool, longer: bool) -> bool:
    """Whether a gap, the first or last of its file perhaps, may hold a feature."""
    data = data.strip()
    if not data and not longer:
        return False
    if tail and not head:
        return not data.startswith((b"]", b",")) or (data.startswith(b",") and bool(data[1:].strip()))
    if longer:
        return True
    if not head:
        return data != b","
    if tail:
        return re.search(rb'"features"\s*:\s*\[\s*\]', data) is None
    at, _, lexed = jsonlex.structure(data, jsonlex.OUTSIDE)
    return not data.endswith(b"[") or Brackets.of(np.frombuffer(data, np.uint8)[at].tobytes()) != Brackets(b"", b"{[") or not lexed.alive


def repairs(spark: SparkSession, path: str, block_bytes: int) -> DataFrame:
    """markers, kept: places where the marker stands, and the features that came out; the rest were wrong guesses."""
    marks = spark.read.text(path, wholetext=True).agg(F.sum(F.size(F.split("value", FEATURE)) - 1).cast("bigint").alias("markers"))
    return marks.crossJoin(objects_resync(spark, path, block_bytes).agg(F.count("*").alias("kept")))  # one row each


_FRAGMENT = "path string, block_id bigint, starts array<bigint>, ends array<bigint>, closes array<binary>, opens array<binary>"


def fragments(blocks: DataFrame) -> DataFrame:
    """For each block and each lexer state that it may start in: the state it ends in and its bracket fragment."""

    def run(batches):
        for b in batches:
            rows = []
            for data in b.column("data").to_pylist():
                own = []
                for s in (jsonlex.OUTSIDE, jsonlex.STRING, jsonlex.ESCAPE):
                    at, _, lexed = jsonlex.structure(data, s)
                    if lexed.alive:
                        brackets = Brackets.of(np.frombuffer(data, np.uint8)[at].tobytes())
                        if not brackets.dead:
                            own.append((s, lexed.end, brackets.closes, brackets.opens))
                rows.append(own)
            columns = [pa.array([[x[j] for x in own] for own in rows], pa.list_(pa.int64() if j < 2 else pa.binary())) for j in range(4)]
            yield pa.RecordBatch.from_arrays([b.column("path"), b.column("block_id"), *columns], names=["path", "block_id", "starts", "ends", "closes", "opens"])

    return blocks.select("path", "block_id", "data").mapInArrow(run, _FRAGMENT)


def feature_depth(read, step: int = 1 << 20) -> int:
    """Brackets around a file's features: 2 in a collection, 0 where features stand one after the other.

    read(n) gives the file's first n bytes; they are read until the first object shows what it is.
    """
    size = step
    while True:
        data = read(size)
        at, depth, lexed = jsonlex.structure(data, jsonlex.OUTSIDE)
        outer = lexed.outside & (np.bincount(at, np.diff(np.concatenate([[0], depth])), len(data)).cumsum() == 1) if len(data) else lexed.outside
        for m in re.finditer(rb'"features"\s*:|' + FEATURE.encode(), data):
            if outer[m.end() - 1] if m[0].endswith(b":") else outer[m.start() + m[0].index(b":")]:
                return 2 if m[0].endswith(b":") else 0
        if len(data) < size:
            return 2
        size *= 4


def resolve(frags: DataFrame, root: str) -> DataFrame:
    """path, block_id, state, stack, level: the true lexer state and open brackets at each block's start, and the features' depth.

    A file's fragments, some bytes each, are put in order and scanned once; files go to different tasks.
    """

    def scan(table: pa.Table) -> pa.Table:
        rows = sorted(table.select(["block_id", "starts", "ends", "closes", "opens"]).to_pylist(), key=lambda r: r["block_id"])
        state, stack, out = jsonlex.OUTSIDE, Brackets(), []
        for r in rows:
            out.append((r["block_id"], state, stack.opens))
            if state in r["starts"]:
                k = r["starts"].index(state)
                state, stack = r["ends"][k], stack.merge(Brackets(r["closes"][k], r["opens"][k]))
        path = table.column("path")[0].as_py()
        level = feature_depth(lambda n: read_range(path, root, 0, n))
        n = len(out)
        return pa.table({"path": pa.array([path] * n), "block_id": pa.array([o[0] for o in out], pa.int64()), "state": pa.array([o[1] for o in out], pa.int64()), "stack": pa.array([o[2] for o in out], pa.binary()), "level": pa.array([level] * n, pa.int64())})

    return frags.groupBy("path").applyInArrow(scan, "path string, block_id bigint, state bigint, stack binary, level bigint")


def begun(data: bytes, state: int, depth: int, level: int) -> tuple[list[int], list[int], int, int]:
    """Where features begin and end in a block, and the lexer state and depth behind it."""
    at, after, lexed = jsonlex.structure(data, state)
    if not len(data):
        return [], [], state, depth
    buf = np.frombuffer(data, np.uint8)
    after = after + depth
    opens = at[(after == level + 1) & (buf[at] == 123)]
    ends = at[(after == level) & (buf[at] == 125)]
    return opens.tolist(), ends.tolist(), lexed.end, int(after[-1]) if len(after) else depth


OBJECT = "path string, off bigint, len bigint, data binary"


def features_at(seats: DataFrame, root: str, reach: int = 1 << 16) -> DataFrame:
    """path, off, len, data of the features that begin in blocks (path, start, stop) of known state, stack and level.

    A block's task reads its bytes, and on behind its end until its last feature ends; so no text is shuffled.
    """

    def run(batches):
        for b in batches:
            for path, start, stop, state, stack, level in zip(*(b.column(n).to_pylist() for n in ("path", "start", "stop", "state", "stack", "level")), strict=True):
                data = read_range(path, root, start, stop)
                opens, ends, state, depth = begun(data, state, len(stack), level)
                size, last = reach, ends[-1] if ends else -1
                while opens and opens[-1] > last:
                    more = read_range(path, root, start + len(data), start + len(data) + size)
                    if not more:
                        opens.pop()  # the file breaks off
                        break
                    _, found, state, depth = begun(more, state, depth, level)
                    ends += [len(data) + e for e in found[:1]]
                    data, size, last = data + more, 2 * size, ends[-1] if ends else -1
                spans = [(o, ends[bisect_right(ends, o)] + 1) for o in opens]
                yield pa.RecordBatch.from_arrays([pa.array([path] * len(spans), pa.string()), pa.array([start + o for o, _ in spans], pa.int64()), pa.array([e - o for o, e in spans], pa.int64()), pa.array([data[o:e] for o, e in spans], pa.binary())], names=["path", "off", "len", "data"])

    return seats.select("path", "start", "stop", "state", "stack", "level").mapInArrow(run, OBJECT)


def objects_speculate(spark: SparkSession, path: str, block_bytes: int | None = None, anchor: str = "") -> DataFrame:
    """path, off, len, data of features from blocks cut anywhere, in two passes over the text and no shuffle of it.

    The first pass lifts every block to a fragment of some bytes; their scan gives each block's start. The second
    reads the features that begin in each block.
    """
    block_bytes = block_bytes or block_size(spark, path)
    starts = resolve(fragments(read_blocks(spark, path, block_bytes, anchor=anchor)), path)
    seats = read_blocks(spark, path, block_bytes, "seats", anchor=anchor)
    n = block_count(path, block_bytes)
    if n <= MOST_BLOCKS:  # seats stay in the partitions that the reader dealt them to
        return features_at(seats.join(F.broadcast(starts), ["path", "block_id"]), path)
    return features_at(seats.join(starts, ["path", "block_id"]).repartition(min(n, 1 << 16), "path", "block_id"), path)


def objects_serial(spark: SparkSession, path: str, step: int = 1 << 20) -> DataFrame:
    """The bottleneck: one task reads a whole file in order; it holds `step` bytes and the feature that is open."""

    def run(batches):
        for b in batches:
            for name in b.column("path").to_pylist():
                level = feature_depth(lambda n, name=name: read_range(name, path, 0, n))
                with open_file(name, path) as f:
                    for found in in_order(f, level, step):
                        yield pa.RecordBatch.from_arrays([pa.array([name] * len(found), pa.string()), pa.array([o for o, _ in found], pa.int64()), pa.array([len(d) for _, d in found], pa.int64()), pa.array([d for _, d in found], pa.binary())], names=["path", "off", "len", "data"])

    return read_blocks(spark, path, 1 << 62, "seats").mapInArrow(run, OBJECT)


def in_order(f, level: int, step: int):
    """Features (offset, bytes) of a file by a lexer that runs from its beginning, a list for every `step` bytes read."""
    at, state, depth, start, held = 0, jsonlex.OUTSIDE, 0, None, []
    while data := f.read(step):
        opens, ends, state, depth = begun(data, state, depth, level)
        found = []
        if start is not None:
            held.append(data[: ends[0] + 1] if ends else data)
            if ends:
                found.append((start, b"".join(held)))
                start, ends = None, ends[1:]
        found += [(at + o, data[o : e + 1]) for o, e in zip(opens, ends, strict=False)]
        if len(opens) > len(ends):
            start, held = at + opens[-1], [data[opens[-1] :]]
        if found:
            yield found
        at += len(data)
    if start is not None or depth:
        raise ValueError(f"the text breaks off at byte {at}")


def _ring(points: Column) -> Column:
    """Points from [x, y] arrays, without the closing one."""
    n = F.size(points)
    open_ = F.when((n > 1) & (F.get(points, F.lit(0)) == F.get(points, n - 1)), F.slice(points, 1, F.greatest(n - 1, F.lit(0)))).otherwise(points)
    return F.transform(open_, lambda p: F.struct(F.get(p, F.lit(0)).alias("x"), F.get(p, F.lit(1)).alias("y")))


#: Geometry collections in geometry collections that are read at most.
NESTED = 2


def _parts(kind: Column, coords: Column) -> Column:
    """Parts of a single geometry: a list of lists of points each, rings without their closing point."""
    of = lambda n: F.from_json(coords, "array<" * n + "array<double>" + ">" * n)
    rings = lambda p: F.transform(p, _ring)
    point = lambda q: F.struct(F.get(q, F.lit(0)).alias("x"), F.get(q, F.lit(1)).alias("y"))
    path_ = lambda p: F.transform(p, point)
    alone = F.from_json(coords, "array<double>")
    return (
        F.when(kind == "POLYGON", F.array(rings(of(2)))).when(kind == "MULTIPOLYGON", F.transform(of(3), rings)).when(kind.isin("LINESTRING", "MULTIPOINT"), F.array(F.array(path_(of(1)))))
        .when(kind == "MULTILINESTRING", F.transform(of(2), lambda p: F.array(path_(p)))).when((kind == "POINT") & (F.size(alone) == 0), F.slice(F.array(F.array(F.array(point(alone)))), 1, 0))
        .when(kind == "POINT", F.array(F.array(F.array(point(alone)))))
    )


def _all_parts(kind: Column, coords: Column, members: Column, depth: int) -> Column:
    """As _parts; of a collection the parts of its members, one after the other."""
    if not depth:
        return _parts(kind, coords)
    inner = F.from_json(members, "array<struct<type string, coordinates string, geometries string>>")
    each = F.transform(inner, lambda g: F.coalesce(_all_parts(F.upper(g["type"]), g["coordinates"], g["geometries"], depth - 1), F.lit(None)))
    return F.when(kind == "GEOMETRYCOLLECTION", F.flatten(F.filter(each, lambda p: p.isNotNull()))).otherwise(_parts(kind, coords))


def parse(objects: DataFrame, props: Column | None = None, errors: str = "null", nested: int = NESTED) -> DataFrame:
    """id, key, off, len, kind, parts, ring, props of features; `props` filters on the raw properties before geometry is built.

    key is the feature's id as text, id the same as a whole number, null where it is none. parts holds every
    kind: a point is a part of one list of one point, a collection all parts of its members, to `nested` collections
    deep. A feature whose geometry is null is no shape and is left out.

    errors: null drops what is not a feature, raise fails on it, quarantine keeps it with null id and its offset.
    """
    outer = F.from_json(F.col("data").cast("string"), "type string, id string, geometry struct<type string, coordinates string, geometries string>, properties string")
    # the marker's text is all a nested object shares with a feature, so a feature also has a geometry
    rows = objects.select("path", "off", "len", outer.alias("o"))
    good = (F.col("o.type") == "Feature") & F.col("o.geometry.type").isNotNull()
    if errors == "raise":
        rows = rows.where(F.when(F.coalesce(good, F.lit(False)), F.lit(True)).otherwise(F.raise_error(F.concat(F.lit("no feature at byte "), F.col("off").cast("string"))).cast("boolean")))
    elif errors == "null":
        rows = rows.where(good)
    if props is not None:
        rows = rows.withColumn("properties", F.col("o.properties")).where(props)
    kind = F.upper("o.geometry.type")
    parts = _all_parts(kind, F.col("o.geometry.coordinates"), F.col("o.geometry.geometries"), nested)
    ident = F.col("o.id").try_cast("bigint")
    out = rows.select("path", "off", "len", ident.alias("id"), F.col("o.id").alias("key"), kind.alias("kind"), parts.alias("parts"), F.col("o.properties").alias("props"))
    return out.withColumn("ring", F.get(F.get("parts", F.lit(0)), F.lit(0)))


def read(spark: SparkSession, path: str, mode: str = "resync", block_bytes: int | None = None, props: Column | None = None) -> DataFrame:
    """Features of GeoJSON text. mode: resync, speculate, serial or auto (see `choose_mode`)."""
    block_bytes = block_bytes or block_size(spark, path)
    if mode == "auto":
        mode = choose_mode(path, block_bytes)
    how = {"resync": lambda: objects_resync(spark, path, block_bytes), "speculate": lambda: objects_speculate(spark, path, block_bytes), "serial": lambda: objects_serial(spark, path)}
    if mode not in how:
        raise ValueError(f"unknown mode {mode}")
    return parse(how[mode](), props)


def reparse(refs: DataFrame, root: str) -> DataFrame:
    """refs (path, off, len, and any other columns) with data, the object's bytes, by seeks into the source files.

    Rows should come in order of `off`. An object that many rows of a batch ask for is read once; the cache is
    emptied after each batch, so memory stays bounded.
    """
    names = refs.columns

    def run(batches):
        for b in batches:
            held: dict[tuple, bytes] = {}
            files: dict = {}
            out = []
            for key in zip(*(b.column(n).to_pylist() for n in ("path", "off", "len")), strict=True):
                if key not in held:
                    f = files.get(key[0]) or files.setdefault(key[0], open_file(key[0], root))
                    f.seek(key[1])
                    held[key] = f.read(key[2])
                out.append(held[key])
            for f in files.values():
                f.close()
            yield pa.RecordBatch.from_arrays([*b.columns, pa.array(out, pa.binary())], names=[*names, "data"])

    schema = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in refs.schema)
    return refs.mapInArrow(run, schema + ", data binary")


def materialize(features: DataFrame, path: str, how: str = "none") -> DataFrame:
    """For later passes. none: parse again; mbr: keep id, offset and box; compact: keep the shape too."""
    if how == "none":
        return features
    columns = {"mbr": ["id", "path", "off", "len", C.st_envelope("ring").alias("mbr")], "compact": ["id", "path", "off", "len", C.st_envelope("ring").alias("mbr"), "ring"]}
    kept = features.select(*columns[how])
    kept.write.mode("overwrite").parquet(path)
    return features.sparkSession.read.schema(kept.schema).parquet(path)


def choose_mode(path: str, block_bytes: int, head: int = 1 << 20) -> str:
    """Resync where the head of the first file shows markers and objects well below a block, else speculate."""
    data = head_of(path, head)
    marks = sum(1 for _ in re.finditer(FEATURE.encode(), data))
    return "resync" if marks and len(data) / marks < block_bytes / 8 else "speculate"
