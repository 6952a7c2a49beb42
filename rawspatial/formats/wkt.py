"""WKT and WKB: rendering, the JVM path for flat polygons, and kernels for every kind, nested collections included."""

from __future__ import annotations

import re
import struct

import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions import columns as C
from ..schema import PARTS

_TOKEN = re.compile(r"\s*([A-Za-z]+|\(|\)|,|[-+]?(?:\d+\.?\d*|\.\d+)(?:[eE][-+]?\d+)?)")
#: Type codes of the binary form (fixed values).
CODES = {1: "POINT", 2: "LINESTRING", 3: "POLYGON", 4: "MULTIPOINT", 5: "MULTILINESTRING", 6: "MULTIPOLYGON", 7: "GEOMETRYCOLLECTION"}


class _Tokens:
    def __init__(self, text: str):
        self.all, at = [], 0
        while at < len(text):
            m = _TOKEN.match(text, at)
            if not m:
                if text[at:].strip():
                    raise ValueError(f"not WKT at {at}")
                break
            self.all.append(m[1])
            at = m.end()
        self.i = 0

    def peek(self):
        return self.all[self.i] if self.i < len(self.all) else None

    def take(self, want: str | None = None) -> str:
        t = self.peek()
        if t is None or (want is not None and t != want):
            raise ValueError(f"expected {want}, found {t}")
        self.i += 1
        return t


def parse(text: str) -> list[tuple[str, list]]:
    """(kind, parts) of every simple geometry in order; nested collections are flattened. Raises on malformed text."""
    tokens = _Tokens(text)
    out: list[tuple[str, list]] = []
    _geometry(tokens, out)
    if tokens.peek() is not None:
        raise ValueError(f"left over: {tokens.peek()}")
    return out


def _geometry(t: _Tokens, out: list) -> None:
    kind = t.take().upper()
    if kind not in CODES.values():
        raise ValueError(f"unknown kind {kind}")
    if (t.peek() or "").upper() == "EMPTY":
        t.take()
        out.append((kind, []))
        return
    if kind == "GEOMETRYCOLLECTION":
        _list(t, lambda: _geometry(t, out))
        return
    point = lambda: (float(t.take()), float(t.take()))
    loose = lambda: _list(t, point)[0] if t.peek() == "(" else point()
    path = lambda: _list(t, point)
    rings = lambda: [_open(r) for r in _list(t, path)]
    read = {
        "POINT": lambda: [[_list(t, point)]], "MULTIPOINT": lambda: [[_list(t, loose)]], "LINESTRING": lambda: [[path()]],
        "MULTILINESTRING": lambda: [[p] for p in _list(t, path)], "POLYGON": lambda: [rings()], "MULTIPOLYGON": lambda: _list(t, rings),
    }
    out.append((kind, read[kind]()))


def _list(t: _Tokens, item) -> list:
    t.take("(")
    found = [item()]
    while t.peek() == ",":
        t.take()
        found.append(item())
    t.take(")")
    return found


def _open(ring: list) -> list:
    return ring[:-1] if len(ring) > 1 and ring[0] == ring[-1] else ring


def _number(v: float) -> str:
    return str(int(v)) if float(v).is_integer() else repr(float(v))


def text(kind: str, parts: list) -> str:
    """WKT of (kind, parts)."""
    pts = lambda ps: "(" + ", ".join(f"{_number(x)} {_number(y)}" for x, y in ps) + ")"
    poly = lambda part: "(" + ", ".join(pts([*r, r[0]]) for r in part) + ")"
    if not parts:
        return f"{kind} EMPTY"
    if kind in ("POINT", "MULTIPOINT", "LINESTRING"):
        return f"{kind} {pts(parts[0][0])}"
    if kind == "MULTILINESTRING":
        return f"{kind} ({', '.join(pts(p[0]) for p in parts)})"
    return f"{kind} {poly(parts[0])}" if kind == "POLYGON" else f"{kind} ({', '.join(map(poly, parts))})"


def binary(kind: str, parts: list, little: bool = True) -> bytes:
    """WKB of (kind, parts) in either byte order."""
    e = "<" if little else ">"
    head = lambda code: bytes([little]) + struct.pack(e + "I", code)
    pts = lambda ps: struct.pack(e + "I", len(ps)) + b"".join(struct.pack(e + "2d", *p) for p in ps)
    poly = lambda part: head(3) + struct.pack(e + "I", len(part)) + b"".join(pts([*r, r[0]]) for r in part)
    many = lambda code, items: head(code) + struct.pack(e + "I", len(items)) + b"".join(items)
    if kind == "POINT":
        return head(1) + struct.pack(e + "2d", *parts[0][0][0])
    if kind == "LINESTRING":
        return head(2) + pts(parts[0][0])
    if kind == "POLYGON":
        return poly(parts[0]) if parts else many(3, [])
    if kind == "MULTIPOINT":
        return many(4, [head(1) + struct.pack(e + "2d", *p) for p in (parts[0][0] if parts else [])])
    if kind == "MULTILINESTRING":
        return many(5, [head(2) + pts(p[0]) for p in parts])
    return many(6, [poly(p) for p in parts])


def parse_binary(data: bytes) -> list[tuple[str, list]]:
    out: list[tuple[str, list]] = []
    end = _binary(data, 0, out)
    if end != len(data):
        raise ValueError("bytes left over")
    return out


def _binary(data: bytes, at: int, out: list) -> int:
    e = "<" if data[at] else ">"
    code = struct.unpack_from(e + "I", data, at + 1)[0]
    at += 5
    count = lambda p: struct.unpack_from(e + "I", data, p)[0]

    def points(p):
        n = count(p)
        flat = struct.unpack_from(f"{e}{2 * n}d", data, p + 4)
        return list(zip(flat[::2], flat[1::2], strict=True)), p + 4 + 16 * n

    kind = CODES[code]
    if kind == "POINT":
        out.append((kind, [[[struct.unpack_from(e + "2d", data, at)]]]))
        return at + 16
    if kind == "LINESTRING":
        p, at = points(at)
        out.append((kind, [[p]]))
        return at
    n, at = count(at), at + 4
    if kind == "POLYGON":
        part = []
        for _ in range(n):
            p, at = points(at)
            part.append(_open(p))
        out.append((kind, [part] if part else []))
        return at
    inner: list = []
    for _ in range(n):
        at = _binary(data, at, inner)
    if kind == "GEOMETRYCOLLECTION":
        out += inner
    elif kind == "MULTIPOINT":
        out.append((kind, [[[p for _, parts in inner for p in parts[0][0]]]] if inner else []))
    else:
        out.append((kind, [part for _, parts in inner for part in parts]))
    return at


def write_text(shapes: DataFrame, path: str) -> None:
    """id, WKT, properties by tabs; every seventh in lower case with more blanks."""
    shape = C.st_astext("ring")
    shape = F.when(F.col("id") % 7 == 0, F.lower(F.regexp_replace(shape, r",", " ,  "))).otherwise(shape)
    props = F.to_json(F.struct("status", "priority"))
    shapes.select(F.concat_ws("\t", F.col("id").cast("string"), shape, props)).write.mode("overwrite").text(path)


def read_text(spark: SparkSession, path: str, props: Column | None = None) -> DataFrame:
    """id, ring, props: one line a feature, parsed without leaving the JVM for flat polygons."""
    fields = F.split("value", "\t", 3)
    rows = spark.read.text(path).select(F.get(fields, F.lit(0)).cast("bigint").alias("id"), F.get(fields, F.lit(1)).alias("wkt"), F.get(fields, F.lit(2)).alias("properties"))
    if props is not None:
        rows = rows.where(props)
    return rows.select("id", C.polygon_from_wkt("wkt").alias("ring"), F.col("properties").alias("props"))


def parsed(df: DataFrame, key: str, source: str, form: str = "wkt", errors: str = "null") -> DataFrame:
    """key, path (position in the collection), kind, parts for text or binary of any kind."""
    read = parse if form == "wkt" else parse_binary
    ddl = f"{key} bigint, path int, kind string, parts {PARTS}"
    kind_of = pa.list_(pa.list_(pa.list_(pa.struct([("x", pa.float64()), ("y", pa.float64())]))))

    def run(batches):
        for b in batches:
            rows = []
            for k, v in zip(b.column(0).to_pylist(), b.column(1).to_pylist(), strict=True):
                try:
                    found = read(v) if v is not None else []
                except (ValueError, KeyError, IndexError, struct.error):
                    if errors == "raise":
                        raise
                    found = [(None, None)] if errors == "quarantine" else []
                rows += [(k, i, kind, None if parts is None else [[[{"x": x, "y": y} for x, y in r] for r in p] for p in parts]) for i, (kind, parts) in enumerate(found)]
            yield pa.RecordBatch.from_arrays([pa.array([r[0] for r in rows], pa.int64()), pa.array([r[1] for r in rows], pa.int32()), pa.array([r[2] for r in rows], pa.string()), pa.array([r[3] for r in rows], kind_of)], names=[key, "path", "kind", "parts"])

    return df.select(F.col(key).cast("bigint").alias(key), source).mapInArrow(run, ddl)


def rendered(df: DataFrame, key: str, kind: str, parts: str, form: str = "wkt") -> DataFrame:
    """key and WKT or WKB (byte order by parity of the key) of (kind, parts) rows."""
    out_type = "string" if form == "wkt" else "binary"

    def run(batches):
        for b in batches:
            out = []
            for k, kd, ps in zip(*(c.to_pylist() for c in b.columns), strict=True):
                plain = [[[(p["x"], p["y"]) for p in r] for r in part] for part in ps]
                out.append(text(kd, plain) if form == "wkt" else binary(kd, plain, k % 2 == 0))
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(out, pa.string() if form == "wkt" else pa.binary())], names=[key, form])

    return df.select(F.col(key).cast("bigint").alias(key), kind, parts).mapInArrow(run, f"{key} bigint, {form} {out_type}")
