"""Shared pieces of the training-data operators: table access, lineage cuts, batched word hashing."""

from __future__ import annotations

import contextlib
import ctypes
import tempfile
import uuid
import zlib
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute
import xxhash
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

#: Texts are worked on in slices of about so many bytes, which bounds a worker's memory.
SLICE_BYTES = 1 << 21
#: Labels whose counts are broadcast at most.
MOST_LABELS = 10_000
#: Bytes that end a word of the alphanumeric class become spaces and A-Z become lower case.
ALNUM_TABLE = bytes(
    b + 32 if 65 <= b <= 90 else b if 97 <= b <= 122 or 48 <= b <= 57 or b >= 128 else 32
    for b in range(256)
)
_ODD = np.uint64(0x9E3779B97F4A7C15)


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


_FOLDERS: dict[str, str] = {}
_TABLES: dict[str, list[str]] = {}


def cut(df: DataFrame) -> DataFrame:
    """Cuts the lineage: writes a table into the shared folder that the session names, and reads it again.

    A written table survives lost executors, is read in packed partitions and tells the planner its size.
    Without a named folder a temporary one serves a local master; on a cluster that is an error, since
    executors would each write to a disk of their own.
    """
    spark = df.sparkSession
    app = spark.sparkContext.applicationId
    root = spark.sparkContext.getConf().get("spark.checkpoint.dir")
    if not root:
        if spark.sparkContext.master.partition("[")[0] != "local":
            raise RuntimeError("spark.checkpoint.dir names no shared folder")
        root = _FOLDERS.setdefault(app, _FOLDERS.get(app) or tempfile.mkdtemp(prefix="tables-"))
    path = f"{root.rstrip('/')}/tables/{uuid.uuid4().hex}"
    df.write.parquet(path)
    _TABLES.setdefault(app, []).append(path)
    out = spark.read.schema(df.schema).parquet(path)
    out._written = path
    return out


def _delete(spark: SparkSession, path: str) -> None:
    place = spark._jvm.org.apache.hadoop.fs.Path(path)
    place.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(place, True)


def drop(*tables: DataFrame) -> None:
    """Deletes tables that `cut` wrote. Only for tables that nothing still to be computed reads."""
    for t in tables:
        if path := getattr(t, "_written", None):
            _delete(t.sparkSession, path)
            own = _TABLES.get(t.sparkSession.sparkContext.applicationId, [])
            if path in own:
                own.remove(path)


def written(spark: SparkSession) -> set[str]:
    """Paths of the tables that `cut` wrote in this application and that are still there."""
    return set(_TABLES.get(spark.sparkContext.applicationId, []))


def sweep(spark: SparkSession, before: set[str], *keep: DataFrame) -> None:
    """Deletes the tables that `cut` wrote since `before` was taken, but those to keep."""
    kept = before | {getattr(t, "_written", None) for t in keep}
    app = spark.sparkContext.applicationId
    for path in _TABLES.get(app, []):
        if path not in kept:
            _delete(spark, path)
    _TABLES[app] = [p for p in _TABLES.get(app, []) if p in kept]


def input_bytes(df: DataFrame) -> int | None:
    """Bytes that the planner expects df to have, without a scan; None where it cannot tell."""
    size = int(str(df._jdf.queryExecution().optimizedPlan().stats().sizeInBytes()))
    return size if size < 1 << 58 else None


def least_hashed(rows: DataFrame, label: str, most: int) -> DataFrame:
    """For each label that is not null the `most` rows of least id hash (doc_id is not null).

    Labels are counted first; only rows whose hash lies in the share that holds twice `most` of a label reach
    the window, so that its groups stay small however many rows a label has.
    """
    ident, total, rank = fresh(rows, "_h", "_n", "_r")
    counts = rows.groupBy(F.col(label).alias("_label")).agg(F.count("*").alias(total))
    # few labels are broadcast, so that their counts do not draw the rows into a shuffle
    counts = F.broadcast(counts) if counts.limit(MOST_LABELS + 1).count() <= MOST_LABELS else counts
    low = rows.withColumn(ident, F.xxhash64("doc_id")).join(counts, F.col(label) == F.col("_label")).drop("_label")
    share = F.col(ident).cast("double") / 2.0**64 + 0.5
    low = low.where((F.col(total) <= 2 * most + 100) | (share * F.col(total) <= 2 * most + 100))
    order = Window.partitionBy(label).orderBy(ident, "doc_id")
    return low.withColumn(rank, F.row_number().over(order)).where(F.col(rank) <= most).drop(ident, total, rank)


def fresh(df: DataFrame, *names: str) -> list[str]:
    """Names like these that no column of df has, in any case of letters."""
    taken = {c.lower() for c in df.columns}
    out = []
    for n in names:
        while n.lower() in taken:
            n += "_"
        taken.add(n.lower())
        out.append(n)
    return out


def trim() -> None:
    """Gives memory that a task has freed back to the system, since workers live on."""
    pa.default_memory_pool().release_unused()
    with contextlib.suppress(OSError, AttributeError):
        ctypes.CDLL("libc.so.6").malloc_trim(0)


def crc_of_id(column: str = "doc_id"):
    """crc32 of the id written as text."""
    return F.crc32(F.col(column).cast("string").cast("binary"))


def crc_of(value) -> int:
    return zlib.crc32(str(value).encode())


def binary_list(column: pa.Array) -> list[bytes | None]:
    return column.cast(pa.binary()).to_pylist()


def slices(batches: Iterator[pa.RecordBatch], text: str = "text", most: int = SLICE_BYTES):
    """Slices of record batches holding about `most` bytes of text each; never splits a row."""
    for batch in batches:
        if not batch.num_rows:
            continue
        lengths = np.asarray(
            pa.compute.fill_null(pa.compute.binary_length(batch.column(text)), 0)
        ).astype(np.int64)
        marks = np.cumsum(lengths) // most
        edges = np.flatnonzero(np.diff(marks)) + 1
        for a, b in zip([0, *edges], [*edges, batch.num_rows], strict=True):
            if b > a:
                yield batch.slice(int(a), int(b - a))


def map_arrow(df: DataFrame, work: Callable, schema: str, text: str = "text", most: int = SLICE_BYTES) -> DataFrame:
    """Narrow Arrow map: work(record batch slice) -> dict of columns or record batch."""

    def run(batches):
        for part in slices(batches, text, most):
            yield as_batch(work(part), schema_of)
        trim()

    schema_of = arrow_schema(schema)
    return df.mapInArrow(run, schema)


def arrow_schema(ddl: str) -> pa.Schema:
    kinds = {
        "bigint": pa.int64(), "long": pa.int64(), "int": pa.int32(), "string": pa.string(),
        "binary": pa.binary(), "double": pa.float64(), "boolean": pa.bool_(),
        "array<bigint>": pa.list_(pa.int64()), "array<int>": pa.list_(pa.int32()),
        "array<string>": pa.list_(pa.string()),
    }
    return pa.schema([(n, kinds[k]) for n, k in (x.split() for x in ddl.split(", "))])


def as_batch(out, schema: pa.Schema) -> pa.RecordBatch:
    if isinstance(out, pa.RecordBatch):
        return out
    return pa.RecordBatch.from_arrays(
        [
            x.cast(f.type) if isinstance(x := out[f.name], pa.Array) else pa.array(x, f.type)
            for f in schema
        ],
        schema=schema,
    )


def word_hashes(words: list[bytes]) -> np.ndarray:
    return np.fromiter(map(xxhash.xxh3_64_intdigest, words), np.uint64, len(words))


def space_words(texts: list[bytes | None]) -> tuple[list[list[bytes]], np.ndarray]:
    """Words between ASCII white space of each text, and the offsets of each text's words."""
    split = [t.split() if t else [] for t in texts]
    return split, offsets([len(w) for w in split])


def alnum_words(texts: list[bytes | None]) -> tuple[list[list[bytes]], np.ndarray]:
    split = [t.translate(ALNUM_TABLE).split() if t else [] for t in texts]
    return split, offsets([len(w) for w in split])


def offsets(lengths) -> np.ndarray:
    out = np.zeros(len(lengths) + 1, np.int64)
    np.cumsum(lengths, out=out[1:])
    return out


def powers(n: int) -> np.ndarray:
    """1, b, b^2 ... modulo 2^64 for an odd b."""
    out = np.full(n, _ODD, np.uint64)
    if n:
        out[0] = 1
    return np.multiply.accumulate(out)


def rolling(hashes: np.ndarray, k: int) -> np.ndarray:
    """Hash of every k consecutive hashes; the result is shorter by k - 1."""
    if len(hashes) < k:
        return np.zeros(0, np.uint64)
    width = powers(k)
    out = np.zeros(len(hashes) - k + 1, np.uint64)
    for j in range(k):
        out += hashes[j : len(hashes) - k + 1 + j] * width[j]
    return mix(out)


def mix(x: np.ndarray) -> np.ndarray:
    """A bijective scramble of 64-bit values."""
    x = x ^ (x >> np.uint64(30))
    x = x * np.uint64(0xBF58476D1CE4E5B9)
    x = x ^ (x >> np.uint64(27))
    x = x * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


def window_starts(offs: np.ndarray, k: int) -> np.ndarray:
    """True where k consecutive words from that word on lie in one text; one flag a word."""
    total = int(offs[-1])
    room = np.repeat(offs[1:], np.diff(offs)) - np.arange(total)
    return room >= k


def sliding_min(values: np.ndarray, w: int) -> np.ndarray:
    """Minimum of every w consecutive values, by doubling."""
    out, span = values, 1
    while span < w:
        step = min(span, w - span)
        out = np.minimum(out[:-step], out[step:]) if len(out) > step else out[:0]
        span += step
    return out


def owner(offs: np.ndarray) -> np.ndarray:
    """The text's number of every word."""
    return np.repeat(np.arange(len(offs) - 1), np.diff(offs))


def covered(total: int, starts: np.ndarray, length: int) -> np.ndarray:
    """Flags of the positions within `length` of any start."""
    delta = np.zeros(total + 1, np.int64)
    np.add.at(delta, starts, 1)
    np.add.at(delta, np.minimum(starts + length, total), -1)
    return np.cumsum(delta[:-1]) > 0


def count_by(offs: np.ndarray, flags: np.ndarray) -> np.ndarray:
    """Sum of flags of each text."""
    sums = np.zeros(len(flags) + 1, np.int64)
    np.cumsum(flags, out=sums[1:])
    return sums[offs[1:]] - sums[offs[:-1]]


def dict_rows(batch: pa.RecordBatch, **columns) -> dict:
    return {n: batch.column(n) for n in batch.schema.names} | columns
