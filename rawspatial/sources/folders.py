"""Work folders that driver and executors share."""

from __future__ import annotations

import tempfile
import uuid
import zlib

from pyspark.sql import DataFrame, SparkSession

_LOCAL: dict[str, str] = {}


def shared(spark: SparkSession) -> str:
    """The session's checkpoint folder; a temporary one where none is set and the master is local, as in tests.

    On a cluster a temporary folder would be another one on every machine, so that is an error.
    """
    conf = spark.sparkContext.getConf().get("spark.checkpoint.dir")
    app = spark.sparkContext.applicationId
    if conf:
        return f"{conf.rstrip('/')}/rawspatial-{app}"
    if spark.sparkContext.master.partition("[")[0] != "local":
        raise RuntimeError("spark.checkpoint.dir names no shared folder")
    if app not in _LOCAL:
        _LOCAL[app] = tempfile.mkdtemp(prefix="rawspatial-")
    return _LOCAL[app]


def folder(spark: SparkSession, *parts: str) -> str:
    name = "-".join(p.replace("/", "_") for p in parts)
    return f"{shared(spark)}/{zlib.crc32(name.encode()):08x}-{parts[-1].replace('/', '_')[-24:]}"


def cut(df: DataFrame, **options) -> DataFrame:
    """Cuts the lineage: writes a table into the shared folder, with the writer's options, and reads it again."""
    path = f"{shared(df.sparkSession)}/tables/{uuid.uuid4().hex}"
    df.write.options(**options).parquet(path)
    _TABLES.setdefault(df.sparkSession.sparkContext.applicationId, []).append(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


_TABLES: dict[str, list[str]] = {}


def release(spark: SparkSession) -> int:
    """Deletes all tables that `cut` wrote in this application, once nothing reads them any more; says how many."""
    paths = _TABLES.pop(spark.sparkContext.applicationId, [])
    for path in paths:
        place = spark._jvm.org.apache.hadoop.fs.Path(path)
        place.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(place, True)
    return len(paths)


_WRITTEN: dict[tuple, str] = {}


def once(spark: SparkSession, write, *parts: str) -> str:
    """Path of a folder that write(path) filled, once a session."""
    key = (spark.sparkContext.applicationId, *parts)
    if key not in _WRITTEN:
        path = folder(spark, *parts)
        write(path)
        _WRITTEN[key] = path
    return _WRITTEN[key]
