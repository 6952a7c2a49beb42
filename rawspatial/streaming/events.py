"""Streams over files: incremental containment, windows, state, joins and replays."""

from __future__ import annotations

import uuid
from collections.abc import Callable

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..sources.folders import shared


def events(spark: SparkSession, path: str) -> DataFrame:
    """The events table as a stream of files, event time as a timestamp."""
    schema = "event_id bigint, ts timestamp_ntz, user_id bigint, event_type string, value double, props string"
    return spark.readStream.schema(schema).parquet(path).withColumn("ts", F.col("ts").cast("timestamp"))


def marker_stream(spark: SparkSession, path: str, marker: str) -> DataFrame:
    """Raw text cut at a marker as files arrive."""
    return spark.readStream.option("lineSep", marker).text(path)


def finish(stream: DataFrame, mode: str = "append") -> DataFrame:
    """Runs a stream over what is there and returns all rows that it put out, through an idempotent sink.

    Each batch overwrites its own folder, so a batch that runs again after a failure writes no row twice.
    """
    spark = stream.sparkSession
    root = f"{shared(spark)}/streams/{uuid.uuid4().hex}"
    write_batch = idempotent(f"{root}/out")
    query = stream.writeStream.outputMode(mode).option("checkpointLocation", f"{root}/log").foreachBatch(write_batch).trigger(availableNow=True).start()
    query.awaitTermination()
    return spark.read.schema(stream.schema).parquet(f"{root}/out/batch=*")


def idempotent(path: str) -> Callable[[DataFrame, int], None]:
    def write(batch: DataFrame, number: int) -> None:
        batch.write.mode("overwrite").parquet(f"{path}/batch={number}")

    return write


def tumbling(stream: DataFrame, width: str = "1 day", late: str = "2 days") -> DataFrame:
    w = F.window("ts", width)
    out = stream.withWatermark("ts", late).groupBy(w.alias("w"), "event_type").agg(F.count("*").alias("n"), F.round(F.sum("value"), 2).alias("total"))
    return out.select(F.col("w.start").cast("timestamp_ntz").alias("start"), "event_type", "n", "total")


def sliding(stream: DataFrame, width: str = "2 days", step: str = "1 day", late: str = "2 days") -> DataFrame:
    w = F.window("ts", width, step)
    out = stream.withWatermark("ts", late).groupBy(w.alias("w")).agg(F.count("*").alias("n"))
    return out.select(F.col("w.start").cast("timestamp_ntz").alias("start"), "n")


def sessions(stream: DataFrame, gap: str = "1 day", late: str = "2 days") -> DataFrame:
    w = F.session_window("ts", gap)
    out = stream.withWatermark("ts", late).groupBy(w.alias("w"), "user_id").agg(F.count("*").alias("n"))
    return out.select("user_id", F.col("w.start").cast("timestamp_ntz").alias("start"), "n")


def dedup(stream: DataFrame, late: str = "2 days") -> DataFrame:
    return stream.withWatermark("ts", late).dropDuplicatesWithinWatermark(["event_id"])


def interval_join(stream: DataFrame, within: str = "6 hours", late: str = "1 day") -> DataFrame:
    """Purchases with the views of the same user in the hours before."""
    v = stream.where("event_type = 'view'").select(F.col("user_id").alias("vu"), F.col("ts").alias("vt"), F.col("event_id").alias("view_id")).withWatermark("vt", late)
    p = stream.where("event_type = 'purchase'").select(F.col("user_id").alias("pu"), F.col("ts").alias("pt"), F.col("event_id").alias("purchase_id")).withWatermark("pt", late)
    return v.join(p, F.expr(f"vu = pu AND vt <= pt AND vt >= pt - interval {within}")).select("view_id", "purchase_id")


def running_totals(stream: DataFrame) -> DataFrame:
    """user_id, n, total after each batch: a fold machine with one state a user."""

    def fold(key, batches, state):
        n, total = state.get if state.exists else (0, 0.0)
        for pdf in batches:
            n, total = n + len(pdf), total + float(pdf["value"].sum())
        state.update((n, total))
        yield pd.DataFrame({"user_id": [key[0]], "n": [n], "total": [total]})

    return stream.groupBy("user_id").applyInPandasWithState(fold, "user_id bigint, n bigint, total double", "n bigint, total double", "update", "NoTimeout")


def flush_sessions(stream: DataFrame, gap_seconds: int = 86400) -> DataFrame:
    """user_id, n of every closed session: a flush machine on arrival order, a gap being the flushing symbol."""

    def step(key, batches, state):
        last, n = state.get if state.exists else (None, 0)
        done = []
        rows = pd.concat(list(batches)).sort_values(["ts", "event_id"])
        for ts in rows["ts"]:
            now = int(ts.timestamp())
            if last is not None and now - last > gap_seconds:
                done.append(n)
                n = 0
            last, n = now, n + 1
        state.update((last, n))
        yield pd.DataFrame({"user_id": [key[0]] * len(done), "n": done}).astype({"user_id": "int64", "n": "int64"})

    return stream.groupBy("user_id").applyInPandasWithState(step, "user_id bigint, n bigint", "last bigint, n bigint", "append", "NoTimeout")


def latest_versions(stream: DataFrame, key: str, order: str) -> DataFrame:
    """The last version of each object, kept as an aggregate; outdated ones are replaced (update mode)."""
    columns = [c for c in stream.columns if c not in (key,)]
    return stream.groupBy(key).agg(F.max_by(F.struct(*columns), order).alias("_v")).select(key, "_v.*")
