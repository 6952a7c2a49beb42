"""Cost and accuracy measures."""

from __future__ import annotations

import statistics
import time
from collections.abc import Callable

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .functions import columns as C


def drain(df: DataFrame) -> None:
    df.write.format("noop").mode("overwrite").save()


def timed(make: Callable[[], DataFrame], runs: int = 1) -> dict[str, float]:
    """Least, median and largest seconds of executing a query."""
    seen = []
    for _ in range(runs):
        began = time.perf_counter()
        drain(make())
        seen.append(time.perf_counter() - began)
    return {"min": min(seen), "median": statistics.median(seen), "max": max(seen)}


def data_to_query(load: Callable[[], DataFrame] | None, query: Callable[[DataFrame | None], DataFrame]) -> dict[str, float]:
    """Seconds to load, to query, and from available data to the answer."""
    began = time.perf_counter()
    loaded = load() if load else None
    mid = time.perf_counter()
    drain(query(loaded))
    end = time.perf_counter()
    return {"load": mid - began, "query": end - mid, "data_to_query": end - began}


def mbps(size: int, seconds: float) -> float:
    return size / 1e6 / seconds if seconds else float("inf")


def core_seconds(cores: int, seconds: float) -> float:
    """Cost for comparing systems that use unlike resources."""
    return cores * seconds


def speedup(base: float, other: float) -> float:
    return base / other


def phase_share(phases: dict[str, float]) -> dict[str, float]:
    total = sum(phases.values()) or 1.0
    return {k: v / total for k, v in phases.items()}


def planning_seconds(df: DataFrame) -> float:
    """Time to plan and generate code, the counterpart of compiling a query."""
    began = time.perf_counter()
    df._jdf.queryExecution().executedPlan()
    return time.perf_counter() - began


def skew(df: DataFrame, key: str) -> DataFrame:
    """largest, median and ratio of rows by key."""
    n = df.groupBy(key).count()
    return n.agg(F.max("count").alias("largest"), F.percentile_approx("count", 0.5).alias("median")).withColumn("ratio", F.col("largest") / F.col("median"))


def speculation(fragments: DataFrame) -> DataFrame:
    """blocks, live hypotheses a block on average and at most."""
    live = F.size(F.array_distinct("ends"))
    return fragments.agg(F.count("*").alias("blocks"), F.avg(live).alias("avg_live"), F.max(live).alias("max_live"))


def distance_error(edges: DataFrame, units: float = 1000.0, band: int = 10) -> DataFrame:
    """band (of latitude, degrees), n, and the mean relative gap of spherical against ellipsoid lengths."""
    e = F.struct("x1", "y1", "x2", "y2")
    s, a = C.segment_length(e, "spherical", units), C.segment_length(e, "andoyer", units)
    rows = edges.select((F.floor(F.abs(F.col("y1")) / units / band) * band).cast("bigint").alias("band"), s.alias("s"), a.alias("a")).where("a > 0")
    return rows.groupBy("band").agg(F.count("*").alias("n"), F.round(F.avg((F.col("s") - F.col("a")) / F.col("a")), 6).alias("gap"))


def selected_share(hit: DataFrame, all_: DataFrame) -> float:
    return hit.count() / max(1, all_.count())


def stage_times(spark, path: str, ring=()) -> dict[str, float]:
    """Seconds to split (read the blocks alone), to process (lift them to fragments) and to merge, of the fused pipeline."""
    from .formats import geofused
    from .machine import fused
    from .sources.folders import cut
    from .sources.rawblocks import block_size, read_blocks

    blocks = read_blocks(spark, path, block_size(spark, path), anchor=fused.ANCHOR)
    split = timed(lambda: blocks.select("path", "block_id", "start"))["median"]
    both = timed(lambda: geofused.fragments(blocks, ring))["median"]
    frags = cut(geofused.fragments(blocks, ring))
    return {"split": split, "process": max(0.0, both - split), "merge": timed(lambda: geofused.merged(frags, path, ring))["median"]}


def parse_share(spark, path: str, query: Callable[[DataFrame], DataFrame]) -> float:
    """Share of a query's time that reading and parsing the text takes."""
    from .formats import geojson

    parse = timed(lambda: geojson.read(spark, path))["median"]
    return min(1.0, parse / timed(lambda: query(geojson.read(spark, path)))["median"])


def buffered(features: DataFrame) -> DataFrame:
    """objects, bytes, largest: what a filter that keeps whole shapes holds, an object of 16 bytes a vertex at a time."""
    size = F.size("ring").cast("bigint") * 16
    return features.agg(F.count("*").alias("objects"), F.sum(size).alias("bytes"), F.max(size).alias("largest"))


def candidate_bytes(pairs: DataFrame) -> DataFrame:
    """pairs and the bytes that a candidate set takes: two numbers a pair."""
    return pairs.agg(F.count("*").alias("pairs"), (F.count("*") * 16).alias("bytes"))
