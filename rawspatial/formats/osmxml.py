"""Map XML: nodes, then ways, then relations. Ways refer to nodes, so reading them takes joins."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..formats.geojson import numbers
from ..functions import columns as C


def write(shapes: DataFrame, path: str) -> None:
    """One folder of nodes and ways; attribute quotes vary, comments and tags stand between."""
    ids = F.transform("ring", lambda p, j: F.struct((F.col("id") * 10 + j).alias("n"), p["x"].alias("x"), p["y"].alias("y")))
    node = F.concat(F.lit('<node id="'), F.col("v.n").cast("string"), F.lit('" lat="'), numbers(F.col("v.y")), F.lit('" lon="'), numbers(F.col("v.x")), F.lit('"/>'))
    shapes.select(F.explode(ids).alias("v")).select(node).write.mode("overwrite").text(f"{path}/a-nodes", lineSep=" ")
    refs = F.transform(C.st_boundary(F.transform("ring", lambda p, j: F.struct((F.col("id") * 10 + j).alias("n")))), lambda p: F.concat(F.lit('<nd ref="'), p["n"].cast("string"), F.lit('"/>')))
    quote = F.when(F.col("id") % 2 == 0, F.lit("'")).otherwise(F.lit('"'))
    tags = F.concat(F.lit("<!-- <nd ref='0'/> --><tag k='status' v='"), F.col("status"), F.lit("'/><tag k='note' v='a &lt;way'/>"))
    way = F.concat(F.lit("<way id="), quote, F.col("id").cast("string"), quote, F.lit(">"), F.array_join(refs, ""), tags, F.lit("</way>"))
    shapes.select(way).write.mode("overwrite").text(f"{path}/b-ways", lineSep=" ")
    members = shapes.groupBy("custkey").agg(F.array_sort(F.collect_list("id")).alias("ids"))
    member = F.transform("ids", lambda i: F.concat(F.lit('<member type="way" role="outer" ref="'), i.cast("string"), F.lit('"/>')))
    relation = F.concat(F.lit('<relation id="'), F.col("custkey").cast("string"), F.lit('">'), F.array_join(member, ""), F.lit("<tag k='type' v='multipolygon'/></relation>"))
    members.select(relation).write.mode("overwrite").text(f"{path}/c-relations", lineSep=" ")


def _attribute(text, name: str):
    return F.regexp_extract(text, rf"""\b{name}=["']([^"']*)["']""", 1)


def nodes(spark: SparkSession, path: str) -> DataFrame:
    """n, x, y: cut at a known tag; the record reader splits inside files."""
    pieces = spark.read.option("lineSep", "<node ").text(f"{path}/a-nodes").where("value like 'id=%'")
    return pieces.select(_attribute("value", "id").cast("bigint").alias("n"), _attribute("value", "lon").cast("double").alias("x"), _attribute("value", "lat").cast("double").alias("y"))


def ways(spark: SparkSession, path: str) -> DataFrame:
    """id, refs, status, in document order of the references, comments left out."""
    pieces = spark.read.option("lineSep", "<way ").text(f"{path}/b-ways").where("value like 'id=%'")
    clean = F.regexp_replace("value", r"(?s)<!--.*?-->", "")
    refs = F.transform(F.regexp_extract_all(clean, F.lit(r"""<nd ref=["'](\d+)["']"""), F.lit(1)), lambda r: r.cast("bigint"))
    return pieces.select(_attribute("value", "id").cast("bigint").alias("id"), refs.alias("refs"), F.regexp_extract(clean, r"""k='status' v='([^']*)'""", 1).alias("status"))


def relations(spark: SparkSession, path: str) -> DataFrame:
    pieces = spark.read.option("lineSep", "<relation ").text(f"{path}/c-relations").where("value like 'id=%'")
    refs = F.transform(F.regexp_extract_all("value", F.lit(r"""type="way" role="outer" ref="(\d+)\""""), F.lit(1)), lambda r: r.cast("bigint"))
    return pieces.select(_attribute("value", "id").cast("bigint").alias("rel"), refs.alias("members"))


def read(spark: SparkSession, path: str, node_table: str | None = None) -> DataFrame:
    """id, ring, status of closed ways. node_table: a parquet path where parsed nodes are kept for later passes."""
    n = nodes(spark, path)
    if node_table:
        n.write.mode("overwrite").parquet(node_table)
        n = spark.read.schema("n bigint, x double, y double").parquet(node_table)
    w = ways(spark, path)
    seats = w.select("id", "status", F.posexplode("refs").alias("j", "n"))
    placed = seats.join(n, "n").groupBy("id", "status").agg(F.array_sort(F.collect_list(F.struct("j", "x", "y"))).alias("v"))
    open_ = F.slice("v", 1, F.greatest(F.size("v") - 1, F.lit(0)))
    return placed.select("id", F.transform(open_, lambda p: F.struct(p["x"].alias("x"), p["y"].alias("y"))).alias("ring"), "status")


def read_relations(spark: SparkSession, path: str) -> DataFrame:
    """rel, parts: multipolygons assembled from member ways in order."""
    seats = relations(spark, path).select("rel", F.posexplode("members").alias("k", "id"))
    grouped = seats.join(read(spark, path).select("id", "ring"), "id").groupBy("rel").agg(F.array_sort(F.collect_list(F.struct("k", "ring"))).alias("all"))
    return grouped.select("rel", F.transform("all", lambda s: F.array(s["ring"])).alias("parts"))
