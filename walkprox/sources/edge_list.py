"""Graphs from files and to files: Parquet, CSV, JSON, and plain text edge lists."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from walkprox.operators.graph import Graph

SCHEMA = "src long, dst long, w double"


def read_text_edges(spark: SparkSession, path: str) -> DataFrame:
    """Lines ``src dst [w]``, split at white space; ``#`` starts a comment line; a missing weight is 1."""
    lines = spark.read.text(path).select(F.trim("value").alias("line")).where((F.col("line") != "") & ~F.col("line").startswith("#"))
    parts = F.split("line", r"\s+")
    return lines.select(F.get(parts, F.lit(0)).cast("long").alias("src"), F.get(parts, F.lit(1)).cast("long").alias("dst"), F.coalesce(F.get(parts, F.lit(2)).cast("double"), F.lit(1.0)).alias("w"))


def read_edges(spark: SparkSession, path: str, kind: str = "parquet") -> Graph:
    if kind == "text":
        rows = read_text_edges(spark, path)
    elif kind == "parquet":
        rows = spark.read.parquet(path)
    else:
        rows = spark.read.schema(SCHEMA).format(kind).load(path)
    return Graph.from_edges(rows, w="w")


def write_edges(g: Graph, path: str, kind: str = "parquet", mode: str = "error") -> None:
    if kind == "text":
        g.edges.select(F.concat_ws(" ", "src", "dst", "w")).write.mode(mode).text(path)
    else:
        g.edges.write.mode(mode).format(kind).save(path)


def save_bucketed(g: Graph, name: str, buckets: int) -> None:
    """Edges bucketed by source and a reversed copy by head, so that steps join without moving the edges."""
    g.edges.write.bucketBy(buckets, "src").sortBy("src").mode("overwrite").saveAsTable(f"{name}_out")
    g.edges.write.bucketBy(buckets, "dst").sortBy("dst").mode("overwrite").saveAsTable(f"{name}_in")
