"""Files of graphs: text, CSV, JSON and ORC edge lists, adjacency rows, tables partitioned or bucketed by range."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.bins import bin_of
from ..session import shared_dir
from .graphs import Graph

EDGE, WEIGHTED = "src long, dst long", "src long, dst long, w double"


def write_edges(edges: DataFrame, path: str, kind: str = "text") -> None:
    """``text``: one edge a line, blank between ends (and weight); or csv, json, orc, parquet."""
    if kind == "text":
        edges.select(F.concat_ws(" ", *[F.col(c).cast("string") for c in edges.columns])).write.mode("overwrite").text(path)
    else:
        edges.write.mode("overwrite").format(kind).save(path)


def read_edges(spark: SparkSession, path: str, kind: str = "text", weighted: bool = False) -> DataFrame:
    """An edge list with a declared schema; comment lines (#) of text files are left out."""
    schema = WEIGHTED if weighted else EDGE
    if kind == "text":
        parts = F.split(F.trim("value"), r"\s+")
        cols = [parts[0].cast("long").alias("src"), parts[1].cast("long").alias("dst")] + ([parts[2].cast("double").alias("w")] if weighted else [])
        return spark.read.text(path).where("trim(value) <> '' and not startswith(value, '#')").select(*cols)
    return spark.read.schema(schema).format(kind).load(path)


def write_adjacency(adj: DataFrame, path: str) -> None:
    """vid and its neighbours, blank between, one vertex a line."""
    adj.select(F.concat_ws(" ", F.col("vid").cast("string"), F.array_join(F.transform("nbrs", lambda x: x.cast("string")), " "))).write.mode("overwrite").text(path)


def read_adjacency(spark: SparkSession, path: str) -> DataFrame:
    parts = F.transform(F.split(F.trim("value"), r"\s+"), lambda x: x.cast("long"))
    return spark.read.text(path).select(parts[0].alias("vid"), F.slice(parts, 2, F.size(parts)).alias("nbrs"))


def write_blocks(g: Graph, width: int, path: str | None = None) -> str:
    """Parquet partitioned by destination block: a filter on ``block_id`` reads that block's files only."""
    path = path or f"{shared_dir(g.spark)}/blocks-{uuid.uuid4().hex}"
    e = g.edges.withColumn("block_id", bin_of("dst", width)).repartition(F.col("block_id"))
    e.write.mode("overwrite").partitionBy("block_id").parquet(path)
    return path


def save_layout(plan: DataFrame, name: str, buckets: int, key: str = "bin_id") -> None:
    """A layout table bucketed and sorted by its range, so that joins on it need no exchange."""
    plan.write.mode("overwrite").bucketBy(buckets, key).sortBy(key).format("parquet").saveAsTable(name)
