"""Reading and writing graph streams: tables, delimited and JSON edge lists, partitioned Parquet."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from edgestream.session import drop_path, scratch

EDGE_STREAM = "batch_id long, tx_id long, src string, dst string"


def read_edges(spark: SparkSession, path: str, kind: str = "parquet", **options: str) -> DataFrame:
    """An edge stream with the declared schema from ``csv``, ``json``, ``orc`` or ``parquet`` files."""
    reader = spark.read.schema(EDGE_STREAM)
    if kind == "csv":
        options = {"header": "true", **options}
    return reader.options(**options).format(kind).load(path)


def write_edges(stream: DataFrame, path: str, kind: str = "parquet", by_batch: bool = False) -> None:
    writer = stream.select("batch_id", "tx_id", "src", "dst").write.mode("overwrite").format(kind)
    if kind == "csv":
        writer = writer.option("header", "true")
    if by_batch:
        writer = writer.option("partitionOverwriteMode", "dynamic").partitionBy("batch_id")
    writer.save(path)


def round_trip(stream: DataFrame, kind: str) -> DataFrame:
    """The stream written and read again as ``kind``: the test of a source and a sink."""
    path = scratch(stream.sparkSession, f"edges-{kind}")
    write_edges(stream, path, kind, by_batch=kind == "parquet")
    return read_edges(stream.sparkSession, path, kind)


def adjacency_json(vocabulary: DataFrame, nbrs: DataFrame) -> DataFrame:
    """``(edge, json)``: each edge with its ends and number of neighbours, for export."""
    rows = vocabulary.join(nbrs, "edge_id")
    return rows.select("edge", F.to_json(F.struct("src", "dst", F.size("nbrs").alias("n"))).alias("json"))


__all__ = ["EDGE_STREAM", "adjacency_json", "drop_path", "read_edges", "round_trip", "write_edges"]
