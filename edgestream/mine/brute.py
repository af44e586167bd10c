"""Brute force: every subset of every transaction up to a cap, counted. Small data only."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def _tx(cleaned: DataFrame, vocabulary: DataFrame) -> DataFrame:
    rows = cleaned.join(vocabulary.select("edge", "edge_id"), "edge")
    return rows.groupBy("batch_id", "tx_id").agg(F.sort_array(F.collect_list("edge_id")).alias("edges"))


def all_sets(cleaned: DataFrame, vocabulary: DataFrame, minsup: int, max_edges: int) -> DataFrame:
    rows = _tx(cleaned, vocabulary).select(F.posexplode("edges").alias("i", "e"), "edges").select(F.array("e").alias("s"), F.expr("slice(edges, i + 2, size(edges))").alias("later"))
    out = rows.select("s")
    for _ in range(max_edges - 1):
        rows = rows.select("s", "later", F.posexplode("later").alias("i", "e")).select(F.concat("s", F.array("e")).alias("s"), F.expr("slice(later, i + 2, size(later))").alias("later"))
        out = out.unionByName(rows.select("s"))
    return out.groupBy(F.col("s").alias("edges")).agg(F.count("*").alias("support")).where(F.col("support") >= minsup).select("edges", F.size("edges").alias("size"), "support")


def connected_sets(cleaned: DataFrame, vocabulary: DataFrame, minsup: int, max_edges: int) -> DataFrame:
    """Grow sets within each transaction by edges that touch them; repeats of a set within a transaction collapse."""
    e = cleaned.join(vocabulary.select("edge", "edge_id"), "edge").select("batch_id", "tx_id", "edge_id", F.array("src", "dst").alias("ends"))
    rows = e.select("batch_id", "tx_id", F.array("edge_id").alias("edges"), F.col("ends").alias("vs"))
    out = rows.select("edges")
    for _ in range(max_edges - 1):
        grown = rows.join(e, ["batch_id", "tx_id"]).where(F.arrays_overlap("vs", "ends") & ~F.array_contains("edges", F.col("edge_id")))
        rows = grown.select("batch_id", "tx_id", F.array_sort(F.concat("edges", F.array("edge_id"))).alias("edges"), F.array_sort(F.array_union("vs", "ends")).alias("vs")).distinct()
        out = out.unionByName(rows.select("edges"))
    return out.groupBy("edges").agg(F.count("*").alias("support")).where(F.col("support") >= minsup).select("edges", F.size("edges").alias("size"), "support")
