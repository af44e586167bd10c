"""The pointer table: for each edge its entries in order of arrival, each pointing to the next edge's entry
of the same transaction, with a boundary for each edge and batch (SURVEY A9, A10)."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from edgestream.session import save


def build(cleaned: DataFrame, vocabulary: DataFrame) -> DataFrame:
    """``(edge_id, seq, next_edge_id, next_seq, batch_id)``; ``seq`` counts an edge's entries from 1.

    A popular edge is numbered in two levels, within its batch and then over batches.
    """
    rows = cleaned.join(vocabulary.select("edge", "edge_id"), "edge").select("batch_id", "tx_id", "edge_id")
    inside = F.row_number().over(W.partitionBy("edge_id", "batch_id").orderBy("tx_id"))
    sizes = rows.groupBy("edge_id", "batch_id").agg(F.count("*").alias("n"))
    before = F.coalesce(F.sum("n").over(W.partitionBy("edge_id").orderBy("batch_id").rowsBetween(W.unboundedPreceding, -1)), F.lit(0))
    placed = rows.withColumn("own", inside).join(sizes.withColumn("before", before), ["edge_id", "batch_id"]).withColumn("seq", F.col("own") + F.col("before"))
    along = W.partitionBy("batch_id", "tx_id").orderBy("edge_id")
    return placed.select("edge_id", "seq", F.lead("edge_id").over(along).alias("next_edge_id"), F.lead("seq").over(along).alias("next_seq"), "batch_id")


def boundaries(ptr: DataFrame, vocabulary: DataFrame) -> DataFrame:
    """``(edge_id, batch_id, last_seq)``: the last entry of each edge up to each batch; edges times batches of them."""
    grid = vocabulary.select("edge_id").crossJoin(F.broadcast(ptr.select("batch_id").distinct()))  # the window's batches are few
    tops = ptr.groupBy("edge_id", "batch_id").agg(F.max("seq").alias("top"))
    so_far = F.max("top").over(W.partitionBy("edge_id").orderBy("batch_id").rowsBetween(W.unboundedPreceding, W.currentRow))
    return grid.join(tops, ["edge_id", "batch_id"], "left").select("edge_id", "batch_id", F.coalesce(so_far, F.lit(0)).alias("last_seq"))


def slide(ptr: DataFrame, bounds: DataFrame, expired: int) -> DataFrame:
    """The table without batch ``expired`` (the oldest): its entries go, later entries count from 1 again."""
    gone = bounds.where(F.col("batch_id") == expired).select("edge_id", F.col("last_seq").alias("gone"))
    kept = ptr.where(F.col("batch_id") != expired).join(gone, "edge_id", "left")
    ahead = gone.select(F.col("edge_id").alias("next_edge_id"), F.col("gone").alias("next_gone"))
    kept = kept.join(ahead, "next_edge_id", "left")
    return kept.select("edge_id", (F.col("seq") - F.coalesce("gone", F.lit(0))).alias("seq"), "next_edge_id", (F.col("next_seq") - F.coalesce("next_gone", F.lit(0))).alias("next_seq"), "batch_id")


def transactions(ptr: DataFrame) -> DataFrame:
    """``(tx, edge_id, batch_id)``: follow the pointers from entries nobody points to; one join a step, to the longest chain's end."""
    pointed = ptr.where("next_edge_id IS NOT NULL").select(F.col("next_edge_id").alias("edge_id"), F.col("next_seq").alias("seq"))
    heads = ptr.join(pointed, ["edge_id", "seq"], "left_anti")
    name = F.concat_ws(":", F.col("edge_id").cast("string"), F.col("seq").cast("string"))
    now = save(heads.select(name.alias("tx"), "edge_id", "next_edge_id", "next_seq", "batch_id"), "heads")
    out = [now.select("tx", "edge_id", "batch_id")]
    while True:
        ahead = now.where("next_edge_id IS NOT NULL").select("tx", F.col("next_edge_id").alias("edge_id"), F.col("next_seq").alias("seq"))
        now = save(ahead.join(ptr, ["edge_id", "seq"]).select("tx", "edge_id", "next_edge_id", "next_seq", "batch_id"), "followed")
        if now.isEmpty():
            break
        out.append(now.select("tx", "edge_id", "batch_id"))
    rows = out[0]
    for more in out[1:]:
        rows = rows.unionByName(more)
    return rows
