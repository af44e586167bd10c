"""Shapes of results: closed, maximal, strongest sets."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F


def _below(found: DataFrame) -> DataFrame:
    """Each set's subsets that lack one edge, with the set's support."""
    rows = found.where("size > 1").select("edges", F.col("support").alias("above"), F.explode(F.sequence(F.lit(1), F.col("size"))).alias("i"))
    return rows.select(F.expr("concat(slice(edges, 1, i - 1), slice(edges, i + 1, size(edges)))").alias("edges"), "above")


def closed(found: DataFrame) -> DataFrame:
    """Sets that no set of one more edge equals in support."""
    return found.join(_below(found).withColumnRenamed("above", "support"), ["edges", "support"], "left_anti").select(*found.columns)


def maximal(found: DataFrame) -> DataFrame:
    """Sets that no found set of one more edge holds."""
    return found.join(_below(found).select("edges"), "edges", "left_anti").select(*found.columns)


def top_k(found: DataFrame, k: int, by_size: bool = True) -> DataFrame:
    """The ``k`` strongest sets of each size (or of all); ties by the set itself."""
    order = [F.col("support").desc(), "edges"]
    if not by_size:
        return found.orderBy(*order).limit(k)
    return found.withColumn("rank", F.row_number().over(W.partitionBy("size").orderBy(*order))).where(F.col("rank") <= k)
