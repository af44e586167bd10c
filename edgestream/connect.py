"""Connectivity of edge sets.

``filter_isolated`` is the paper's rule: no edge of a set stands alone. From six vertices on
it lets sets through that fall into parts of two or more edges; ``filter_connected`` is exact.
The ends of a set's edges are joined to it; both tests then look at one row only.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def with_ends(patterns: DataFrame, edges: DataFrame) -> DataFrame:
    """``patterns`` with ``ends array<struct<s, d>>``, one for each edge."""
    each = patterns.select("edges").distinct().select("edges", F.explode("edges").alias("edge_id"))
    ends = each.join(edges.select("edge_id", "src", "dst"), "edge_id").groupBy("edges").agg(F.collect_list(F.struct(F.col("src").alias("s"), F.col("dst").alias("d"))).alias("ends"))
    return patterns.join(ends, "edges")


def _frequency(v):
    """Number of the set's edges at vertex ``v``."""
    return F.size(F.filter("ends", lambda e: (e["s"] == v) | (e["d"] == v)))


def vertex_frequency(patterns: DataFrame, edges: DataFrame) -> DataFrame:
    """``(edges, vertex, frequency)``: edges of the set at each of its vertices."""
    rows = with_ends(patterns, edges).select("edges", F.explode("ends").alias("e")).select("edges", F.explode(F.array_distinct(F.array("e.s", "e.d"))).alias("vertex"))
    return rows.groupBy("edges", "vertex").agg(F.count("*").alias("frequency"))


def filter_isolated(patterns: DataFrame, edges: DataFrame) -> DataFrame:
    """Sets of one edge, and sets whose every edge has an end that another edge touches."""
    touched = F.forall("ends", lambda e: (_frequency(e["s"]) >= 2) | (_frequency(e["d"]) >= 2))
    return with_ends(patterns, edges).where((F.col("size") < 2) | touched).drop("ends")


def filter_connected(patterns: DataFrame, edges: DataFrame, keep: bool = True) -> DataFrame:
    """Connected sets (or with ``keep=False`` the others): the vertices reached from the first edge take in all edges."""
    first = F.array(F.get("ends", F.lit(0))["s"], F.get("ends", F.lit(0))["d"])
    touch = lambda acc: F.flatten(F.transform(F.filter(F.col("ends"), lambda e: F.array_contains(acc, e["s"]) | F.array_contains(acc, e["d"])), lambda e: F.array(e["s"], e["d"])))
    reached = F.aggregate("ends", first, lambda acc, _: F.array_distinct(F.concat(acc, touch(acc))))
    whole = F.forall("ends", lambda e: F.array_contains(F.col("reached"), e["s"]))
    return with_ends(patterns, edges).withColumn("reached", reached).where(whole if keep else ~whole).drop("ends", "reached")


def gap(patterns: DataFrame, edges: DataFrame) -> DataFrame:
    """Sets that the rule keeps though they are not connected."""
    return filter_connected(filter_isolated(patterns, edges), edges, keep=False)
