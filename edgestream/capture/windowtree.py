"""The window prefix tree: a node is the path to it, with one count for each batch of the window.

``build`` holds every count. ``listed`` names the batches of its counts and leaves out zeros, so a window of thousands
of batches takes no more than its graphs do.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def transactions(cleaned: DataFrame, vocabulary: DataFrame) -> DataFrame:
    """``(batch_id, tx_id, edges)``: each graph as its sorted edge ids."""
    rows = cleaned.join(vocabulary.select("edge", "edge_id"), "edge")
    return rows.groupBy("batch_id", "tx_id").agg(F.sort_array(F.collect_set("edge_id")).alias("edges"))


def _prefixes(tx: DataFrame) -> DataFrame:
    """``(batch_id, n, prefix)``: the nodes that each distinct graph of a batch passes."""
    paths = tx.groupBy("batch_id", "edges").agg(F.count("*").alias("n"))
    nodes = paths.select("batch_id", "n", "edges", F.explode(F.sequence(F.lit(1), F.size("edges"))).alias("depth"))
    return nodes.select("batch_id", "n", F.expr("slice(edges, 1, depth)").alias("prefix"))


def build(tx: DataFrame, batches: list[int]) -> DataFrame:
    """``(prefix, item, depth, counts)`` for the window's ``batches``, oldest first."""
    nodes = _prefixes(tx.where(F.col("batch_id").isin(batches)))
    counts = F.array(*[F.coalesce(F.sum(F.when(F.col("batch_id") == b, F.col("n"))), F.lit(0)) for b in batches])
    return nodes.groupBy("prefix").agg(counts.alias("counts")).select("prefix", F.element_at("prefix", -1).alias("item"), F.size("prefix").alias("depth"), "counts")


def whole(tx: DataFrame) -> DataFrame:
    """The tree of all of ``tx`` with one count a node, for results that add up the batches' counts."""
    return build(tx.withColumn("batch_id", F.lit(0).cast("long")), [0])


def listed(tx: DataFrame) -> DataFrame:
    """``(prefix, item, depth, counts, batches)``: the tree of all batches of ``tx``, each node's counts by batch, oldest first."""
    return _in_lists(_prefixes(tx).groupBy("prefix", "batch_id").agg(F.sum("n").alias("n")))


def _in_lists(nodes: DataFrame) -> DataFrame:
    rows = nodes.groupBy("prefix").agg(F.sort_array(F.collect_list(F.struct("batch_id", "n"))).alias("own"))
    return rows.select("prefix", F.element_at("prefix", -1).alias("item"), F.size("prefix").alias("depth"), F.col("own.n").alias("counts"), F.col("own.batch_id").alias("batches"))


def slide_listed(tree: DataFrame, tx: DataFrame, old: int, new: int) -> DataFrame:
    """The tree without the counts of batch ``old`` and with those of batch ``new``."""
    kept = tree.select("prefix", F.inline(F.arrays_zip(F.col("batches").alias("batch_id"), F.col("counts").alias("n")))).where(F.col("batch_id") != old)
    fresh = _prefixes(tx.where(F.col("batch_id") == new)).groupBy("prefix", "batch_id").agg(F.sum("n").alias("n"))
    return _in_lists(kept.unionByName(fresh))


def slide(tree: DataFrame, tx: DataFrame, new: int) -> DataFrame:
    """Each node's list loses its oldest count and gains that of batch ``new``; nodes of only zeros go."""
    width = F.size("counts")
    fresh = build(tx, [new]).select("prefix", F.col("counts")[0].alias("fresh"))
    old = tree.select("prefix", "counts")
    joined = old.join(fresh, "prefix", "full_outer")
    zeros = tree.select(width.alias("w")).limit(1)
    counts = F.when(F.col("counts").isNotNull(), F.concat(F.slice("counts", 2, F.greatest(width - 1, F.lit(0))), F.array(F.coalesce("fresh", F.lit(0))))).otherwise(F.concat(F.array_repeat(F.lit(0).cast("long"), F.col("w") - 1), F.array("fresh")))
    out = joined.crossJoin(F.broadcast(zeros)).select("prefix", counts.alias("counts")).where(F.exists("counts", lambda c: c > 0))
    return out.select("prefix", F.element_at("prefix", -1).alias("item"), F.size("prefix").alias("depth"), "counts")


def total(counts: str = "counts"):
    return F.aggregate(F.col(counts), F.lit(0).cast("long"), lambda a, c: a + c)


def check(tree: DataFrame) -> DataFrame:
    """Nodes whose count is below the sum of their children's: none in a sound tree."""
    nodes = tree.select("prefix", "depth", total().alias("n"))
    below = nodes.where("depth > 1").groupBy(F.expr("slice(prefix, 1, depth - 1)").alias("prefix")).agg(F.sum("n").alias("children"))
    return nodes.join(below, "prefix").where("n < children")


def project(tree: DataFrame, item=None) -> DataFrame:
    """``(root, path, cnt)``: upward paths of the nodes that hold an item (all items if none is given)."""
    nodes = tree if item is None else tree.where(F.col("item") == item)
    return nodes.select(F.col("item").alias("root"), F.expr("slice(prefix, 1, depth - 1)").alias("path"), total().alias("cnt"))
