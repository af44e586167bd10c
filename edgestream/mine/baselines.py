"""Baselines that mine other captures or static data, and an approximate stream miner."""

from __future__ import annotations

import math

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from edgestream.capture import pointertable, windowtree
from edgestream.mine import trees, vertical
from edgestream.mine.counting import minimum
from edgestream.session import save


def mine_from_window_tree(tree: DataFrame, minsup: int, max_edges: int | None = None) -> tuple[DataFrame, dict]:
    """Project every item upward from the window tree, then recurse as M1. A set is found at its last edge."""
    sums = tree.select(F.col("item"), windowtree.total().alias("n")).groupBy("item").agg(F.sum("n").alias("support"))
    singles = save(sums.where(F.col("support") >= minsup), "singles")
    rows = windowtree.project(tree).join(singles.select(F.col("item").alias("root")), "root")
    return trees.mine_recursive(None, minsup, max_edges, start=rows, singles=singles)


def mine_from_pointer_table(ptr: DataFrame, minsup: int, max_edges: int | None = None) -> tuple[DataFrame, dict]:
    """Follow the pointers back to transactions, project and recurse as M1."""
    tx = pointertable.transactions(ptr).groupBy("tx").agg(F.sort_array(F.collect_list("edge_id")).alias("edges"))
    tx = save(tx.groupBy("edges").agg(F.count("*").alias("n")), "transactions")
    sums = tx.select("n", F.explode("edges").alias("item")).groupBy("item").agg(F.sum("n").alias("support"))
    singles = save(sums.where(F.col("support") >= minsup), "singles")
    return trees.mine_recursive(None, minsup, max_edges, start=trees.project(tx), singles=singles)


def mine_fpgrowth(cleaned: DataFrame, vocabulary: DataFrame, minsup: int, n_tx: int, max_edges: int | None = None) -> DataFrame:
    """Static mining of the window's contents by the library's parallel FP-growth, with an exact filter on counts."""
    from pyspark.ml.fpm import FPGrowth

    tx = windowtree.transactions(cleaned, vocabulary).select(F.col("edges").alias("items"))
    found = FPGrowth(itemsCol="items", minSupport=max(0.0, (minsup - 0.5) / n_tx)).fit(tx).freqItemsets
    out = found.where(F.col("freq") >= minsup).select(F.sort_array("items").alias("edges"), F.size("items").alias("size"), F.col("freq").alias("support"))
    return out if max_edges is None else out.where(F.col("size") <= max_edges)


def mine_approx(bits: DataFrame, sizes: DataFrame, minsup: float, slack: float, max_edges: int | None = None) -> DataFrame:
    """``(edges, size, support)`` from batches mined one by one at ``slack`` times their share of ``minsup``.

    A set infrequent in a batch adds nothing for it, so supports may be short and sets may be
    missed; with a result threshold lowered by ``1 - slack`` some infrequent ones appear.
    """
    total = sizes.agg(F.sum("columns")).head()[0]
    least = minimum(minsup, total)
    parts = []
    for batch, n in [(r[0], r[1]) for r in sizes.orderBy("batch_id").collect()]:  # the window's batches
        own = max(1, math.floor(slack * least * n / total))
        found, _ = vertical.mine(bits.where(F.col("batch_id") == batch), own, max_edges)
        parts.append(found)
    rows = parts[0]
    for more in parts[1:]:
        rows = rows.unionByName(more)
    return rows.groupBy("edges").agg(F.first("size").alias("size"), F.sum("support").alias("support")).where(F.col("support") >= math.ceil(slack * least))
