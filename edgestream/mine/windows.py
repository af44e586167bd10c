"""Mining across windows: two passes over partitions, and supports kept from slide to slide."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from edgestream.mine import connected
from edgestream.mine.counting import Counter, patterns, small
from edgestream.session import save


def _local(bits: DataFrame, edges: DataFrame, sizes: DataFrame, minsup: int, total: int, max_edges: int | None) -> DataFrame:
    """Sets frequent in some batch at its share of the threshold: a superset of the window's frequent sets."""
    parts = None
    for batch, n in [(r[0], r[1]) for r in sizes.collect()]:  # the window's batches
        own = max(1, -(-minsup * n // total))
        found, _ = connected.mine(bits.where(F.col("batch_id") == batch), edges, own, max_edges)
        parts = found.select("edges") if parts is None else parts.unionByName(found.select("edges"))
    return parts.distinct()


def _supports(bits: DataFrame, sets: DataFrame, minsup: int) -> DataFrame:
    """Exact supports of given sets, those that reach ``minsup``."""
    counter = Counter(bits, minsup)
    each = sets.select("edges", F.explode("edges").alias("edge_id")).join(small(counter.singles.select("edge_id", "id"), counter.m), "edge_id")
    ids = each.groupBy("edges").agg(F.sort_array(F.collect_list("id")).alias("ids")).where(F.size("ids") == F.size("edges"))
    known = save(ids.select("ids", F.size("ids").alias("size")), "sets")
    levels = []
    for k in [r[0] for r in known.select("size").distinct().orderBy("size").collect() if r[0] > 1]:
        levels.append(counter.frequent(known.where(F.col("size") == k).select("ids"), k)[0])
    return patterns(levels, counter.singles, counter.m)


def mine_two_pass(bits: DataFrame, edges: DataFrame, sizes: DataFrame, minsup: int, max_edges: int | None = None) -> DataFrame:
    """Mine each batch at its proportional threshold, unite the sets, count them exactly over the window."""
    total = sizes.agg(F.sum("columns")).head()[0]
    return _supports(bits, _local(bits, edges, sizes, minsup, total, max_edges), minsup)


class Incremental:
    """Supports of candidate sets for each batch; a slide counts one batch and, for newcomers, the batches kept."""

    def __init__(self, edges: DataFrame, window: int, minsup: int, max_edges: int | None = None):
        self.edges, self.window, self.minsup, self.max_edges = edges, window, minsup, max_edges
        self.known: DataFrame | None = None  # edges, batch_id, support
        self.batches: list[int] = []

    def slide(self, bits: DataFrame, sizes: DataFrame) -> DataFrame:
        """Result for the window that ``bits`` holds; ``sizes`` are its batches."""
        rows = sorted((r[0], r[1]) for r in sizes.collect())
        total = sum(n for _, n in rows)
        now = [b for b, _ in rows]
        fresh = [b for b in now if b not in self.batches]
        kept = [b for b in self.batches if b in now]
        new = _local(bits, self.edges, sizes.where(F.col("batch_id").isin(fresh)), self.minsup, total, self.max_edges)
        old = None if self.known is None else self.known.where(F.col("batch_id").isin(kept))
        sets = new if old is None else new.unionByName(old.select("edges")).distinct()
        sets = save(sets, "sets")
        counted = [self._batch(bits, b, sets) for b in fresh]
        if kept:
            newcomers = sets.join(old.select("edges").distinct(), "edges", "left_anti")
            counted += [old, *[self._batch(bits, b, newcomers) for b in kept]]
        known = counted[0]
        for more in counted[1:]:
            known = known.unionByName(more)
        self.known, self.batches = save(known, "known"), now
        out = self.known.groupBy("edges").agg(F.sum("support").alias("support")).where(F.col("support") >= self.minsup)
        return out.select("edges", F.size("edges").alias("size"), "support")

    def _batch(self, bits: DataFrame, batch: int, sets: DataFrame) -> DataFrame:
        found = _supports(bits.where(F.col("batch_id") == batch), sets, 1).join(sets, "edges", "left_semi")
        # Zero counts stay, so that a set once known isn't counted again.
        return sets.join(found.select("edges", "support"), "edges", "left").select("edges", F.lit(batch).cast("long").alias("batch_id"), F.coalesce("support", F.lit(0).cast("long")).alias("support"))
