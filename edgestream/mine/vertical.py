"""M4: vertical mining over all pairs of frequent sets.

A set of k edges is tried if the two sets of k - 1 edges that share all but their last
edge are frequent; with ``prune`` also only if all its other subsets of k - 1 edges are.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from edgestream.mine.counting import Counter, TooMany, patterns
from edgestream.session import save


def mine(bits: DataFrame, minsup: int, max_edges: int | None = None, way: str = "vec", prune: bool = False, most: int = 50_000_000, many: int | None = None) -> tuple[DataFrame, dict]:
    """All frequent sets, connected or not, and the trace of the run.

    Beyond ``most`` candidates of a level ``TooMany`` is raised; with ``many`` also beyond so many, before they are
    written, unless the graphs' own subsets are counted for them.
    """
    counter = Counter(bits, minsup, way)
    now = counter.singles.select(F.array("id").alias("ids"), "support")
    levels, trace = [], []
    size, kept = 2, counter.m
    while max_edges is None or size <= max_edges:
        if many is not None and kept * counter.m > many and (n := _number(now, size)) > many and not (counter.way == "vec" and counter._short(n, size)):
            raise TooMany(n, size, counter)
        cands = _candidates(now, size, prune)
        found, kept = counter.frequent(cands, size, most)
        trace.append((size, counter.tried - sum(t[1] for t in trace), kept))
        if not kept:
            break
        levels.append(found)
        now, size = found.select("ids", "support"), size + 1
    return patterns(levels, counter.singles, counter.m), {"levels": trace, "tried": counter.tried, "singles": counter.m}


def _key(size: int):
    """What two sets share that make a candidate of ``size`` edges."""
    return F.slice("ids", 1, size - 2) if size > 2 else F.lit(0)


def _number(now: DataFrame, size: int) -> int:
    """Candidates before any pruning."""
    n = now.groupBy(_key(size).alias("k")).agg(F.count("*").alias("n"))
    return int(n.agg(F.sum(F.expr("n * (n - 1) div 2"))).head()[0] or 0)


def _candidates(now: DataFrame, size: int, prune: bool) -> DataFrame:
    key = _key(size)
    left = now.select(key.alias("k"), "ids", F.element_at("ids", -1).alias("a"))
    right = now.select(key.alias("k"), F.element_at("ids", -1).alias("b"))
    cands = left.join(right, "k").where("a < b").select(F.concat("ids", F.array("b")).alias("ids"))
    if prune and size > 2:
        cands = save(cands, "pairs")
        gaps = cands.select("ids", F.posexplode(F.transform(F.sequence(F.lit(1), F.lit(size - 2)), lambda i: F.concat(F.slice("ids", F.lit(1), i - 1), F.slice("ids", i + 1, F.lit(size))))).alias("i", "sub"))
        missing = gaps.join(now.select(F.col("ids").alias("sub")), "sub", "left_anti").select("ids").distinct()
        cands = cands.join(missing, "ids", "left_anti")
    return cands
