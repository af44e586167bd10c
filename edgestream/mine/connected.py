"""M5: direct mining of connected sets.

A set grows by its frequent neighbours only. ``exclusive`` meets every connected set once
with no comparison between sets: an edge is opened by the first member that touches it,
is later than the set's first edge, and waits in the open list that later siblings
inherit. ``dedup`` grows by every neighbour later than the root and drops repeats. With
``prune``, open lists keep only edges whose sets were frequent beside the same parent,
and an edge is opened behind y only if it forms a frequent pair with y; no frequent set
is lost either way.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from edgestream.mine.counting import Counter, TooMany, patterns, small
from edgestream.session import save
from edgestream.vocab import adjacency


#: Edges up to which neighbours are found on the driver: at most a million ids.
FEW = 1024


def _few(own: DataFrame) -> DataFrame:
    """``(id, nbrs)`` of at most ``FEW`` edges."""
    rows = own.select("id", "src", "dst").collect()
    at: dict = {}
    for r in rows:
        for v in {r.src, r.dst}:
            at.setdefault(v, set()).add(r.id)
    return own.sparkSession.createDataFrame([(r.id, sorted((at[r.src] | at[r.dst]) - {r.id})) for r in rows], f"id {own.schema['id'].dataType.simpleString()}, nbrs array<int>")


def neighbours_of(sets: DataFrame, nbrs: DataFrame, ids: str = "edges") -> DataFrame:
    """``sets`` with ``neighbors``: the union of its members' neighbours without the members."""
    each = sets.select(ids, F.explode(ids).alias("edge_id")).join(nbrs, "edge_id")
    union = each.groupBy(ids).agg(F.array_distinct(F.flatten(F.collect_list("nbrs"))).alias("u"))
    return sets.join(union, ids).withColumn("neighbors", F.sort_array(F.array_except("u", ids))).drop("u")


def mine(bits: DataFrame, edges: DataFrame, minsup: int, max_edges: int | None = None, way: str = "vec", enum: str = "exclusive", prune: bool = True, most: int = 50_000_000, many: int | None = None) -> tuple[DataFrame, dict]:
    """All frequent connected sets, and the trace of the run. ``edges`` is the vocabulary.

    Beyond ``most`` candidates of a level ``TooMany`` is raised; with ``many`` also beyond so many, as in ``vertical``.
    """
    counter = Counter(bits, minsup, way)
    own = edges.join(small(counter.singles.select("edge_id", "id"), counter.m), "edge_id")
    nbrs = _few(own) if counter.m <= FEW else save(adjacency(own, "id"), "neighbours")
    none = F.array().cast("array<int>")
    start = counter.singles.join(nbrs, "id")
    now = start.select(
        F.array("id").alias("ids"), F.col("id").alias("root"), "support",
        F.filter("nbrs", lambda x: x > F.col("id")).alias("open"), F.concat("nbrs", F.array("id")).alias("offered"),
    )
    levels, trace = [], []
    pairs = None
    size, kept = 2, counter.m
    while max_edges is None or size <= max_edges:
        if many is not None and kept * counter.m > many and (n := int(now.agg(F.sum(F.size("open"))).head()[0] or 0)) > many and not (counter.way == "vec" and counter._short(n, size)):
            raise TooMany(n, size, counter)
        grown = now.select("root", "offered", F.col("ids").alias("from"), F.posexplode("open").alias("at", "y"), "open")
        grown = grown.select("root", "offered", "from", "at", "y", "open", F.array_sort(F.concat("from", F.array("y"))).alias("ids"))
        if enum == "dedup":
            grown = grown.dropDuplicates(["ids"])
        before = counter.tried
        found, kept = counter.frequent(grown, size, most)
        trace.append((size, counter.tried - before, kept))
        if not kept:
            break
        levels.append(found)
        if max_edges is not None and size == max_edges:
            break
        if size == 2:
            pairs = found.select(F.col("ids")[0].alias("a"), F.col("ids")[1].alias("b"))
            both = pairs.unionByName(pairs.select(F.col("b").alias("a"), F.col("a").alias("b")))
            strong = nbrs.join(both.groupBy(F.col("a").alias("id")).agg(F.sort_array(F.collect_list("b")).alias("strong")), "id", "left")
            nbrs = save(strong.select(F.col("id").alias("y"), "nbrs", F.coalesce("strong", none).alias("strong")), "neighbours")
        if enum == "dedup":
            step = found.join(small(nbrs, counter.m), "y").withColumn("offered", F.array_union("offered", "nbrs"))
            fresh = F.array_except(F.filter("offered", lambda x: x > F.col("root")), "ids")
            now = step.select("ids", "root", "support", fresh.alias("open"), "offered")
        else:
            if prune:
                # Sets grown from one parent, frequent side by side: one row for each parent, at most as long as its open list.
                beside = found.groupBy("from", "root", "offered").agg(F.sort_array(F.collect_list(F.struct("at", "y", "ids", "support"))).alias("beside"))
                found = beside.select("root", "offered", "beside", F.inline("beside"))
                later = F.transform(F.filter("beside", lambda s: s["at"] > F.col("at")), lambda s: s["y"])
            else:
                later = F.filter("open", lambda x, i: i > F.col("at"))
            step = found.withColumn("later", later).join(small(nbrs, counter.m), "y")
            opened = F.filter(F.array_except("strong" if prune else "nbrs", "offered"), lambda x: x > F.col("root"))
            now = step.select("ids", "root", "support", F.concat("later", opened).alias("open"), F.array_union("offered", "nbrs").alias("offered"))
        size += 1
    return patterns(levels, counter.singles, counter.m), {"levels": trace, "tried": sum(t[1] for t in trace), "singles": counter.m}
