"""M1, M2 and M3 over projected databases, in relational form.

A tree is its set of prefix paths with counts: equal paths summed are the compressed
tree, and a node is a prefix. All trees of a level are one DataFrame, so Spark spills
what the paper keeps in memory; ``alive`` in a trace is the number of trees in the largest such DataFrame
(``mine.grouped`` holds a root's trees one after another and measures how many at once). ``edges`` in the results are vocabulary ids.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from edgestream.capture import bitmatrix
from edgestream.session import save


def frequent_singles(bits: DataFrame, minsup: int) -> DataFrame:
    return save(bitmatrix.row_sums(bits).where(F.col("support") >= minsup).select(F.col("edge_id").alias("item"), "support"), "singles")


def columns(bits: DataFrame, singles: DataFrame) -> DataFrame:
    """``(edges, n)``: the distinct columns of the matrix cut to frequent edges, in canonical order."""
    ones = bitmatrix.cells(bits).join(singles.select(F.col("item").alias("edge_id")), "edge_id")
    tx = ones.groupBy("batch_id", "lane", "pos").agg(F.sort_array(F.collect_list("edge_id")).alias("edges"))
    return tx.groupBy("edges").agg(F.count("*").alias("n"))


def project(columns_: DataFrame) -> DataFrame:
    """``(root, path, cnt)``: for every edge the columns that hold it, cut to later edges."""
    rows = columns_.select("n", "edges", F.posexplode("edges").alias("i", "root"))
    return rows.select("root", F.expr("slice(edges, i + 2, size(edges))").alias("path"), "n").groupBy("root", "path").agg(F.sum("n").alias("cnt"))


def _ordered(rows: DataFrame, by: str, minsup: int | None) -> DataFrame:
    """Paths in falling local count, ties in canonical order; with ``minsup`` locally infrequent items go."""
    counts = rows.select(by, "cnt", F.explode("path").alias("item")).groupBy(by, "item").agg(F.sum("cnt").alias("c"))
    if minsup is not None:
        counts = counts.where(F.col("c") >= minsup)
    ranks = counts.groupBy(by).agg(F.map_from_entries(F.collect_list(F.struct("item", "c"))).alias("ranks"))
    keyed = F.transform("path", lambda x: F.struct((-F.element_at(F.col("ranks"), x)).alias("c"), x.alias("x")))
    path = F.transform(F.array_sort(F.filter(keyed, lambda s: s["c"].isNotNull())), lambda s: s["x"])
    return rows.join(ranks, by).withColumn("path", path).drop("ranks").where(F.size("path") > 0)


def nodes(rows: DataFrame, by: str = "root") -> DataFrame:
    """``(by, ancestors, item, cnt)``: every node of the trees whose paths are given."""
    cut = rows.select(by, "cnt", "path", F.explode(F.sequence(F.lit(1), F.size("path"))).alias("d"))
    cut = cut.select(by, "cnt", F.expr("slice(path, 1, d - 1)").alias("ancestors"), F.expr("path[d - 1]").alias("item"))
    return cut.groupBy(by, "ancestors", "item").agg(F.sum("cnt").alias("cnt"))


def local_trees(bits: DataFrame, minsup: int) -> DataFrame:
    """Nodes of the tree of each root, as M2 and M3 build them."""
    singles = frequent_singles(bits, minsup)
    return nodes(_ordered(save(project(columns(bits, singles)).where(F.size("path") > 0), "projected"), "root", None))


def _result(singles: DataFrame, found: list[DataFrame]) -> DataFrame:
    out = singles.select(F.array("item").alias("edges"), F.lit(1).alias("size"), F.col("support").cast("long"))
    for rows in found:
        out = out.unionByName(rows.select("edges", F.size("edges").alias("size"), F.col("support").cast("long")))
    return out


def _key(edges: Column) -> Column:
    return F.array_sort(edges)


def mine_one_tree(bits: DataFrame, minsup: int, max_edges: int | None = None) -> tuple[DataFrame, dict]:
    """M2: every node gives its root, its item and each subset of its ancestors the node's count; sums are thresholded."""
    singles = frequent_singles(bits, minsup)
    projected = save(project(columns(bits, singles)).where(F.size("path") > 0), "projected")
    tree = nodes(_ordered(projected, "root", None))
    most = None if max_edges is None else max_edges - 2
    grow = lambda acc, x: F.concat(acc, F.transform(acc if most is None else F.filter(acc, lambda s: F.size(s) < most), lambda s: F.concat(s, F.array(x))))
    subsets = F.aggregate("ancestors", F.array(F.array().cast("array<int>")), grow)
    if max_edges == 1:
        return _result(singles, []), {"trees": 0}
    sets = tree.select("cnt", "root", "item", F.explode(subsets).alias("s")).select("cnt", _key(F.concat(F.array("root", "item"), "s")).alias("edges"))
    found = save(sets.groupBy("edges").agg(F.sum("cnt").alias("support")).where(F.col("support") >= minsup), "sets")
    trees = projected.select("root").distinct().count()
    return _result(singles, [found]), {"trees": trees, "alive": trees}


def mine_top_down(bits: DataFrame, minsup: int, max_edges: int | None = None, per_root: bool = True) -> tuple[DataFrame, dict]:
    """M3: one fixed tree for each root (or one in all); sets grow by walking up from the nodes where they occur.

    ``prefix`` holds the ancestors still above the walk; counts move up, no tree is built again.
    """
    singles = frequent_singles(bits, minsup)
    if per_root:
        projected = save(project(columns(bits, singles)).where(F.size("path") > 0), "projected")
        tree = nodes(_ordered(projected, "root", None))
        walk = tree.select(F.array("root", "item").alias("edges"), F.col("ancestors").alias("prefix"), "cnt")
        trees = projected.select("root").distinct().count()
        size = 2
    else:
        every = columns(bits, singles).select(F.lit(0).alias("root"), F.col("edges").alias("path"), F.col("n").alias("cnt"))
        tree = nodes(_ordered(every, "root", None))
        walk = tree.select(F.array("item").alias("edges"), F.col("ancestors").alias("prefix"), "cnt")
        trees, size = 1, 1
    found, levels = [], []
    while max_edges is None or size <= max_edges:
        walk = save(walk.groupBy("edges", "prefix").agg(F.sum("cnt").alias("cnt")), "walk")
        sums = save(walk.groupBy("edges").agg(F.sum("cnt").alias("support")).where(F.col("support") >= minsup), "sums")
        n = sums.count()
        levels.append((size, n))
        if not n:
            break
        if size > 1:
            found.append(sums.select(_key(F.col("edges")).alias("edges"), "support"))
        going = walk.join(sums.select("edges"), "edges", "left_semi").where(F.size("prefix") > 0)
        walk = going.select("edges", "cnt", "prefix", F.posexplode("prefix").alias("p", "up")).select(F.concat("edges", F.array("up")).alias("edges"), F.expr("slice(prefix, 1, p)").alias("prefix"), "cnt")
        size += 1
    return _result(singles, found), {"trees": trees, "alive": trees, "levels": levels}


def mine_recursive(bits: DataFrame, minsup: int, max_edges: int | None = None, start: DataFrame | None = None, singles: DataFrame | None = None) -> tuple[DataFrame, dict]:
    """M1: a tree for each root, and again a tree for each frequent set found in it, bottom-up.

    Each conditional tree is ordered by its own counts and holds its own frequent items; sets
    with an empty projection make no tree. ``start(root, path, cnt)`` replaces the projection
    from the matrix for the baselines that mine other captures.
    """
    singles = frequent_singles(bits, minsup) if singles is None else singles
    rows = project(columns(bits, singles)) if start is None else start
    rows = save(rows.where(F.size("path") > 0).select(F.array("root").alias("edges"), "path", "cnt"), "projected")
    found, trees, alive, size = [], 0, 0, 2
    while max_edges is None or size <= max_edges:
        tree = _ordered(rows, "edges", minsup).groupBy("edges", "path").agg(F.sum("cnt").alias("cnt"))
        steps = tree.select("edges", "cnt", "path", F.posexplode("path").alias("p", "item"))
        steps = save(steps.select(F.concat("edges", F.array("item")).alias("edges"), F.expr("slice(path, 1, p)").alias("path"), "cnt"), "conditional")
        sums = steps.groupBy("edges").agg(F.sum("cnt").alias("support"))  # locally frequent by construction
        if sums.isEmpty():
            break
        level = rows.select("edges").distinct().count()
        trees, alive = trees + level, max(alive, level)
        found.append(save(sums.select(_key(F.col("edges")).alias("edges"), "support"), "sets"))
        rows = steps.where(F.size("path") > 0)
        size += 1
    return _result(singles, found), {"trees": trees, "alive": alive}
