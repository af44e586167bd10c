"""Edge vocabulary in canonical order, its growth, and the neighbour table."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from edgestream.session import save


def edge_name(src: Column, dst: Column) -> Column:
    return F.concat_ws(" - ", src, dst)


def clean(stream: DataFrame, directed: bool = False, keep_loops: bool = False) -> DataFrame:
    """Graph rows as sets of named edges: rows with a null end go, loops go unless kept, repeats collapse.

    ``stream`` has ``batch_id, tx_id, src, dst``; undirected edges get their ends in order.
    """
    rows = stream.where("src IS NOT NULL AND dst IS NOT NULL")
    if not keep_loops:
        rows = rows.where("src != dst")
    if not directed:
        rows = rows.withColumns({"src": F.least("src", "dst"), "dst": F.greatest("src", "dst")})
    return rows.select("batch_id", "tx_id", "src", "dst", edge_name(F.col("src"), F.col("dst")).alias("edge")).distinct()


def _code(src: Column, dst: Column) -> Column:
    """Both ends in one string, which sets of strings compare by hash."""
    return F.concat(F.char_length(src).cast("string"), F.lit(":"), src, dst)


def graphs(stream: DataFrame, directed: bool = False, keep_loops: bool = False, pairs: Callable[[Column], Column] | None = None) -> DataFrame:
    """``(batch_id, tx_id, own, at)``: a row for each graph with the codes of its cleaned edges, and its place.

    Rows of ``stream`` are moved once, by ranges of graphs, and each graph is made whole where it arrives; with
    ``pairs`` the stream has lists ``v``, and their edges are formed after the move. Places follow (batch_id, tx_id)
    within a partition and leave no gap there.
    """
    def kept(src, dst):
        there = src.isNotNull() & dst.isNotNull()
        return there if keep_loops else there & (src != dst)

    def code(src, dst):
        return _code(src, dst) if directed else _code(F.least(src, dst), F.greatest(src, dst))

    if pairs is None:
        stream = stream.where(kept(F.col("src"), F.col("dst"))).select("batch_id", "tx_id", code(F.col("src"), F.col("dst")).alias("code"))
        own = F.sort_array(F.collect_set("code"))
    else:
        codes = lambda v: F.transform(F.filter(pairs(v), lambda e: kept(e["src"], e["dst"])), lambda e: code(e["src"], e["dst"]))
        own = F.array_distinct(F.flatten(F.transform(F.collect_list("v"), codes)))
    whole = stream.repartitionByRange("batch_id", "tx_id").groupBy("batch_id", "tx_id").agg(own.alias("own")).where(F.size("own") > 0)
    return whole.sortWithinPartitions("batch_id", "tx_id").withColumn("at", F.monotonically_increasing_id())


def edges_of(rows: DataFrame, *keep: str) -> DataFrame:
    """``keep`` and ``src, dst, edge`` of the graphs' codes: the rows that ``clean`` gives."""
    each = rows.select(*keep, F.explode("own").alias("code"))
    colon = F.instr("code", ":")
    n = F.substring_index("code", ":", 1).cast("int")
    each = each.select(*keep, F.substring("code", colon + 1, n).alias("src"), F.substring("code", colon + 1 + n, F.char_length("code")).alias("dst"))
    return each.withColumn("edge", edge_name(F.col("src"), F.col("dst")))


def quality(stream: DataFrame) -> DataFrame:
    """Rows, null ends, loops and repeated rows of a raw stream."""
    null = F.col("src").isNull() | F.col("dst").isNull()
    rows = stream.agg(F.count("*").alias("n_rows"), F.count_if(null).alias("n_null"), F.count_if(F.coalesce(F.col("src") == F.col("dst"), F.lit(False))).alias("n_loops"))
    distinct = stream.where(~null).where("src != dst").select("tx_id", F.least("src", "dst").alias("a"), F.greatest("src", "dst").alias("b")).distinct().agg(F.count("*").alias("n_distinct"))
    return rows.crossJoin(distinct)


def numbered(names: DataFrame, by: str, out: str, start: int = 0) -> DataFrame:
    """Dense ids from ``start`` in the order of ``by``, without bringing all rows to one task.

    Rows are dealt by range and numbered within it as they are written; the ranges' counts are added to that.
    """
    dealt = save(names.repartitionByRange(by).sortWithinPartitions(by).withColumn("_i", F.monotonically_increasing_id()), "ranges")
    dealt = dealt.withColumn("_p", F.shiftright("_i", 33))
    sizes = dealt.groupBy("_p").agg(F.count("*").alias("_n"), F.min("_i").alias("_f"))
    before = F.coalesce(F.sum("_n").over(W.orderBy("_p").rowsBetween(W.unboundedPreceding, -1)), F.lit(0))  # over one row a range
    offsets = sizes.select("_p", "_f", before.alias("_o"))
    return dealt.join(F.broadcast(offsets), "_p").withColumn(out, (F.col("_o") + F.col("_i") - F.col("_f") + start).cast("int")).drop("_p", "_i", "_f", "_o")


def build(edges: DataFrame, order: list[str] | None = None) -> DataFrame:
    """``(edge_id, edge, src, dst)``; alphabetical, or the user's order of names first."""
    names = edges.select("edge", "src", "dst").distinct()
    if order:
        place = F.coalesce(F.array_position(F.array(*map(F.lit, order)), F.col("edge")), F.lit(0))
        names = names.withColumn("_k", F.struct(F.when(place > 0, place).otherwise(F.lit(1 << 40)), "edge"))
        return numbered(names, "_k", "edge_id").select("edge_id", "edge", "src", "dst")
    return numbered(names, "edge", "edge_id").select("edge_id", "edge", "src", "dst")


def extend(vocabulary: DataFrame, edges: DataFrame) -> DataFrame:
    """The vocabulary with new edges appended in order; ids given before stay."""
    new = edges.select("edge", "src", "dst").distinct().join(vocabulary.select("edge"), "edge", "left_anti")
    top = vocabulary.agg(F.max("edge_id")).head()[0]
    more = numbered(new, "edge", "edge_id", 0 if top is None else top + 1)
    return vocabulary.unionByName(more.select("edge_id", "edge", "src", "dst"))


def degrees(edges: DataFrame) -> DataFrame:
    """``(edge_id, n_neighbors)``, from counts at the ends: a hub's edges never meet each other."""
    ends = edges.select("edge_id", F.explode(F.array_distinct(F.array("src", "dst"))).alias("v"))
    at = ends.groupBy("v").agg(F.count("*").alias("n"))
    pair = [F.least("src", "dst").alias("a"), F.greatest("src", "dst").alias("b")]
    twins = edges.select(*pair).groupBy("a", "b").agg(F.count("*").alias("both"))
    rows = edges.select("edge_id", *pair).join(twins, ["a", "b"])
    rows = rows.join(at.withColumnsRenamed({"v": "a", "n": "na"}), "a").join(at.withColumnsRenamed({"v": "b", "n": "nb"}), "b")
    return rows.select("edge_id", F.when(F.col("a") == F.col("b"), F.col("na") - 1).otherwise(F.col("na") + F.col("nb") - F.col("both") - 1).alias("n_neighbors"))


def adjacency(edges: DataFrame, at: str = "edge_id") -> DataFrame:
    """``(at, nbrs)``: edges that share an end point. Joined over the ends, so a hub's edges meet at the hub only."""
    ends = edges.select(at, F.explode(F.array_distinct(F.array("src", "dst"))).alias("vertex"))
    pairs = ends.join(ends.select(F.col(at).alias("nbr"), "vertex"), "vertex").where(F.col(at) != F.col("nbr"))
    found = pairs.groupBy(at).agg(F.sort_array(F.collect_set("nbr")).alias("nbrs"))
    return edges.select(at).join(found, at, "left").withColumn("nbrs", F.coalesce("nbrs", F.array().cast("array<int>")))
