"""Mixing sources to target weights by a low-discrepancy schedule of equal-token blocks.

Each source's documents are shuffled by a hash and laid end to end; its words are cut
into blocks of ``block`` words, and a source that must repeat starts over in the same
order. Slot i of the mix gets the point frac(i * golden ratio); mapping the points
through the cumulative weights deals the slots out so that every stretch of the mix
holds each source in proportion. Slots are ranked within their source and joined to
the source's blocks by rank. A source's last block is as long as its target leaves.

All prefix sums have two levels (hash buckets within a source, rows within a bucket;
chunks of slots, slots within a chunk), so a source with a third of all rows is spread
over many tasks. The number of buckets follows the rows.

Defined cases: null text has no words; documents without words take nothing; a null
source is a source of its own, last in order; repeated rows are placed side by side as
rows of their own; an empty table gives an empty result; columns of the input with
other names are ignored.
"""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from edgestream.session import save

#: Fractional part of the golden ratio: a fixed value.
GOLDEN = 0.6180339887498949
WEIGHTS = (3.0, 1.0, 2.0)


def words(text: Column) -> Column:
    """Number of words, by ASCII white space."""
    return F.coalesce(F.regexp_count(text, F.lit("[^\\x20\\x09-\\x0D]+")), F.lit(0)).cast("long")


def targets(sizes: dict, weights: dict, total: float, most: float) -> dict:
    """Words of each source: ``total`` shared by weight, stopped at ``most`` times the size, the excess shared again."""
    out, open_, left = {}, set(sizes), float(total)
    while open_:
        share = left / sum(weights[s] for s in open_)
        full = {s for s in open_ if share * weights[s] >= most * sizes[s]}
        if not full:
            out |= {s: share * weights[s] for s in open_}
            break
        out |= {s: float(most * sizes[s]) for s in full}
        left -= sum(most * sizes[s] for s in full)
        open_ -= full
    return out


def _running(df: DataFrame, keys: list[str], bucket: Column, order: list, value: str, out: str) -> DataFrame:
    """``out``: sum of ``value`` before the row within ``keys``, rows ordered by bucket and ``order``."""
    df = df.withColumn("_b", bucket)
    inside = W.partitionBy(*keys, "_b").orderBy(*order).rowsBetween(W.unboundedPreceding, W.currentRow)
    before = W.partitionBy(*keys).orderBy("_b").rowsBetween(W.unboundedPreceding, -1)
    tops = df.groupBy(*keys, "_b").agg(F.sum(value).alias("_s")).withColumn("_p", F.coalesce(F.sum("_s").over(before), F.lit(0))).drop("_s")
    return df.withColumn("_r", F.sum(value).over(inside)).join(tops, [*keys, "_b"]).withColumn(out, F.col("_r") - F.col(value) + F.col("_p")).drop("_r", "_p", "_b")


def _sources(sized: DataFrame) -> tuple[list, int]:
    """Sources by code point (null last) with their words, and the number of rows. Sources are few: at most 10,000."""
    rows = sized.groupBy("source").agg(F.sum("size").alias("words"), F.count("*").alias("n")).limit(10_001).collect()
    if len(rows) > 10_000:
        raise ValueError("more than 10,000 sources; mix groups of sources instead")
    rows.sort(key=lambda r: (r[0] is None, (r[0] or "").encode("utf-8")))
    return [(r[0], int(r[1])) for r in rows], sum(r[2] for r in rows)


def _keys(seed: int) -> tuple[Column, Column]:
    """Two hashes of a row's id and text: the shuffled order, and with it a key of 128 bits."""
    return F.xxhash64(F.lit(seed), "doc_id", "text"), F.xxhash64(F.lit(seed + 1), "doc_id", "text")


def schedule(spark, slots: int, cuts: list[float], chunk: int = 1 << 14) -> DataFrame:
    """``(slot, source, rank)`` of the first ``slots`` slots; ``cuts`` are the upper ends of the sources' shares."""
    inside = cuts[:-1]
    # frac(slot * GOLDEN) in two parts, so that a product stays small enough for a double.
    low, step = 1 << 20, (GOLDEN * (1 << 20)) % 1
    sum_ = F.expr(f"id % {low}") * F.lit(GOLDEN) + F.expr(f"id div {low}") * F.lit(step)
    point = sum_ - F.floor(sum_)
    limits = F.array(*[F.lit(float(c)) for c in inside]) if inside else F.array().cast("array<double>")
    dealt = spark.range(slots).select(F.col("id").alias("slot"), F.size(F.filter(limits, lambda c: point >= c)).alias("source"), F.lit(1).cast("long").alias("one"))
    return _running(dealt, ["source"], F.expr(f"slot div {chunk}"), ["slot"], "one", "rank").drop("one")


def plan(docs: DataFrame, share: float = 1.5, most: float = 2.0, weights: tuple = WEIGHTS, block: int = 256, seed: int = 17) -> tuple[DataFrame, DataFrame, dict]:
    """Pieces of documents placed in the mix, sizes of all documents, and targets by the source's number.

    Pieces are ``(row, doc_id, source, turn, slot, from_word, n_words)``: the mix is their order by
    slot and place; the slot is null where the schedule's slots ended before the source's blocks,
    and these blocks come last.
    """
    spark = docs.sparkSession
    sized = docs.select("doc_id", F.col("source").cast("string").alias("source"), words(F.col("text")).alias("size"), *(k.alias(n) for k, n in zip(_keys(seed), ("h", "h2"), strict=True)))
    sized = save(sized.withColumn("row", F.monotonically_increasing_id()), "mix-sizes")
    own, n = _sources(sized)
    number = {s: k for k, (s, _) in enumerate(own)}
    sizes = {k: w for k, (_, w) in enumerate(own)}
    ratio = {k: weights[k % len(weights)] for k in sizes}
    goal = targets(sizes, ratio, share * sum(sizes.values()), most)
    rows = [F.struct(F.lit(s).cast("string").alias("source"), F.lit(k).alias("k"), F.lit(sizes[k]).cast("long").alias("source_size"), F.lit(goal[k]).alias("target")) for s, k in number.items()]
    few = spark.range(1).select(F.inline(F.array(*rows))) if rows else spark.range(0).selectExpr("cast(null as string) AS source", "0 AS k", "0L AS source_size", "0d AS target")
    sized = sized.join(F.broadcast(few), sized.source.eqNullSafe(few.source)).select("row", "doc_id", "size", "h", "h2", "k", "source_size", "target")
    total = sum(goal.values())
    if not total:
        return sized.select("row", "doc_id", F.col("k").alias("source"), F.lit(0).cast("long").alias("turn"), F.lit(None).cast("long").alias("slot"), F.lit(0).cast("long").alias("from_word"), F.lit(0).cast("long").alias("n_words")).limit(0), sized, goal
    # A source shorter than a block would hardly be dealt: its blocks shrink the block for all only down to 16 words.
    block = max(16, min(block, int(min(g for g in goal.values() if g) / 4) or 1))
    buckets = max(1, min(1 << 20, n // 20_000))
    placed = _running(sized.where("size > 0"), ["k"], F.pmod(F.col("h"), F.lit(buckets)), ["h", "row"], "size", "at")
    # Words [at, at + size) of each pass over the source, as far as the target goes.
    passes = F.explode(F.sequence(F.lit(0).cast("long"), F.expr("(cast(round(target) as long) - 1) div source_size")))
    live = placed.where("round(target) >= 1").withColumn("turn", passes).withColumn("a", F.col("turn") * F.col("source_size") + F.col("at"))
    live = live.withColumn("z", F.least(F.col("a") + F.col("size"), F.round("target").cast("long"))).where("a < z")
    pieces = live.select("row", "doc_id", "k", "a", "z", F.explode(F.expr(f"sequence(a div {block}, (z - 1) div {block})")).alias("rank"), "at", "turn", "source_size")
    pieces = pieces.select(
        "row", "doc_id", "k", "rank", "turn", (F.greatest("a", F.col("rank") * block) - F.col("turn") * F.col("source_size") - F.col("at")).alias("from_word"),
        (F.least("z", (F.col("rank") + 1) * block) - F.greatest("a", F.col("rank") * block)).alias("n_words"),
    )
    needed = {k: -(-round(g) // block) for k, g in goal.items()}
    all_blocks = sum(needed.values())
    slots = all_blocks + 8 * len(needed) + 4 * math.ceil(math.log2(all_blocks + 2))
    cuts, sofar = [], 0.0
    for k in sorted(goal):
        sofar += goal[k] / total
        cuts.append(sofar)
    dealt = schedule(spark, slots, cuts)
    mixed = pieces.join(dealt.withColumnRenamed("source", "k"), ["k", "rank"], "left")
    return mixed.select("row", "doc_id", F.col("k").alias("source"), "turn", "slot", "from_word", "n_words"), sized, goal


def mix(docs: DataFrame, **options) -> DataFrame:
    """``(doc_id, size, source_size, target, taken)`` of every row of ``docs``."""
    pieces, sized, _ = plan(docs, **options)
    taken = pieces.groupBy("row").agg(F.sum("n_words").alias("taken"))
    return sized.join(taken, "row", "left").select("doc_id", "size", "source_size", "target", F.coalesce("taken", F.lit(0)).cast("long").alias("taken"))


def mixed(docs: DataFrame, in_order: bool = False, **options) -> DataFrame:
    """The mix as rows of ``docs``, in no order; with ``in_order`` sorted by their first slots, for one more shuffle of the texts.

    A document taken once more is another row; the last one a source takes may be cut after a word. Rows
    that repeat an id and text are taken one after another and share one text. A document that the mix
    takes nothing of has no row.
    """
    pieces, sized, _ = plan(docs, **options)
    turns = pieces.groupBy("row", "turn").agg(F.sum("n_words").alias("take"), F.min("slot").alias("slot"))
    takes = save(turns.join(sized.select("row", F.col("h").alias("_k"), F.col("h2").alias("_l"), "size"), "row").select("_k", "_l", "size", "take", "slot"), "mix-takes")
    own = docs.withColumns(dict(zip(("_k", "_l"), _keys(options.get("seed", 17)), strict=True)))
    both = own.dropDuplicates(["_k", "_l"]).join(takes, ["_k", "_l"])
    spans = F.regexp_extract_all(F.col("text"), F.lit("[\\x20\\x09-\\x0D]*[^\\x20\\x09-\\x0D]+"), F.lit(0))
    cut = F.array_join(F.slice(spans, 1, F.col("take").cast("int")), "")
    both = both.withColumn("text", F.when(F.col("take") == F.col("size"), F.col("text")).otherwise(cut))
    return (both.orderBy(F.col("slot").asc_nulls_last(), "_k") if in_order else both).select(*docs.columns)
