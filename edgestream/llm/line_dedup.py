"""Line dedup by a log-template tree.

A line is parsed to a fixed depth: its number of tokens, then its leading tokens, with
tokens that hold digits taken as variable. The tokens behind the leading ones are cut
into up to eight segments, none of them empty. Lines that meet at a leaf share a template
if they agree on three quarters of these segments; the others are its variable fields.
There is a template for each choice of agreeing segments and their values, so a leaf
holds any number of them, whatever else stands there. A line alone is its own template.

A template recurs if it stands in two different texts. Exact copies of a text count once,
and so do two texts that differ only by lines that stand in three texts or more: a
document that was copied whole is left to near-duplicate detection. All lines of a
recurring template go, but for the first (least id, then place) with ``keep_first``.

All of it is DataFrame operations on narrow rows of hashes; texts are shuffled once, to
be put together again. Counts are combined before each shuffle, by line and text,
so that a line on a third of all pages is counted in parts.

Defined cases: null texts stay null and have no lines; blank lines, lines of variable tokens
alone and lines of fewer than ``min_tokens`` tokens stay; rows that repeat an id and text get the same decision;
an id may be null; a text all of whose lines go becomes empty; the columns of the input
stay, and ``n_lines`` and ``n_dropped`` are added (replacing any of that name).
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from edgestream.session import save

SEGMENTS, LEADING = 8, 3
#: What a token with a digit is read as.
VARIABLE = "<*>"
#: Texts from which on a line counts as common and tells no document from another.
COMMON = 3


def _lines(text: Column) -> Column:
    return F.split(text, "\n", -1)


def parsed(docs: DataFrame) -> DataFrame:
    """A row for each line that has tokens: keys of the document, place, leaf, hash of the masked line, segments, sum over the text's lines."""
    text = F.col("text")
    # Most texts have neither odd white space nor digits; a look spares them the replacement.
    odd = reduce(Column.__or__, [text.contains(c) for c in ("  ", "\t", "\r", "\x0b", "\x0c", " \n", "\n ")]) | text.startswith(" ") | text.endswith(" ")
    clean = F.when(odd, F.regexp_replace(F.regexp_replace(text, "[ \\t\\r\\x0B\\f]+", " "), "(?m)^ | $", "")).otherwise(text)
    masked = lambda x: F.when(x.rlike("[0-9]"), F.regexp_replace(x, "(?<!\\S)[^\\s0-9]*+[0-9]\\S*", VARIABLE)).otherwise(x)
    # As an array's element the clean text is made once, however often it is named.
    text = F.transform(F.array(clean), masked)[0]
    rows = docs.where(F.col("text").isNotNull()).select("doc_id", F.xxhash64("text").alias("th"), _lines(text).alias("lines"))
    total = F.aggregate("lines", F.lit(0).cast("long"), lambda a, x: a + F.when(x == "", F.lit(0)).otherwise(_share(F.xxhash64(x))))
    # An inner explode adds a filter on the list's size, which makes the list a second time; no list here is empty.
    rows = rows.select("doc_id", "th", total.alias("total"), F.posexplode_outer("lines").alias("i", "x")).where("x != ''")
    rows = rows.select("doc_id", "th", "i", "total", "x", F.split("x", " ").alias("t"))
    n, rest = F.size("t"), F.size("t") - LEADING
    count = F.least(rest, F.lit(SEGMENTS))
    start = lambda s: F.floor(s * rest / count).cast("int")
    one = lambda s: F.xxhash64(F.slice(F.col("t"), start(s) + LEADING + 1, start(s + 1) - start(s)))
    # With fewer than four segments three quarters are all of them.
    segments = F.when(rest >= 4, F.transform(F.sequence(F.lit(0), count - 1), one))
    # A line of variable tokens alone says nothing that could recur.
    rows = rows.where(F.replace(F.replace("x", F.lit(VARIABLE), F.lit("")), F.lit(" "), F.lit("")) != "")
    return rows.select(
        "doc_id", "th", "i", n.alias("n"), F.xxhash64(n, F.substring_index("x", " ", LEADING)).alias("leaf"), F.xxhash64("x").alias("h"),
        segments.alias("seg"), "total",
    )


def _share(h: Column) -> Column:
    """What a line adds to the sum of its text."""
    return h.bitwiseAND(F.lit((1 << 40) - 1))


def _masks(seg: Column, leaf: Column) -> Column:
    """A hash for each way to leave a quarter of the segments open."""
    key = lambda *out: F.xxhash64(leaf, *map(F.lit, out), *[F.get(seg, F.lit(k)) for k in range(SEGMENTS) if k not in out])
    pairs = F.array(*[key(i, j) for i in range(SEGMENTS) for j in range(i + 1, SEGMENTS)])
    singles = F.slice(F.array(*[key(i) for i in range(SEGMENTS)]), F.lit(1), F.size(seg))
    return F.when(F.size(seg) == SEGMENTS, pairs).otherwise(singles)


def templates(distinct: DataFrame) -> DataFrame:
    """``(h, key, texts, first)`` of the templates that several distinct lines in several texts share, a row for each of their lines."""
    long = distinct.where("seg IS NOT NULL")
    shared = long.groupBy("leaf").agg(F.count("*").alias("m")).where("m > 1").select("leaf")
    at_leaf = long.join(shared, "leaf").select("h", "texts", "low", "high", "first", F.explode_outer(_masks(F.col("seg"), F.col("leaf"))).alias("key"))
    keyed = save(at_leaf, "line-templates")
    # A line in fewer than three texts names them all by the least and the greatest.
    each = keyed.select("key", "h", "texts", "first", F.explode_outer(F.array_distinct(F.array("low", "high"))).alias("th"))
    by_text = each.groupBy("key", "th").agg(F.min("h").alias("a"), F.max("h").alias("z"), F.max("texts").alias("texts"), F.min("first").alias("first"))
    counted = by_text.groupBy("key").agg(F.min("a").alias("a"), F.max("z").alias("z"), F.greatest(F.max("texts"), F.count("*")).alias("texts"), F.min("first").alias("first"))
    several = counted.where("a != z AND texts > 1").select("key", "texts", "first")
    return keyed.select("h", "key").join(several, "key").select("h", "key", "texts", "first")


def recurring(docs: DataFrame, min_tokens: int = 1, keep_first: bool = True) -> DataFrame:
    """``(doc_id, th, drop)``: for each document that loses lines, the places of these lines."""
    lines = save(parsed(docs), "lines")
    known = lines.where(F.col("n") >= min_tokens)
    at = F.struct("doc_id", "th", "i")
    by_text = known.groupBy("h", "th").agg(F.min(at).alias("first"), F.first("leaf").alias("leaf"), F.first("seg").alias("seg"))
    by_line = by_text.groupBy("h").agg(F.count("*").alias("texts"), F.min("th").alias("low"), F.max("th").alias("high"), F.min("first").alias("first"), F.first("leaf").alias("leaf"), F.first("seg").alias("seg"))
    distinct = save(by_line, "distinct-lines")
    keys = distinct.where("texts > 1").select("h", F.col("h").alias("key"), "texts", "first").unionByName(templates(distinct))
    keys = save(keys, "line-keys")
    common = keys.where(F.col("texts") >= COMMON).groupBy("h").agg(F.min("first").alias("first"))
    some = keys.groupBy("h").agg((F.max("texts") >= COMMON).alias("common"))
    held = save(known.select("doc_id", "th", "i", "h", "total").join(some, "h"), "held-lines")
    # What is left of a text without its common lines tells a passage of two documents from a copy.
    taken = held.where("common").groupBy("th", "i").agg(F.first(_share(F.col("h"))).alias("x")).groupBy("th").agg(F.sum("x").alias("taken"))
    pairs = keys.where(F.col("texts") < COMMON).join(held.select("h", "th", "total").distinct(), "h").join(taken, "th", "left")
    own = F.col("total") - F.coalesce("taken", F.lit(0))
    apart = pairs.groupBy("key").agg(F.min(own).alias("a"), F.max(own).alias("z")).where("a != z").select("key")
    passages = keys.where(F.col("texts") < COMMON).join(apart, "key").groupBy("h").agg(F.min("first").alias("first"))
    # The least first of a line's templates is the one line that is first in all of its own.
    often = common.unionByName(passages).groupBy("h").agg(F.min("first").alias("first"))
    gone = held.join(often, "h")
    if keep_first:
        gone = gone.where(~at.eqNullSafe(F.col("first")))
    return gone.groupBy("doc_id", "th").agg(F.collect_set("i").alias("drop"))


def drop_lines(docs: DataFrame, **options) -> DataFrame:
    """``docs`` without the lines of recurring templates, with ``n_lines`` and ``n_dropped``."""
    gone = recurring(docs, **options).select(F.col("doc_id").alias("_id"), F.col("th").alias("_th"), F.col("drop").alias("_drop"))
    docs = docs.drop("n_lines", "n_dropped")
    joined = docs.withColumn("_h", F.xxhash64("text")).join(gone, F.col("doc_id").eqNullSafe(F.col("_id")) & (F.col("_h") == F.col("_th")), "left")
    kept = F.array_join(F.filter(_lines(F.col("text")), lambda x, i: ~F.array_contains(F.col("_drop"), i)), "\n")
    n = F.when(F.col("text").isNull(), 0).otherwise(F.size(_lines(F.col("text")))).cast("long")
    text = F.when(F.col("_drop").isNull(), F.col("text")).otherwise(kept)
    return joined.withColumns({"n_lines": n, "n_dropped": F.coalesce(F.size("_drop"), F.lit(0)).cast("long")}).withColumn("text", text).select(*docs.columns, "n_lines", "n_dropped")
