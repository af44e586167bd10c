"""Document fingerprints: invertible Bloom lookup sketches of paragraph digests.

A text is cut into paragraphs at new lines, and a long paragraph into pieces counted
from its start, so that an edit changes the pieces it touches. Each distinct piece has
a 64-bit digest, which goes into one cell of each of three subtables; a cell holds a
count and the exclusive or of its digests and of their checks. Two sketches subtract
cell by cell; what both texts hold cancels. Peeling then takes cells with one digest
left and removes that digest from its other cells, and so recovers the digests that
differ. Pairs that get stuck are tried again with larger tables and other hashes.

Likeness is that of the digest sets that two sketches hold, from what peeling recovers. The first try subtracts
sketches of the published size, cell for cell the published ones where the texts have one piece size. Where the sizes
differ, the shorter text is cut and sketched anew by the longer one's. A published sketch is written sparsely, so
it grows with its text up to ``CELLS`` cells.

All of it is DataFrame operations. Cells are rows, only those touched exist, and one
peeling step works on one subtable, where a digest has one cell, so that no digest is
removed twice. All steps share the partitioning by pair: peeling shuffles nothing.

Defined cases: null is the empty text; texts without pieces have empty sketches and
likeness 1 to each other; the order of pieces and their repeats do not count; rows
with equal ids are ordered by their text's hash, null ids come first; the document
after the last is the first, also for a table of one row.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from edgestream.session import save

#: Cells of a published fingerprint, in three subtables: pairs that differ by some 60 digests peel.
CELLS = 96
#: Pieces aimed at in a text of one paragraph.
PIECES = 8


def piece_size(n_chars: Column) -> Column:
    """Characters of a piece: a power of two of at least 4, about an eighth of the text."""
    return F.greatest(F.lit(4), F.pow(F.lit(2), F.ceil(F.log2(F.greatest(n_chars, F.lit(1)) / PIECES)))).cast("int")


def digests(text: Column, size: Column) -> Column:
    """Distinct digests of the pieces of ``text``."""
    pieces = F.regexp_extract_all(text, F.concat(F.lit("[^\\n]{1,"), size.cast("string"), F.lit("}")), F.lit(0))
    return F.array_distinct(F.transform(pieces, lambda p: F.xxhash64(p)))


def _check(key: Column) -> Column:
    return F.xxhash64(key, F.lit(0x5EED)).bitwiseAND(F.lit(0xFFFFFFFF))


def _cell(key: Column, subtable: Column, cells: Column, salt: int) -> Column:
    return F.pmod(F.xxhash64(key, subtable, F.lit(salt)), cells)


def fingerprint(keys: Column) -> Column:
    """The sketch of ``CELLS`` cells as text: each cell in use with its count, digests and checks in hex.

    One fold over the entries in the order of cells; an entry of another cell than the last one writes that out.
    """
    third = CELLS // 3
    entry = lambda s: lambda k: F.struct((_cell(k, F.lit(s), F.lit(third), 0) + s * third).alias("c"), k.alias("k"))
    entries = F.array_sort(F.flatten(F.array(*[F.transform(keys, entry(s)) for s in range(3)])))
    zero = F.lit(0).cast("long")
    start = F.struct(F.lit("").alias("out"), F.lit(-1).cast("long").alias("c"), zero.alias("n"), zero.alias("k"), zero.alias("h"))

    def written(s: Column) -> Column:
        cell = F.concat(F.lower(F.hex(s["c"])), F.lit(":"), F.lower(F.hex(s["n"])), F.lit("."), F.lower(F.hex(s["k"])), F.lit("."), F.lower(F.hex(s["h"])))
        return F.when(s["c"] < 0, s["out"]).when(s["out"] == "", cell).otherwise(F.concat(s["out"], F.lit("-"), cell))

    def step(s: Column, x: Column) -> Column:
        same = s["c"] == x["c"]
        keep = lambda c: F.when(same, s[c]).otherwise(zero)
        return F.struct(F.when(same, s["out"]).otherwise(written(s)).alias("out"), x["c"].alias("c"), (keep("n") + 1).alias("n"), keep("k").bitwiseXOR(x["k"]).alias("k"), keep("h").bitwiseXOR(_check(x["k"])).alias("h"))

    return F.aggregate(entries, start, step, written)


def differences(pairs: DataFrame, cells: float = 4.0, rounds: int = 5, levels: int = 8, recovered: bool = True, first: int | None = None) -> DataFrame:
    """``(pair, only_a, only_b, keys_a, keys_b)``: numbers of digests that only ``a`` or only ``b`` hold, and which.

    ``pairs`` has ``pair long`` (unique), ``a`` and ``b array<long>`` (distinct digests). ``cells`` is the
    number of cells for each digest of the first try; every retry takes four times as many, since only cells in
    use are rows. With ``first``, a try of so many cells in all, whatever the sets' sizes, comes before. What ``levels`` tries
    leave, if anything, is compared digest by digest. ``keys_*`` are null unless ``recovered``.
    """
    todo, done = pairs, []
    sizes = [F.lit(first // 3).cast("long")] if first else []
    sizes += [F.ceil((F.size("a") + F.size("b")) * F.lit(cells * 4**level / 3)).cast("long") + 2 for level in range(levels)]
    for salt, size in enumerate(sizes):
        tried = save(_peel(todo, size, salt, rounds, recovered), "peeled")
        good = tried.where("NOT stuck").drop("stuck")
        stuck = tried.where("stuck").select("pair")
        done.append(good)
        if stuck.isEmpty():
            break
        todo = save(todo.join(stuck, "pair", "left_semi"), "stuck")
    else:
        a, b = F.array_except("a", "b"), F.array_except("b", "a")
        done.append(todo.select("pair", F.size(a).cast("long").alias("only_a"), F.size(b).cast("long").alias("only_b"), *([a.alias("keys_a"), b.alias("keys_b")] if recovered else [F.lit(None).cast("array<long>").alias("keys_a"), F.lit(None).cast("array<long>").alias("keys_b")])))
    out = done[0]
    for more in done[1:]:
        out = out.unionByName(more)
    return out


def _peel(pairs: DataFrame, size: Column, salt: int, rounds: int, recovered: bool) -> DataFrame:
    """One try with ``size`` cells in each of the three subtables."""
    entry = lambda sign: lambda k: F.struct(k.alias("k"), F.lit(sign).cast("long").alias("n"))
    keys = pairs.repartition("pair").select("pair", size.alias("m"), F.explode(F.concat(F.transform("a", entry(1)), F.transform("b", entry(-1)), F.array(F.lit(None).cast("struct<k:bigint,n:bigint>")))).alias("e"))
    # Each pair's one row of subtable 3 stays when all else cancels; recovered digests are counted there.
    zero = F.lit(0).cast("long")
    three = [F.struct(F.lit(s).alias("s"), _cell(F.col("e.k"), F.lit(s), F.col("m"), salt).alias("c"), F.col("e.n").alias("n"), F.col("e.k").alias("k"), _check(F.col("e.k")).alias("h"), zero.alias("p"), zero.alias("q")) for s in range(3)]
    base = F.struct(F.lit(3).alias("s"), zero.alias("c"), zero.alias("n"), zero.alias("k"), zero.alias("h"), zero.alias("p"), zero.alias("q"))
    rows = keys.select("pair", "m", F.explode(F.when(F.col("e").isNull(), F.array(base)).otherwise(F.array(*three))).alias("x")).select("pair", "m", "x.*")
    sums = [F.sum("n").alias("n"), F.bit_xor("k").alias("k"), F.bit_xor("h").alias("h"), F.sum("p").alias("p"), F.sum("q").alias("q")]
    rows = rows.groupBy("pair", "m", "s", "c").agg(*sums).where("n != 0 OR h != 0 OR k != 0 OR s >= 3")
    for step in range(3 * rounds):
        own = step % 3
        pure = (F.col("s") == own) & (F.abs("n") == 1) & (F.col("h") == _check(F.col("k"))) & (F.col("c") == _cell(F.col("k"), F.lit(own), F.col("m"), salt))
        others = [F.struct(F.lit(s).alias("s"), _cell(F.col("k"), F.lit(s), F.col("m"), salt).alias("c"), (-F.col("n")).alias("n"), F.col("k").alias("k"), F.col("h").alias("h"), zero.alias("p"), zero.alias("q")) for s in range(3) if s != own]
        plus, minus = (F.col("n") > 0).cast("long"), (F.col("n") < 0).cast("long")
        if recovered:  # a row for each recovered digest: subtable 4 or 5 by its side, the digest as cell
            found = F.struct(F.when(F.col("n") > 0, 4).otherwise(5).alias("s"), F.col("k").alias("c"), zero.alias("n"), zero.alias("k"), zero.alias("h"), plus.alias("p"), minus.alias("q"))
        else:
            found = F.struct(F.lit(3).alias("s"), zero.alias("c"), zero.alias("n"), zero.alias("k"), zero.alias("h"), plus.alias("p"), minus.alias("q"))
        same = F.struct("s", "c", "n", "k", "h", "p", "q")
        rows = rows.select("pair", "m", F.explode(F.when(pure, F.array(*others, found)).otherwise(F.array(same))).alias("x")).select("pair", "m", "x.*")
        rows = rows.groupBy("pair", "m", "s", "c").agg(*sums).where("n != 0 OR h != 0 OR k != 0 OR s >= 3")
    keys_a, keys_b = (F.collect_list(F.when(F.col("s") == s, F.col("c"))) if recovered else F.lit(None).cast("array<long>") for s in (4, 5))
    left = F.max(((F.col("s") < 3) & ((F.col("n") != 0) | (F.col("h") != 0) | (F.col("k") != 0))).cast("int")) == 1
    return rows.groupBy("pair").agg(left.alias("stuck"), F.sum("p").alias("only_a"), F.sum("q").alias("only_b"), keys_a.alias("keys_a"), keys_b.alias("keys_b"))


def _ranges(keyed: DataFrame, rows_per_range: int, most_ranges: int) -> tuple[DataFrame, DataFrame]:
    """``keyed`` with ``at``, its range of ``key`` within ``kind``, and a row for each range: ``at, n, low, high, kind``.

    Ranges begin with equal widths. Those far too full, as an outlying key makes them, are cut again between their own
    least and greatest key, until they hold few rows or one key.
    """
    n, kinds = keyed.count(), keyed.groupBy("kind").agg(F.count("*").alias("n"), F.min("key").alias("low"), F.max("key").alias("high"))
    share = max(rows_per_range, -(-n // most_ranges))
    wide = lambda c: F.col(c).cast("decimal(38,0)")
    heavy, at = kinds.select(F.col("kind").cast("string").alias("of"), "n", "low", "high"), F.col("kind").cast("string")
    dealt = keyed.withColumn("at", at)
    while True:
        cut = F.broadcast(heavy.select("of", F.col("low").alias("_low"), F.floor((wide("high") - wide("low")) / F.ceil(F.col("n") / share)).cast("decimal(38,0)").alias("_w")))  # a row for each range at most
        part = F.floor((wide("key") - wide("_low")) / (F.col("_w") + 1)).cast("long")
        dealt = dealt.join(cut, dealt["at"] == cut["of"], "left").withColumn("at", F.when(F.col("of").isNull(), F.col("at")).otherwise(F.concat_ws(".", "at", part.cast("string")))).drop("of", "_low", "_w")
        ranges = save(dealt.groupBy("at").agg(F.count("*").alias("n"), F.min("key").alias("low"), F.max("key").alias("high"), F.first("kind").alias("kind")), "ranges")
        heavy = ranges.where((F.col("n") > 8 * share) & (F.col("low") < F.col("high"))).select(F.col("at").alias("of"), "n", "low", "high")
        if heavy.isEmpty():
            return dealt, ranges


def with_next(docs: DataFrame, rows_per_range: int = 1000, most_ranges: int = 200_000) -> DataFrame:
    """``(doc_id, text, next_text)``: each text and that of the next document by id, in one shuffle of the texts.

    Ids are dealt into some ``most_ranges`` ranges at most. The first row of a range also goes to the range
    before, as its last row; the table of first ids has a row for each range and is broadcast.
    Null ids make ranges of their own, by their texts' hashes.
    """
    docs = docs.select("doc_id", F.coalesce("text", F.lit("")).alias("text"))
    if docs.where("doc_id IS NULL").isEmpty():
        keyed = docs.select("doc_id", "text", F.lit(1).alias("kind"), F.col("doc_id").alias("key"))
    else:
        keyed = docs.select("doc_id", "text", F.col("doc_id").isNotNull().cast("int").alias("kind"), F.coalesce("doc_id", F.xxhash64("text")).alias("key"))
    dealt, ranges = _ranges(keyed, rows_per_range, most_ranges)
    by = W.orderBy("kind", "low")  # over one row a range
    firsts = ranges.select(F.col("at").alias("b"), F.col("low").alias("first"), F.coalesce(F.lag("at").over(by), F.last("at").over(by.rowsBetween(W.unboundedPreceding, W.unboundedFollowing))).alias("before"))
    joined = dealt.join(F.broadcast(firsts), (F.col("at") == F.col("b")) & (F.col("key") == F.col("first")), "left")
    places = F.array_compact(F.array(F.struct(F.col("at").alias("at"), F.lit(0).alias("guest")), F.when(F.col("before").isNotNull(), F.struct(F.col("before").alias("at"), F.lit(1).alias("guest")))))
    spread = joined.select("doc_id", "key", "text", F.explode(places).alias("p")).select("doc_id", "key", "text", "p.at", "p.guest")
    order = W.partitionBy("at").orderBy("guest", "key", F.xxhash64("text"))
    return spread.withColumn("next_text", F.lead("text").over(order)).where("guest = 0").select("doc_id", "text", "next_text")


def edited_pairs(docs: DataFrame) -> DataFrame:
    """For each document: sizes, the edited text's SHA-256 and fingerprints, and likeness to the edited and the next text."""
    rows = with_next(docs).withColumn("n_chars", F.char_length("text").cast("long"))
    half = F.expr("cast(n_chars div 2 as int)")
    rows = rows.withColumn("edited", F.concat(F.expr("left(text, cast(n_chars as int) - cast(n_chars div 2 as int))"), F.left(F.col("next_text"), half)))
    own, other, ahead = piece_size(F.col("n_chars")), piece_size(F.char_length("edited")), piece_size(F.char_length("next_text"))
    pair = F.greatest(own, ahead)  # an edited text is never the longer one
    kept = save(
        rows.select(
            F.monotonically_increasing_id().alias("row"), "doc_id", "n_chars", F.sha2("edited", 256).alias("edited_sha256"),
            digests(F.col("text"), own).alias("a"), digests(F.col("edited"), own).alias("e"), digests(F.col("next_text"), pair).alias("x"),
            F.when(own != pair, digests(F.col("text"), pair)).alias("a_next"), F.when(own != other, digests(F.col("edited"), other)).alias("e_own"),
        ),
        "digests",
    )
    both = kept.select(F.explode(F.array(F.struct((F.col("row") * 2).alias("pair"), F.col("a"), F.col("e").alias("b")), F.struct((F.col("row") * 2 + 1).alias("pair"), F.coalesce("a_next", "a").alias("a"), F.col("x").alias("b")))).alias("s")).select("s.*")
    found = differences(both, recovered=False, first=CELLS).select(F.expr("pair div 2").alias("row"), F.expr("pair % 2").alias("side"), "only_a", "only_b")
    found = found.groupBy("row").agg(*[F.max(F.when(F.col("side") == s, F.col(c))).alias(f"{c}_{s}") for s in (0, 1) for c in ("only_a", "only_b")])

    def likeness(s: int) -> Column:
        size = F.size(F.coalesce("a_next", "a") if s else F.col("a")).cast("double")
        union = size + F.col(f"only_b_{s}")
        return F.when(union == 0, F.lit(1.0)).otherwise((size - F.col(f"only_a_{s}")) / union)

    return kept.join(found, "row").select(
        "doc_id", "n_chars", "edited_sha256", fingerprint(F.col("a")).alias("fingerprint"), fingerprint(F.coalesce("e_own", "e")).alias("edited_fingerprint"),
        likeness(0).alias("near_edited"), likeness(1).alias("near_next"),
    )
