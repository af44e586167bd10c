"""MinHash near-duplicates by a chosen-path set similarity join.

A document's set is that of its word shingles. Documents with equal sets are one class
and only its first document goes on. Every class has a signature of minwise tokens, one
for each coordinate. Independent trees branch the classes: a tree's root takes two
coordinates, classes with the same tokens there form a node; a node of more than ``small``
classes is branched again on coordinates its own path chooses, while it holds classes not
yet connected. In each node every class is first paired with the earliest it is surely
near to (in a large one with the node's first class). Nodes whose classes aren't all
connected by then are compared exhaustively: small ones on signatures, middling ones on
their sets, and large ones are branched; one that no branching splits is compared in
full, in a grid of blocks. What signatures suggest is confirmed on the full sets.
Connected classes are not compared again, so that a group of n near copies costs about
n comparisons.

With t trees, a pair of similarity s misses all roots with probability (1 - s * s) ** t:
6e-7 for 14 trees at 0.8. Signatures of 64 tokens are trusted within 0.25.

Defined cases: words are split at ASCII white space and A-Z are lower-cased; a text of
fewer words than a shingle is one shingle; null texts and texts without words have an
empty set and are linked with nothing; rows that repeat an id each get a row; a null id
counts as larger than any other for ``component_id`` and is null if it stands alone.
"""

from __future__ import annotations

from collections.abc import Iterator
from functools import reduce

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from edgestream.session import save

COORDINATES = 64
_P = [np.uint64(x) for x in (0x9E3779B97F4A7C15, 0xC2B2AE3D27D4EB4F, 0x165667B19E3779F9)]
_TURN = np.random.default_rng(11).integers(1, 1 << 63, COORDINATES, dtype=np.uint64) * np.uint64(2) + np.uint64(1)


class _Words(dict):
    """64-bit hashes of words; forgets all when full."""

    def __missing__(self, word: bytes) -> int:
        import xxhash

        if len(self) > 100_000:
            self.clear()
        h = self[word] = xxhash.xxh3_64_intdigest(word)
        return h


def _mixed(x: np.ndarray) -> np.ndarray:
    x = (x ^ (x >> np.uint64(31))) * _P[1]
    return x ^ (x >> np.uint64(29))


def shingles(text: str | None, k: int, memo: dict) -> np.ndarray:
    """Sorted distinct 64-bit hashes of the shingles of a whole text."""
    words = (text or "").encode("utf-8", "replace").lower().split()
    if not words:
        return np.empty(0, np.uint64)
    h = np.fromiter(map(memo.__getitem__, words), np.uint64, len(words))
    m = min(k, len(words))
    s = np.full(len(words) - m + 1, m, np.uint64)
    for j in range(m):
        s = _mixed(s * _P[0] + h[j : len(words) - m + 1 + j])
    return np.unique(s)


def signature(s: np.ndarray) -> np.ndarray:
    out = np.full(COORDINATES, 0xFFFFFFFF, np.uint32)
    for a in range(0, len(s), 2048):
        out = np.minimum(out, ((s[a : a + 2048, None] * _TURN) >> np.uint64(32)).min(0).astype(np.uint32))
    return out


def signatures(docs: DataFrame, k: int) -> DataFrame:
    """``(doc_id, th, n, k1, k2, sig)``: size, 128-bit key and signature of each row's set; ``th`` hashes the text."""

    def run(batches: Iterator[pd.Series]) -> Iterator[pd.DataFrame]:
        memo = _Words()
        for texts in batches:
            rows = []
            for t in texts:
                s = shingles(t, k, memo)
                key = (int(np.add.reduce(s).astype(np.int64)), int(np.bitwise_xor.reduce(_mixed(s)).astype(np.int64))) if len(s) else (0, 0)
                rows.append((len(s), *key, signature(s).tobytes() if len(s) else None))
            yield pd.DataFrame(rows, columns=["n", "k1", "k2", "sig"], index=texts.index)

    own = F.pandas_udf(run, "n long, k1 long, k2 long, sig binary")(F.col("text"))
    return docs.select("doc_id", F.xxhash64("text").alias("th"), own.alias("_s")).select("doc_id", "th", "_s.*").withColumn("row", F.monotonically_increasing_id())


def _branch(node: Column, coordinate: Column, name: str = "coordinate") -> Column:
    return F.xxhash64(node, coordinate, F.expr(f"substring(sig, 4 * {name} + 1, 4)"))


def _estimated(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    return (a == b).mean(-1)


def _compare(rows: DataFrame, low: float, near: float, whole: bool) -> DataFrame:
    """Pairs ``(a, b)`` of unlike labels that signatures suggest within each ``(node, part)``.

    With ``whole`` all of them. Otherwise one pair for each class, with the earliest class that is
    surely near or else the earliest that may be; in large parts only pairs with the first class.
    Rows are streamed in order, so that a task holds one part at a time.
    """

    def pairs(row: np.ndarray, label: np.ndarray, n: np.ndarray, sig: np.ndarray, big: bool) -> tuple:
        if big and not whole:
            keep = (_estimated(sig[0], sig) >= low) & (np.minimum(n, n[0]) >= near * np.maximum(n, n[0])) & (label != label[0])
            b = np.flatnonzero(keep)
            return np.full(len(b), row[0]), row[b]
        a_, b_ = [], []
        for i in range(1, len(row)):
            est = _estimated(sig[i], sig[:i])
            ok = np.flatnonzero((est >= low) & (np.minimum(n[:i], n[i]) >= near * np.maximum(n[:i], n[i])) & (label[:i] != label[i]))
            if len(ok) and not whole:
                sure = np.flatnonzero(est[ok] >= near + 0.05)
                ok = ok[sure[:1] if len(sure) else [0]]
            if len(ok):
                a_.append(row[ok])
                b_.append(np.full(len(ok), row[i]))
        return tuple(np.concatenate(x) for x in (a_, b_)) if a_ else (np.empty(0, np.int64),) * 2

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        held = None
        for pdf in batches:
            pdf = pdf if held is None else pd.concat([held, pdf], ignore_index=True)
            key = pdf[["node", "part"]].to_numpy()
            cuts = np.flatnonzero((key[1:] != key[:-1]).any(1)) + 1
            end = cuts[-1] if len(cuts) else 0
            held = pdf.iloc[end:]
            if end:
                yield groups(pdf.iloc[:end], np.concatenate([[0], cuts[:-1]]), cuts)
        if held is not None and len(held):
            yield groups(held, np.array([0]), np.array([len(held)]))

    def groups(pdf: pd.DataFrame, starts: np.ndarray, ends: np.ndarray) -> pd.DataFrame:
        row, label, n, big = (pdf[c].to_numpy() for c in ("row", "label", "n", "big"))
        sig = np.frombuffer(b"".join(pdf.sig), np.uint32).reshape(-1, COORDINATES)
        out = [pairs(row[s:e], label[s:e], n[s:e], sig[s:e], big[s]) for s, e in zip(starts, ends, strict=True) if e - s > 1]
        a, b = (np.concatenate([o[k] for o in out]) for k in range(2)) if out else (np.empty(0, np.int64),) * 2
        return pd.DataFrame({"a": np.minimum(a, b), "b": np.maximum(a, b)})

    dealt = rows.select("node", "part", "row", "label", "n", "sig", "big").repartition("node", "part").sortWithinPartitions("node", "part", "row")
    return dealt.mapInPandas(run, "a long, b long").distinct()


def _codes(s: np.ndarray) -> bytes:
    return np.sort(s).astype("<u8").tobytes()


def _decoded(b: bytes) -> np.ndarray:
    return np.frombuffer(b, "<u8")


def confirm(pairs: DataFrame, sets: DataFrame, per_cent: int) -> DataFrame:
    """The pairs ``(a, b)`` whose sets share ``per_cent`` of a hundred of their union. A set is sent once for each first partner."""
    needs = pairs.select("a", "b")
    seconds = needs.join(sets.withColumnRenamed("row", "b"), "b").select("a", "b", "codes", F.lit(1).alias("kind"))
    firsts = needs.select("a").distinct().join(sets.withColumnRenamed("row", "a"), "a").select("a", F.col("a").alias("b"), "codes", F.lit(0).alias("kind"))
    # A first partner of very many pairs is dealt to several tasks, its set along with each part.
    parts = needs.groupBy("a").agg(F.greatest(F.lit(1), F.ceil(F.count("*") / 2000)).cast("int").alias("parts"))
    firsts = firsts.join(parts, "a").withColumn("part", F.explode(F.sequence(F.lit(0), F.col("parts") - 1))).drop("parts")
    seconds = seconds.join(parts, "a").withColumn("part", F.pmod(F.xxhash64("b"), F.col("parts")).cast("int")).drop("parts")
    both = firsts.unionByName(seconds).repartition("a", "part").sortWithinPartitions("a", "part", "kind")

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        own, mine = None, np.empty(0, np.uint64)
        for pdf in batches:
            good = []
            for a, b, codes, kind in zip(pdf.a, pdf.b, pdf.codes, pdf.kind, strict=True):
                if kind == 0:
                    own, mine = a, _decoded(codes)
                elif own == a:
                    other = _decoded(codes)
                    shared = len(np.intersect1d(mine, other))
                    if 100 * shared >= per_cent * (len(mine) + len(other) - shared):
                        good.append((a, b))
            yield pd.DataFrame(good, columns=["a", "b"], dtype="int64")

    return both.select("a", "b", "codes", "kind").mapInPandas(run, "a long, b long")


def _exact(rows: DataFrame, sets: DataFrame, per_cent: int) -> DataFrame:
    """Links ``(a, b)`` that connect the classes of each node, found on their full sets.

    A node's sets are rows of bits over the codes that two of them share; each class is compared with
    all before it that are of another component by then, and a link is emitted only where it joins two.
    """

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        held = None
        for pdf in batches:
            pdf = pdf if held is None else pd.concat([held, pdf], ignore_index=True)
            node = pdf.node.to_numpy()
            cuts = [0, *(np.flatnonzero(node[1:] != node[:-1]) + 1)]
            for s, e in zip(cuts, cuts[1:], strict=False):
                yield links(pdf.iloc[s:e])
            held = pdf.iloc[cuts[-1] :]
        if held is not None and len(held):
            yield links(held)

    def links(pdf: pd.DataFrame) -> pd.DataFrame:
        row, codes = pdf.row.to_numpy(), [_decoded(c) for c in pdf.codes]
        n = np.array([len(c) for c in codes])
        _, own, times = np.unique(np.concatenate(codes), return_inverse=True, return_counts=True)
        place = np.cumsum(times > 1) - 1
        width = int(place[-1]) + 1 if len(place) else 0
        bits = np.zeros((len(row), -(-max(width, 1) // 64) * 8), np.uint8)
        at, good = np.repeat(np.arange(len(row)), n), (times > 1)[own]
        at, col = at[good], place[own[good]]
        np.bitwise_or.at(bits, (at, col >> 3), np.left_shift(1, col & 7).astype(np.uint8))
        bits = bits.view(np.uint64)
        label = np.unique(pdf.label.to_numpy(), return_inverse=True)[1]
        out = []
        for i in range(1, len(row)):
            others = np.flatnonzero((label[:i] != label[i]) & (100 * np.minimum(n[:i], n[i]) >= per_cent * np.maximum(n[:i], n[i])))
            if len(others):
                shared = np.concatenate([np.bitwise_count(bits[others[k : k + 512]] & bits[i]).sum(1) for k in range(0, len(others), 512)]).astype(np.int64)
                for j in others[100 * shared >= per_cent * (n[others] + n[i] - shared)]:
                    if label[j] != label[i]:
                        out.append((min(row[i], row[j]), max(row[i], row[j])))
                        label[label == label[j]] = label[i]
        return pd.DataFrame(out, columns=["a", "b"], dtype="int64")

    dealt = rows.select("node", "row", "label").join(sets, "row").repartition("node").sortWithinPartitions("node", "row")
    return dealt.select("node", "row", "label", "codes").mapInPandas(run, "a long, b long").distinct()


def components(edges: DataFrame, most: int = 60) -> DataFrame:
    """``(w, label)`` for the vertices of ``edges(a, b)``: the least vertex reachable, by star contraction."""
    edges = save(edges.select(F.greatest("a", "b").alias("u"), F.least("a", "b").alias("v")).where("u != v").distinct(), "edges")
    for _ in range(most):
        # Settled: every vertex hangs on one other, which hangs on none.
        parents = edges.select(F.col("v").alias("u")).distinct().withColumn("up", F.lit(1))
        hung = edges.groupBy("u").agg(F.count("*").alias("n")).join(parents, "u", "left")
        if hung.where("n > 1 OR up = 1").isEmpty():
            break
        # Large star: all larger neighbours go to the least of the neighbourhood.
        both = edges.unionByName(edges.select(F.col("v").alias("u"), F.col("u").alias("v")))
        low = both.groupBy("u").agg(F.least(F.min("v"), F.col("u")).alias("m"))
        large = both.join(low, "u").where("v > u").select(F.col("v").alias("u"), F.col("m").alias("v")).where("u != v").distinct()
        # Small star: smaller neighbours and the vertex itself go to the least smaller neighbour.
        low = large.groupBy("u").agg(F.min("v").alias("m"))
        small = large.join(low, "u").select(F.col("v").alias("u"), F.col("m").alias("v")).unionByName(low.select("u", F.col("m").alias("v"))).where("u != v").distinct()
        edges = save(small, "stars")
    else:
        raise RuntimeError("components did not settle")
    return edges.select(F.col("u").alias("w"), F.col("v").alias("label")).unionByName(edges.select(F.col("v").alias("w"), F.col("v").alias("label")).distinct())


def linked(docs: DataFrame, words: int = 5, per_cent: int = 80, trees: int = 14, small: int = 48, part: int = 4096, weight: int = 4_000_000, depth: int = 6, most_bits: int = 1 << 31) -> DataFrame:
    """``(doc_id, th, n_shingles, component_id, row, first_row)`` for each row of ``docs(doc_id, text)``.

    Nodes of up to ``small`` classes are compared on signatures, up to ``part`` classes (and ``weight``
    shingles, and ``most_bits`` bits in a task) on their sets, and larger ones are branched. ``first_row`` is the row kept for the
    component: the least by id (null last), then by row.
    """
    near, low = per_cent / 100, per_cent / 100 - 0.25
    docs = docs.select("doc_id", "text")
    sigs = save(signatures(docs, words), "signatures")
    first = F.min(F.struct(F.col("doc_id").isNull().alias("z"), "doc_id", "row"))
    classes = sigs.where("n > 0").groupBy("k1", "k2", "n").agg(first.alias("f")).select("k1", "k2", "n", F.col("f.row").alias("own"))
    members = sigs.where("n > 0").select("doc_id", "k1", "k2", "n", "row").join(classes, ["k1", "k2", "n"]).select("row", "own")
    members = save(members, "members")
    unlike = save(sigs.join(members.where("row = own").select("row"), "row", "left_semi").select("row", "doc_id", "th", "n", "sig"), "classes")
    labels: DataFrame | None = None
    edges: list[DataFrame] = []
    sets: DataFrame | None = None  # of the classes in nodes with others

    def found(good: DataFrame) -> None:
        """Keep confirmed links and renew the labels."""
        nonlocal labels
        good = save(good, "links")
        if not good.isEmpty():
            edges.append(good)
            labels = save(components(reduce(DataFrame.unionByName, edges)), "labels")

    def apart(rows: DataFrame) -> DataFrame:
        """Rows of the nodes whose classes aren't all connected yet, with present labels and the nodes' sizes."""
        named = _labelled(rows, labels, "row", "label") if labels is not None else rows.withColumn("label", F.col("row"))
        sizes = named.groupBy("node").agg(F.count("*").alias("size"), F.min("label").alias("l0"), F.max("label").alias("l1"), F.min("row").alias("head")).where("l0 != l1")
        return named.join(sizes.select("node", "size", "head"), "node")

    # A tree's root branches twice, so that a node is mostly of near classes.
    twice = lambda t: F.array(F.pmod(F.lit(2) * t, F.lit(COORDINATES)), F.pmod(F.lit(2) * t + 1, F.lit(COORDINATES)))
    rows = unlike.select("row", "sig", F.explode(F.sequence(F.lit(0), F.lit(trees - 1))).alias("t")).select("row", "sig", "t", twice(F.col("t")).alias("c"))
    rows = rows.select("row", "sig", F.col("c")[1].alias("second"), F.col("c")[0].alias("coordinate")).select("row", "sig", "second", _branch(F.lit(17).cast("long"), F.col("coordinate")).alias("node"))
    rows = rows.select("row", _branch(F.col("node"), F.col("second"), "second").alias("node"))
    big = F.col("size") > small
    for level in range(depth + 1):
        alive = save(apart(rows).select("node", "row", "label", "size", "head").join(unlike.select("row", "n", "sig"), "row"), "nodes")
        if alive.isEmpty():
            break
        if level == 0:  # later nodes hold some of these classes
            sets = _sets(docs, unlike, alive.select("row").distinct(), words)
        parts = F.ceil(F.col("size") / F.lit(part)).cast("int")
        dealt = alive.withColumn("big", big).withColumn("part", F.when(big, F.pmod(F.xxhash64("row"), parts)).otherwise(0).cast("int"))
        heads = dealt.where(F.col("size") > part).groupBy("node", "head", "part").agg(F.min("row").alias("b")).where("b != head").select(F.col("head").alias("a"), "b")
        found(confirm(save(_compare(dealt, low, near, whole=False).unionByName(heads).distinct(), "pairs"), sets, per_cent))
        heavy = alive.groupBy("node").agg(F.sum("n").alias("weight"))
        left = save(apart(alive.select("node", "row", "n", "sig")).where("size > 2").join(heavy, "node"), "apart")
        # Codes that two sets share are at most half of all, and each takes a bit of every row.
        fits = (F.col("size") <= part) & (F.col("weight") <= weight) & (F.col("size").cast("long") * F.col("weight") <= 2 * most_bits)
        if left.isEmpty():
            break
        on_signatures = confirm(save(_compare(left.where(~big).withColumn("big", big).withColumn("part", F.lit(0)), low, near, whole=True), "pairs"), sets, per_cent)
        found(on_signatures.unionByName(_exact(left.where(big & fits), sets, per_cent)).distinct())
        rest = left.where(big & ~fits)
        if rest.isEmpty():
            break
        if level == depth:  # a grid of blocks compares all with all, and nothing is left
            blocks = F.ceil(F.col("size") / F.lit(small * 8)).cast("int")
            mine = F.pmod(F.xxhash64("row"), blocks).cast("int")
            grid = rest.withColumn("blocks", blocks).withColumn("mine", mine).withColumn("other", F.explode(F.sequence(F.lit(0), F.col("blocks") - 1)))
            grid = grid.withColumn("part", (F.least("mine", "other") * F.col("blocks") + F.greatest("mine", "other")).cast("int"))
            found(confirm(save(_compare(grid.withColumn("big", big), low, near, whole=True), "pairs"), sets, per_cent))
            break
        chosen = F.array(*[F.pmod(F.xxhash64("node", F.lit(j)), F.lit(COORDINATES)).cast("int") for j in (1, 2)])
        rows = rest.select("row", "node", "sig", F.explode(F.array_distinct(chosen)).alias("coordinate")).select("row", _branch(F.col("node"), F.col("coordinate")).alias("node"))
    own = members.withColumnRenamed("own", "v")
    own = _labelled(own, labels, "v", "c") if labels is not None else own.withColumn("c", F.col("v"))
    out = sigs.select("row", "doc_id", "th", F.col("n").alias("n_shingles")).join(own.select("row", "c"), "row", "left").withColumn("c", F.coalesce("c", "row"))
    heads = out.groupBy("c").agg(first.alias("f")).select("c", F.col("f.doc_id").alias("component_id"), F.col("f.row").alias("first_row"))
    return out.join(heads, "c").select("doc_id", "th", "n_shingles", "component_id", "row", "first_row")


def _labelled(df: DataFrame, labels: DataFrame, at: str, out: str) -> DataFrame:
    return df.join(labels.withColumnsRenamed({"w": at, "label": out}), at, "left").withColumn(out, F.coalesce(out, at))


def _sets(docs: DataFrame, unlike: DataFrame, needed: DataFrame, k: int) -> DataFrame:
    """``(row, codes)`` for the classes ``needed``, made from their texts."""
    wanted = unlike.select("row", "doc_id", "th").join(needed, "row", "left_semi").select("row", F.col("doc_id").alias("_id"), F.col("th").alias("_th"))
    texts = docs.withColumn("_h", F.xxhash64("text")).join(wanted, F.col("doc_id").eqNullSafe(F.col("_id")) & (F.col("_h") == F.col("_th"))).select("row", "text").dropDuplicates(["row"])

    def run(batches: Iterator[pd.Series]) -> Iterator[pd.Series]:
        memo = _Words()
        for part in batches:
            yield pd.Series([_codes(shingles(t, k, memo)) for t in part], index=part.index, dtype=object)

    return save(texts.select("row", F.pandas_udf(run, "binary")(F.col("text")).alias("codes")), "sets")


def near_duplicates(docs: DataFrame, **options) -> DataFrame:
    """``(doc_id, n_shingles, component_id, kept)`` for each row of ``docs``."""
    return linked(docs, **options).select("doc_id", "n_shingles", "component_id", F.coalesce(F.col("doc_id") == F.col("component_id"), F.col("row") == F.col("first_row")).alias("kept"))


def keep_first(docs: DataFrame, **options) -> DataFrame:
    """``docs`` with one row of each component: its first. Rows that repeat an id and text keep one."""
    out = linked(docs, **options)
    gone = out.groupBy("doc_id", "th").agg(F.max((F.col("row") == F.col("first_row")).cast("int")).alias("stay")).where("stay = 0").select(F.col("doc_id").alias("_id"), F.col("th").alias("_th"))
    kept = docs.withColumn("_h", F.xxhash64("text")).join(gone, F.col("doc_id").eqNullSafe(F.col("_id")) & (F.col("_h") == F.col("_th")), "left_anti")
    return kept.drop("_h")
