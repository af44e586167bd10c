"""How often sets of edges occur together: the counting step that the vertical miners share.

``Counter`` holds one window's matrix turned for counting. Ways to count:

``vec``     one row for each 64 transactions with a word for every frequent edge; a set's
            words are and-ed and their ones summed within one generated stage. The
            candidates are broadcast in chunks of checked size, one chunk after another; only
            partial sums move. Where the graphs hold fewer subsets of a level's size than there
            are candidates for all rows, each graph's subsets are counted instead.
``blocks``  the same rows as arrays in Python workers, candidates and-ed in bulk.
``words``   the words of each 64 transactions as they are, without zeros, and-ed in Python workers
            for vocabularies too wide for dense rows: no word moves once they are written.
``tids``    sets of transaction ids, intersected part by part in Python workers: no list moves.
``bitmap``  bitmaps of 32,768 transactions, and-ed by ``bitmap_and_agg``.
"""

from __future__ import annotations

from collections.abc import Iterator
from functools import reduce
from itertools import combinations
from math import comb

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from edgestream.capture import bitmatrix
from edgestream.session import counted, save

#: Widest vocabulary of dense rows, and candidates sent to every task at once.
WIDEST, CHUNK = 4096, 1_000_000
#: Pairs of a row and a candidate up to which rows are and-ed without a look at the graphs' lengths.
EASY = 50_000_000
#: Subsets that a task holds at once.
AT_ONCE = 2_000_000


def minimum(minsup: float, n_tx: int) -> int:
    """Absolute threshold: a count as it is, a share of ``n_tx`` rounded up, at least 1."""
    if isinstance(minsup, float) and 0 < minsup < 1:
        return max(1, int(-(-minsup * n_tx // 1)))
    return max(1, int(minsup))


class TooMany(RuntimeError):
    """More candidates than a level is counted for; ``counter`` has the window turned for counting."""

    def __init__(self, n: int, size: int, counter: Counter):
        super().__init__(f"{n} candidates of {size} edges: raise minsup or max_edges")
        self.counter = counter


class Counter:
    """``singles`` has ``(id, edge_id, support)``: frequent edges, numbered in canonical order."""

    def __init__(self, bits: DataFrame, minsup: int, way: str = "vec"):
        self.minsup, self.way = minsup, way
        sums = bitmatrix.row_sums(bits).where(F.col("support") >= minsup)
        self.singles, self.m = counted(_dense(sums), "singles")
        if way in ("vec", "blocks") and self.m > WIDEST:
            self.way = "words"
        self.tried = 0
        self.lengths: dict[int, int] | None = None
        rows = bits.join(small(self.singles.select("edge_id", "id"), self.m), "edge_id").select("batch_id", "lane", "word", "id", "bits")
        if self.way in ("vec", "blocks"):
            wide = rows.groupBy("batch_id", "lane", "word").agg(F.collect_list(F.struct("id", "bits")).alias("own"))
            # A map is searched from its start, so each 64 ids have their own.
            held = lambda b: F.map_from_entries(F.filter("own", lambda x: F.shiftright(x["id"].cast("int"), 6) == b))
            dense = lambda b: F.transform(F.array(held(b)), lambda m: F.transform(F.sequence(b * 64, b * 64 + 63), lambda i: F.coalesce(F.element_at(m, i), F.lit(0).cast("long"))))[0]
            vec = F.flatten(F.transform(F.sequence(F.lit(0), F.lit(max(self.m - 1, 0) // 64)), dense))
            self.rows, self.n = counted(wide.select(vec.alias("v")).repartition(bits.sparkSession.sparkContext.defaultParallelism), "words")
        elif self.way == "words":
            own = rows.groupBy("batch_id", "lane", "word").agg(F.collect_list(F.struct("id", "bits")).alias("own"))
            self.rows = save(own.select(F.col("own.id").alias("held"), F.col("own.bits").alias("bits")), "words")
        elif self.way == "tids":
            ones = bitmatrix.cells(rows.withColumnRenamed("id", "edge_id"))
            tid = F.xxhash64("batch_id", "lane", "pos")
            self.rows = save(ones.select(F.col("edge_id").alias("id"), tid.alias("tid"), F.pmod(tid, F.lit(64)).alias("part")).groupBy("part", "id").agg(F.sort_array(F.collect_list("tid")).alias("tids")), "tids")
        elif self.way == "bitmap":
            ones = bitmatrix.cells(rows.withColumnRenamed("id", "edge_id"))
            self.rows = save(ones.groupBy("batch_id", "lane", F.expr("bitmap_bucket_number(pos)").alias("bucket"), F.col("edge_id").alias("id")).agg(F.expr("bitmap_construct_agg(bitmap_bit_position(pos))").alias("bm")), "bitmaps")
        else:
            raise ValueError(f"no way to count named {way}")

    def frequent(self, candidates: DataFrame, size: int, most: int = 50_000_000) -> tuple[DataFrame, int]:
        """The ``candidates(ids, ...)`` of ``size`` ids that reach the threshold, with ``support``, written, and their number."""
        keyed, n = counted(candidates.withColumn("cid", F.monotonically_increasing_id()), "candidates")
        self.tried += n
        if n > most:
            raise TooMany(n, size, self)
        if not n:
            return keyed.drop("cid").withColumn("support", F.lit(0).cast("long")), 0
        if self.way == "vec" and self._short(n, size):
            key = self._key(size)
            good = self._subsets(size).where(F.col("support") >= self.minsup)
            return counted(keyed.withColumn("key", key).join(good, "key").drop("key", "cid"), "frequent")
        chunks = -(-n // CHUNK)
        sums = None
        for c in range(chunks):
            part = keyed.select("cid", "ids")
            part = part if chunks == 1 else part.where(F.pmod(F.xxhash64("cid"), F.lit(chunks)) == c)
            own = getattr(self, f"_{self.way}")(part, size).where(F.col("support") >= self.minsup)
            # Written one by one: a job of all chunks would hold all their broadcasts on the driver.
            own = own if chunks == 1 else save(own, "supports")
            sums = own if sums is None else sums.unionByName(own)
        return counted(keyed.join(sums, "cid").drop("cid"), "frequent")

    def _short(self, n: int, size: int) -> bool:
        """Whether the graphs' subsets of ``size`` edges are fewer than half the pairs of a row and a candidate."""
        if n * self.n <= EASY or max(self.m, 2) ** size >= 1 << 63:
            return False
        if self.lengths is None:
            self.lengths = dict(self.rows.mapInPandas(_lengths, "length int, n long").groupBy("length").agg(F.sum("n")).collect())
        return comb(max(self.lengths, default=0), size) <= AT_ONCE and 2 * sum(comb(k, size) * c for k, c in self.lengths.items()) < n * self.n

    def _key(self, size: int):
        """One number for a set of ``size`` ids in order."""
        return reduce(lambda acc, j: acc * self.m + F.get("ids", F.lit(j)), range(1, size), F.get("ids", F.lit(0)).cast("long"))

    def _subsets(self, size: int) -> DataFrame:
        """``(key, support)`` of every set of ``size`` ids that some graph holds, added up in each task first."""
        m = self.m

        def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
            waiting, held = [], 0
            for keys in (k for pdf in batches for k in _keys(pdf, size, m)):
                waiting.append(np.unique(keys, return_counts=True))
                held += len(waiting[-1][0])
                if held > AT_ONCE:
                    waiting = [_summed(waiting)]
                    if len(waiting[0][0]) > AT_ONCE // 2:
                        yield pd.DataFrame({"key": waiting[0][0], "n": waiting[0][1]})
                        waiting = []
                    held = sum(len(w[0]) for w in waiting)
            if waiting:
                keys, n = _summed(waiting)
                yield pd.DataFrame({"key": keys, "n": n})

        return self.rows.mapInPandas(run, "key long, n long").groupBy("key").agg(F.sum("n").alias("support"))

    def _vec(self, part: DataFrame, size: int) -> DataFrame:
        word = F.get("v", F.get("ids", F.lit(0)))
        for j in range(1, size):
            word = word.bitwiseAND(F.get("v", F.get("ids", F.lit(j))))
        # Every task has some rows and all candidates of the chunk: their number is checked, the rows are never paired up.
        return self.rows.crossJoin(F.broadcast(part)).groupBy("cid").agg(F.sum(F.bit_count(word)).cast("long").alias("support"))

    def _blocks(self, part: DataFrame, size: int) -> DataFrame:
        pdf = part.toPandas().sort_values("cid")
        ids = np.array(pdf.ids.tolist(), np.int64).reshape(-1, size)
        sent = self.rows.sparkSession.sparkContext.broadcast((pdf.cid.to_numpy(), ids))

        def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
            cid, ids = sent.value
            out = np.zeros(len(cid), np.int64)
            for pdf in batches:
                if len(pdf):
                    block = np.ascontiguousarray(np.stack(pdf.v.to_numpy()).astype(np.uint64).T)
                    for a in range(0, len(ids), 4096):
                        own = block[ids[a : a + 4096, 0]]
                        for j in range(1, size):
                            own = own & block[ids[a : a + 4096, j]]
                        out[a : a + 4096] += np.bitwise_count(own).sum(1).astype(np.int64)
            yield pd.DataFrame({"cid": cid[out > 0], "n": out[out > 0]})

        return self.rows.mapInPandas(run, "cid long, n long").groupBy("cid").agg(F.sum("n").alias("support"))

    def _words(self, part: DataFrame, size: int) -> DataFrame:
        sent = self._sent(part, size)

        def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
            cid, ids = sent.value
            out = np.zeros(len(cid), np.int64)
            for own in (piece for pdf in batches for piece in _pieces(pdf)):
                out += _ones(*own, ids)
            yield pd.DataFrame({"cid": cid[out > 0], "n": out[out > 0]})

        # Candidates come to the words, and only counts leave.
        return self.rows.mapInPandas(run, "cid long, n long").groupBy("cid").agg(F.sum("n").alias("support"))

    def _sent(self, part: DataFrame, size: int):
        """A broadcast of the candidates' numbers and ids, in the order of the ids."""
        rows = part.select("cid", *[F.get("ids", F.lit(j)).alias(f"i{j}") for j in range(size)]).toPandas()
        ids = rows.iloc[:, 1:].to_numpy(np.int64)
        order = np.lexsort(ids.T[::-1])
        return part.sparkSession.sparkContext.broadcast((rows.cid.to_numpy()[order], ids[order]))

    def _tids(self, part: DataFrame, size: int) -> DataFrame:
        sent = self._sent(part, size)

        def run(own: pd.DataFrame) -> pd.DataFrame:
            cid, ids = sent.value
            out = _shared(own, ids)
            return pd.DataFrame({"cid": cid[out > 0], "n": out[out > 0]})

        # The lists stay in their part; candidates come to them, and only counts leave.
        return self.rows.groupBy("part").applyInPandas(run, "cid long, n long").groupBy("cid").agg(F.sum("n").alias("support"))

    def _bitmap(self, part: DataFrame, size: int) -> DataFrame:
        wanted = part.select("cid", F.explode("ids").alias("id"))
        met = wanted.join(self.rows, "id").groupBy("cid", "batch_id", "lane", "bucket").agg(F.count("*").alias("k"), F.expr("bitmap_and_agg(bm)").alias("b"))
        return met.where(F.col("k") == size).groupBy("cid").agg(F.sum(F.expr("bitmap_count(b)")).cast("long").alias("support"))


def _pieces(pdf: pd.DataFrame) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray]]:
    """Places, ids and words of rows of 64 transactions, about ``AT_ONCE`` words at a time."""
    lengths = pdf.held.map(len).to_numpy(np.int64)
    piece = np.cumsum(lengths) // AT_ONCE
    for k in np.unique(piece):
        own = pdf[piece == k]
        place = np.repeat(np.arange(len(own)), lengths[piece == k])
        yield place, np.concatenate(own.held.to_numpy()).astype(np.int64), np.concatenate(own.bits.to_numpy()).astype(np.int64).view(np.uint64)


def _ones(place: np.ndarray, held: np.ndarray, bits: np.ndarray, ids: np.ndarray) -> np.ndarray:
    """Transactions of one piece that hold all of each row of ``ids``, rows in order.

    The words of all ids but the last are and-ed once for the rows that share them. Then the words of the last ids
    are read, or all words at the places that are left, whichever are fewer.
    """
    top, places = int(max(held.max(), ids.max())) + 1, int(place.max()) + 1
    by = np.lexsort((place, held))
    at, words, first = place[by], bits[by], np.searchsorted(held[by], np.arange(top + 1))
    by = np.lexsort((held, place))
    names, beside, start = held[by], bits[by], np.searchsorted(place[by], np.arange(places + 1))
    out, own = np.zeros(len(ids), np.int64), np.zeros(places, np.uint64)
    groups = np.flatnonzero(np.r_[True, (ids[1:, :-1] != ids[:-1, :-1]).any(1)]).tolist()
    for a, b in zip(groups, [*groups[1:], len(ids)]):
        one = slice(first[ids[a, 0]], first[ids[a, 0] + 1])
        met, left = at[one], words[one]
        for i in ids[a, 1:-1].tolist():
            own[met] = left
            more = slice(first[i], first[i + 1])
            both = own[at[more]] & words[more]
            own[met] = 0
            met, left = at[more][both != 0], both[both != 0]
        last = ids[a:b, -1]
        n, width = first[last + 1] - first[last], start[met + 1] - start[met]
        if n.sum() <= width.sum():
            own[met] = left
            each = _spans(first[last], n)
            total = np.r_[0, np.cumsum(np.bitwise_count(own[at[each]] & words[each]), dtype=np.int64)]
            out[a:b] = total[np.cumsum(n)] - total[np.cumsum(n) - n]
            own[met] = 0
        else:
            each = _spans(start[met], width)
            out[a:b] = np.bincount(names[each], np.bitwise_count(np.repeat(left, width) & beside[each]), top)[last]
    return out


def _spans(first: np.ndarray, n: np.ndarray) -> np.ndarray:
    """The numbers of all spans of ``n`` from ``first``, one span after another."""
    return np.repeat(first - np.r_[0, np.cumsum(n)[:-1]], n) + np.arange(n.sum())


def _shared(own: pd.DataFrame, ids: np.ndarray) -> np.ndarray:
    """Transactions of one part that hold all of each row of ``ids``, rows in order.

    The lists of all ids but the last are intersected once for the rows that share them; each transaction
    that is left adds one to every id it has.
    """
    names = own.id.to_numpy(np.int64)
    lengths = own.tids.map(len).to_numpy()
    _, at = np.unique(np.concatenate(own.tids.to_numpy()), return_inverse=True)
    lists = dict(zip(names.tolist(), np.split(at, np.cumsum(lengths)[:-1])))
    by = np.argsort(at, kind="stable")
    held, first = np.repeat(names, lengths)[by], np.searchsorted(at[by], np.arange(at.max() + 2))
    out, top = np.zeros(len(ids), np.int64), int(max(names.max(), ids.max())) + 1
    starts = np.flatnonzero(np.r_[True, (ids[1:, :-1] != ids[:-1, :-1]).any(1)]).tolist()
    for a, b in zip(starts, [*starts[1:], len(ids)]):
        left = lists.get(int(ids[a, 0]))
        for i in ids[a, 1:-1].tolist():
            if left is None or i not in lists:
                left = None
                break
            left = np.intersect1d(left, lists[i], assume_unique=True)
        if left is not None and len(left):
            n = first[left + 1] - first[left]
            met = held[_spans(first[left], n)]
            out[a:b] = np.bincount(met, minlength=top)[ids[a:b, -1]]
    return out


def _graphs(pdf: pd.DataFrame) -> Iterator[np.ndarray]:
    """The graphs of dense rows as rows of zeros and ones over all ids, a few million at a time."""
    per = 1 + (1 << 21) // (64 * max(1, len(pdf.v.iloc[0]) if len(pdf) else 1))
    for a in range(0, len(pdf), per):
        block = np.stack(pdf.v.iloc[a : a + per].to_numpy()).astype("<i8")
        if block.shape[1]:
            yield np.unpackbits(block.view(np.uint8).reshape(*block.shape, 8), axis=2, bitorder="little").transpose(0, 2, 1).reshape(-1, block.shape[1])


def _lengths(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
    """Numbers of graphs by their numbers of edges."""
    total: dict = {}
    for pdf in batches:
        for ones in _graphs(pdf):
            for k, c in zip(*np.unique(ones.sum(1, dtype=np.int64), return_counts=True)):
                total[int(k)] = total.get(int(k), 0) + int(c)
    yield pd.DataFrame({"length": np.array(list(total), np.int32), "n": np.array(list(total.values()), np.int64)})


def _keys(pdf: pd.DataFrame, size: int, m: int) -> Iterator[np.ndarray]:
    """Keys of all subsets of ``size`` ids of each graph, graphs of one length together."""
    for ones in _graphs(pdf):
        length = ones.sum(1, dtype=np.int64)
        for k in np.unique(length[length >= size]):
            own = ones[length == k].nonzero()[1].reshape(-1, k)
            places = np.array(list(combinations(range(k), size)))
            per = max(1, AT_ONCE // len(places))
            for a in range(0, len(own), per):
                key = own[a : a + per, places[:, 0]]
                for j in range(1, size):
                    key = key * m + own[a : a + per, places[:, j]]
                yield key.ravel()


def _summed(parts: list[tuple[np.ndarray, np.ndarray]]) -> tuple[np.ndarray, np.ndarray]:
    keys, at = np.unique(np.concatenate([k for k, _ in parts]), return_inverse=True)
    return keys, np.bincount(at, np.concatenate([n for _, n in parts]), len(keys)).astype(np.int64)


def _dense(sums: DataFrame) -> DataFrame:
    """Ids from 0 in canonical order over the frequent edges."""
    from edgestream.vocab import numbered

    return numbered(sums, "edge_id", "id").select("id", "edge_id", "support")


def small(df: DataFrame, m: int) -> DataFrame:
    """A table of a row for each of ``m`` frequent edges, with a broadcast hint while they are few."""
    return F.broadcast(df) if m <= WIDEST else df


def patterns(levels: list[DataFrame], singles: DataFrame, m: int) -> DataFrame:
    """``(edges, size, support)`` of all levels, edges by their vocabulary ids."""
    out = singles.select(F.array("edge_id").alias("edges"), F.lit(1).alias("size"), F.col("support").cast("long"))
    if levels:
        rows = levels[0].select("ids", "support")
        for more in levels[1:]:
            rows = rows.unionByName(more.select("ids", "support"))
        if m <= WIDEST:
            names = F.broadcast(singles.agg(F.map_from_entries(F.collect_list(F.struct("id", "edge_id"))).alias("m")))
            named = rows.crossJoin(names).select(F.transform("ids", lambda i: F.element_at(F.col("m"), i)).alias("edges"), "support")
        else:
            each = rows.select("ids", "support", F.explode("ids").alias("id")).join(singles.select("id", "edge_id"), "id")
            named = each.groupBy("ids", "support").agg(F.sort_array(F.collect_list("edge_id")).alias("edges")).select("edges", "support")
        out = out.unionByName(named.select("edges", F.size("edges").alias("size"), F.col("support").cast("long")))
    return out
