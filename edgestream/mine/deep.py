"""M4 and M5 class by class: sets that begin with the same edges are grown in one task, and leave it as they are found.

The rule and the counts are those of ``vertical``: a set is tried if the two sets that share all but its last edge are
frequent. The kind ``grown`` is M5's: as in ``connected``, a set grows by its neighbours only, from its first edge on. No level is held or written, so neither the number of candidates nor that of sets is bounded. Each task gets
a range of first edges, and of each graph with one of them the edges from there on; names and ends of the frequent edges
are broadcast, a row for each.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from edgestream.mine.counting import Counter, _graphs, _pieces, _spans

#: Ones of the matrix whose first edges make up a range, and edges with the same from which on lists are used.
RANGE, CELLS, WIDE = 250_000, 4_000_000, 2048
#: Rows of five edges that leave a task at once.
ROWS = 100_000
#: Tests of sets by the ends of their edges: connected, and no edge alone. Those that are ``grown`` by neighbours need none.
KINDS = ("all", "whole", "apart", "ruled", "gap", "grown")


def mine(win, counter: Counter, max_edges: int | None = None, kind: str = "all") -> DataFrame:
    """``(pattern, size, support)`` of the frequent sets of one kind, formed as they are read."""
    if kind not in KINDS:
        raise ValueError(f"no kind of sets named {kind}")
    spark = win.vocabulary.sparkSession
    named = counter.singles.join(win.vocabulary, "edge_id").select("id", "edge", "src", "dst", F.col("support").cast("long").alias("support"))
    edges = named.toPandas()
    edges = edges.iloc[sorted(range(len(edges)), key=edges.edge.str.encode("utf-8").tolist().__getitem__)].reset_index(drop=True)
    rank = np.empty(len(edges), np.int64)
    rank[edges.id.to_numpy()] = np.arange(len(edges))
    ends = pd.factorize(np.r_[edges.src.to_numpy(object), edges.dst.to_numpy(object)])[0].reshape(2, -1)
    bounds = _ranges(edges.support.to_numpy(np.int64), spark.sparkContext.defaultParallelism, max_edges)
    sent = spark.sparkContext.broadcast((rank, bounds, edges.edge.tolist(), ends))
    top, least = max_edges or len(edges), counter.minsup

    def deal(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        rank, bounds, _, _ = sent.value
        for batch in batches:
            yield from _dealt(batch.to_pandas(), rank, bounds)

    def grow(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        _, bounds, names, ends = sent.value
        held: dict[int, list] = {}
        for batch in batches:
            part, lists = batch.column(0).to_numpy(), batch.column(1)
            for p in np.unique(part):
                own = lists.filter(pa.array(part == p))
                held.setdefault(int(p), []).append((np.diff(own.offsets.to_numpy()), own.flatten().to_numpy()))
        out = _Rows(pa.array(names, pa.string()), ends, kind)
        for p in sorted(held):
            lengths, ids = map(np.concatenate, zip(*held.pop(p)))
            tx = np.repeat(np.arange(len(lengths)), lengths)
            own = _Class(least, top, out)
            if kind == "grown":
                yield from own.grown(ends, tx, ids, (bounds[p], bounds[p + 1]))
            else:
                yield from own.lists((), np.arange(len(names)), tx, ids, (bounds[p], bounds[p + 1]))
        yield from out.rest()

    shape = "pattern string, size long, support long"
    found = None
    if top > 1 and len(edges) > 1:
        dealt = counter.rows.mapInArrow(deal, "part int, ids array<int>").repartitionById(len(bounds) - 1, F.col("part"))
        found = dealt.mapInArrow(grow, shape)
    if kind in ("apart", "gap"):
        return spark.createDataFrame([], shape) if found is None else found
    singles = named.select(F.col("edge").alias("pattern"), F.lit(1).cast("long").alias("size"), "support")
    return singles if found is None else singles.unionByName(found)


def _ranges(support: np.ndarray, tasks: int, max_edges: int | None) -> np.ndarray:
    """Bounds of the ranges of first edges, narrower at the start, where more edges follow."""
    total = max(int(support.sum()), 1)
    n = max(2 * tasks, -(-total // RANGE))
    share = np.cumsum(support) / total
    at = np.searchsorted(share, 1 - (1 - np.arange(1, n) / n) ** (1 / min(max_edges or 8, 8)))
    # No range but that of a single edge has more than its share of ones by much.
    even = np.searchsorted(share, np.arange(1, n) / n)
    return np.unique(np.r_[0, at, even, len(support)])


def _dealt(pdf: pd.DataFrame, rank: np.ndarray, bounds: np.ndarray) -> Iterator[pa.RecordBatch]:
    """For each graph and range that has one of its edges, the graph's edges from there on."""
    for tx, ids in _ones(pdf):
        ids = rank[ids]
        by = np.lexsort((ids, tx))
        tx, ids = tx[by], ids[by]
        part = np.searchsorted(bounds, ids, "right") - 1
        new = np.r_[True, tx[1:] != tx[:-1]]
        first = np.flatnonzero(new | np.r_[True, part[1:] != part[:-1]])
        stop = np.r_[np.flatnonzero(new)[1:], len(tx)][np.cumsum(new) - 1][first]
        first, stop = first[stop - first > 1], stop[stop - first > 1]
        cut = np.cumsum(stop - first) // CELLS
        for c in np.unique(cut):
            a, n = first[cut == c], (stop - first)[cut == c]
            lists = pa.ListArray.from_arrays(pa.array(np.r_[0, np.cumsum(n)], pa.int32()), pa.array(ids[_spans(a, n)], pa.int32()))
            yield pa.RecordBatch.from_arrays([pa.array(part[a], pa.int32()), lists], ["part", "ids"])


def _ones(pdf: pd.DataFrame) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """Graph and edge of the ones in a counter's rows, which are dense or hold ids and words."""
    if "v" in pdf:
        pieces = (ones.nonzero() for ones in _graphs(pdf))
    else:
        pieces = (_cells(*own) for own in _pieces(pdf))
    yield from (own for own in pieces if len(own[0]))


def _cells(place: np.ndarray, held: np.ndarray, bits: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    word, pos = np.unpackbits(bits.astype("<u8").view(np.uint8).reshape(-1, 8), axis=1, bitorder="little").nonzero()
    return place[word] * 64 + pos, held[word]


class _Class:
    """Sets that share their first edges, with the graphs that have these."""

    def __init__(self, least: int, top: int, out: _Rows):
        self.least, self.top, self.out = least, top, out

    def _next(self, m: int, tx: np.ndarray, own: np.ndarray, span: tuple) -> Iterator[tuple]:
        """For each edge of ``span``, its graphs' number, the frequent edges after it, their counts, and where they are."""
        stop = np.searchsorted(tx, tx, "right")
        by = np.argsort(own, kind="stable")
        first = np.searchsorted(own[by], np.arange(span[0], span[1] + 1))
        for a in range(span[0], span[1]):
            at = by[first[a - span[0]] : first[a - span[0] + 1]]
            if len(at) < self.least:
                continue
            n = stop[at] - at - 1
            after = own[_spans(at + 1, n)]
            count = np.bincount(after, minlength=m)
            good = np.flatnonzero(count >= self.least)
            kept = count[after] >= self.least
            label = np.zeros(m, np.int64)
            label[good] = np.arange(len(good))
            yield a, len(at), good, count[good], np.repeat(np.arange(len(at)), n)[kept], label[after[kept]]

    def lists(self, before: tuple, names: np.ndarray, tx: np.ndarray, own: np.ndarray, span: tuple) -> Iterator[pa.RecordBatch]:
        """``own`` numbers edges of ``names`` in order within each graph of ``tx``; next edges are those of ``span``."""
        for a, n, good, count, place, after in self._next(len(names), tx, own, span):
            here = (*before, names[a])
            if len(good):
                yield from self.out.add(here, np.empty((len(good), 0), np.int64), names[good], count)
            if len(good) > 1 and len(here) + 2 <= self.top:
                if len(good) <= WIDE and len(good) * n <= CELLS:
                    block = np.zeros((len(good), n), np.float32)
                    block[after, place] = 1
                    yield from self.block(here, names[good], block)
                else:
                    yield from self.lists(here, names[good], place, after, (0, len(good)))

    def block(self, before: tuple, names: np.ndarray, block: np.ndarray) -> Iterator[pa.RecordBatch]:
        """As ``lists``, from a row of zeros and ones for each edge: all pairs of rows are counted at once."""
        both = block @ block.T
        good = np.triu(both >= self.least, 1)
        a, b = good.nonzero()
        if not len(a):
            return
        yield from self.out.add(before, names[a][:, None], names[b], both[a, b].astype(np.int64))
        if len(before) + 3 <= self.top:
            for i in np.flatnonzero(good.sum(1) > 1).tolist():
                more = np.flatnonzero(good[i])
                yield from self.block((*before, names[i]), names[more], block[np.ix_(more, np.flatnonzero(block[i]))])


    def grown(self, ends: np.ndarray, tx: np.ndarray, own: np.ndarray, span: tuple) -> Iterator[pa.RecordBatch]:
        """Connected sets whose first edge is one of ``span``, each met once: an edge is open from the first member that touches it on."""
        for root, n, good, _, place, after in self._next(ends.shape[1], tx, own, span):
            words = np.zeros((len(good), -(-n // 64)), np.uint64)
            np.bitwise_or.at(words, (after, place >> 6), np.uint64(1) << (place & 63).astype(np.uint64))
            s, d = ends[:, good]
            beside = lambda e: (s == ends[0, e]) | (s == ends[1, e]) | (d == ends[0, e]) | (d == ends[1, e])
            offered = beside(root)
            # Sets in hand, each with what it can still grow by: (edges, its graphs, open edges that are frequent with it, offered).
            waiting = [[(root,), np.full(words.shape[1], ~np.uint64(0)), np.flatnonzero(offered), offered, -1]]
            while waiting:
                edges, left, open_, offered, at = waiting[-1]
                if at < 0:
                    count = np.bitwise_count(words[open_] & left).sum(1, dtype=np.int64)
                    kept = count >= self.least
                    open_ = waiting[-1][2] = open_[kept]
                    if len(open_):
                        yield from self.out.add(edges, np.empty((len(open_), 0), np.int64), good[open_], count[kept])
                    at = 0
                if at >= len(open_) or len(edges) + 2 > self.top:
                    waiting.pop()
                    continue
                waiting[-1][4] = at + 1
                touched = beside(good[open_[at]])
                more = np.r_[open_[at + 1 :], np.flatnonzero(touched & ~offered)]
                if len(more):
                    waiting.append([(*edges, good[open_[at]]), left & words[open_[at]], more, offered | touched, -1])


class _Rows:
    """Found sets until there are enough for a batch; those of another kind are left out."""

    def __init__(self, names: pa.Array, ends: np.ndarray, kind: str):
        self.names, self.ends, self.kind = names, ends, kind
        self.waiting: dict[tuple, list] = {}
        self.n = 0

    def add(self, before: tuple, mid: np.ndarray, last: np.ndarray, support: np.ndarray) -> Iterator[pa.RecordBatch]:
        """Sets of the edges ``before`` all of them, those of a row of ``mid``, and ``last``."""
        self.waiting.setdefault((len(before), mid.shape[1]), []).append((before, mid, last, support))
        self.n += len(last) * (len(before) + mid.shape[1] + 1)
        if self.n >= 5 * ROWS:
            yield from self.rest()

    def rest(self) -> Iterator[pa.RecordBatch]:
        for shape, found in self.waiting.items():
            befores, mids, lasts, supports = zip(*found)
            shared = np.repeat(np.array(befores, np.int64), [len(x) for x in lasts], axis=0)
            ids, support = np.c_[shared, np.concatenate(mids), np.concatenate(lasts)], np.concatenate(supports)
            for a in range(0, len(ids), 2 * ROWS):
                yield from self._batch(ids[a : a + 2 * ROWS], support[a : a + 2 * ROWS], sum(shape) + 1)
        self.waiting, self.n = {}, 0

    def _batch(self, ids: np.ndarray, support: np.ndarray, size: int) -> Iterator[pa.RecordBatch]:
        if self.kind == "grown":
            ids = np.sort(ids, 1)
        elif self.kind != "all":
            kept = _kind(self.ends[:, ids], self.kind)
            ids, support = ids[kept], support[kept]
        if len(ids):
            pattern = pc.binary_join_element_wise(*(self.names.take(pa.array(c)) for c in ids.T), " + ")
            yield pa.RecordBatch.from_arrays([pattern, pa.array(np.full(len(ids), size, np.int64)), pa.array(support.astype(np.int64))], ["pattern", "size", "support"])


def _kind(ends: np.ndarray, kind: str) -> np.ndarray:
    """Whether sets are of a kind, from the two ends of each of their edges."""
    n, size = ends.shape[1:]
    touch = (ends[:, None, :, :, None] == ends[None, :, :, None, :]).any((0, 1))
    ruled = (touch.sum(2) > 1).all(1)
    if kind == "ruled":
        return ruled
    reached = np.zeros((n, size), bool)
    reached[:, 0] = True
    for _ in range(size - 1):
        reached = (touch & reached[:, None, :]).any(2)
    whole = reached.all(1)
    return {"whole": whole, "apart": ~whole, "gap": ruled & ~whole}[kind]
