"""Approximate nearest neighbours by an adaptive dimension scan over inverted lists.

Vectors are scaled to length one and turned by a random rotation, so that the first
dimensions of any vector are a fair sample of all. Centres fitted on a bounded sample
split them into lists, stored as column blocks of ``step`` dimensions. A query probes
the lists of its nearest centres, as many as hold a share of ``recall`` of the sample's
true neighbours; within a block of a list the partial distance of all
candidates is taken one column block at a time, and after each a test whether the full
distance can still be within the best so far drops candidates early. What is left is
measured exactly on the original vectors, and a query's best over all blocks are kept.

Every row is indexed. Lists are cut into blocks of ``block`` rows by a hash, so that a
list that holds a third of all rows is many tasks; queries are dealt to the blocks of
the lists they probe. Equal vectors are one candidate with its least ``k + 1`` ids (no more can be
among a query's best), so that a vector with very many copies is compared once.

The test: with rotated unit vectors the partial distance over d of D dimensions, scaled
by D / d, is above (1 + e / sqrt(d)) ** 2 times the full distance only with small
probability; e sets it (2.1 by default).

Defined cases: null and zero vectors and vectors with null or non-finite components
take no part; equal scores are ranked by smaller id; fewer than ``k`` candidates give
fewer rows; rows that repeat an id and vector count once, and a query's own id is never
its neighbour; rows without an id take no part; vectors must share one length.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from edgestream.session import save


def usable(v: Column) -> Column:
    finite = F.forall(v, lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) < F.lit(float("inf"))))
    return v.isNotNull() & F.coalesce(finite, F.lit(False)) & F.exists(v, lambda x: x != 0)


def _units(x: np.ndarray) -> np.ndarray:
    x = x / np.abs(x).max(1, keepdims=True)
    return x / np.sqrt((x * x).sum(1, keepdims=True))


class Index:
    """Rotation and centres, fitted on a bounded sample."""

    def __init__(self, sample: np.ndarray, lists: int, seed: int = 5, rounds: int = 10):
        rng = np.random.default_rng(seed)
        dims = sample.shape[1]
        self.rotation = np.linalg.qr(rng.normal(size=(dims, dims)))[0].astype(np.float32)
        x = self.turned(np.unique(sample, axis=0))
        lists = max(1, min(lists, len(x)))
        self.centres = x[rng.choice(len(x), lists, replace=False)]
        for _ in range(rounds):
            own = self.nearest(x, 1)[:, 0]
            sums = np.zeros_like(self.centres)
            np.add.at(sums, own, x)
            size = np.sqrt((sums**2).sum(1, keepdims=True))
            self.centres = np.where(size > 0, sums / np.maximum(size, 1e-9), self.centres)

    def turned(self, x: np.ndarray) -> np.ndarray:
        return _units(np.asarray(x, np.float64)).astype(np.float32) @ self.rotation

    def nearest(self, x: np.ndarray, k: int) -> np.ndarray:
        """The ``k`` nearest centres, nearest first."""
        out = []
        for a in range(0, len(x), 4096):
            score = x[a : a + 4096] @ self.centres.T
            k = min(k, score.shape[1])
            top = np.argpartition(-score, k - 1, axis=1)[:, :k]
            out.append(np.take_along_axis(top, np.argsort(-np.take_along_axis(score, top, 1), axis=1, kind="stable"), 1))
        return np.concatenate(out)


    def probes(self, x: np.ndarray, k: int, recall: float, queries: int = 400) -> int:
        """Lists to probe so that a share of ``recall`` of the sample's true neighbours lies in them."""
        turned = self.turned(x)
        own = self.nearest(turned, 1)[:, 0]
        asked = np.linspace(0, len(x) - 1, min(queries, len(x))).astype(int)
        order = self.nearest(turned[asked], len(self.centres))
        score = turned[asked] @ turned.T
        score[np.arange(len(asked)), asked] = -9
        k = min(k, len(x) - 1)
        if k < 1:
            return 1
        near = np.argpartition(-score, k - 1, axis=1)[:, :k]
        place = np.argsort(order, axis=1)  # of each list in the query's order
        ranks = np.sort(np.take_along_axis(place, own[near], 1).ravel())
        return int(ranks[min(len(ranks) - 1, int(np.ceil(recall * len(ranks))))]) + 1


def fit(vectors: DataFrame, lists: int, k: int, recall: float, bound: int = 20_000) -> tuple[Index, int] | None:
    """Fit on at most ``bound`` usable vectors, those with the least hash of their components."""
    few = vectors.select("v").withColumn("h", F.xxhash64("v")).orderBy("h").limit(bound).select("v").toPandas()
    if not len(few):
        return None
    x = np.stack(few.v.to_numpy())
    index = Index(x, lists)
    return index, index.probes(x, k, recall)


def scan(queries: np.ndarray, columns: list[np.ndarray], worst: np.ndarray, k: int, step: int, e: float) -> list[np.ndarray]:
    """For each query the candidates that the tests leave, by partial distances over the column blocks.

    ``worst`` is the squared distance each query has to stay within, from its best so far.
    """
    dims, out = queries.shape[1], []
    for q, limit in zip(queries, worst, strict=True):
        left, part, seen = np.arange(len(columns[0])), np.zeros(len(columns[0]), np.float32), 0
        for c in columns:
            own = c[left] if len(left) < len(c) else c
            part = part + ((own - q[seen : seen + own.shape[1]]) ** 2).sum(1)
            seen += own.shape[1]
            if seen < dims:
                ok = part * (dims / seen) <= limit * (1 + e / np.sqrt(seen)) ** 2 + 1e-6
            else:
                # The best so far may be bettered by candidates of this very block.
                if len(part) > k:
                    limit = min(limit, np.partition(part, k - 1)[k - 1])
                ok = part <= limit + 1e-5
            left, part = left[ok], part[ok]
            if not len(left):
                break
        out.append(left)
    return out


def search(df: DataFrame, is_query: Column, k: int = 5, lists: int | None = None, probes: int | None = None, block: int = 4096, step: int = 16, e: float = 2.1, recall: float = 0.97, bound: int = 20_000, key: str = "vec_id", vector: str = "embedding") -> DataFrame:
    """``(query_id, rank, vec_id, score)``: the ``k`` nearest by cosine of every row where ``is_query`` holds, among all other rows."""
    v = F.col(vector).cast("array<double>")
    rows = df.select(F.col(key).cast("long").alias("id"), v.alias("v"), is_query.alias("q")).where(F.col("id").isNotNull() & usable(F.col("v")))
    # Equal vectors stand together; the least k + 1 ids suffice, since one may be the query's own.
    copies = rows.groupBy("v", "id").agg(F.first("q").alias("q"), F.count("*").alias("times"))
    known = save(copies, "vectors")
    least = save(_least(known, k + 1), "distinct-vectors")
    # Copies of one vector would crowd the sample and pass for each other's neighbours.
    fitted = fit(least, lists or _lists(known.count()), k, recall, bound)
    empty = "query_id long, rank int, vec_id long, score double"
    if fitted is None:
        return df.sparkSession.createDataFrame([], empty)
    index, enough = fitted
    probes = probes or enough
    sent = df.sparkSession.sparkContext.broadcast(index)

    def assign(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for pdf in batches:
            if len(pdf):
                x = sent.value.turned(np.stack(pdf.v.to_numpy()))
                yield pdf.assign(list=sent.value.nearest(x, 1)[:, 0])

    def probe(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for pdf in batches:
            if len(pdf):
                near = sent.value.nearest(sent.value.turned(np.stack(pdf.v.to_numpy())), probes)
                for a in range(0, len(pdf), 256):
                    part = pdf.iloc[a : a + 256]
                    yield part.loc[part.index.repeat(near.shape[1])].assign(list=near[a : a + 256].ravel())

    placed = save(least.mapInPandas(assign, "v array<double>, ids array<long>, list int"), "lists")
    sizes = placed.groupBy("list").agg(F.count("*").alias("n")).select("list", F.ceil(F.col("n") / F.lit(block)).cast("int").alias("parts"))
    small = F.broadcast(sizes)  # a row for each list, and lists are bounded by the sample
    cut = placed.join(small, "list").select("list", F.pmod(F.xxhash64("v"), "parts").cast("int").alias("part"), F.lit(0).alias("kind"), F.lit(None).cast("long").alias("query"), "v", "ids")
    asked = known.where("q").select("id", "v").mapInPandas(probe, "id long, v array<double>, list int")
    asked = asked.join(small, "list").select("list", F.explode(F.sequence(F.lit(0), F.col("parts") - 1)).alias("part"), F.lit(1).alias("kind"), F.col("id").alias("query"), "v", F.lit(None).cast("array<long>").alias("ids"))
    dealt = cut.unionByName(asked).repartition("list", "part").sortWithinPartitions("list", "part", "kind")

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        own, base, turned, columns, ids = None, [], None, [], []
        for pdf in batches:
            key_ = pdf[["list", "part", "kind"]].to_numpy()
            cuts = [0, *(np.flatnonzero((key_[1:] != key_[:-1]).any(1)) + 1), len(pdf)]
            for a, z in zip(cuts, cuts[1:], strict=False):
                if a == z:
                    continue
                here, kind = (key_[a, 0], key_[a, 1]), key_[a, 2]
                x = np.stack(pdf.v.iloc[a:z].to_numpy())
                if kind == 0:
                    if here != own:
                        own, base, ids = here, [], []
                    base.append(x)
                    ids += list(pdf.ids.iloc[a:z])
                    columns = []
                elif here == own:
                    if not columns:
                        exact = _units(np.concatenate(base))
                        turned = sent.value.turned(exact)
                        columns = [np.ascontiguousarray(turned[:, c : c + step]) for c in range(0, turned.shape[1], step)]
                    yield nearest(x, pdf["query"].iloc[a:z].to_numpy(), exact, turned, columns, ids)

    def nearest(x: np.ndarray, names: np.ndarray, exact: np.ndarray, turned: np.ndarray, columns: list, ids: list) -> pd.DataFrame:
        # A first limit from a few candidates: the k-th of them bounds the k-th of all.
        unit = _units(x)
        q = sent.value.turned(x)
        probe_ = np.linspace(0, len(turned) - 1, min(len(turned), 64)).astype(int)
        d = np.maximum(2 - 2 * q @ turned[probe_].T, 0)
        worst = np.partition(d, k, axis=1)[:, k] if d.shape[1] > k + 1 else np.full(len(q), 8.0)
        out = []
        for i, left in enumerate(scan(q, columns, worst, k + 1, step, e)):
            if len(left):
                score = exact[left] @ unit[i]
                order = np.argsort(-score, kind="stable")
                if len(order) > k:  # the ends of ties stay: ids decide later
                    order = order[score[order] >= score[order[k]] - 1e-12]
                for j in order:
                    out += [(names[i], int(c), float(score[j])) for c in ids[left[j]] if c != names[i]]
        return pd.DataFrame(out, columns=["query_id", "vec_id", "score"]).astype({"query_id": "int64", "vec_id": "int64", "score": "float64"})

    found = dealt.select("list", "part", "kind", "query", "v", "ids").mapInPandas(run, "query_id long, vec_id long, score double")
    best = found.withColumn("rank", F.row_number().over(W.partitionBy("query_id").orderBy(F.col("score").desc(), "vec_id"))).where(F.col("rank") <= k)
    return best.select("query_id", F.col("rank").cast("int"), "vec_id", "score")


def _lists(n: int) -> int:
    """Number of lists: about the square root of the rows, at most 4,096."""
    return int(min(4096, max(1, n**0.5 / 4)))


def _least(known: DataFrame, k: int) -> DataFrame:
    """``(v, ids)``: each distinct vector with its least ``k`` ids, counted by parts so that no vector is one task."""
    salted = known.withColumn("s", F.pmod(F.xxhash64("id"), F.lit(64)))
    by = lambda *c: W.partitionBy(*c).orderBy("id")
    some = salted.withColumn("r", F.row_number().over(by("v", "s"))).where(F.col("r") <= k)
    few = some.withColumn("r", F.row_number().over(by("v"))).where(F.col("r") <= k)
    return few.groupBy("v").agg(F.sort_array(F.collect_list("id")).alias("ids"))
