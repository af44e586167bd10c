"""Toxicity: a linear classifier over character n-grams scaled by naive Bayes log-count ratios.

A feature is the presence of a hashed n-gram (4 to 7 characters of the lower-cased
text, white space as one blank). For every feature, the ratio of its smoothed shares
in toxic and in clean documents is taken; its logarithm scales the feature. A logistic
regression with L2 penalty is fitted over the scaled features, so that features that
say little stay near zero however long a text is. Scoring adds a text's weights in one
pass of array operations.

The fit uses at most ``bound`` labelled rows. Executors count the n-grams and return
only sums and the selected features, so no text reaches the driver.

Defined cases: null and empty texts have no feature and get the model's prior;
repeated rows get equal scores; without labelled rows of both classes ``fit`` raises
ValueError.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from edgestream.llm import labelled
from edgestream.session import save

BITS, SIZES = 20, (4, 5, 6, 7)


def ngrams(text: str | None) -> np.ndarray:
    """Hashed n-grams of a whole text, in order of length and place."""
    flat = " ".join((text or "").lower().split())
    chars = np.frombuffer(f" {flat} ".encode("utf-32-le", "replace"), "<u4").astype(np.uint64)
    found = []
    for n in SIZES:
        if len(chars) < n:
            continue
        h = np.full(len(chars) - n + 1, n, np.uint64)
        for k in range(n):
            h = (h ^ chars[k : len(chars) - n + 1 + k]) * np.uint64(0x9E3779B97F4A7C15)
            h ^= h >> np.uint64(29)
        found.append((h >> np.uint64(64 - BITS)).astype(np.int32))
    return np.concatenate(found) if found and flat else np.empty(0, np.int32)


class Once:
    """Keeps the first of equal codes, without sorting."""

    def __init__(self) -> None:
        self.at = np.zeros(1 << BITS, np.int32)

    def __call__(self, codes: np.ndarray) -> np.ndarray:
        place = np.arange(len(codes), dtype=np.int32)
        self.at[codes] = place
        return codes[self.at[codes] == place]


@dataclass
class Model:
    weights: np.ndarray  # by n-gram; 0 for those not selected
    bias: float

    def score(self, df: DataFrame, text: str = "text", out: str = "score") -> DataFrame:
        """``df`` with the probability of label 1."""
        own = df.sparkSession.sparkContext.broadcast((self.weights, self.bias))

        def run(batches: Iterator[pd.Series]) -> Iterator[pd.Series]:
            weights, bias = own.value
            once = Once()
            for texts in batches:
                z = np.array([bias + float(weights[once(ngrams(t))].sum()) for t in texts])
                yield pd.Series(1 / (1 + np.exp(-np.clip(z, -40, 40))), index=texts.index)

        return df.withColumn(out, F.pandas_udf(run, "double")(F.col(text)))


def fit(docs: DataFrame, labels: DataFrame, label: str, eligible: Column, bound: int = 12_000, features: int = 3_072, smooth: float = 1.0, penalty: float = 1e-3, steps: int = 200) -> Model:
    """Fit on at most ``bound`` labelled rows, with the ``features`` n-grams of the strongest ratios."""
    # Few rows by now: they're written once, and in few parts, so that partial counts stay few.
    rows = save(labelled.sample(docs, labels, label, eligible, bound).repartition(8), "toxicity-sample").coalesce(8)

    def tally(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        counts, once = np.zeros((2, 1 << BITS), np.int64), Once()
        n = [0, 0]
        for pdf in batches:
            for t, y in zip(pdf.text, pdf.label, strict=True):
                counts[int(y > 0), once(ngrams(t))] += 1
                n[int(y > 0)] += 1
        used = np.flatnonzero(counts.any(0))
        yield pd.DataFrame({"code": np.append(used, -1), "c0": np.append(counts[0, used], n[0]), "c1": np.append(counts[1, used], n[1])})

    sums = rows.mapInPandas(tally, "code long, c0 long, c1 long").groupBy("code").agg(F.sum("c0").alias("c0"), F.sum("c1").alias("c1"))
    sums = save(sums.where("code < 0 OR c0 + c1 >= 4"), "toxicity-counts")
    both = sums.where("code < 0").agg(F.sum("c0"), F.sum("c1")).head()
    n0, n1 = int(both[0] or 0), int(both[1] or 0)
    if not n0 or not n1:
        raise ValueError(f"labelled rows of both classes are needed; there are {n0} and {n1}")
    share = lambda c, n: (F.col(c) + smooth) / (n + 2 * smooth)
    ratio = F.log(share("c1", n1) / share("c0", n0))
    # A ratio counts for as much as it stands above the noise of its counts.
    strength = F.abs(F.col("ratio")) / F.sqrt(1 / (F.col("c1") + smooth) + 1 / (F.col("c0") + smooth))
    best = sums.where("code >= 0").withColumn("ratio", ratio).orderBy(strength.desc(), "code").limit(features).select("code", "ratio").toPandas().sort_values("code")
    codes, ratio = best.code.to_numpy(), best.ratio.to_numpy()
    place = np.full(1 << BITS, -1, np.int32)
    place[codes] = np.arange(len(codes))
    sent = docs.sparkSession.sparkContext.broadcast(place)

    def select(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        once = Once()
        for pdf in batches:
            own = [sent.value[once(ngrams(t))] for t in pdf.text]
            yield pd.DataFrame({"label": pdf.label, "own": [x[x >= 0].astype("<u2").tobytes() for x in own]})

    got = rows.mapInPandas(select, "label int, own binary").toPandas()
    y = (got.label.to_numpy() > 0).astype(np.float64)
    lists = [np.frombuffer(x, "<u2") for x in got.own]
    order = sorted(range(len(lists)), key=lambda i: (len(lists[i]), got.own[i], y[i]))  # the same fit whatever the order of rows
    y, lists = y[order], [lists[i] for i in order]
    del got
    doc = np.repeat(np.arange(len(lists), dtype=np.int32), [len(x) for x in lists])
    col = np.concatenate(lists).astype(np.int32) if doc.size else np.empty(0, np.int32)
    x = ratio[col].astype(np.float32)
    w, b = np.zeros(len(codes)), float(np.log(n1 / n0))
    m, v, mb, vb = np.zeros_like(w), np.zeros_like(w), 0.0, 0.0
    for t in range(1, steps + 1):
        z = np.bincount(doc, x * w[col], len(y)) + b
        g = (1 / (1 + np.exp(-np.clip(z, -40, 40))) - y) / len(y)
        gw, gb = np.bincount(col, x * g[doc], len(w)) + penalty * w, g.sum()
        m, v, mb, vb = 0.9 * m + 0.1 * gw, 0.99 * v + 0.01 * gw**2, 0.9 * mb + 0.1 * gb, 0.99 * vb + 0.01 * gb**2
        rate = 0.05 * (1 - t / (steps + 1))
        w -= rate * (m / (1 - 0.9**t)) / (np.sqrt(v / (1 - 0.99**t)) + 1e-9)
        b -= rate * (mb / (1 - 0.9**t)) / (np.sqrt(vb / (1 - 0.99**t)) + 1e-9)
    weights = np.zeros(1 << BITS, np.float32)
    weights[codes] = ratio * w
    return Model(weights, float(b))
