"""Quality: attention-based multiple-instance learning over the passages of a document.

A document is a bag of passages of ``WIDTH`` characters. A passage is encoded from all
its characters: shares of character kinds, of hashed character trigrams, and of words
that came before in the passage. A shared layer maps passages to hidden vectors, a gated attention (tanh times
sigmoid) weighs them, and the weighted mean gives the document's score. Only document
labels are used to learn all parts together.

The fit uses at most ``bound`` labelled rows, and all passages of each; executors encode them
and the driver gets the passages in half precision.

Defined cases: null and empty texts are one passage without characters; repeated rows
get equal scores; without labelled rows of both classes ``fit`` raises ValueError.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from edgestream.llm import labelled

WIDTH, TRIGRAMS = 400, 96
#: Character kinds: fixed values. Blank, new line, lower case, upper case, digit, sentence marks, other marks, beyond ASCII.
_KINDS = 8
_KIND = np.full(128, 6, np.int64)
_KIND[[9, 11, 12, 13, 32]] = 0
_KIND[10] = 1
_KIND[97:123] = 2
_KIND[65:91] = 3
_KIND[48:58] = 4
_KIND[[33, 34, 39, 44, 45, 46, 58, 59, 63]] = 5
_MIX = np.array([0x9E3779B1, 0x85EBCA77, 0xC2B2AE3D], np.uint32)
FEATURES = _KINDS + 2 + TRIGRAMS


def passages(text: str | None) -> np.ndarray:
    """One row of features for every passage of the whole text."""
    chars = np.frombuffer((text or "").encode("utf-32-le", "replace"), "<u4")
    n = max(1, -(-len(chars) // WIDTH))
    out = np.zeros((n, FEATURES), np.float32)
    if not len(chars):
        return out
    at = np.arange(len(chars)) // WIDTH
    size = np.bincount(at, minlength=n).astype(np.float32)
    kind = np.where(chars < 128, _KIND[np.minimum(chars, 127)], 7)
    out[:, :_KINDS] = np.bincount(at * _KINDS + kind, minlength=n * _KINDS).reshape(n, _KINDS) / size[:, None]
    blank = kind <= 1
    starts = np.flatnonzero(~blank & np.append(True, blank[:-1]))
    if len(starts):
        # A word's hash: the sum of its mixed characters by place; repeats within a passage are counted by sorting.
        mixed = chars.astype(np.uint32) * _MIX[0] * _offsets(len(chars), starts)
        mixed ^= mixed >> np.uint32(15)
        word = np.add.reduceat(np.where(blank, 0, mixed).astype(np.uint64), starts)
        of = at[starts]
        key = np.sort(of.astype(np.uint64) << np.uint64(44) | word & np.uint64((1 << 44) - 1))
        again = np.bincount((key[1:][key[1:] == key[:-1]] >> np.uint64(44)).astype(np.int64), minlength=n)
        words = np.bincount(of, minlength=n)
        out[:, _KINDS] = again / np.maximum(words, 1)
        out[:, _KINDS + 1] = np.minimum(size / np.maximum(words, 1) / 20, 2)
    if len(chars) > 2:
        c = chars.astype(np.uint32)
        h = (c[:-2] * _MIX[0]) ^ (c[1:-1] * _MIX[1]) ^ (c[2:] * _MIX[2])
        h = (h ^ (h >> np.uint32(15))) * _MIX[1] >> np.uint32(16)
        grams = np.bincount(at[:-2] * TRIGRAMS + (h % TRIGRAMS).astype(np.int64), minlength=n * TRIGRAMS)
        out[:, _KINDS + 2 :] = np.sqrt(grams.reshape(n, TRIGRAMS) / size[:, None])
    return out


def _offsets(n: int, starts: np.ndarray) -> np.ndarray:
    """Places counted from the last start, from 1."""
    base = np.zeros(n, np.int64)
    base[starts] = np.diff(np.append(0, starts))
    return (np.arange(n) - np.cumsum(base) + 1).astype(np.uint32)


def _sigmoid(x: np.ndarray) -> np.ndarray:
    return 1 / (1 + np.exp(-np.clip(x, -40, 40)))


@dataclass
class Model:
    """Parameters: centre and scale of features, hidden layer, both gates, attention, output."""

    p: dict[str, np.ndarray]

    def forward(self, x: np.ndarray, starts: np.ndarray) -> tuple:
        """Passages of several documents in a row, and where each document starts."""
        p = self.p
        x = (x - p["mean"]) / p["std"]
        h = np.tanh(x @ p["W"] + p["wb"])
        t, s = np.tanh(h @ p["V"]), _sigmoid(h @ p["U"])
        e = (t * s) @ p["a"]
        sizes = np.diff(np.append(starts, len(x)))
        e = np.exp(e - np.repeat(np.maximum.reduceat(e, starts), sizes))
        a = e / np.repeat(np.add.reduceat(e, starts), sizes)
        z = np.add.reduceat(h * a[:, None], starts)
        return x, h, t, s, a, sizes, z, z @ p["c"] + p["cb"]

    def score(self, df: DataFrame, text: str = "text", out: str = "score") -> DataFrame:
        """``df`` with the probability of label 1."""
        own = df.sparkSession.sparkContext.broadcast(self.p)

        def run(batches: Iterator[pd.Series]) -> Iterator[pd.Series]:
            model = Model(own.value)
            for texts in batches:
                scores, bags, held = [], [], 0
                for k, t in enumerate(texts):
                    bags.append(passages(t))
                    held += len(bags[-1])
                    if held > 4000 or k == len(texts) - 1:
                        starts = np.cumsum([0, *[len(b) for b in bags[:-1]]])
                        scores.append(_sigmoid(model.forward(np.concatenate(bags), starts)[-1]))
                        bags, held = [], 0
                yield pd.Series(np.concatenate(scores) if scores else [], index=texts.index, dtype="float64")

        return df.withColumn(out, F.pandas_udf(run, "double")(F.col(text)))


def learn(x: np.ndarray, starts: np.ndarray, y: np.ndarray, hidden: int = 24, gate: int = 12, epochs: int = 25, batch: int = 400, seed: int = 7) -> Model:
    """Fit all parts by Adam on the mean log loss of the documents."""
    rng = np.random.default_rng(seed)
    p = {
        "mean": x.mean(0), "std": x.std(0) + 1e-3,
        "W": rng.normal(0, x.shape[1] ** -0.5, (x.shape[1], hidden)), "wb": np.zeros(hidden),
        "V": rng.normal(0, hidden**-0.5, (hidden, gate)), "U": rng.normal(0, hidden**-0.5, (hidden, gate)),
        "a": rng.normal(0, gate**-0.5, gate), "c": rng.normal(0, hidden**-0.5, hidden), "cb": np.zeros(1),
    }
    model, sizes = Model(p), np.diff(np.append(starts, len(x)))
    first, second, step = {k: 0.0 for k in p}, {k: 0.0 for k in p}, 0
    total = epochs * -(-len(y) // batch)
    for _ in range(epochs):
        order = rng.permutation(len(y))
        for b in range(0, len(y), batch):
            own = order[b : b + batch]
            rows = np.concatenate([np.arange(starts[i], starts[i] + sizes[i]) for i in own])
            begin = np.cumsum(np.append(0, sizes[own][:-1]))
            xs, h, t, s, a, n, z, logit = model.forward(x[rows], begin)
            d = (_sigmoid(logit) - y[own]) / len(own)
            dz = np.repeat(d[:, None] * p["c"], n, axis=0)
            da = (dz * h).sum(1)
            de = a * (da - np.repeat(np.add.reduceat(a * da, begin), n))
            dt, ds = de[:, None] * p["a"] * s * (1 - t**2), de[:, None] * p["a"] * t * s * (1 - s)
            dh = (dz * a[:, None] + dt @ p["V"].T + ds @ p["U"].T) * (1 - h**2)
            grads = {"W": xs.T @ dh + 1e-4 * p["W"], "wb": dh.sum(0), "V": h.T @ dt, "U": h.T @ ds, "a": (t * s).T @ de, "c": z.T @ d + 1e-4 * p["c"], "cb": d.sum(keepdims=True)}
            step += 1
            for k, g in grads.items():
                first[k] = 0.9 * first[k] + 0.1 * g
                second[k] = 0.999 * second[k] + 0.001 * g * g
                p[k] = p[k] - 0.01 * (1 - step / (total + 1)) * (first[k] / (1 - 0.9**step)) / (np.sqrt(second[k] / (1 - 0.999**step)) + 1e-8)
    return model


def fit(docs: DataFrame, labels: DataFrame, label: str, eligible: Column, bound: int = 6_000) -> Model:
    """Fit on every passage of at most ``bound`` labelled rows."""
    rows = labelled.sample(docs, labels, label, eligible, bound)

    def encode(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for pdf in batches:
            yield pd.DataFrame({"key": pdf.key, "label": pdf.label, "x": [passages(t).astype("<f2").tobytes() for t in pdf.text]})

    keyed = rows.withColumn("key", F.col("doc_id").cast("string"))
    got = keyed.mapInPandas(encode, "key string, label int, x binary").toPandas().sort_values(["key", "x"])
    y = (got.label.to_numpy() > 0).astype(np.float64)
    if not len(y) or y.min() == y.max():
        raise ValueError("labelled rows of both classes are needed")
    lists = [np.frombuffer(b, "<f2").reshape(-1, FEATURES).astype(np.float32) for b in got.x]
    return learn(np.concatenate(lists), np.cumsum([0, *[len(b) for b in lists[:-1]]]), y)
