"""Choice of miner and way to count from a window's profile."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import functions as F

from edgestream.capture import bitmatrix
from edgestream.mine.counting import WIDEST
from edgestream.vocab import degrees


@dataclass
class Profile:
    n_tx: int
    frequent: int
    mean_neighbours: float
    words: int
    ones: int


def profile(window, minsup: int) -> Profile:
    """A few sums over the window: frequent edges, their mean number of frequent neighbours, non-zero words."""
    sums = bitmatrix.row_sums(window.bits).where(F.col("support") >= minsup)
    own = window.vocabulary.join(sums.select("edge_id"), "edge_id", "left_semi")
    n = degrees(own).agg(F.count("*"), F.avg("n_neighbors")).head()
    size = window.bits.agg(F.count("*"), F.sum(F.bit_count("bits"))).head()
    return Profile(window.n_tx, n[0], float(n[1] or 0), size[0], int(size[1] or 0))


def choose(p: Profile) -> tuple[str, str]:
    """``(method, way)``: direct growth unless nearly every pair of frequent edges touches; dense rows while the vocabulary is narrow."""
    method = "m4" if p.frequent > 1 and p.mean_neighbours > 0.9 * (p.frequent - 1) else "m5"
    if p.frequent <= WIDEST:
        return method, "vec"
    # Wide and sparse: rows with few ones to a word are lists of ids in all but name.
    return method, "tids" if p.ones < 2 * p.words else "words"
