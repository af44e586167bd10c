"""M4 class by class (F23, F24): the whole result where a level has more candidates than are counted."""

from dataclasses import replace

import numpy as np
import pytest

from edgestream import connect, queries, workloads
from edgestream.engine import Window
from edgestream.mine import deep, vertical
from edgestream.mine.counting import Counter, TooMany

KEEP = {"all": lambda f, e: f, "whole": connect.filter_connected, "apart": lambda f, e: connect.filter_connected(f, e, keep=False), "ruled": connect.filter_isolated, "gap": connect.gap}


@pytest.fixture(scope="module")
def win(spark):
    rng = np.random.default_rng(7)
    rows = {(t // 50, t, f"v{a}", f"v{b}") for t in range(150) for a, b in rng.integers(0, 9, (7, 2)).tolist()}
    return Window.capture(spark.createDataFrame(sorted(rows), "batch_id long, tx_id long, src string, dst string"))


def _rows(df):
    return sorted(map(tuple, df.collect()))


@pytest.mark.parametrize("way,kinds", [("vec", tuple(KEEP)), ("words", ("apart",))])
def test_kinds_equal_those_of_whole_levels(spark, win, way, kinds):
    """From dense rows and from words, in several ranges."""
    found = vertical.mine(win.bits, 4, 5)[0].cache()
    counter = Counter(win.bits, 4, way)
    assert {r.size for r in found.select("size").distinct().collect()} >= {1, 2, 3}
    for kind in kinds:
        assert _rows(deep.mine(win, counter, 5, kind)) == _rows(win.named(KEEP[kind](found, win.vocabulary))), kind


@pytest.mark.parametrize("wide", [0, 2048])
def test_lists_and_blocks_agree(monkeypatch, wide):
    """Sets of four of 12 edges in 40 graphs, against all subsets."""
    from itertools import combinations

    import pyarrow as pa

    monkeypatch.setattr(deep, "WIDE", wide)
    monkeypatch.setattr(deep, "ROWS", 20)
    ones = np.random.default_rng(3).random((40, 12)) < 0.6
    tx, ids = ones.nonzero()
    names = [f"{i:02d}" for i in range(12)]
    out = deep._Rows(pa.array(names), np.zeros((2, 12), int), "all")
    got = [b for a in range(0, 12, 5) for b in deep._Class(6, 4, out).lists((), np.arange(12), tx, ids, (a, min(a + 5, 12)))] + list(out.rest())
    got = sorted((r["pattern"], r["size"], r["support"]) for b in got for r in b.to_pylist())
    want = [(" + ".join(names[i] for i in s), k, int(ones[:, s].all(1).sum())) for k in (2, 3, 4) for s in combinations(range(12), k)]
    assert got == sorted(w for w in want if w[2] >= 6) and len({k for _, k, _ in got}) == 3


def test_queries_give_the_whole_result_beyond_the_limit(spark, sf, monkeypatch):
    """Each form of the query at a limit of few candidates, where it ended with an error or counted every chunk."""
    forms = ("all", "disjoint")
    monkeypatch.setitem(workloads.VIEWS, "event_hour", replace(workloads.VIEWS["event_hour"], minsup=2))
    monkeypatch.setattr(queries, "_captured", {})
    whole = {f: _rows(queries.queries()[f"{f}_event_hour"](spark, sf)) for f in forms}
    monkeypatch.setattr(queries, "_captured", {})
    monkeypatch.setattr(queries, "MANY", 100)
    with pytest.raises(TooMany):
        queries._found(spark, sf, "event_hour", 100)
    assert {f: _rows(queries.queries()[f"{f}_event_hour"](spark, sf)) for f in forms} == whole
    assert whole["all"] and whole["disjoint"]
