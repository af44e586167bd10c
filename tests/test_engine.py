"""Cleaning, windows, counter-examples and random graphs against brute force."""

import random

import pytest

from edgestream import connect, generator, vocab
from edgestream.capture.bitmatrix import Store
from edgestream.engine import Window
from edgestream.mine import brute
from edgestream.session import save, scratch

SCHEMA = "batch_id long, tx_id long, src string, dst string"


def stream(spark, graphs, per=2):
    return spark.createDataFrame([(i // per, i, *e) for i, g in enumerate(graphs) for e in g], SCHEMA)


def sets(win, found):
    return {r.pattern: r.support for r in win.named(found).collect()}


def test_rule_lets_two_paths_through(spark):
    win = Window.capture(stream(spark, [[("1", "2"), ("2", "3"), ("4", "5"), ("5", "6")]] * 3))
    found = save(win.mine_all("m4", 3)[0], "found")
    assert connect.filter_isolated(found, win.vocabulary).where("size = 4").count() == 1
    assert connect.filter_connected(found, win.vocabulary).where("size = 4").count() == 0
    assert connect.gap(found, win.vocabulary).count() == 1
    assert win.mine("m5", 3).where("size = 4").count() == 0


def test_backward_step(spark):
    win = Window.capture(stream(spark, [[("1", "4"), ("2", "3"), ("3", "4")]] * 3))
    assert win.mine("m5", 3).where("size = 3").count() == 1


def test_cleaning(spark):
    rows = stream(spark, [[("a", "a"), ("a", "b"), ("b", "a"), ("a", "b"), ("a", None)]])
    assert [r.edge for r in vocab.clean(rows).collect()] == ["a - b"]
    assert vocab.clean(rows, directed=True).count() == 2
    assert vocab.clean(rows, keep_loops=True).count() == 2
    q = vocab.quality(rows).head()
    assert (q.n_rows, q.n_null, q.n_loops, q.n_distinct) == (5, 1, 1, 1)


def test_vocabulary_grows(spark):
    a = vocab.clean(stream(spark, [[("m", "n"), ("x", "y")]]))
    v = save(vocab.build(a), "v")
    w = {r.edge: r.edge_id for r in vocab.extend(v, vocab.clean(stream(spark, [[("a", "b"), ("m", "n")]]))).collect()}
    assert w == {"m - n": 0, "x - y": 1, "a - b": 2}
    assert [r.edge for r in vocab.build(a, order=["x - y"]).orderBy("edge_id").collect()] == ["x - y", "m - n"]


def test_store_slides(spark):
    rows = stream(spark, [[("a", "b")], [("a", "b"), ("b", "c")], [("b", "c")], [("a", "c")], [("a", "b")], [("b", "c")]])
    cleaned = save(vocab.clean(rows), "rows")
    v = save(vocab.build(cleaned), "v")
    store = Store(spark, scratch(spark, "store"), 2)
    for b in (0, 1, 2, 2):
        store.append(cleaned.where(f"batch_id = {b}"), v)
        store.expire()
    assert store.batches() == [1, 2] and store.n_tx() == 4
    win = Window.capture(rows, 2, 2)
    assert store.read().count() == win.bits.count()


@pytest.mark.parametrize("empty", [True, False])
def test_empty_and_short(spark, empty):
    rows = stream(spark, [[("a", "b")]] * (0 if empty else 2))
    win = Window.capture(rows)
    for m in ("m1", "m2", "m3", "m4", "m5"):
        assert win.mine(m, 2).count() == (0 if empty else 1), m


@pytest.mark.parametrize("seed", [1, 2])
def test_random_graphs(spark, seed):
    rng = random.Random(seed)
    names = "abcdefg"
    graphs = [[tuple(rng.sample(names, 2)) for _ in range(rng.randint(1, 7))] for _ in range(40)]
    win = Window.capture(stream(spark, graphs, 10), lanes=3)
    every = sets(win, brute.all_sets(win.cleaned, win.vocabulary, 3, 4))
    direct = sets(win, brute.connected_sets(win.cleaned, win.vocabulary, 3, 4))
    for m in ("m1", "m2", "m3", "m4"):
        found = save(win.mine_all(m, 3, 4)[0], "found")
        assert sets(win, found) == every, m
    assert sets(win, connect.filter_connected(found, win.vocabulary)) == direct
    for enum in ("exclusive", "dedup"):
        for prune in (True, False):
            assert sets(win, win.mine_all("m5", 3, 4, enum=enum, prune=prune)[0]) == direct


def test_generator(spark):
    for kind in ("ring", "star", "random", "scale_free"):
        a = generator.stream(spark, 50, topology=kind)
        assert a.count() == 150 and a.exceptAll(generator.stream(spark, 50, topology=kind)).count() == 0
