import random

import numpy as np

from edgestream.engine import Window
from edgestream.mine import counting


def windows(spark, seed=3):
    rng = random.Random(seed)
    rows = [(t // 90, t, *rng.sample("abcdef", 2)) for t in range(180) for _ in range(rng.randint(1, 6))]
    return Window.capture(spark.createDataFrame(rows, "batch_id long, tx_id long, src string, dst string"))


def found(win, method):
    rows = win.named(win.mine_all(method, 3, 3)[0]).collect()
    assert len({r.pattern for r in rows}) == len(rows)
    return {tuple(r) for r in rows}


def test_subsets_of_short_graphs_count_alike(spark, monkeypatch):
    """A level with more candidates than its graphs hold subsets is counted by those."""
    win = windows(spark)
    want = found(win, "m4")
    assert max(n for _, n, _ in want) == 3
    counter = counting.Counter(win.bits, 3)
    assert counter._short(10**9, 2) and not counter._short(10, 2)
    assert sum(counter.lengths.values()) >= win.n_tx and sum(k * c for k, c in counter.lengths.items()) == counter.singles.groupBy().sum("support").head()[0]
    monkeypatch.setattr(counting.Counter, "_short", lambda self, n, size: True)
    monkeypatch.setattr(counting.Counter, "_vec", None)  # rows times candidates aren't needed
    assert found(win, "m4") == want


def test_chunks_are_counted_one_after_another(spark, monkeypatch):
    """no job holds the broadcasts of several chunks."""
    win = windows(spark)
    want = found(win, "m4")
    parts, real = [], counting.save
    monkeypatch.setattr(counting, "CHUNK", 40)
    monkeypatch.setattr(counting, "save", lambda df, name: (parts.append(name), real(df, name))[1])
    assert found(win, "m4") == want and parts.count("supports") > 2


def test_lists_of_ids_stay_in_their_part(spark):
    """no list of transaction ids is moved with a candidate; counts are those of dense rows."""
    win = windows(spark)
    want = found(win, "m4")
    counter = counting.Counter(win.bits, 3, "tids")
    pairs = counter.singles.selectExpr("id AS a").join(counter.singles.selectExpr("id AS b")).where("a < b").selectExpr("array(a, b) AS ids", "monotonically_increasing_id() AS cid")
    assert "Join" not in counter._tids(pairs, 2)._jdf.queryExecution().optimizedPlan().toString()
    assert {tuple(r) for r in win.named(win.mine_all("m4", 3, 3, way="tids")[0]).collect()} == want


def test_words_stay_in_their_rows(spark, monkeypatch):
    """no word is moved with a candidate; counts are those of dense rows, however the words are cut."""
    win = windows(spark)
    want = found(win, "m4")
    counter = counting.Counter(win.bits, 3, "words")
    pairs = counter.singles.selectExpr("id AS a").join(counter.singles.selectExpr("id AS b")).where("a < b").selectExpr("array(a, b) AS ids", "monotonically_increasing_id() AS cid")
    assert "Join" not in counter._words(pairs, 2)._jdf.queryExecution().optimizedPlan().toString()
    assert {tuple(r) for r in win.named(win.mine_all("m4", 3, 3, way="words")[0]).collect()} == want
    assert {tuple(r) for r in win.named(win.mine("m5", 3, 4, way="words")).collect()} == {tuple(r) for r in win.named(win.mine("m5", 3, 4)).collect()}


def test_sparse_words_count_as_graphs_do():
    """words of few ids at each place and of many, against the graphs themselves."""
    rng = random.Random(5)
    for ids, share in ((6, 0.9), (60, 0.05)):
        graphs = [{i for i in range(ids) if rng.random() < share} for _ in range(300)]
        rows = {}
        for t, graph in enumerate(graphs):
            for i in graph:
                rows[t // 64, i] = rows.get((t // 64, i), 0) | 1 << t % 64
        place, held, bits = (np.array(x, kind) for x, kind in zip(zip(*((p, i, w) for (p, i), w in rows.items())), (np.int64, np.int64, np.uint64)))
        for size in (2, 3, 4):
            cands = sorted({tuple(sorted(rng.sample(range(ids), size))) for _ in range(400)})
            got = counting._ones(place, held, bits, np.array(cands))
            assert got.tolist() == [sum(set(c) <= g for g in graphs) for c in cands]
