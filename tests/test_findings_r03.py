import numpy as np
import pytest

from edgestream import queries
from edgestream.capture import windowtree
from edgestream.engine import Window
from edgestream.mine import deep
from edgestream.mine.counting import Counter, TooMany
from edgestream.session import save


def _lists(tree):
    return {tuple(r.prefix): list(zip(r.batches, r.counts)) for r in tree.collect()}


def test_window_trees_keep_a_count_for_each_batch(spark):
    """as the form with every count, zeros left out, and after a slide."""
    rows = [(b, 10 * b + t, a, z) for b in range(5) for t in range(3) for a, z in (("a", "b"), ("b", f"c{t * b % 4}"))]
    win = Window.capture(spark.createDataFrame(rows, "batch_id long, tx_id long, src string, dst string"))
    tx = save(windowtree.transactions(win.cleaned, win.vocabulary), "tx")
    dense = {tuple(r.prefix): [(b, n) for b, n in enumerate(r.counts) if n] for r in windowtree.build(tx, list(range(5))).collect()}
    assert _lists(windowtree.listed(tx)) == dense and any(1 < len(x) < 5 for x in dense.values())
    slid = windowtree.slide_listed(windowtree.listed(tx.where("batch_id < 4")), tx, 0, 4)
    assert _lists(slid) == _lists(windowtree.listed(tx.where("batch_id > 0")))


def test_queries_sum_the_counts_of_batches(spark, sf, monkeypatch):
    """wtree_order_supply and base_window_tree add up each node's counts, which had been one before."""
    seen, total = [], windowtree.total
    win = queries.captured(spark, sf, "order_supply")
    n = win.sizes.select("batch_id").distinct().count()

    def kept(df, name):
        out = save(df, name)
        if name == "tree":
            seen.append(out)
        return out

    def spelled(win, rows, c):
        seen.append(save(rows, "tree"))
        return before(win, rows, c)

    before = queries.spelled
    monkeypatch.setattr(queries, "save", kept)
    monkeypatch.setattr(queries, "spelled", spelled)
    assert n > 1
    for name in ("base_window_tree", "wtree_order_supply"):
        out = queries.queries()[name](spark, sf)
        assert max(len(r.counts) for r in seen[-1].collect()) == n, name
    assert len(seen) == 2 and out.agg({"n": "sum"}).head()[0] == sum(r.n for r in seen[1].select(total().alias("n")).collect())


def _rows(df):
    return sorted(map(tuple, df.collect()))


@pytest.mark.parametrize("way", ["vec", "words"])
@pytest.mark.parametrize("top", [None, 3])
def test_sets_grown_class_by_class_are_those_of_m5(spark, way, top):
    """random graphs, sets of every size and up to three edges."""
    rng = np.random.default_rng(11)
    rows = {(t // 50, t, f"v{a}", f"v{b}") for t in range(150) for a, b in rng.integers(0, 9, (9, 2)).tolist()}
    win = Window.capture(spark.createDataFrame(sorted(rows), "batch_id long, tx_id long, src string, dst string"))
    want = _rows(win.named(win.mine("m5", 4, top)))
    assert _rows(deep.mine(win, Counter(win.bits, 4, way), top, "grown")) == want and {r[1] for r in want} >= {1, 2, 3}
    with pytest.raises(TooMany):
        win.mine("m5", 4, many=10)


@pytest.mark.parametrize("method", ["m4", "m5"])
def test_full_queries_go_on_beyond_the_limit_of_candidates(spark, tmp_path, monkeypatch, method):
    """twelve edges in each of 40 hours, with a limit of few candidates, where both ended with an error."""
    import datetime

    rows = [(datetime.datetime(2024, 1, 1, h % 24, 5) + datetime.timedelta(days=h // 24), t, f'{{"k": {k}}}') for h in range(40) for t in ("a", "b", "c") for k in range(4) if (h + k) % 9]
    spark.createDataFrame(rows, "ts timestamp, event_type string, props string").write.parquet(str(tmp_path / "events.parquet"))
    monkeypatch.setattr(queries, "_captured", {})
    run = queries.queries()[f"{method}_full_event_hour"]
    whole = _rows(run(spark, str(tmp_path)))
    assert max(r[1] for r in whole) == 12 and len(whole) > 2000
    mine = Window.mine
    monkeypatch.setattr(queries, "MANY", 50)
    # The limit of a level is that of the miners, lowered.
    monkeypatch.setattr(Window, "mine", lambda *a, **b: mine(*a, **b, most=100))
    assert _rows(run(spark, str(tmp_path))) == whole
