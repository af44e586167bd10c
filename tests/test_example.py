"""The worked example: every value that it states or implies."""

import pytest

from edgestream import connect, measure, workloads
from edgestream.capture import bitmatrix, pointertable, windowtree
from edgestream.engine import Window
from edgestream.mine import baselines, brute, connected, trees, windows
from edgestream.session import save
from edgestream.vocab import adjacency

NAME = {f"{a} - {b}": k for k, (a, b) in workloads.EXAMPLE_EDGES.items()}
ALL = dict(a=5, b=2, c=5, d=4, f=4, ac=4, ad=3, af=4, bc=2, cd=3, cf=3, df=3, acd=2, acf=3, adf=3, cdf=2, acdf=2)


@pytest.fixture(scope="module")
def win(spark):
    return Window.capture(workloads.paper_example(spark), 3, 2)


def letters(win, found):
    return {"".join(sorted(NAME[p] for p in r.pattern.split(" + "))): r.support for r in win.named(found).collect()}


def ids(win):
    return {NAME[r.edge]: r.edge_id for r in win.vocabulary.collect()}


@pytest.mark.parametrize("method", ["m1", "m2", "m3", "m4"])
def test_all_sets(win, method):
    assert letters(win, win.mine_all(method, 2)[0]) == ALL


@pytest.mark.parametrize("way", ["vec", "blocks", "words", "tids", "bitmap"])
def test_ways_to_count(win, way):
    assert letters(win, win.mine_all("m4", 2, way=way, prune=True)[0]) == ALL


def test_wide_vocabulary(win, monkeypatch):
    from edgestream.mine import counting

    monkeypatch.setattr(counting, "WIDEST", 2)  # as if the vocabulary were too wide for dense rows
    monkeypatch.setattr(counting, "CHUNK", 3)
    assert letters(win, win.mine_all("m4", 2)[0]) == ALL
    assert letters(win, win.mine_all("m5", 2)[0]) == {k: v for k, v in ALL.items() if k not in ("af", "cd")}


@pytest.mark.parametrize("enum", ["exclusive", "dedup"])
@pytest.mark.parametrize("prune", [True, False])
def test_direct(win, enum, prune):
    found, trace = win.mine_all("m5", 2, enum=enum, prune=prune)
    assert letters(win, found) == {k: v for k, v in ALL.items() if k not in ("af", "cd")}
    assert trace["levels"][0][1] == 8  # ab, ac, ad; bc, bd, bf; cf; df


def test_filters(win):
    found = save(win.mine_all("m4", 2)[0], "found")
    keep = {k: v for k, v in ALL.items() if k not in ("af", "cd")}
    assert letters(win, connect.filter_isolated(found, win.vocabulary)) == keep
    assert letters(win, connect.filter_connected(found, win.vocabulary)) == keep
    assert letters(win, win.mine_disjoint("m4", 2)) == {"af": 4, "cd": 3}
    assert connect.gap(found, win.vocabulary).count() == 0
    freq = {(r.edges[0], r.edges[1], r.vertex): r.frequency for r in connect.vertex_frequency(found.where("size = 2"), win.vocabulary).collect()}
    i = ids(win)
    assert freq[i["a"], i["c"], "1"] == 2 and freq[i["a"], i["c"], "2"] == 1 and freq[i["a"], i["f"], "3"] == 1


@pytest.mark.parametrize(
    ("last", "rows"),
    [(2, dict(a="011111", b="000001", c="101101", d="100110", e="010010", f="111110")), (3, dict(a="111110", b="001001", c="101111", d="110011", e="010000", f="110110"))],
)
def test_matrix_text(spark, last, rows):
    w = Window.capture(workloads.paper_example(spark), last, 2)
    shown = bitmatrix.show_rows(w.bits, bitmatrix.boundaries(w.cleaned)).join(w.vocabulary, "edge_id").collect()
    assert {NAME[r.edge]: r.row for r in shown} == rows
    columns = bitmatrix.show_columns(w.bits, w.vocabulary).orderBy("batch_id", "pos").collect()
    order = sorted(rows)
    assert [c.column for c in columns] == ["".join(rows[e][k] for e in order) for k in range(6)]
    assert [(r.columns, r.last_column) for r in bitmatrix.boundaries(w.cleaned).orderBy("batch_id").collect()] == [(3, 3), (3, 6)]


def test_neighbours(win):
    i = ids(win)
    back = {v: k for k, v in i.items()}
    nbrs = save(adjacency(win.vocabulary), "nbrs")
    table = {back[r.edge_id]: "".join(sorted(back[x] for x in r.nbrs)) for r in nbrs.collect()}
    assert table == dict(a="bcde", b="acdf", c="abef", d="abef", e="acdf", f="bcde")
    spark = win.vocabulary.sparkSession
    sets = spark.createDataFrame([([i[c] for c in s],) for s in ("ac", "acd", "ad", "cf")], "edges array<int>")
    got = {"".join(back[x] for x in r.edges): "".join(sorted(back[x] for x in r.neighbors)) for r in connected.neighbours_of(sets, nbrs).collect()}
    assert got == dict(ac="bdef", acd="bef", ad="bcef", cf="abde")


def test_projection_and_local_tree(win):
    i = ids(win)
    back = {v: k for k, v in i.items()}
    singles = trees.frequent_singles(win.bits, 2)
    rows = trees.project(trees.columns(win.bits, singles)).where(f"root = {i['a']}").collect()
    # e is infrequent in the window and stays out
    assert sorted(("".join(back[x] for x in r.path), r.cnt) for r in rows) == [("bc", 1), ("cdf", 1), ("cf", 2), ("df", 1)] or sorted(("".join(back[x] for x in r.path), r.cnt) for r in rows) == [("bc", 1), ("cdf", 2), ("cf", 1), ("df", 1)]
    nodes = trees.local_trees(win.bits, 2).where(f"root = {i['a']}").collect()
    got = {("".join(back[x] for x in r.ancestors), back[r.item]): r.cnt for r in nodes}
    assert got == {("", "c"): 4, ("c", "b"): 1, ("c", "f"): 3, ("cf", "d"): 2, ("", "f"): 1, ("f", "d"): 1}


def test_pointer_table(win):
    ptr = save(pointertable.build(win.cleaned, win.vocabulary), "ptr")
    assert ptr.count() == 21
    bounds = pointertable.boundaries(ptr, win.vocabulary)
    assert bounds.count() == 12
    tx = pointertable.transactions(ptr).groupBy("tx").agg({"edge_id": "count"}).collect()
    assert sorted(r[1] for r in tx) == [3, 3, 3, 4, 4, 4]
    assert letters(win, baselines.mine_from_pointer_table(ptr, 2)[0]) == ALL


def test_pointer_slide(spark):
    w = Window.capture(workloads.paper_example(spark), 3, 3)
    ptr = save(pointertable.build(w.cleaned, w.vocabulary), "ptr")
    slid = pointertable.slide(ptr, pointertable.boundaries(ptr, w.vocabulary), 1)
    fresh = pointertable.build(w.cleaned.where("batch_id > 1"), w.vocabulary)
    assert slid.select(*fresh.columns).exceptAll(fresh).count() == 0 and slid.count() == fresh.count()


def test_window_tree(spark, win):
    w = Window.capture(workloads.paper_example(spark), 3, 3)
    tx = save(windowtree.transactions(w.cleaned, w.vocabulary), "tx")
    slid = windowtree.slide(windowtree.build(tx, [1, 2]), tx, 3)
    fresh = windowtree.build(tx, [2, 3])
    assert slid.select("prefix", "counts").exceptAll(fresh.select("prefix", "counts")).count() == 0 and slid.count() == fresh.count()
    assert windowtree.check(fresh).count() == 0
    assert letters(win, baselines.mine_from_window_tree(windowtree.build(windowtree.transactions(win.cleaned, win.vocabulary), [2, 3]), 2)[0]) == ALL


def test_baselines(win):
    assert letters(win, baselines.mine_fpgrowth(win.cleaned, win.vocabulary, 2, win.n_tx)) == ALL
    assert letters(win, brute.all_sets(win.cleaned, win.vocabulary, 2, 5)) == ALL
    assert letters(win, brute.connected_sets(win.cleaned, win.vocabulary, 2, 5)) == {k: v for k, v in ALL.items() if k not in ("af", "cd")}
    assert letters(win, trees.mine_top_down(win.bits, 2, per_root=False)[0]) == ALL
    sizes = bitmatrix.boundaries(win.cleaned).select("batch_id", "columns")
    assert letters(win, windows.mine_two_pass(win.bits, win.vocabulary, sizes, 2)) == {k: v for k, v in ALL.items() if k not in ("af", "cd")}


def test_space(win):
    got = {r.measure: r.value for r in measure.space(win.cleaned, win.vocabulary, win.bits).collect()}
    assert got["matrix_bits"] == 36 and got["matrix_boundaries"] == 2 and got["pointers"] == 21 and got["pointer_boundaries"] == 12


def test_thresholds(win):
    from edgestream.mine.counting import minimum

    assert minimum(0.3, 6) == 2 and minimum(2, 6) == 2 and minimum(0.001, 6) == 1
    assert win.mine_all("m5", 7)[0].count() == 0 and win.mine_all("m4", 7)[0].count() == 0
    assert win.mine_all("m2", 7)[0].count() == 0


@pytest.mark.parametrize(("method", "order"), [("m1", "pre"), ("m2", "pre"), ("m2", "in"), ("m2", "post"), ("m3", "pre")])
def test_grouped_trees(win, method, order):
    from edgestream.mine import grouped

    assert letters(win, grouped.mine(win.bits, 2, None, method, order)) == ALL
    assert letters(win, grouped.mine(win.bits, 2, 2, method, order)) == {k: v for k, v in ALL.items() if len(k) <= 2}
    with pytest.raises(ValueError):
        grouped.mine(win.bits, 2, None, method, order, most_paths=1)


def test_batches_by_size(spark):
    from edgestream.stream import assign_batches

    rows = spark.createDataFrame([(100 * i, "a", "b") for i in range(10)], "tx_id long, src string, dst string")
    got = assign_batches(rows, size=4).groupBy("batch_id").count().orderBy("batch_id").collect()
    assert [(r.batch_id, r["count"]) for r in got] == [(0, 4), (1, 4), (2, 2)]
    with pytest.raises(ValueError):
        assign_batches(rows)


def test_spark_costs(spark, tmp_path):
    log = tmp_path / "log"
    log.write_text(
        '{"Event":"SparkListenerTaskEnd","Task Metrics":{"Executor CPU Time":2000000000,"Peak Execution Memory":3000000,"Disk Bytes Spilled":0,"Shuffle Write Metrics":{"Shuffle Bytes Written":5000000}}}\n{"Event":"Other"}\n'
    )
    r = measure.spark_costs(spark, f"file://{log}").head()
    assert (r.tasks, r.shuffle_mb, r.peak_mb, r.cpu_s) == (1, 5.0, 3.0, 2.0)
