from edgestream import queries, vocab, workloads
from edgestream.capture import bitmatrix
from edgestream.engine import Window
from edgestream.session import save

ROWS = [(b, t, ["ab", "c", "ab", None, "c", "dé"][: 1 + t % 6]) for b in range(3) for t in range(70)] + [(1, 5, ["x", "c"]), (0, 500, ["z", "z"]), (0, 501, None)]


def _lists(spark):
    return spark.createDataFrame(ROWS, "batch_id long, tx_id long, v array<string>").repartition(5)


def test_lists_are_moved_once_and_as_they_are(spark):
    """One exchange, below the pairs; the graphs of a number are one graph."""
    graphs = vocab.graphs(_lists(spark), pairs=workloads.adjacent)
    plan = graphs._jdf.queryExecution().executedPlan().toString()
    assert plan.count("Exchange rangepartitioning") == 1 and plan.count("Exchange hashpartitioning") == 0
    want = vocab.clean(workloads.unpacked(_lists(spark), workloads.adjacent))
    for rows in (graphs, vocab.graphs(workloads.unpacked(_lists(spark), workloads.adjacent))):
        rows = save(rows, "graphs")
        got = vocab.edges_of(rows, "batch_id", "tx_id")
        assert sorted(got.collect()) == sorted(want.select(*got.columns).collect())
        assert rows.count() == want.select("batch_id", "tx_id").distinct().count()


def test_matrix_of_whole_graphs_is_that_of_edge_rows(spark, monkeypatch):
    """the same words, with few names and with many, and where a batch lies in several partitions."""
    win = Window.capture(_lists(spark), pairs=workloads.adjacent)
    want = sorted(bitmatrix.build(win.cleaned, win.vocabulary).collect())
    cut = save(win.graphs.repartitionByRange(4, "batch_id", "tx_id").sortWithinPartitions("batch_id", "tx_id").drop("at").selectExpr("*", "monotonically_increasing_id() AS at"), "cut")
    assert cut.selectExpr("shiftright(at, 33)").distinct().count() > 1
    show = lambda df: sorted(df.select("batch_id", "lane", "word", "edge_id", "bits").collect())
    for m in (10, bitmatrix.FEW + 1):
        assert show(bitmatrix.build_whole(cut, win.vocabulary, m)) == want
    assert show(win.bits) == want


def test_counts_of_batches_write_no_matrix(spark, sf):
    """Boundaries and edge counts need neither the vocabulary nor the matrix."""
    queries._captured.clear()
    for name in ("bounds_line_profile", "edges_line_profile"):
        assert queries.queries()[name](spark, sf).count()
    win = queries.captured(spark, sf, "line_profile")
    assert win._bits is None and win._vocabulary is None
    assert queries.queries()["rowsum_line_profile"](spark, sf).count() == win.vocabulary.count()
