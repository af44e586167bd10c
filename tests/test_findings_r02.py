from edgestream import queries, vocab
from edgestream.capture import bitmatrix, windowtree
from edgestream.capture.bitmatrix import Store
from edgestream.engine import Window
from edgestream.llm import line_dedup
from edgestream.plans import choose
from edgestream.session import save, scratch


def test_prefixes_are_those_of_the_twin(spark, sf):
    """two batches at sf0.001, so every prefix of the twin is the whole stream."""
    rows = queries.queries()["x5_batches"](spark, sf).collect()
    assert {r.batches for r in rows} == set(queries.X5) and len({r.n_tx for r in rows}) == 1
    assert "x5_batches_whole" in queries.queries()


def _stream(spark, batches):
    rows = [(b, 10 * b + t, a, z) for b in range(batches) for t in range(3) for a, z in (("a", "b"), ("b", f"c{t}"))]
    return spark.createDataFrame(rows, "batch_id long, tx_id long, src string, dst string")


def test_trees_of_totals_have_one_count_a_node(spark):
    """no column for each batch of a long stream."""
    win = Window.capture(_stream(spark, 7))
    tx = save(windowtree.transactions(win.cleaned, win.vocabulary), "tx")
    show = lambda tree: {(tuple(r.prefix), r.n) for r in tree.select("prefix", windowtree.total().alias("n")).collect()}
    whole = windowtree.whole(tx)
    assert show(whole) == show(windowtree.build(tx, list(range(7)))) and {len(r.counts) for r in whole.collect()} == {1}


def test_a_long_stream_writes_its_window_only(spark):
    """batches that would expire at once aren't written."""
    cleaned = save(vocab.clean(_stream(spark, 9)), "rows")
    store = Store(spark, scratch(spark, "store"), 2)
    vocabulary = save(vocab.build(cleaned), "v")
    store.append(cleaned, vocabulary)
    assert store.batches() == [7, 8] and store.n_tx() == 6
    store.append(cleaned.where("batch_id = 3"), vocabulary)
    assert store.batches() == [7, 8] and store.expire() == []
    assert store.read().count() == bitmatrix.build(cleaned, vocabulary).where("batch_id > 6").count()


def test_planner_counts_neighbours_without_pairs(spark):
    """F16: the mean number of neighbours, as from the neighbour table."""
    win = Window.capture(_stream(spark, 3))
    nbrs = [len(r.nbrs) for r in vocab.adjacency(win.vocabulary).collect()]
    p = choose.profile(win, 1)
    assert p.frequent == len(nbrs) and abs(p.mean_neighbours - sum(nbrs) / len(nbrs)) < 1e-9


def test_example_shapes_on_given_tables(spark, sf):
    """Neighbours and matrix rows come from the tables, not from the worked example."""
    edges = {r.edge for r in queries.captured(spark, sf, "event_walk_week").vocabulary.collect()}
    from edgestream.operators import surrounding

    assert {r.edge for r in queries.queries()["ex_neighbors"](spark, sf).collect()} == edges
    assert {e for r in surrounding.queries()["neighbor_of_pairs"](spark, sf).collect() for e in r.pair.split(" + ")} <= edges
    rows = queries.queries()["ex_matrix_t9"](spark, sf).collect()
    assert rows and len({len(r.row) for r in rows}) == 1 and all("/" in r.edge for r in rows)


def test_texts_are_split_once(spark):
    """op9_line_dedup: no filter cleans and splits the texts a second time."""
    docs = spark.createDataFrame([(1, "one two\n\nthree 4"), (2, ""), (3, None)], "doc_id long, text string")
    rows = line_dedup.parsed(docs)
    plan = rows._jdf.queryExecution().optimizedPlan().toString()
    assert not [x for x in plan.split("\n") if "Filter" in x and "split" in x]
    assert [(r.doc_id, r.i, r.n) for r in rows.orderBy("doc_id", "i").collect()] == [(1, 0, 2), (1, 2, 2)]
