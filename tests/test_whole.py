from itertools import combinations

from edgestream import queries, workloads


def connected(edges):
    left, reached = list(edges[1:]), set(edges[0])
    while near := [e for e in left if reached & set(e)]:
        for e in near:
            left.remove(e)
            reached |= set(e)
    return not left


def brute(graphs, minsup):
    """Frequent connected sets of every size, by all subsets of each graph."""
    count = {}
    for g in graphs:
        for k in range(1, len(g) + 1):
            for c in combinations(sorted(g), k):
                count[c] = count.get(c, 0) + 1
    shown = lambda c: " + ".join(sorted(f"{a} - {b}" for a, b in c))
    return {(shown(c), len(c), n) for c, n in count.items() if n >= minsup and connected(c)}


def test_whole_texts_and_vectors(spark, tmp_path):
    head = [chr(97 + k // 26) + chr(97 + k % 26) for k in range(42)]
    texts = [" ".join(head + ["tail", f"end{'x' * (k + 1)}"]) for k in range(3)]
    spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string").write.parquet(str(tmp_path / "documents.parquet"))
    spark.createDataFrame([(0, [1.0, -1.0] * 32), (1, [1.0]), (2, [])], "vec_id long, embedding array<double>").write.parquet(str(tmp_path / "embeddings.parquet"))
    rows = workloads.VIEWS["doc_bigram"].rows(spark, str(tmp_path)).collect()
    assert len(rows) == 3 * 43 and sum(r.dst == "tail" for r in rows) == 3
    rows = workloads.VIEWS["embed_sign"].rows(spark, str(tmp_path)).collect()
    assert len(rows) == 63 and ("63+", "64-") in {(r.src, r.dst) for r in rows}


def test_mining_has_no_largest_size(spark, tmp_path):
    """A chain of seven links on six pages: past the five edges of the page reports."""
    chains = [[f"/{c}" for c in "abcdefgh"]] * 6 + [["/a", "/b", "/c"], ["/g", "/a", "/e"]]
    pages = [(i, "u", "".join(f'<a href="{h}">x</a>' for h in c)) for i, c in enumerate(chains)]
    spark.createDataFrame(pages, "page_id long, url string, html string").write.parquet(str(tmp_path / "pages.parquet"))
    graphs = [{tuple(sorted(e)) for e in zip(c, c[1:])} for c in chains]
    want = brute(graphs, 5)
    assert max(n for _, n, _ in want) == 7
    for method in ("m4", "m5"):
        rows = queries.queries()[f"{method}_full_page_links"](spark, str(tmp_path)).collect()
        assert {tuple(r) for r in rows} == want and len(rows) == len(want)


def test_windows_follow_the_stream():
    assert queries.full_windows(0, 14) == list(queries.X7)
    assert queries.full_windows(0, 149) == list(range(4, 150)) and queries.full_windows(3, 5) == [5]
    assert queries.growing(0, 14) == [3, 6, 9, 12, 15] and queries.growing(0, 149)[-1] == 150 and queries.growing(7, 8) == [1, 2]
    assert {"two_pass_latest", "incremental_latest"} <= set(queries.queries())


def test_long_chains_and_trees_are_read_to_their_ends(spark):
    """A graph of 40 edges comes back whole from its pointers, and grouped miners have no silent largest size."""
    from edgestream.capture import pointertable
    from edgestream.engine import Window
    from edgestream.mine import grouped

    rows = [(0, t, f"v{k:03d}", f"v{k + 1:03d}") for t in range(2) for k in range(12)]
    win = Window.capture(spark.createDataFrame(rows, "batch_id long, tx_id long, src string, dst string"))
    assert pointertable.transactions(pointertable.build(win.cleaned, win.vocabulary)).count() == 24
    assert grouped.mine(win.bits, 2, None, "m3").count() == 2**12 - 1
    for method, most in (("m1", 11), ("m2", 1), ("m3", 1)):
        built, alive = grouped.trees_held(win.bits, 2, None, method)
        assert alive == most and built >= 11


def test_degrees_as_adjacency(spark):
    from pyspark.sql import functions as F

    from edgestream import vocab

    rows = [(0, "h", f"v{k}") for k in range(6)] + [(6, "v0", "v1"), (7, "x", "y"), (8, "v1", "v0"), (9, "z", "z"), (10, "z", "h")]
    edges = spark.createDataFrame([(i, a, b) for i, (_, a, b) in enumerate(rows)], "edge_id int, src string, dst string")
    want = {r.edge_id: len(r.nbrs) for r in vocab.adjacency(edges).collect()}
    assert {r.edge_id: r.n_neighbors for r in vocab.degrees(edges).collect()} == want


def test_generated_topologies(spark):
    from edgestream import generator

    rows = generator.stream(spark, 50, vertices=9, fan_out=4, topology="clique").collect()
    graphs = {}
    for r in rows:
        graphs.setdefault(r.tx_id, set()).add((r.src, r.dst))
    for g in graphs.values():
        vs = sorted({v for e in g for v in e})
        assert g == {(a, b) for i, a in enumerate(vs) for b in vs[i + 1 :]}


def test_wide_rows_count_alike(spark):
    """More than 64 frequent edges, so that dense rows hold several blocks of ids."""
    from edgestream.engine import Window

    rows = [(0, t, f"a{k:03d}", f"b{(k * 7 + t) % 3}") for t in range(12) for k in range(100) if (k + t) % 4]
    win = Window.capture(spark.createDataFrame(rows, "batch_id long, tx_id long, src string, dst string"))
    got = {way: {tuple(r) for r in win.named(win.mine_all("m4", 3, 2, way=way)[0]).collect()} for way in ("vec", "words")}
    assert got["vec"] == got["words"] and len(got["vec"]) > 100
    direct = {tuple(r) for r in win.named(win.mine("m5", 3, 2)).collect()}
    assert direct == {tuple(r) for r in win.named(win.mine("m4", 3, 2)).collect()}
