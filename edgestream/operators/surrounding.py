"""Operators around the miners, each a query on the given tables with its DuckDB twin."""

from __future__ import annotations

from collections.abc import Callable
from functools import partial, reduce

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from edgestream import oracle, vocab, workloads
from edgestream.functions import udfs
from edgestream.mine import connected
from edgestream.mine.counting import small
from edgestream.queries import captured, spelled
from edgestream.session import save, table
from edgestream.sources import io
from edgestream.vocab import adjacency

TABLES = {
    "region": "r_regionkey", "nation": "n_nationkey", "customer": "c_custkey", "supplier": "s_suppkey", "part": "p_partkey", "orders": "o_orderkey", "lineitem": "l_orderkey",
    "events": "event_id", "documents": "doc_id", "embeddings": "vec_id", "pages": "page_id", "benchmark": "item_id", "labels": "doc_id", "conversations": "conv_id",
}
SUPPLY = workloads.ORDER_SUPPLY
E = f"WITH {oracle.cleaned(SUPPLY)}"


def _edges(spark, d):
    return captured(spark, d, "order_supply").cleaned


def scan(spark, d, name):
    key = TABLES[name]
    return table(spark, d, name).agg(F.count("*").alias("n"), F.min(key).cast("long").alias("low"), F.max(key).cast("long").alias("high"))


def source(spark, d, kind):
    rows = workloads.VIEWS["event_walk"].rows(spark, d).where("src IS NOT NULL AND src != dst")
    return io.round_trip(rows, kind).groupBy("batch_id", "src", "dst").agg(F.count("*").alias("n"))


def undirected(spark, d):
    rows = workloads.VIEWS["event_walk"].rows(spark, d)
    return rows.where("src != dst").groupBy(F.least("src", "dst").alias("a"), F.greatest("src", "dst").alias("b")).agg(F.count("*").alias("n"))


def directed(spark, d):
    return vocab.clean(workloads.VIEWS["event_walk"].rows(spark, d), directed=True).groupBy("edge").agg(F.count("*").alias("n"))


def loops(spark, d):
    rows = workloads.VIEWS["event_walk"].rows(spark, d)
    kind = F.when(F.col("src").isNull(), "null").when(F.col("src") == F.col("dst"), "loop").otherwise("edge")
    return rows.groupBy(kind.alias("kind")).agg(F.count("*").alias("n"))


def stream_quality(spark, d):
    return vocab.quality(workloads.VIEWS["event_walk"].rows(spark, d))


def recent(spark, d):
    return _edges(spark, d).where(F.col("batch_id").between(10, 12) & F.col("edge").like("R:A%") & ~F.col("src").isin("R:ASIA")).groupBy("batch_id", "edge").agg(F.count("*").alias("n"))


def merge_join(spark, d):
    o = table(spark, d, "orders").select("o_orderkey", "o_orderpriority")
    lines = table(spark, d, "lineitem").select("l_orderkey", "l_returnflag")
    return o.hint("merge").join(lines, F.col("o_orderkey") == F.col("l_orderkey")).groupBy("o_orderpriority", "l_returnflag").agg(F.count("*").alias("n"))


def candidate_pairs(spark, d):
    """Pairs of frequent edges with a < b: the theta join of the second level."""
    s = _edges(spark, d).groupBy("edge").agg(F.count("*").alias("n")).where("n >= 1800").select("edge")
    return s.alias("x").join(small(s.alias("y"), s.count()), F.col("x.edge") < F.col("y.edge")).select(F.col("x.edge").alias("a"), F.col("y.edge").alias("b"))


def within_hour(spark, d):
    """Click to purchase by one user within an hour: a range join cut into hourly cells of equal keys."""
    e = table(spark, d, "events").select("event_id", "user_id", "event_type", F.unix_micros(F.col("ts").cast("timestamp")).alias("t"))
    hour = 3_600_000_000
    click = e.where("event_type = 'click'").select("user_id", F.col("event_id").alias("click"), F.col("t").alias("t0"), F.explode(F.array(F.expr(f"t div {hour}"), F.expr(f"t div {hour} + 1"))).alias("cell"))
    buy = e.where("event_type = 'purchase'").select("user_id", F.col("event_id").alias("purchase"), F.col("t").alias("t1"), F.expr(f"t div {hour}").alias("cell"))
    return click.join(buy, ["user_id", "cell"]).where((F.col("t1") > F.col("t0")) & (F.col("t1") <= F.col("t0") + hour)).select("user_id", "click", "purchase")


def asof_previous(spark, d):
    """The latest earlier view for each purchase of a user, by one sorted pass over both."""
    e = table(spark, d, "events").select("event_id", "user_id", "event_type", "ts")
    before = F.last(F.when(F.col("event_type") == "view", F.col("event_id")), ignorenulls=True).over(W.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(W.unboundedPreceding, -1))
    return e.withColumn("view", before).where("event_type = 'purchase'").select("event_id", "view")


def _window_sums(spark, d, low, high, out):
    return _edges(spark, d).where(F.col("batch_id").between(low, high)).groupBy("edge").agg(F.count("*").alias(out))


def new_edges(spark, d):
    w = workloads.VIEWS["page_links"]
    rows = vocab.clean(w.rows(spark, d))
    new, old = (rows.where(c).select("edge").distinct() for c in ("batch_id BETWEEN 5 AND 9", "batch_id BETWEEN 0 AND 4"))
    return new.join(old, "edge", "left_anti")


def lost_edges(spark, d):
    rows = vocab.clean(workloads.VIEWS["page_links"].rows(spark, d))
    return rows.where("batch_id BETWEEN 0 AND 4").select("edge").distinct().join(rows.where("batch_id BETWEEN 5 AND 9").select("edge").distinct(), "edge", "left_anti")


def support_delta(spark, d):
    a, b = _window_sums(spark, d, 0, 4, "before"), _window_sums(spark, d, 1, 5, "after")
    return a.join(b, "edge", "full_outer").select("edge", F.coalesce("before", F.lit(0).cast("long")).alias("before"), F.coalesce("after", F.lit(0).cast("long")).alias("after"))


def edge_support(spark, d):
    return _edges(spark, d).groupBy("edge").agg(F.count("*").alias("support"), F.count_distinct("batch_id").alias("batches"), F.count_if(F.col("tx_id") % 2 == 0).alias("even")).where("support >= 1800")


def vertex_degree(spark, d):
    e = _edges(spark, d)
    ends = e.select("src", "dst").distinct()
    return ends.select(F.col("src").alias("v")).unionByName(ends.select(F.col("dst").alias("v"))).groupBy("v").agg(F.count("*").alias("degree"))


def degree_stats(spark, d):
    n = vertex_degree(spark, d)
    return n.agg(F.min("degree").alias("low"), F.max("degree").alias("high"), F.round(F.avg("degree"), 6).alias("mean"), F.round(F.stddev("degree"), 6).alias("deviation"), F.expr("percentile(degree, 0.5)").alias("median"))


def _by(spark, d):
    return _edges(spark, d).select(F.col("src").alias("region"), F.col("dst").alias("type"), (F.col("batch_id") % 3).alias("slot"))


def cube(spark, d):
    return _by(spark, d).cube("region", "slot").agg(F.count("*").alias("n"), F.grouping_id().cast("long").alias("level"))


def rollup(spark, d):
    return _by(spark, d).rollup("region", "type").agg(F.count("*").alias("n"))


def grouping_sets(spark, d):
    return _by(spark, d).groupingSets([["region"], ["type"], []], "region", "type").agg(F.count("*").alias("n"))


def pivot(spark, d):
    return _by(spark, d).groupBy("region").pivot("slot", [0, 1, 2]).agg(F.count(F.lit(1))).select("region", F.col("0").alias("s0"), F.col("1").alias("s1"), F.col("2").alias("s2"))


def approximate(spark, d):
    """Sketches beside exact numbers; rows only, since sketches differ between engines."""
    e = _edges(spark, d)
    return e.agg(F.approx_count_distinct("tx_id").alias("tx_approx"), F.count_distinct("tx_id").alias("tx_exact"), F.expr("hll_sketch_estimate(hll_sketch_agg(tx_id))").alias("tx_hll"), F.percentile_approx("tx_id", 0.5).alias("tx_median"))


def _per_batch(spark, d):
    return _edges(spark, d).groupBy("edge", "batch_id").agg(F.count("*").alias("n"))


def moving(spark, d):
    w = W.partitionBy("edge").orderBy("batch_id").rangeBetween(-4, 0)
    return _per_batch(spark, d).select("edge", "batch_id", F.sum("n").over(w).alias("support"))


def ranks(spark, d):
    w = W.partitionBy("batch_id").orderBy(F.col("n").desc(), "edge")
    tie = W.partitionBy("batch_id").orderBy(F.col("n").desc())
    cols = {"place": F.row_number().over(w), "rank": F.rank().over(tie), "dense": F.dense_rank().over(tie), "quarter": F.ntile(4).over(w)}
    return _per_batch(spark, d).select("batch_id", "edge", *[c.cast("long").alias(k) for k, c in cols.items()])


def next_edge(spark, d):
    w = W.partitionBy("tx_id").orderBy("edge")
    return _edges(spark, d).where("batch_id < 2").select("tx_id", "edge", F.lead("edge").over(w).alias("next"), F.lag("edge").over(w).alias("previous"), F.first("edge").over(w).alias("first"))


def top_per_batch(spark, d):
    w = W.partitionBy("batch_id").orderBy(F.col("n").desc(), "edge")
    return _per_batch(spark, d).withColumn("place", F.row_number().over(w)).where("place <= 3").select("batch_id", "edge", "n")


def top_edges(spark, d):
    return _edges(spark, d).groupBy("edge").agg(F.count("*").alias("n")).orderBy(F.col("n").desc(), "edge").limit(5)


def _frequent_pairs(spark, d, last):
    win = captured(spark, d, "order_supply", last, 5)
    return win.named(win.mine("m5", 150, 2)).where("size = 2").select("pattern")


def patterns_between(spark, d, kind):
    a, b = _frequent_pairs(spark, d, 4), _frequent_pairs(spark, d, 9)
    return {"stable": a.intersect, "vanished": a.exceptAll, "emerging": lambda _: b.subtract(a)}[kind](b)


def _between(kind: str) -> str:
    a, b = (f"SELECT pattern FROM ({oracle.strict(SUPPLY, 150, 2, f'batch_id > {x - 5} AND batch_id <= {x}')}) WHERE size = 2" for x in (4, 9))
    return {"stable": f"{a} INTERSECT {b}", "vanished": f"{a} EXCEPT {b}", "emerging": f"{b} EXCEPT {a}"}[kind]


def text_functions(spark, d):
    p = table(spark, d, "pages").select("page_id", "url")
    host = F.regexp_extract("url", "^https?://([^/]+)", 1)
    return p.select("page_id", host.alias("host"), F.upper(F.substring(host, 1, 3)).alias("head"), F.size(F.split(host, "[.]")).cast("long").alias("labels"))


def time_functions(spark, d):
    e = table(spark, d, "events").select("event_id", "ts", "props")
    return e.select("event_id", F.date_trunc("hour", "ts").alias("hour"), F.hour("ts").cast("long").alias("h"), F.dayofweek("ts").cast("long").alias("day"), F.pmod(F.get_json_object("props", "$.k").cast("long"), F.lit(8)).alias("k"))


def neighbours_of_pairs(spark, d):
    """Neighbours of each pair of touching edges of the weekly walks."""
    win = captured(spark, d, "event_walk_week")
    nbrs = adjacency(win.vocabulary)
    pairs = nbrs.select("edge_id", F.explode("nbrs").alias("n")).where("edge_id < n").select(F.array("edge_id", "n").alias("edges"))
    rows = spelled(win, spelled(win, connected.neighbours_of(pairs, nbrs), "edges"), "neighbors")
    return rows.select(F.col("edges_names").alias("pair"), F.col("neighbors_names").alias("neighbors"))


_PAIRS = f"""WITH {oracle.cleaned(workloads.VIEWS["event_walk_week"].sql)}, v AS (SELECT DISTINCT edge, src, dst FROM e),
t AS (SELECT a.edge AS a, b.edge AS b FROM v a JOIN v b ON a.edge != b.edge AND (a.src IN (b.src, b.dst) OR a.dst IN (b.src, b.dst))),
n AS (SELECT DISTINCT p.a, p.b, q.b AS o FROM t p JOIN t q ON q.a IN (p.a, p.b) AND q.b NOT IN (p.a, p.b) WHERE p.a < p.b)
SELECT a || ' + ' || b AS pair, string_agg(o, ' + ' ORDER BY o) AS neighbors FROM n GROUP BY a, b"""


def components(spark, d):
    """Connected components of each frequent set: the least vertex in reach spreads until nothing changes."""
    win = captured(spark, d, "conv_roles")
    found = win.mine_all("m4", 5, 5)[0]
    ends = found.select("edges", F.explode("edges").alias("edge_id")).join(win.vocabulary.select("edge_id", "src", "dst"), "edge_id")
    both = save(ends.select("edges", F.inline(F.array(F.struct(F.col("src").alias("a"), F.col("dst").alias("b")), F.struct(F.col("dst").alias("a"), F.col("src").alias("b"))))), "ends")
    least, moved = save(both.select("edges", "a", F.col("a").alias("l")).distinct(), "least"), 1
    while moved:
        met = both.join(least.select("edges", F.col("a").alias("b"), F.col("l").alias("m")), ["edges", "b"]).groupBy("edges", "a").agg(F.min("m").alias("m"))
        least = save(least.join(met, ["edges", "a"]).select("edges", "a", F.least("l", "m").alias("l"), (F.col("m") < F.col("l")).alias("moved")), "least")
        moved = least.where("moved").count()
        least = least.drop("moved")
    parts = least.groupBy("edges").agg(F.count_distinct("l").alias("parts"))
    return spelled(win, parts, "edges").select(F.array_join(F.array_sort(F.split("edges_names", " [+] ")), " + ").alias("pattern"), "parts")


_CONV = workloads.VIEWS["conv_roles"]
_COMPONENTS = oracle.all_sets(_CONV.sql, 5, 5) + """, ends AS (SELECT DISTINCT edge, src, dst FROM e), x AS (SELECT array_to_string(es, ' + ') AS pattern, src, dst FROM (SELECT es, unnest(es) AS edge FROM s) u JOIN ends USING (edge)),
b AS (SELECT pattern, src AS a, dst AS b FROM x UNION SELECT pattern, dst, src FROM x), r AS (SELECT pattern, a, a AS o FROM b UNION SELECT r.pattern, r.a, b.b FROM r JOIN b ON b.pattern = r.pattern AND b.a = r.o)
SELECT pattern, count(DISTINCT l) AS parts FROM (SELECT pattern, a, min(o) AS l FROM r GROUP BY pattern, a) GROUP BY pattern"""


def sql_support(spark, d):
    """The same aggregate through SQL text, with a named parameter."""
    return spark.sql("SELECT edge, count(*) AS support FROM {e} GROUP BY edge HAVING count(*) >= :least", args={"least": 1850}, e=_edges(spark, d))


def udtf_subsets(spark, d):
    """All frequent sets by a table function over the graphs' paths: brute force in SQL."""
    udfs.register(spark)
    win = captured(spark, d, "conv_roles")
    paths = win.cleaned.groupBy("tx_id").agg(F.array_sort(F.collect_list("edge")).alias("path"))
    return spark.sql("SELECT subset AS pattern, count(*) AS support FROM {p}, LATERAL edge_subsets(path, 3) GROUP BY subset HAVING count(*) >= 5", p=paths)


def udf_connected(spark, d):
    win = captured(spark, d, "conv_roles")
    found = win.mine_all("m4", 5, 5)[0]
    each = found.select("edges", F.explode("edges").alias("edge_id")).join(win.vocabulary, "edge_id").groupBy("edges").agg(F.array_join(F.array_sort(F.collect_list("edge")), " + ").alias("pattern"), F.collect_list("src").alias("a"), F.collect_list("dst").alias("b"))
    return each.select("pattern", udfs.connected("a", "b").alias("connected"))


def clean_documents(spark, d):
    """Documents that contain no benchmark passage, by source.

    A passage's inner words are whole wherever it stands, so its first five of them lead to the documents that may
    contain it; the whole passage is then looked for. Passages of fewer words are looked for in all texts: they must be few.
    """
    docs = table(spark, d, "documents").select("doc_id", "text", "source")
    words = lambda c: F.filter(F.split(c, "\\s+"), lambda w: w != "")
    passages = table(spark, d, "benchmark").where("text != ''").select(F.col("text").alias("passage")).distinct().withColumn("w", words(F.col("passage")))
    long = passages.where(F.size("w") >= 7).select("passage", F.xxhash64(F.slice("w", 2, 5)).alias("k"))
    starts = F.transform(F.sequence(F.lit(0), F.size("w") - 5), lambda i: F.xxhash64(F.slice(F.col("w"), i + 1, F.lit(5))))
    keyed = docs.withColumn("w", words(F.col("text"))).where(F.size("w") >= 5).select("doc_id", F.explode(F.array_distinct(starts)).alias("k"))
    may = keyed.join(long, "k").select("doc_id", "passage")
    found = docs.join(may, "doc_id").where(F.col("text").contains(F.col("passage"))).select("doc_id")
    short = [r[0] for r in passages.where(F.size("w") < 7).select("passage").limit(1001).collect()]
    if len(short) > 1000:
        raise ValueError("over 1,000 passages of fewer than seven words")
    if short:
        found = found.unionByName(docs.where(reduce(Column.__or__, [F.col("text").contains(x) for x in short])).select("doc_id"))
    return docs.join(found.distinct(), "doc_id", "left_anti").groupBy("source").agg(F.count("*").alias("n"))


def sink_bits(spark, d):
    """Bits written by batch with dynamic overwrite, twice, and read back pruned."""
    from edgestream.capture.bitmatrix import Store
    from edgestream.session import scratch

    win = captured(spark, d, "order_supply")
    store = Store(spark, scratch(spark, "store"), 5)
    for _ in range(2):
        store.append(win.cleaned, win.vocabulary)
    store.expire()
    return store.read().groupBy("batch_id").agg(F.sum(F.bit_count("bits")).alias("ones"))


_SUMS = lambda low, high, out: f"SELECT edge, count(*) AS {out} FROM e WHERE batch_id BETWEEN {low} AND {high} GROUP BY edge"
_LINKS = f"WITH {oracle.cleaned(workloads.PAGE_LINKS)}"
_WALK = workloads.VIEWS["event_walk"].sql
_PER = "b AS (SELECT edge, batch_id, count(*) AS n FROM e GROUP BY edge, batch_id)"
_BY = "g AS (SELECT src AS region, dst AS type, batch_id % 3 AS slot FROM e)"

QUERIES: dict[str, tuple[Callable, str | None]] = {
    "edges_undirected": (undirected, f"SELECT least(src, dst) AS a, greatest(src, dst) AS b, count(*) AS n FROM ({_WALK}) WHERE src != dst GROUP BY 1, 2"),
    "edges_directed": (directed, f"SELECT edge, count(*) AS n FROM (SELECT DISTINCT batch_id, tx_id, src || ' - ' || dst AS edge FROM ({_WALK}) WHERE src != dst) GROUP BY edge"),
    "drop_loops": (loops, f"SELECT CASE WHEN src IS NULL THEN 'null' WHEN src = dst THEN 'loop' ELSE 'edge' END AS kind, count(*) AS n FROM ({_WALK}) GROUP BY 1"),
    "stream_quality": (stream_quality, f"SELECT count(*) AS n_rows, count(*) FILTER (src IS NULL OR dst IS NULL) AS n_null, count(*) FILTER (src = dst) AS n_loops, (SELECT count(*) FROM (SELECT DISTINCT tx_id, least(src, dst), greatest(src, dst) FROM ({_WALK}) WHERE src != dst)) AS n_distinct FROM ({_WALK})"),
    "filter_recent": (recent, f"{E} SELECT batch_id, edge, count(*) AS n FROM e WHERE batch_id BETWEEN 10 AND 12 AND edge LIKE 'R:A%' AND src NOT IN ('R:ASIA') GROUP BY 1, 2"),
    "join_smj_orders_lineitem": (merge_join, "SELECT o_orderpriority, l_returnflag, count(*) AS n FROM orders JOIN lineitem ON o_orderkey = l_orderkey GROUP BY 1, 2"),
    "pairs_candidate": (candidate_pairs, f"{E}, s AS (SELECT edge FROM e GROUP BY edge HAVING count(*) >= 1800) SELECT x.edge AS a, y.edge AS b FROM s x JOIN s y ON x.edge < y.edge"),
    "edge_click_purchase_1h": (within_hour, "SELECT c.user_id AS user_id, c.event_id AS click, p.event_id AS purchase FROM events c JOIN events p ON c.user_id = p.user_id AND c.event_type = 'click' AND p.event_type = 'purchase' AND p.ts > c.ts AND p.ts <= c.ts + INTERVAL 1 HOUR"),
    "asof_prev_event": (asof_previous, "SELECT p.event_id AS event_id, max_by(v.event_id, (v.ts, v.event_id)) AS view FROM (SELECT * FROM events WHERE event_type = 'purchase') p LEFT JOIN events v ON v.user_id = p.user_id AND v.event_type = 'view' AND (v.ts, v.event_id) < (p.ts, p.event_id) GROUP BY p.event_id"),
    "edges_new_in_window": (new_edges, f"{_LINKS} SELECT DISTINCT edge FROM e WHERE batch_id BETWEEN 5 AND 9 AND edge NOT IN (SELECT edge FROM e WHERE batch_id BETWEEN 0 AND 4)"),
    "edges_lost": (lost_edges, f"{_LINKS} SELECT DISTINCT edge FROM e WHERE batch_id BETWEEN 0 AND 4 AND edge NOT IN (SELECT edge FROM e WHERE batch_id BETWEEN 5 AND 9)"),
    "support_delta": (support_delta, f"{E}, a AS ({_SUMS(0, 4, 'n')}), b AS ({_SUMS(1, 5, 'm')}) SELECT coalesce(a.edge, b.edge) AS edge, coalesce(n, 0) AS before, coalesce(m, 0) AS after FROM a FULL JOIN b ON a.edge = b.edge"),
    "edge_support": (edge_support, f"{E} SELECT edge, count(*) AS support, count(DISTINCT batch_id) AS batches, count(*) FILTER (tx_id % 2 = 0) AS even FROM e GROUP BY edge HAVING count(*) >= 1800"),
    "vertex_degree": (vertex_degree, f"{E}, v AS (SELECT DISTINCT src, dst FROM e) SELECT v, count(*) AS degree FROM (SELECT src AS v FROM v UNION ALL SELECT dst FROM v) GROUP BY v"),
    "degree_stats": (degree_stats, f"{E}, v AS (SELECT DISTINCT src, dst FROM e), n AS (SELECT v, count(*) AS degree FROM (SELECT src AS v FROM v UNION ALL SELECT dst FROM v) GROUP BY v) SELECT min(degree) AS low, max(degree) AS high, round(avg(degree), 6) AS mean, round(stddev(degree), 6) AS deviation, CAST(quantile_cont(degree, 0.5) AS DOUBLE) AS median FROM n"),
    "support_cube": (cube, f"{E}, {_BY} SELECT region, slot, count(*) AS n, CAST(grouping(region, slot) AS BIGINT) AS level FROM g GROUP BY CUBE (region, slot)"),
    "support_rollup": (rollup, f"{E}, {_BY} SELECT region, type, count(*) AS n FROM g GROUP BY ROLLUP (region, type)"),
    "support_gsets": (grouping_sets, f"{E}, {_BY} SELECT region, type, count(*) AS n FROM g GROUP BY GROUPING SETS ((region), (type), ())"),
    "support_pivot_batch": (pivot, f"{E}, {_BY} SELECT region, count(*) FILTER (slot = 0) AS s0, count(*) FILTER (slot = 1) AS s1, count(*) FILTER (slot = 2) AS s2 FROM g GROUP BY region"),
    "approx_edges": (approximate, None),
    "moving_support_w5": (moving, f"{E}, {_PER} SELECT edge, batch_id, CAST(sum(n) OVER (PARTITION BY edge ORDER BY batch_id RANGE BETWEEN 4 PRECEDING AND CURRENT ROW) AS BIGINT) AS support FROM b"),
    "rank_edges_per_batch": (ranks, f"{E}, {_PER} SELECT batch_id, edge, row_number() OVER w AS place, rank() OVER t AS rank, dense_rank() OVER t AS dense, ntile(4) OVER w AS quarter FROM b WINDOW w AS (PARTITION BY batch_id ORDER BY n DESC, edge), t AS (PARTITION BY batch_id ORDER BY n DESC)"),
    "lead_next_edge": (next_edge, f"{E} SELECT tx_id, edge, lead(edge) OVER w AS next, lag(edge) OVER w AS previous, first_value(edge) OVER w AS first FROM e WHERE batch_id < 2 WINDOW w AS (PARTITION BY tx_id ORDER BY edge)"),
    "topk_edges_per_batch": (top_per_batch, f"{E}, {_PER} SELECT batch_id, edge, n FROM b QUALIFY row_number() OVER (PARTITION BY batch_id ORDER BY n DESC, edge) <= 3"),
    "topk_edges": (top_edges, f"{E} SELECT edge, count(*) AS n FROM e GROUP BY edge ORDER BY n DESC, edge LIMIT 5"),
    "text_functions": (text_functions, "SELECT page_id, h AS host, upper(substr(h, 1, 3)) AS head, CAST(len(string_split(h, '.')) AS BIGINT) AS labels FROM (SELECT page_id, regexp_extract(url, '^https?://([^/]+)', 1) AS h FROM pages)"),
    "time_functions": (time_functions, "SELECT event_id, date_trunc('hour', ts) AS hour, hour(ts) AS h, CAST(dayofweek(ts) + 1 AS BIGINT) AS day, CAST(json_extract_string(props, '$.k') AS BIGINT) % 8 AS k FROM events"),
    "neighbor_of_pairs": (neighbours_of_pairs, _PAIRS),
    "components_of_patterns": (components, _COMPONENTS),
    "sql_edge_support": (sql_support, f"{E} SELECT edge, count(*) AS support FROM e GROUP BY edge HAVING count(*) >= 1850"),
    "udtf_subsets": (udtf_subsets, f"SELECT pattern, support FROM ({oracle.everything(_CONV.sql, 5, 3)})"),
    "udf_connected": (udf_connected, f"SELECT a.pattern AS pattern, c.pattern IS NOT NULL AS connected FROM ({oracle.everything(_CONV.sql, 5, 5)}) a LEFT JOIN ({oracle.strict(_CONV.sql, 5, 5)}) c ON a.pattern = c.pattern"),
    "documents_not_in_benchmark": (clean_documents, "SELECT source, count(*) AS n FROM documents d WHERE NOT EXISTS (SELECT 1 FROM benchmark b WHERE b.text != '' AND contains(d.text, b.text)) GROUP BY source"),
    "sink_roundtrip_bits": (sink_bits, f"{E} SELECT batch_id, count(*) AS ones FROM e WHERE batch_id > (SELECT max(batch_id) FROM e) - 5 GROUP BY batch_id"),
    **{f"patterns_{k}": (partial(patterns_between, kind=k), _between(k)) for k in ("stable", "vanished", "emerging")},
    **{f"scan_{t}": (partial(scan, name=t), f"SELECT count(*) AS n, CAST(min({k}) AS BIGINT) AS low, CAST(max({k}) AS BIGINT) AS high FROM {t}") for t, k in TABLES.items()},
    **{f"src_edge_list_{k}": (partial(source, kind=k), f"SELECT batch_id, src, dst, count(*) AS n FROM ({_WALK}) WHERE src != dst GROUP BY 1, 2, 3") for k in ("csv", "json", "orc", "parquet")},
}


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return {k: f for k, (f, _) in QUERIES.items()}


def oracle_sql() -> dict[str, str]:
    return {k: sql for k, (_, sql) in QUERIES.items() if sql}
