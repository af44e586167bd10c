"""Graph streams over the given tables: each view as a DataFrame and as the DuckDB text of its oracle.

A view gives ``batch_id, tx_id, src, dst`` rows; thresholds and caps are those of its experiments.
Where a row of a table is a graph, ``lists`` gives ``batch_id, tx_id, v`` and ``pairs`` the ends of the edges of ``v``:
such rows are moved as they are, before their pairs are formed.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from edgestream.session import table


@dataclass
class View:
    name: str
    rows: Callable[[SparkSession, str], DataFrame]
    sql: str
    minsup: int
    cap: int | None
    w: int = 5
    lists: Callable[[SparkSession, str], DataFrame] | None = None
    pairs: Callable[[Column], Column] | None = None


def _lists(df: DataFrame, batch: Column, tx: Column, v: Column) -> DataFrame:
    return df.select(batch.cast("long").alias("batch_id"), tx.cast("long").alias("tx_id"), v.alias("v"))


def adjacent(v: Column) -> Column:
    """Ends of the edges between neighbours in a list."""
    n = F.greatest(F.size(v) - 1, F.lit(0))
    return F.zip_with(F.slice(v, F.lit(1), n), F.slice(v, F.lit(2), n), lambda a, b: F.struct(a.alias("src"), b.alias("dst")))


def each_two(v: Column) -> Column:
    """Ends of the edges between all six values of a profile."""
    return F.array(*(F.struct(F.get(v, F.lit(i)).alias("src"), F.get(v, F.lit(j)).alias("dst")) for i in range(6) for j in range(i + 1, 6)))


def unpacked(lists: DataFrame, pairs: Callable[[Column], Column]) -> DataFrame:
    return lists.select("batch_id", "tx_id", F.inline(pairs(F.col("v"))))


def _rows(df: DataFrame, batch: Column, tx: Column, src: Column, dst: Column) -> DataFrame:
    return df.select(batch.cast("long").alias("batch_id"), tx.cast("long").alias("tx_id"), src.alias("src"), dst.alias("dst"))


def _tag(letter: str, c: Column) -> Column:
    return F.concat(F.lit(f"{letter}:"), c)


def order_supply(spark, d, per: int = 1000):
    lines = table(spark, d, "lineitem").select("l_orderkey", "l_partkey", "l_suppkey")
    parts = table(spark, d, "part").select("p_partkey", "p_type")
    places = table(spark, d, "supplier").select("s_suppkey", "s_nationkey").join(table(spark, d, "nation"), F.col("s_nationkey") == F.col("n_nationkey")).join(table(spark, d, "region"), F.col("n_regionkey") == F.col("r_regionkey"))
    joined = lines.join(parts, F.col("l_partkey") == F.col("p_partkey")).join(places.select("s_suppkey", "r_name"), F.col("l_suppkey") == F.col("s_suppkey"))
    return _rows(joined, F.floor(F.col("l_orderkey") / per), F.col("l_orderkey"), _tag("T", F.col("p_type")), _tag("R", F.col("r_name")))


ORDER_SUPPLY = """SELECT CAST(floor(l_orderkey / 1000) AS BIGINT) AS batch_id, l_orderkey AS tx_id, 'T:' || p_type AS src, 'R:' || r_name AS dst
FROM lineitem JOIN part ON l_partkey = p_partkey JOIN supplier ON l_suppkey = s_suppkey JOIN nation ON s_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey"""


def trade_star(spark, d):
    nation = table(spark, d, "nation").select("n_nationkey", "n_name")
    buyers = table(spark, d, "customer").select("c_custkey", "c_nationkey").join(nation, F.col("c_nationkey") == F.col("n_nationkey")).select("c_custkey", F.col("n_name").alias("buyer"))
    sellers = table(spark, d, "supplier").select("s_suppkey", "s_nationkey").join(nation, F.col("s_nationkey") == F.col("n_nationkey")).select("s_suppkey", F.col("n_name").alias("seller"))
    orders = table(spark, d, "orders").select("o_orderkey", "o_custkey").join(buyers, F.col("o_custkey") == F.col("c_custkey"))
    joined = table(spark, d, "lineitem").select("l_orderkey", "l_suppkey").join(orders, F.col("l_orderkey") == F.col("o_orderkey")).join(sellers, F.col("l_suppkey") == F.col("s_suppkey"))
    return _rows(joined, F.floor(F.col("l_orderkey") / 1000), F.col("l_orderkey"), F.col("buyer"), F.col("seller"))


TRADE_STAR = """SELECT CAST(floor(l_orderkey / 1000) AS BIGINT) AS batch_id, l_orderkey AS tx_id, b.n_name AS src, s.n_name AS dst
FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey JOIN nation b ON c_nationkey = b.n_nationkey
JOIN supplier ON l_suppkey = s_suppkey JOIN nation s ON s_nationkey = s.n_nationkey"""


def event_hour(spark, d):
    e = table(spark, d, "events").select("ts", "event_type", "props")
    hour = F.floor(F.unix_timestamp("ts") / 3600)
    return _rows(e, F.floor(hour / 24), hour, _tag("E", F.col("event_type")), _tag("K", F.pmod(F.get_json_object("props", "$.k").cast("long"), F.lit(8)).cast("string")))


EVENT_HOUR = """SELECT CAST(floor(epoch(ts) / 86400) AS BIGINT) AS batch_id, CAST(floor(epoch(ts) / 3600) AS BIGINT) AS tx_id, 'E:' || event_type AS src,
'K:' || CAST(CAST(json_extract_string(props, '$.k') AS BIGINT) % 8 AS VARCHAR) AS dst FROM events"""


def _walk(spark, d, seconds: int, offset: int):
    e = table(spark, d, "events").select("ts", "event_id", "user_id", "event_type")
    e = e.withColumn("span", F.floor((F.unix_timestamp("ts") + offset) / seconds))
    before = F.lag("event_type").over(W.partitionBy("user_id", "span").orderBy("ts", "event_id"))
    return _rows(e.withColumn("before", before), F.col("span"), F.col("user_id") * 100_000 + F.col("span"), F.col("before"), F.col("event_type"))


def event_walk(spark, d):
    return _walk(spark, d, 86_400, 0)


def event_walk_week(spark, d):
    return _walk(spark, d, 604_800, 259_200)  # weeks from Monday


def _walk_sql(seconds: int, offset: int) -> str:
    return f"""SELECT span AS batch_id, user_id * 100000 + span AS tx_id, lag(event_type) OVER (PARTITION BY user_id, span ORDER BY ts, event_id) AS src, event_type AS dst
FROM (SELECT *, CAST(floor((epoch(ts) + {offset}) / {seconds}) AS BIGINT) AS span FROM events)"""


def page_link_lists(spark, d):
    p = table(spark, d, "pages").select("page_id", F.regexp_extract_all("html", F.lit('<a href="([^"]*)"'), F.lit(1)).alias("h"))
    return _lists(p, F.floor(F.col("page_id") / 25), F.col("page_id"), F.col("h"))


def page_links(spark, d):
    return unpacked(page_link_lists(spark, d), adjacent)


PAGE_LINKS = """SELECT CAST(floor(page_id / 25) AS BIGINT) AS batch_id, page_id AS tx_id, h[i] AS src, h[i + 1] AS dst
FROM (SELECT page_id, h, unnest(range(1, len(h))) AS i FROM (SELECT page_id, regexp_extract_all(html, '<a href="([^"]*)"', 1) AS h FROM pages))"""


#: Words are runs of these letters, spelled out because the two engines' letter classes differ.
LETTERS = "[a-zß-öø-ÿ]+"


def doc_words(spark, d):
    """Words of whole texts."""
    words = F.regexp_extract_all(F.lower("text"), F.lit(f"({LETTERS})"), F.lit(1))
    return _lists(table(spark, d, "documents"), F.floor(F.col("doc_id") / 100), F.col("doc_id"), words)


def doc_bigram(spark, d):
    """Adjacent words of whole texts."""
    return unpacked(doc_words(spark, d), adjacent)


DOC_BIGRAM = f"""SELECT CAST(floor(doc_id / 100) AS BIGINT) AS batch_id, doc_id AS tx_id, h[i] AS src, h[i + 1] AS dst
FROM (SELECT doc_id, h, unnest(range(1, len(h))) AS i FROM (SELECT doc_id, regexp_extract_all(lower(text), '{LETTERS}') AS h FROM documents))"""


def embed_signs(spark, d):
    """Signs of all components."""
    sign = lambda x, i: F.concat((i + 1).cast("string"), F.when(x >= 0, "+").otherwise("-"))
    return _lists(table(spark, d, "embeddings"), F.floor(F.col("vec_id") / 100), F.col("vec_id"), F.transform("embedding", sign))


def embed_sign(spark, d):
    """Signs of adjacent components, all of them."""
    return unpacked(embed_signs(spark, d), adjacent)


EMBED_SIGN = """SELECT CAST(floor(vec_id / 100) AS BIGINT) AS batch_id, vec_id AS tx_id, i || CASE WHEN embedding[i] >= 0 THEN '+' ELSE '-' END AS src,
(i + 1) || CASE WHEN embedding[i + 1] >= 0 THEN '+' ELSE '-' END AS dst FROM (SELECT vec_id, embedding, unnest(range(1, len(embedding))) AS i FROM embeddings)"""

_PROFILE = ["'F:' || l_returnflag", "'L:' || l_linestatus", "'O:' || o_orderstatus", "'P:' || substr(o_orderpriority, 1, 1)", "'S:' || c_mktsegment", "'T:' || p_type"]
_LINE = "l_orderkey, l_partkey, l_suppkey, l_linenumber, l_quantity, l_extendedprice, l_discount, l_tax, l_returnflag, l_linestatus, l_shipdate".split(", ")


def line_values(spark, d):
    lines = table(spark, d, "lineitem")
    # A row is known by all its columns; its number within an order is taken over them.
    own = F.row_number().over(W.partitionBy("l_orderkey").orderBy(*_LINE[1:]))
    lines = lines.withColumn("own", own)
    orders = table(spark, d, "orders").select("o_orderkey", "o_custkey", "o_orderstatus", "o_orderpriority").join(table(spark, d, "customer").select("c_custkey", "c_mktsegment"), F.col("o_custkey") == F.col("c_custkey"))
    joined = lines.join(orders, F.col("l_orderkey") == F.col("o_orderkey")).join(table(spark, d, "part").select("p_partkey", "p_type"), F.col("l_partkey") == F.col("p_partkey"))
    return _lists(joined, F.floor(F.col("l_orderkey") / 1000), F.col("l_orderkey") * 1000 + F.col("own"), F.array(*map(F.expr, _PROFILE)))


def line_profile(spark, d):
    return unpacked(line_values(spark, d), each_two)


LINE_PROFILE = f"""SELECT CAST(floor(l_orderkey / 1000) AS BIGINT) AS batch_id, l_orderkey * 1000 + own AS tx_id, v[i] AS src, v[j] AS dst
FROM (SELECT l_orderkey, own, [{", ".join(_PROFILE)}] AS v FROM (SELECT *, row_number() OVER (PARTITION BY l_orderkey ORDER BY {", ".join(_LINE[1:])}) AS own FROM lineitem)
JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey JOIN part ON l_partkey = p_partkey),
(SELECT i, j FROM (SELECT unnest(range(1, 7)) AS i), (SELECT unnest(range(1, 7)) AS j) WHERE i < j)"""


def conv_roles(spark, d):
    c = table(spark, d, "conversations")
    label = F.concat_ws("/", "role", F.least(F.floor(F.char_length("text") / 200), F.lit(4)).cast("string"))
    c = c.select("conv_id", "turn", label.alias("b")).withColumn("a", F.lag("b").over(W.partitionBy("conv_id").orderBy("turn", "b")))
    return _rows(c, F.floor(F.col("conv_id") / 20), F.col("conv_id"), F.col("a"), F.col("b"))


CONV_ROLES = """SELECT CAST(floor(conv_id / 20) AS BIGINT) AS batch_id, conv_id AS tx_id, lag(b) OVER (PARTITION BY conv_id ORDER BY turn, b) AS src, b AS dst
FROM (SELECT conv_id, turn, role || '/' || CAST(least(CAST(floor(length(text) / 200) AS BIGINT), 4) AS VARCHAR) AS b FROM conversations)"""


def label_graph(spark, d):
    good = table(spark, d, "labels").where("quality = 1 AND toxic = 0").select("doc_id")
    docs = table(spark, d, "documents").select("doc_id", "lang", "source").join(good, "doc_id", "left_semi")
    return _rows(docs, F.floor(F.col("doc_id") / 200), F.floor(F.col("doc_id") / 20), _tag("L", F.col("lang")), F.col("source"))


LABEL_GRAPH = """SELECT CAST(floor(doc_id / 200) AS BIGINT) AS batch_id, CAST(floor(doc_id / 20) AS BIGINT) AS tx_id, 'L:' || lang AS src, source AS dst
FROM documents WHERE doc_id IN (SELECT doc_id FROM labels WHERE quality = 1 AND toxic = 0)"""


def customer_graph(spark, d):
    o = table(spark, d, "orders").select("o_custkey", "o_orderdate", "o_orderpriority", "o_orderstatus")
    node = F.concat(F.lit("S:"), "o_orderstatus", F.lit("/"), F.quarter("o_orderdate").cast("string"))
    return _rows(o, F.year("o_orderdate"), F.col("o_custkey") * 10_000 + F.year("o_orderdate"), _tag("P", F.col("o_orderpriority")), node)


CUSTOMER_GRAPH = """SELECT year(o_orderdate) AS batch_id, o_custkey * 10000 + year(o_orderdate) AS tx_id, 'P:' || o_orderpriority AS src, 'S:' || o_orderstatus || '/' || quarter(o_orderdate) AS dst FROM orders"""

VIEWS = {
    v.name: v
    for v in [
        View("order_supply", order_supply, ORDER_SUPPLY, 12, 4),
        View("trade_star", trade_star, TRADE_STAR, 15, 4),
        View("event_hour", event_hour, EVENT_HOUR, 36, 3),
        View("event_walk", event_walk, _walk_sql(86_400, 0), 14, 4),
        View("event_walk_week", event_walk_week, _walk_sql(604_800, 259_200), 38, 10, 2),
        View("page_links", page_links, PAGE_LINKS, 5, 5, lists=page_link_lists, pairs=adjacent),
        View("doc_bigram", doc_bigram, DOC_BIGRAM, 100, 5, lists=doc_words, pairs=adjacent),
        View("embed_sign", embed_sign, EMBED_SIGN, 25, 3, lists=embed_signs, pairs=adjacent),
        View("line_profile", line_profile, LINE_PROFILE, 3000, 3, lists=line_values, pairs=each_two),
        View("conv_roles", conv_roles, CONV_ROLES, 5, 5),
        View("label_graph", label_graph, LABEL_GRAPH, 5, 4),
        View("customer_graph", customer_graph, CUSTOMER_GRAPH, 8, 5),
    ]
}

#: The worked example: fixed values. Vertices of each edge, and the graphs of each batch.
EXAMPLE_EDGES = {"a": ("1", "2"), "b": ("1", "3"), "c": ("1", "4"), "d": ("2", "3"), "e": ("2", "4"), "f": ("3", "4")}
EXAMPLE_BATCHES = [["cdf", "aef", "acf"], ["acdf", "adef", "abc"], ["acf", "acdf", "bcd"]]


def paper_example(spark: SparkSession) -> DataFrame:
    rows = [(b, 3 * (b - 1) + g, *EXAMPLE_EDGES[e]) for b, graphs in enumerate(EXAMPLE_BATCHES, 1) for g, graph in enumerate(graphs, 1) for e in graph]
    return spark.createDataFrame(rows, "batch_id long, tx_id long, src string, dst string")


def example_sql() -> str:
    rows = ", ".join(f"({b}, {3 * (b - 1) + g}, '{EXAMPLE_EDGES[e][0]}', '{EXAMPLE_EDGES[e][1]}')" for b, graphs in enumerate(EXAMPLE_BATCHES, 1) for g, graph in enumerate(graphs, 1) for e in graph)
    return f"SELECT * FROM (VALUES {rows}) AS t(batch_id, tx_id, src, dst)"
