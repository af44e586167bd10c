"""Micro-batches, late rows, replays, state: each equal to the batch result."""

import datetime as dt

from edgestream import vocab
from edgestream.session import scratch
from edgestream.streaming import ingest

DAY = dt.datetime(2024, 1, 1)


def files(spark, parts):
    path = scratch(spark, "stream")
    for k, rows in enumerate(parts):
        data = [(i, DAY + dt.timedelta(days=d, minutes=m), tx, a, b) for i, d, m, tx, a, b in rows]
        spark.createDataFrame(data, ingest.EDGE_EVENTS).coalesce(1).write.parquet(f"{path}/p{k}")
    return path


PARTS = [
    [(1, 0, 0, 1, "a", "b"), (2, 0, 5, 1, "b", "c"), (3, 0, 9, 2, "a", "b")],
    [(4, 1, 0, 3, "a", "b"), (5, 1, 2, 3, "c", "d"), (3, 0, 9, 2, "a", "b")],
    [(6, 2, 0, 4, "a", "b")],
    [(7, 1, 3, 5, "a", "b")],  # a day late
]


def run(spark, late):
    path = files(spark, PARTS)
    sink = ingest.Ingest(spark, scratch(spark, "captured"), 2, late=late)
    for k in range(len(PARTS)):
        sink(ingest.batched(spark.read.schema(ingest.EDGE_EVENTS).parquet(f"{path}/p{k}")).select("batch_id", "tx_id", "src", "dst"), k)
    return sink


def supports(sink):
    bits = sink.store.read()
    from edgestream.capture.bitmatrix import row_sums

    return {r.edge: r.support for r in row_sums(bits).join(sink.vocabulary(), "edge_id").collect()}


def test_late_rows(spark):
    assert supports(run(spark, "drop")) == {"a - b": 2, "c - d": 1}
    assert supports(run(spark, "reopen")) == {"a - b": 3, "c - d": 1}


def test_replay_changes_nothing(spark):
    sink = run(spark, "reopen")
    before = supports(sink)
    sink(spark.createDataFrame([(19725, 4, "a", "b")], "batch_id long, tx_id long, src string, dst string"), 9)
    assert supports(sink) == before


def test_stream_into_store(spark):
    path = files(spark, PARTS[:2])
    sink = ingest.Ingest(spark, scratch(spark, "captured"), 5)
    stream = ingest.batched(ingest.read_stream(spark, f"{path}/*")).select("batch_id", "tx_id", "src", "dst")
    sink.start(stream, scratch(spark, "checkpoint")).awaitTermination(120)
    assert supports(sink)["a - b"] == 3


def collect(stream, mode, name):
    q = stream.writeStream.format("memory").queryName(name).outputMode(mode).option("checkpointLocation", scratch(stream.sparkSession, "checkpoint")).trigger(availableNow=True).start()
    q.awaitTermination(120)
    return stream.sparkSession.table(name).collect()


def test_deduplicated(spark):
    path = files(spark, [PARTS[0] + PARTS[0], PARTS[1]])
    got = collect(ingest.deduplicated(ingest.read_stream(spark, f"{path}/*", files=10), "10 days"), "append", "deduplicated")
    assert sorted(r.event_id for r in got) == [1, 2, 3, 4, 5]


def test_windows_and_sessions(spark):
    path = files(spark, PARTS)
    src = ingest.read_stream(spark, f"{path}/*", files=10)
    graphs = collect(ingest.graphs(src, "10 days"), "complete", "graphs")
    assert {(r.tx_id, tuple(r.edges)) for r in graphs if r.tx_id == 1} == {(1, ("a - b", "b - c"))}
    sliding = collect(ingest.sliding_support(ingest.read_stream(spark, f"{path}/*", files=10), 2, "10 days"), "complete", "sliding")
    assert max(r.support for r in sliding if r.edge == "a - b") == 4
    sessions = collect(ingest.sessions(ingest.read_stream(spark, f"{path}/*", files=10), "6 minutes", "10 days"), "complete", "sessions")
    assert sorted(r.n for r in sessions if r.tx_id == 1) == [2]


def test_state(spark):
    path = files(spark, PARTS)
    src = ingest.batched(ingest.read_stream(spark, f"{path}/*"))
    got = collect(ingest.edge_counts(src, 2), "update", "state")
    last = [r for r in got if r.edge == "a - b"]
    assert max(r.newest for r in last) == 19725
    assert vocab.clean is not None
