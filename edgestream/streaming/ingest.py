"""Capture of a live stream: micro-batches into the store, windows, sessions, late rows, state.

Ingestion only writes; mining is another job on committed batches.
"""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming import StreamingQuery
from pyspark.sql.streaming.stateful_processor import StatefulProcessor, StatefulProcessorHandle

from edgestream import vocab
from edgestream.capture.bitmatrix import Store

EDGE_EVENTS = "event_id long, ts timestamp, tx_id long, src string, dst string"


def read_stream(spark: SparkSession, path: str, schema: str = EDGE_EVENTS, kind: str = "parquet", files: int = 1) -> DataFrame:
    """A file source that takes ``files`` new files for each micro-batch."""
    return spark.readStream.schema(schema).format(kind).option("maxFilesPerTrigger", files).load(path)


def batched(stream: DataFrame, every: str = "1 day") -> DataFrame:
    """``batch_id`` by event time: days (or other spans) since the epoch."""
    seconds = {"1 hour": 3600, "1 day": 86_400}[every]
    return stream.withColumn("batch_id", F.floor(F.unix_timestamp("ts") / seconds))


class Ingest:
    """Sink of a stream of edge rows with ``batch_id``: keeps cleaned rows and bits of the window by batch.

    A micro-batch rewrites the folders of the batches it has rows for, from the rows kept and
    the new ones, so a replayed micro-batch changes nothing. ``late``: rows of a batch older than
    the newest are dropped, or ``reopen`` their batch if it is still in the window.
    """

    def __init__(self, spark: SparkSession, path: str, window: int, late: str = "drop", directed: bool = False):
        self.spark, self.path, self.window, self.late, self.directed = spark, path.rstrip("/"), window, late, directed
        self.store = Store(spark, f"{self.path}/matrix", window)

    def vocabulary(self) -> DataFrame | None:
        try:
            return self.spark.read.parquet(f"{self.path}/vocabulary")
        except Exception as e:  # not written yet
            if "PATH_NOT_FOUND" not in str(e):
                raise
            return None

    def __call__(self, rows: DataFrame, epoch: int) -> None:
        cleaned = vocab.clean(rows, directed=self.directed).persist()
        try:
            known = self.store.batches()
            if known:
                newest = known[-1]
                cleaned = cleaned.where(F.col("batch_id") >= newest) if self.late == "drop" else cleaned.where(F.col("batch_id") > newest - self.window)
            touched = [r[0] for r in cleaned.select("batch_id").distinct().collect()]  # a micro-batch meets few batches
            if not touched:
                return
            old = self.vocabulary()
            if old is None:
                vocab.build(cleaned).write.parquet(f"{self.path}/vocabulary")
            else:
                fresh = vocab.extend(old, cleaned).join(old.select("edge_id"), "edge_id", "left_anti")
                if not fresh.isEmpty():
                    fresh.write.mode("append").parquet(f"{self.path}/vocabulary")
            kept = [b for b in touched if b in known]
            if kept:
                before = self.spark.read.parquet(f"{self.path}/edges").where(F.col("batch_id").isin(kept)).withColumn("batch_id", F.col("batch_id").cast("long"))
                cleaned = cleaned.unionByName(before.select(*cleaned.columns)).distinct()
            from edgestream.session import save

            cleaned = save(cleaned, "micro-batch")
            cleaned.write.mode("overwrite").option("partitionOverwriteMode", "dynamic").partitionBy("batch_id").parquet(f"{self.path}/edges")
            self.store.append(cleaned, self.vocabulary())
            self.store.expire()
        finally:
            cleaned.unpersist()

    def start(self, stream: DataFrame, checkpoint: str) -> StreamingQuery:
        return stream.writeStream.foreachBatch(self).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def deduplicated(stream: DataFrame, delay: str = "1 hour") -> DataFrame:
    """Each event once, however often files repeat it within the watermark."""
    return stream.withWatermark("ts", delay).dropDuplicatesWithinWatermark(["event_id"])


def sliding_support(stream: DataFrame, batches: int = 5, delay: str = "1 hour") -> DataFrame:
    """``(window, edge, support)`` over windows of ``batches`` days that slide by a day.

    Exact: an edge counts once for each graph of a window, so the state holds an edge's graphs.
    """
    edge = vocab.edge_name(F.least("src", "dst"), F.greatest("src", "dst"))
    rows = stream.withWatermark("ts", delay).where("src != dst")
    return rows.groupBy(F.window("ts", f"{batches} days", "1 day"), edge.alias("edge")).agg(F.size(F.collect_set("tx_id")).cast("long").alias("support"))


def graphs(stream: DataFrame, delay: str = "1 hour") -> DataFrame:
    """``(window, tx_id, edges)``: the day's graph of each key as a set."""
    edge = vocab.edge_name(F.least("src", "dst"), F.greatest("src", "dst"))
    rows = stream.withWatermark("ts", delay).where("src != dst")
    return rows.groupBy(F.window("ts", "1 day"), "tx_id").agg(F.sort_array(F.collect_set(edge)).alias("edges"))


def sessions(stream: DataFrame, gap: str = "30 minutes", delay: str = "1 hour") -> DataFrame:
    """``(session_window, tx_id, n)``: runs of a key's rows without a gap."""
    rows = stream.withWatermark("ts", delay)
    return rows.groupBy(F.session_window("ts", gap), "tx_id").agg(F.count("*").alias("n"))


class WindowCounts(StatefulProcessor):
    """For each edge its counts of the latest ``width`` batches, as a tree node keeps them.

    Emits the edge's support in the window that ends with the newest batch it has seen.
    """

    def __init__(self, width: int = 5):
        self.width = width

    def init(self, handle: StatefulProcessorHandle) -> None:
        self.counts = handle.getMapState("counts", "batch long", "n long")

    def handleInputRows(self, key, rows: Iterator[pd.DataFrame], timerValues) -> Iterator[pd.DataFrame]:  # noqa: N802, N803
        held = {k[0]: v[0] for k, v in self.counts.iterator()}
        for pdf in rows:
            for b, n in pdf.groupby("batch_id").size().items():
                held[int(b)] = held.get(int(b), 0) + int(n)
        newest = max(held)
        for b in list(held):
            if b <= newest - self.width:
                del held[b]
                if self.counts.containsKey((b,)):
                    self.counts.removeKey((b,))
            else:
                self.counts.updateValue((b,), (held[b],))
        yield pd.DataFrame({"edge": [key[0]], "newest": [newest], "support": [sum(held.values())]})

    def close(self) -> None:
        pass


def edge_counts(stream: DataFrame, width: int = 5) -> DataFrame:
    """``(edge, newest, support)`` in update mode from rows with ``batch_id``; needs the RocksDB state store."""
    edge = vocab.edge_name(F.least("src", "dst"), F.greatest("src", "dst"))
    rows = stream.where("src != dst").select(edge.alias("edge"), F.col("batch_id").cast("long"))
    return rows.groupBy("edge").transformWithStateInPandas(WindowCounts(width), "edge string, newest long, support long", "Update", "None")
