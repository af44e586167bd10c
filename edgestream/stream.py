"""Dealing a stream of graphs into batches."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from edgestream.vocab import numbered


def assign_batches(stream: DataFrame, size: int | None = None, every: int | None = None, ts: str = "ts") -> DataFrame:
    """``stream`` with ``batch_id``: ``size`` graphs in order of ``tx_id``, or spans of ``every`` seconds of ``ts``.

    Graphs are numbered by ranges of their ids, so no task sees all of them.
    """
    if (size is None) == (every is None):
        raise ValueError("give either a size or a span")
    if every is not None:
        return stream.withColumn("batch_id", F.floor(F.unix_timestamp(ts) / every))
    order = numbered(stream.select("tx_id").distinct(), "tx_id", "_n").select("tx_id", F.expr(f"cast(_n div {size} AS long)").alias("batch_id"))
    return stream.drop("batch_id").join(order, "tx_id")
