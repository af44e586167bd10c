"""Cost and accuracy measures."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from edgestream.capture import bitmatrix, pointertable, windowtree


def diff(a: DataFrame, b: DataFrame, on: tuple = ("pattern", "support")) -> DataFrame:
    """``(only_a, only_b)``: sizes of the differences of two results (Q1)."""
    both = a.select(*on).withColumn("_a", F.lit(1)).join(b.select(*on).withColumn("_b", F.lit(1)), list(on), "full_outer")
    return both.agg(F.count_if(F.col("_b").isNull()).alias("only_a"), F.count_if(F.col("_a").isNull()).alias("only_b"))


def fp_fn(approx: DataFrame, exact: DataFrame, on: str = "pattern") -> DataFrame:
    """``(n_approx, n_exact, false_positives, false_negatives, precision, recall)`` (Q2)."""
    both = approx.select(on).withColumn("_a", F.lit(1)).join(exact.select(on).withColumn("_e", F.lit(1)), on, "full_outer")
    n = both.agg(F.count("_a").alias("n_approx"), F.count("_e").alias("n_exact"), F.count_if(F.col("_e").isNull()).alias("false_positives"), F.count_if(F.col("_a").isNull()).alias("false_negatives"))
    hits = F.col("n_approx") - F.col("false_positives")
    return n.withColumns({"precision": hits / F.col("n_approx"), "recall": hits / F.col("n_exact")})


def space(cleaned: DataFrame, vocabulary: DataFrame, bits: DataFrame) -> DataFrame:
    """``(measure, value)``: matrix, pointer and tree sizes of one window (Q3-Q5)."""
    n_tx = cleaned.select("batch_id", "tx_id").distinct().count()
    batches = [r[0] for r in cleaned.select("batch_id").distinct().orderBy("batch_id").collect()]  # the window's batches
    m = vocabulary.count()
    ones = bits.agg(F.sum(F.bit_count("bits"))).head()[0] or 0
    ptr = pointertable.build(cleaned, vocabulary)
    tree = windowtree.build(windowtree.transactions(cleaned, vocabulary), batches)
    values = [
        ("edges", m), ("transactions", n_tx), ("matrix_bits", m * n_tx), ("matrix_boundaries", len(batches)), ("matrix_words", bits.count()),
        ("ones", ones), ("pointers", ptr.count()), ("pointer_bits", ptr.count() * 64), ("pointer_boundaries", m * len(batches)), ("tree_nodes", tree.count()), ("tree_counts", tree.count() * len(batches)),
    ]
    return cleaned.sparkSession.createDataFrame([(k, int(v)) for k, v in values], "measure string, value long")


def profile(found: DataFrame) -> DataFrame:
    """Number of sets of each size (Q10)."""
    return found.groupBy("size").agg(F.count("*").alias("n"))


def stream_profile(cleaned: DataFrame) -> DataFrame:
    """Transactions, edges, vertices, mean and longest transaction, density (Q11)."""
    per_tx = cleaned.groupBy("batch_id", "tx_id").agg(F.count("*").alias("len"))
    t = per_tx.agg(F.count("*").alias("n_tx"), F.sum("len").alias("ones"), F.max("len").alias("longest"))
    m = cleaned.agg(F.count_distinct("edge").alias("n_edges"))
    v = cleaned.select(F.explode(F.array("src", "dst")).alias("v")).agg(F.count_distinct("v").alias("n_vertices"))
    return t.crossJoin(m).crossJoin(v).select("n_tx", "n_edges", "n_vertices", "longest", "ones", F.round(F.col("ones") / F.col("n_tx"), 6).alias("mean_length"), F.round(F.col("ones") / (F.col("n_tx") * F.col("n_edges")), 9).alias("density"))


def row_sums(bits: DataFrame, vocabulary: DataFrame) -> DataFrame:
    return bitmatrix.row_sums(bits).join(vocabulary.select("edge_id", "edge"), "edge_id").select("edge", F.col("support").cast("long").alias("support"))


def pruned_ratio(found: DataFrame, kept: DataFrame) -> DataFrame:
    """``(n_found, n_kept, removed)``: sets that a filter takes away after mining (Q9)."""
    return found.agg(F.count("*").alias("n_found")).crossJoin(kept.agg(F.count("*").alias("n_kept"))).withColumn("removed", F.col("n_found") - F.col("n_kept"))


def ablate_deferred(stream: DataFrame, lasts: list[int], w: int, minsup: float, max_edges: int) -> DataFrame:
    """``(way, windows, seconds)``: mining each window from a kept matrix, or from the stream read again each time."""
    import time

    from edgestream.engine import Window

    spark = stream.sparkSession
    t = time.time()
    for last in lasts:
        Window.capture(stream, last, w).mine("m5", minsup, max_edges).count()
    again = time.time() - t
    t = time.time()
    whole = Window.capture(stream)
    for last in lasts:
        inside = (F.col("batch_id") > last - w) & (F.col("batch_id") <= last)
        Window(whole.cleaned.where(inside), whole.vocabulary, whole.bits.where(inside), whole.cleaned.where(inside).select("batch_id", "tx_id").distinct().count()).mine("m5", minsup, max_edges).count()
    return spark.createDataFrame([("read again", len(lasts), again), ("kept", len(lasts), time.time() - t)], "way string, windows int, seconds double")


def spark_costs(spark, event_log: str) -> DataFrame:
    """``(tasks, shuffle_mb, spill_mb, peak_mb, cpu_s)`` of a run from its event log (Q12)."""
    metrics = "struct<`Executor CPU Time`: bigint, `Peak Execution Memory`: bigint, `Disk Bytes Spilled`: bigint, `Shuffle Write Metrics`: struct<`Shuffle Bytes Written`: bigint>>"
    rows = spark.read.schema(f"Event string, `Task Metrics` {metrics}").json(event_log).where("Event = 'SparkListenerTaskEnd'").select(F.col("Task Metrics").alias("m"))
    mb = lambda c: F.round(c / 1e6, 3)
    return rows.agg(
        F.count("*").alias("tasks"), mb(F.sum(F.col("m")["Shuffle Write Metrics"]["Shuffle Bytes Written"])).alias("shuffle_mb"), mb(F.sum(F.col("m")["Disk Bytes Spilled"])).alias("spill_mb"),
        mb(F.max(F.col("m")["Peak Execution Memory"])).alias("peak_mb"), F.round(F.sum(F.col("m")["Executor CPU Time"]) / 1e9, 3).alias("cpu_s"),
    )
