"""The bit matrix: non-zero 64-bit words of edges by transactions, a folder for each batch.

A column is numbered within its batch and lane, so a slide drops a folder and adds one
and renumbers nothing. ``lanes`` spreads the numbering of a large batch; one lane gives
the contiguous columns of a printed matrix.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from edgestream import vocab
from edgestream.session import drop_path, save

#: Edges up to which the vocabulary goes to every task.
FEW = 4096


def columns(cleaned: DataFrame, lanes: int = 1) -> DataFrame:
    """``(batch_id, tx_id, lane, pos)``: the column of each transaction, the same however often it is computed."""
    tx = cleaned.select("batch_id", "tx_id").distinct().withColumn("lane", F.pmod(F.xxhash64("tx_id"), F.lit(lanes)).cast("int") if lanes > 1 else F.lit(0))
    return tx.withColumn("pos", F.row_number().over(W.partitionBy("batch_id", "lane").orderBy("tx_id")) - 1)


def build(cleaned: DataFrame, vocabulary: DataFrame, lanes: int = 1) -> DataFrame:
    """``(batch_id, lane, word, edge_id, bits)``: one pass over the stream; zero words are not kept."""
    placed = cleaned.join(columns(cleaned, lanes), ["batch_id", "tx_id"]).join(vocabulary.select("edge", "edge_id"), "edge")
    bit = F.expr("shiftleft(1L, cast(pos % 64 AS int))")
    return placed.groupBy("batch_id", "lane", F.expr("pos div 64").alias("word"), "edge_id").agg(F.bit_or(bit).alias("bits"))


def placed(graphs: DataFrame) -> DataFrame:
    """``graphs`` with ``pos``, the column within the batch: the places of ``vocab.graphs``, less those before the batch.

    A batch may lie in several partitions of the writer, so the counts of its earlier ones are added.
    """
    part = F.shiftright("at", 33)
    spans = graphs.groupBy("batch_id", part.alias("part")).agg(F.min("at").alias("first"), F.count("*").alias("n"))
    before = F.coalesce(F.sum("n").over(W.partitionBy("batch_id").orderBy("part").rowsBetween(W.unboundedPreceding, -1)), F.lit(0))
    spans = save(spans.select("batch_id", "part", (F.col("first") - before).alias("base")), "spans")
    return graphs.withColumn("part", part).join(spans, ["batch_id", "part"]).withColumn("pos", F.col("at") - F.col("base")).drop("part", "base")


def build_whole(graphs: DataFrame, vocabulary: DataFrame, m: int) -> DataFrame:
    """As ``build`` with one lane, from whole graphs: their rows aren't moved before they are words."""
    bit = F.expr("shiftleft(1L, cast(pos % 64 AS int))").alias("bit")
    rows = placed(graphs.where("tx_id IS NOT NULL")).select("batch_id", F.lit(0).alias("lane"), F.expr("pos div 64").alias("word"), bit, "own")
    names = vocabulary.select("edge", "edge_id")
    rows = vocab.edges_of(rows, "batch_id", "lane", "word", "bit").drop("src", "dst")
    if m <= FEW:
        keys = ["batch_id", "lane", "word", "edge_id"]
        return rows.join(F.broadcast(names), "edge").groupBy(*keys).agg(F.bit_or("bit").alias("bits"))
    # Words are added up where their edge met its number.
    words = rows.join(names, "edge").groupBy("batch_id", "lane", "word", "edge", "edge_id").agg(F.bit_or("bit").alias("bits"))
    return words.drop("edge")


def sizes(graphs: DataFrame) -> DataFrame:
    """``(batch_id, columns)`` from whole graphs."""
    return graphs.groupBy("batch_id").agg(F.count("*").alias("columns"))


def boundaries(cleaned: DataFrame) -> DataFrame:
    """``(batch_id, columns, last_column)``: one boundary a batch, for all rows of the matrix."""
    return added(sizes(cleaned.select("batch_id", "tx_id").distinct()))


def added(sizes: DataFrame) -> DataFrame:
    """``sizes`` with ``last_column``."""
    return sizes.withColumn("last_column", F.sum("columns").over(W.orderBy("batch_id").rowsBetween(W.unboundedPreceding, W.currentRow)))


def row_sums(bits: DataFrame) -> DataFrame:
    """``(edge_id, support)``: ones in each row."""
    return bits.groupBy("edge_id").agg(F.sum(F.bit_count("bits")).alias("support"))


def cells(bits: DataFrame) -> DataFrame:
    """``(batch_id, lane, pos, edge_id)`` of the ones: the matrix by columns."""
    at = F.filter(F.sequence(F.lit(0), F.lit(63)), lambda i: F.expr("bits").bitwiseAND(F.call_function("shiftleft", F.lit(1).cast("long"), i)) != 0)
    return bits.select("batch_id", "lane", "edge_id", "word", F.explode(at).alias("i")).select("batch_id", "lane", (F.col("word") * 64 + F.col("i")).alias("pos"), "edge_id")


def show_rows(bits: DataFrame, bounds: DataFrame) -> DataFrame:
    """``(edge_id, row)``: rows as text of a one-lane matrix, oldest batch first. For small matrices."""
    before = bounds.select("batch_id", (F.col("last_column") - F.col("columns")).alias("base"))
    total = bounds.agg(F.max("last_column").alias("total"))
    ones = cells(bits).join(F.broadcast(before), "batch_id").groupBy("edge_id").agg(F.collect_set((F.col("pos") + F.col("base"))).alias("ones"))
    line = F.array_join(F.transform(F.sequence(F.lit(0).cast("long"), F.col("total") - 1), lambda i: F.array_contains("ones", i).cast("int").cast("string")), "")
    return ones.crossJoin(F.broadcast(total)).select("edge_id", line.alias("row"))


def show_columns(bits: DataFrame, vocabulary: DataFrame) -> DataFrame:
    """``(batch_id, pos, column)``: columns as text over the whole vocabulary. For small matrices."""
    every = F.broadcast(vocabulary.agg(F.sort_array(F.collect_list("edge_id")).alias("every")))
    ones = cells(bits).groupBy("batch_id", "pos").agg(F.collect_set("edge_id").alias("ones")).crossJoin(every)
    return ones.select("batch_id", "pos", F.array_join(F.transform("every", lambda e: F.array_contains("ones", e).cast("int").cast("string")), "").alias("column"))


class Store:
    """The matrix on disk: ``bits/batch_id=...`` and ``batches/batch_id=...`` below ``path``."""

    def __init__(self, spark: SparkSession, path: str, window: int):
        self.spark, self.path, self.window = spark, path.rstrip("/"), window

    def append(self, cleaned: DataFrame, vocabulary: DataFrame, lanes: int = 1) -> None:
        """Write the batches of ``cleaned``. Writing a batch again replaces it, so a replay changes nothing.

        A batch that ``expire`` would drop at once isn't written.
        """
        options = {"partitionOverwriteMode": "dynamic"}
        newest = [*self.batches()[-1:], *(r[0] for r in cleaned.agg(F.max("batch_id")).collect() if r[0] is not None)]
        if newest:
            cleaned = cleaned.where(F.col("batch_id") > max(newest) - self.window)
        build(cleaned, vocabulary, lanes).write.mode("overwrite").options(**options).partitionBy("batch_id").parquet(f"{self.path}/bits")
        sizes = cleaned.select("batch_id", "tx_id").distinct().groupBy("batch_id").agg(F.count("*").alias("columns"))
        sizes.write.mode("overwrite").options(**options).partitionBy("batch_id").parquet(f"{self.path}/batches")

    def batches(self) -> list[int]:
        """Committed batch ids in order: a directory listing, a value for each batch."""
        jvm = self.spark.sparkContext._jvm
        p = jvm.org.apache.hadoop.fs.Path(f"{self.path}/batches")
        fs = p.getFileSystem(self.spark.sparkContext._jsc.hadoopConfiguration())
        if not fs.exists(p):
            return []
        names = [f.getPath().getName() for f in fs.listStatus(p)]
        return sorted(int(n.split("=")[1]) for n in names if n.startswith("batch_id="))

    def expire(self) -> list[int]:
        """Drop the folders of batches that left the window; nothing else is touched."""
        ids = self.batches()
        old = [b for b in ids if b <= ids[-1] - self.window] if ids else []
        for b in old:
            drop_path(self.spark, f"{self.path}/bits/batch_id={b}")
            drop_path(self.spark, f"{self.path}/batches/batch_id={b}")
        return old

    def read(self, last: int | None = None) -> DataFrame:
        """Bits of the window that ends with batch ``last`` (the newest); the literal range prunes folders."""
        last = self.batches()[-1] if last is None else last
        rows = self.spark.read.parquet(f"{self.path}/bits")
        return rows.where((F.col("batch_id") > last - self.window) & (F.col("batch_id") <= last)).withColumn("batch_id", F.col("batch_id").cast("long"))

    def n_tx(self, last: int | None = None) -> int:
        last = self.batches()[-1] if last is None else last
        rows = self.spark.read.parquet(f"{self.path}/batches").where((F.col("batch_id") > last - self.window) & (F.col("batch_id") <= last))
        return rows.agg(F.sum("columns")).head()[0] or 0
