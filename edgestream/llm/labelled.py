"""Bounded labelled samples for the classifiers."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def fold(key: Column, folds: int) -> Column:
    """crc32 of the id as text, modulo ``folds``; a null id counts as empty text."""
    return F.pmod(F.crc32(F.coalesce(key.cast("string"), F.lit("")).cast("binary")), F.lit(folds))


def sample(docs: DataFrame, labels: DataFrame, label: str, eligible: Column, bound: int) -> DataFrame:
    """``(doc_id, text, label)`` of at most ``bound`` labelled rows, those with the least hash of their id.

    The ids are few by construction, so they're broadcast and no text is shuffled.
    Rows with a null id or label, and ids whose labels contradict each other, are left out.
    """
    spark = docs.sparkSession
    own = (
        labels.where(F.col("doc_id").isNotNull() & F.col(label).isNotNull() & eligible)
        .groupBy("doc_id").agg(F.min(label).alias("low"), F.max(label).alias("high")).where("low = high")
        .select("doc_id", F.col("low").cast("int").alias("label"), F.xxhash64(F.col("doc_id"), F.lit(label)).alias("h"))
        .orderBy("h", "doc_id").limit(bound)
    )
    few = own.select("doc_id", "label")
    few = spark.createDataFrame(few.collect(), few.schema)
    return docs.select("doc_id", "text").join(F.broadcast(few), "doc_id")
