"""Token counts of flat, unindexed token files by a scan for end-of-document identifiers.

A file is a run of little-endian unsigned integers; every document ends with the
separator. Files are cut into blocks at fixed byte offsets; a task reads its block
and finds all separators with one vectorised comparison. Where a document crosses
blocks, a prefix scan over block summaries (tokens, separators, last separator)
gives each block what came before it. The scan has two levels, blocks within
superblocks and superblocks within a file, so one huge file is no single task.

Defined cases: an empty file has no documents; tokens after the last separator are
a last document with ``closed`` false; two separators in a row are a document of no
tokens; a trailing part of an identifier raises ValueError. Null ids are written as
a document of no tokens.
"""

from __future__ import annotations

import uuid
from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F


def _store(path: str):
    from pyarrow import fs

    return fs.FileSystem.from_uri(path if "://" in path or not path.startswith("file:") else "file://" + path[5:])


def write_token_files(df: DataFrame, folder: str, separator: int, width: int = 2, key: str = "doc_id", ids: str = "ids") -> DataFrame:
    """Write ``ids`` of every row to flat files, one for each task, and return ``(file, ordinal, key)``.

    A task writes under a name of its own attempt and returns that name, so a
    repeated or speculative task never mixes with another; the caller scans only
    the names returned by the attempts that counted.
    """
    kind = {2: "<u2", 4: "<u4"}[width]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        store, root = _store(folder)
        store.create_dir(root, recursive=True)
        name = f"tokens-{uuid.uuid4().hex}.bin"
        n = 0
        with store.open_output_stream(f"{root}/{name}") as out:
            for batch in batches:
                rows = batch.num_rows
                if not rows:
                    continue
                lists = batch.column(1)
                lengths = lists.value_lengths().fill_null(0).to_numpy(zero_copy_only=False).astype(np.int64)
                flat = lists.flatten().to_numpy(zero_copy_only=False)
                if flat.size and (flat.max() >= 1 << (8 * width) or flat.min() < 0 or (flat == separator).any()):
                    raise ValueError("an id is the separator or doesn't fit the width")
                ends = np.cumsum(lengths)
                out.write(np.insert(flat.astype(kind), ends, np.array(separator, kind)).tobytes())
                yield pa.RecordBatch.from_arrays(
                    [pa.array([name] * rows), pa.array(np.arange(n, n + rows)), batch.column(0)], names=["file", "ordinal", key]
                )
                n += rows

    schema = f"file string, ordinal long, {key} {df.schema[key].dataType.simpleString()}"
    return df.select(key, ids).mapInArrow(run, schema)


def write_encoded(df: DataFrame, folder: str, path: str, pattern: str, separator: int, width: int = 2, key: str = "doc_id", text: str = "text") -> DataFrame:
    """Encode ``text`` and write its ids in one pass, as ``write_token_files`` does: ids stay in the worker."""
    from edgestream.llm import bpe

    kind = {2: "<u2", 4: "<u4"}[width]
    raw = df.sparkSession.sparkContext.broadcast(bpe._raw(path))

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        enc = bpe._encoder(raw.value, pattern)
        store, root = _store(folder)
        store.create_dir(root, recursive=True)
        name, n = f"tokens-{uuid.uuid4().hex}.bin", 0
        end = np.array([separator], kind).tobytes()
        with store.open_output_stream(f"{root}/{name}") as out:
            for pdf in batches:
                for t in pdf[text]:
                    ids = enc.encode(t)
                    if len(ids) and (ids.max() >= 1 << (8 * width) or (ids == separator).any()):
                        raise ValueError("an id is the separator or doesn't fit the width")
                    out.write(ids.astype(kind).tobytes())
                    out.write(end)
                yield pd.DataFrame({"file": name, "ordinal": np.arange(n, n + len(pdf)), key: pdf[key]})
                n += len(pdf)

    return df.select(key, text).mapInPandas(run, f"file string, ordinal long, {key} {df.schema[key].dataType.simpleString()}")


def blocks(spark: SparkSession, folder: str, block_bytes: int) -> DataFrame:
    """``(path, block, start, length)`` of all token files below ``folder``; contents aren't read."""
    files = spark.read.format("binaryFile").option("pathGlobFilter", "*.bin").load(folder).select("path", F.col("length").alias("size"))
    return (
        files.where("size > 0")
        .withColumn("block", F.explode(F.sequence(F.lit(0).cast("long"), F.expr(f"(size - 1) div {block_bytes}"))))
        .select("path", "block", (F.col("block") * block_bytes).alias("start"), F.least(F.lit(block_bytes), F.col("size") - F.col("block") * block_bytes).alias("length"))
    )


def find_separators(df: DataFrame, separator: int, width: int) -> DataFrame:
    """For every block, its number of tokens and the positions of its separators within the file."""
    kind = {2: "<u2", 4: "<u4"}[width]

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for pdf in batches:
            for path, block, start, length in zip(pdf.path, pdf.block, pdf.start, pdf.length, strict=True):
                if length % width:
                    raise ValueError(f"{path} ends within an identifier")
                store, at = _store(path)
                with store.open_input_file(at) as f:
                    ids = np.frombuffer(f.read_at(int(length), int(start)), kind)
                seps = np.flatnonzero(ids == separator) + int(start) // width
                yield pd.DataFrame({"path": [path], "block": [block], "n": [len(ids)], "start": [int(start) // width], "seps": [seps]})

    return df.mapInPandas(run, "path string, block long, n long, start long, seps array<long>")


def count_tokens(spark: SparkSession, folder: str, separator: int, width: int = 2, block_bytes: int = 4 << 20, fan: int = 512) -> DataFrame:
    """``(path, ordinal, start, n_tokens, closed)`` of every document of the token files below ``folder``."""
    if block_bytes % width:
        raise ValueError("a block must hold whole identifiers")
    todo = blocks(spark, folder, block_bytes).repartition(F.col("path"), F.col("block"))
    found = find_separators(todo, separator, width).withColumn("super", F.expr(f"block div {fan}"))
    summary = found.select(
        "path", "super", "block", "n", "start", "seps", F.size("seps").cast("long").alias("k"), F.expr("try_element_at(seps, -1)").alias("last")
    )
    # Positions grow along a file, so the last separator so far is the greatest.
    inside = W.partitionBy("path", "super").orderBy("block").rowsBetween(W.unboundedPreceding, -1)
    local = summary.withColumn("k0", F.coalesce(F.sum("k").over(inside), F.lit(0))).withColumn("last0", F.max("last").over(inside))
    tops = summary.groupBy("path", "super").agg(F.sum("k").alias("ks"), F.max("last").alias("lasts"), F.max(F.col("start") + F.col("n")).alias("ends"))
    before = W.partitionBy("path").orderBy("super").rowsBetween(W.unboundedPreceding, -1)
    whole = W.partitionBy("path")
    tops = tops.select(
        "path", "super", F.coalesce(F.sum("ks").over(before), F.lit(0)).alias("k1"), F.max("lasts").over(before).alias("last1"),
        F.max("ends").over(whole).alias("tokens"),
    )
    joined = local.join(tops, ["path", "super"]).select(
        "path", "seps", (F.col("k0") + F.col("k1")).alias("ordinal0"), (F.coalesce("last0", "last1", F.lit(-1)) + 1).alias("first"),
        F.expr("CASE WHEN start + n = tokens THEN tokens END").alias("tokens"),
    )
    # The last block also closes what follows the last separator.
    left = F.expr("tokens IS NOT NULL AND coalesce(try_element_at(seps, -1) + 1, first) < tokens")
    ends = joined.withColumn("open", left).withColumn("seps", F.when(F.col("open"), F.concat("seps", F.array("tokens"))).otherwise(F.col("seps")))
    starts = F.expr("concat(array(first), transform(slice(seps, 1, greatest(size(seps) - 1, 0)), x -> x + 1))")
    docs = ends.where(F.size("seps") > 0).select("path", "ordinal0", "open", F.size("seps").alias("m"), F.posexplode(F.arrays_zip(starts.alias("a"), F.col("seps").alias("z"))).alias("i", "d"))
    return docs.select(
        "path", (F.col("ordinal0") + F.col("i")).alias("ordinal"), F.col("d.a").alias("start"), (F.col("d.z") - F.col("d.a")).alias("n_tokens"),
        (~(F.col("open") & (F.col("i") == F.col("m") - 1))).alias("closed"),
    )
