"""A training-data pipeline over ``documents``: quality, repeated lines, near-duplicates, mixing, tokens.

Each stage takes what the one before has kept, written and read again.
"""

from __future__ import annotations

from edgestream import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from edgestream.llm import bpe, labelled, line_dedup, mixing, near_dup, quality
from edgestream.session import save, ship, table

#: Documents of a lower probability of good quality go.
LEAST_QUALITY = 0.3


def good_quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Operator 5. Fitted on labelled documents whose crc32 fold isn't held out."""
    ship(spark)
    own = table(spark, sf_dir, "documents")
    model = quality.fit(own, table(spark, sf_dir, "labels"), "quality", labelled.fold(F.col("doc_id"), 5) != 0)
    return model.score(docs, out="_score").where(F.col("_score") >= LEAST_QUALITY).select(*docs.columns)


def without_repeated_lines(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Operator 9. ``n_chars`` follows the text."""
    out = line_dedup.drop_lines(docs)
    return out.withColumn("n_chars", F.char_length("text").cast("long")).select(*docs.columns)


def without_near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Operator 3, on shingles of five words."""
    ship(spark)
    return near_dup.keep_first(docs, words=5, per_cent=80).select(*docs.columns)


def mixed_sources(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Operator 2. Documents appear as often as the mix takes them; a written table keeps no order of rows."""
    out = mixing.mixed(docs)
    return out.withColumn("n_chars", F.char_length("text").cast("long")).select(*docs.columns)


def tokens(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Operator 10. Ids of every text, and whether decoding them gives it back."""
    ship(spark)
    return bpe.encode_checked(docs, _tokenizer_assets.path("byte_bpe_multi_50k.tiktoken"), _tokenizer_assets.PATTERN)


STAGES = [
    ("quality", good_quality),
    ("line_dedup", without_repeated_lines),
    ("near_dup", without_near_duplicates),
    ("mixing", mixed_sources),
    ("tokens", tokens),
]

#: A fitted model decides the first stage, so SQL can't express the rows; tests compare with brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    for k, (name, stage) in enumerate(STAGES):
        docs = stage(spark, docs, sf_dir)
        if k < len(STAGES) - 1:
            docs = save(docs, name)
    return docs


def queries() -> dict:
    return {"pipeline": run}


def oracle_sql() -> dict[str, str]:
    return {"pipeline": ORACLE_SQL} if ORACLE_SQL else {}
