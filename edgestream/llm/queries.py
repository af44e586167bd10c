"""The queries of this subpackage, one for each operator, with production parameters."""

from __future__ import annotations

from edgestream import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from edgestream.llm import bpe, fingerprints, html_text, labelled, line_dedup, mixing, near_dup, neighbours, quality, token_files, toxicity
from edgestream.session import drop_path, save, scratch, table

MULTI = "byte_bpe_multi_50k.tiktoken"
#: Free in the rank files, so it serves as end of document.
END_OF_DOCUMENT = 50256


def op10_bpe(spark: SparkSession, sf_dir: str) -> DataFrame:
    return bpe.digests(table(spark, sf_dir, "documents"), _tokenizer_assets.path(MULTI), _tokenizer_assets.PATTERN)


def op7_token_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Encode every document into flat token files, then count the tokens of each from the files alone."""
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    folder = scratch(spark, "token-files")
    placed = save(token_files.write_encoded(docs, folder, _tokenizer_assets.path(MULTI), _tokenizer_assets.PATTERN, END_OF_DOCUMENT), "token-places")
    counted = token_files.count_tokens(spark, folder, END_OF_DOCUMENT).withColumn("file", F.element_at(F.split("path", "/"), -1))
    out = placed.hint("merge").join(counted, ["file", "ordinal"]).select("doc_id", "file", "ordinal", F.col("start").alias("start_token"), "n_tokens", "closed")
    out = save(out.withColumn("file", F.sha1("file")), "token-counts")
    drop_path(spark, folder)
    return out.select("doc_id", "n_tokens", "closed")


def op1_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs, labels = table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels")
    held = labelled.fold(F.col("doc_id"), 3) == 1
    model = toxicity.fit(docs, labels, "toxic", ~held)
    scored = model.score(docs.select("doc_id", "text"))
    return scored.select("doc_id", held.alias("held_out"), "score", (F.col("score") >= 0.7).cast("int").alias("predicted"))


def op2_mix(spark: SparkSession, sf_dir: str) -> DataFrame:
    return mixing.mix(table(spark, sf_dir, "documents"))


def op4_main_text(spark: SparkSession, sf_dir: str) -> DataFrame:
    model = html_text.fit(html_text.labelled_pages())
    out = model.extract(table(spark, sf_dir, "pages").select("page_id", "url", "html"))
    return out.select("page_id", "url", "text", F.char_length("text").cast("long").alias("n_chars"))


def op6_fingerprints(spark: SparkSession, sf_dir: str) -> DataFrame:
    return fingerprints.edited_pairs(table(spark, sf_dir, "documents"))


def op8_nearest(spark: SparkSession, sf_dir: str) -> DataFrame:
    return neighbours.search(table(spark, sf_dir, "embeddings"), F.col("vec_id") % 50 == 0)


def op9_line_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = line_dedup.drop_lines(table(spark, sf_dir, "documents").select("doc_id", "text"))
    return out.select("doc_id", "n_lines", "n_dropped", F.char_length("text").cast("long").alias("n_chars"), F.sha2("text", 256).alias("text_sha256"))


def op3_near_duplicates(spark: SparkSession, sf_dir: str) -> DataFrame:
    return near_dup.near_duplicates(table(spark, sf_dir, "documents"), words=4)


def op5_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs, labels = table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels")
    held = labelled.fold(F.col("doc_id"), 5) == 0
    model = quality.fit(docs, labels, "quality", ~held)
    scored = model.score(docs.select("doc_id", "text"))
    return scored.select("doc_id", held.alias("held_out"), "score", (F.col("score") >= 0.3).cast("int").alias("predicted"))


def queries() -> dict:
    return {"op1_toxicity": op1_toxicity, "op2_mix": op2_mix, "op3_near_duplicates": op3_near_duplicates, "op4_main_text": op4_main_text, "op5_quality": op5_quality, "op6_fingerprints": op6_fingerprints, "op10_bpe": op10_bpe, "op7_token_counts": op7_token_counts, "op8_nearest": op8_nearest, "op9_line_dedup": op9_line_dedup}


#: Distinct shingles of four words, all pairs that share one, and the least document in reach.
_OP3 = """WITH RECURSIVE w AS (SELECT doc_id, regexp_extract_all(translate(text, 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\\x20\\x09-\\x0D]+') AS h FROM documents WHERE text IS NOT NULL),
s AS (SELECT DISTINCT doc_id, array_to_string(h[i:i + 3], ' ') AS g FROM (SELECT doc_id, h, unnest(range(1, greatest(len(h) - 3, 1) + 1)) AS i FROM w WHERE len(h) > 0)),
n AS (SELECT doc_id, count(*) AS n FROM s GROUP BY doc_id),
p AS (SELECT x.doc_id AS a, y.doc_id AS b, count(*) AS c FROM s x JOIN s y ON x.g = y.g AND x.doc_id < y.doc_id GROUP BY 1, 2),
l AS (SELECT a, b FROM p JOIN n x ON x.doc_id = a JOIN n y ON y.doc_id = b WHERE 100 * c >= 80 * (x.n + y.n - c)),
z AS (SELECT a, b FROM l UNION ALL SELECT b, a FROM l),
r AS (SELECT doc_id AS v, doc_id AS m FROM documents UNION SELECT z.b, r.m FROM r JOIN z ON z.a = r.v)
SELECT r.v AS doc_id, coalesce(any_value(n.n), 0) AS n_shingles, min(r.m) AS component_id, r.v = min(r.m) AS kept FROM r LEFT JOIN n ON n.doc_id = r.v GROUP BY r.v"""


def oracle_sql() -> dict[str, str]:
    return {"op3_near_duplicates": _OP3}
