"""Registered queries of the training-data operators; thin digests of what the operators return."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from narrowreal.llm import bpe, decontaminate, fingerprint, html_text, line_dedup, near_duplicates, quality, token_store, toxicity, warc
from narrowreal.llm.common import cut, held_out, scratch_path, table


def op1_html_text(spark: SparkSession, sf_dir: str) -> DataFrame:
    """page_id, url, text and n_chars of every page; null or empty html gives an empty text."""
    return html_text.extract(table(spark, sf_dir, "pages"))


def op6_line_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    """doc_id, n_lines before, n_chars and text_sha256 after, of every document; null text counts as empty with no lines."""
    return line_dedup.report(table(spark, sf_dir, "documents"))


def op7_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    """doc_id, held_out, score and predicted of every document; null or empty text gets the model's bias. A null doc_id is held out of learning."""
    docs = table(spark, sf_dir, "documents")
    model = toxicity.train(docs, table(spark, sf_dir, "labels"))
    scored = toxicity.score(docs, model)
    return scored.select("doc_id", held_out(F.col("doc_id")).alias("held_out"), "score", (F.col("score") >= 0.5).cast("int").alias("predicted"))


def op2_near_duplicates(spark: SparkSession, sf_dir: str) -> DataFrame:
    """doc_id, n_shingles, component_id and kept of every document; a null doc_id is alone in a null component and kept."""
    found = near_duplicates.find(table(spark, sf_dir, "documents"), size=2, percent=80)
    return found.withColumn("kept", F.col("doc_id").eqNullSafe(F.col("component_id")))


def op3_fingerprint(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Fingerprints of every text and of its edited text; null text is empty, a null doc_id comes first."""
    return fingerprint.fingerprint_pairs(table(spark, sf_dir, "documents"))


def op4_warc(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Archives and sorted runs are written, the index is merged, and the rows come from the archives, each found by its index entry."""
    folder = scratch_path(spark, "warc")
    files = cut(warc.write(table(spark, sf_dir, "pages"), folder), "warc-files")
    index = warc.capture_index(spark, folder)
    return warc.read_indexed(folder, index).select("page_id", "payload_bytes", "payload_digest", "record_type", "refers_to")


def op5_token_store(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Ids of every text are written to the store, verified and read back as digests; null text is the end id alone."""
    folder = scratch_path(spark, "tokens")
    token_store.write(table(spark, sf_dir, "documents"), folder, tokenizer_text())
    return token_store.read_digests(spark, folder)


def tokenizer_text(path: str | None = None) -> str:
    """The tokenizer file of the queries; ``path`` names another."""
    if path is None:
        from narrowreal import _tokenizer_assets

        path = _tokenizer_assets.path("word_bpe_49k.json")
    with open(path, encoding="utf-8") as f:
        return f.read()


def op8_decontaminate(spark: SparkSession, sf_dir: str) -> DataFrame:
    """n_words, n_hit, n_items, items_sha256 and contaminated of every document; null text has no words and is clean."""
    return decontaminate.report(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark"))


def op9_bpe(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Ids of every text and the text decoded from them, as digests; null text has no ids."""
    return bpe.round_trip(table(spark, sf_dir, "documents"), bpe.Vocabulary(tokenizer_text()), ["doc_id"])


def op10_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    """doc_id, held_out, score and predicted of every document; null or empty text has a score too. A null doc_id is held out of learning."""
    docs = table(spark, sf_dir, "documents")
    machine = quality.train(docs, table(spark, sf_dir, "labels"))
    scored = quality.score(docs.select("doc_id", "text"), machine)
    return scored.select("doc_id", held_out(F.col("doc_id")).alias("held_out"), "score", (F.col("score") >= 0.3).cast("int").alias("predicted"))


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return {"op1_html_text": op1_html_text, "op2_near_duplicates": op2_near_duplicates, "op3_fingerprint": op3_fingerprint, "op4_warc": op4_warc, "op5_token_store": op5_token_store, "op6_line_dedup": op6_line_dedup, "op7_toxicity": op7_toxicity, "op8_decontaminate": op8_decontaminate, "op9_bpe": op9_bpe, "op10_quality": op10_quality}


OP4_SQL = """
WITH p AS (
  SELECT page_id, strlen(coalesce(html, '')) AS payload_bytes, sha256(coalesce(html, '')) AS payload_digest FROM pages
), f AS (SELECT *, CASE WHEN payload_bytes >= 100 THEN min(page_id) OVER (PARTITION BY payload_digest) ELSE page_id END AS first_id FROM p)
SELECT page_id, payload_bytes, payload_digest, CASE WHEN page_id = first_id THEN 'response' ELSE 'revisit' END AS record_type,
       CASE WHEN page_id <> first_id THEN first_id END AS refers_to
FROM f
"""


def oracle_sql() -> dict[str, str]:
    return {"op2_near_duplicates": near_duplicates.SQL, "op4_warc": OP4_SQL, "op6_line_dedup": line_dedup.SQL, "op8_decontaminate": decontaminate.SQL}
