"""The registered queries of the training-data operators: each applies one operator to its whole table."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from . import arc_warc, byte_bpe, compaction, exact_dedup, html_main, line_quality, mixing, simhash, token_store, toxicity
from .shared import read_table


def op1_html_main_text(spark: SparkSession, sf_dir: str) -> DataFrame:
    return html_main.extract(read_table(spark, sf_dir, "pages"))


def op2_exact_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = exact_dedup.exact_dedup(read_table(spark, sf_dir, "documents"))
    return found.select("doc_id", "keep_id", "group_size", "kept", "text_sha256")


def op3_line_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    judged = line_quality.line_quality(read_table(spark, sf_dir, "documents"))
    return judged.select("doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "kept")


def op4_pivotal_mix(spark: SparkSession, sf_dir: str) -> DataFrame:
    drawn = mixing.mix(read_table(spark, sf_dir, "documents"))
    return drawn.select("doc_id", "size", "source_size", "target", "taken", "copies")


def op5_simhash_near_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return simhash.near_components(read_table(spark, sf_dir, "documents"))


def op7_byte_bpe(spark: SparkSession, sf_dir: str) -> DataFrame:
    return byte_bpe.digests(read_table(spark, sf_dir, "documents"), *byte_bpe.public_files())


def op10_token_store(spark: SparkSession, sf_dir: str) -> DataFrame:
    return token_store.stored_documents(read_table(spark, sf_dir, "documents"), token_store.public_file())


def op9_arc_to_warc(spark: SparkSession, sf_dir: str) -> DataFrame:
    return arc_warc.archived(read_table(spark, sf_dir, "pages"))


def op6_cnn_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = read_table(spark, sf_dir, "documents")
    return toxicity.toxicity(docs, toxicity.learn(docs, read_table(spark, sf_dir, "labels")))


def op8_size_tiered_shards(spark: SparkSession, sf_dir: str) -> DataFrame:
    return compaction.stored_rows(read_table(spark, sf_dir, "documents")).select("doc_id", "source", "n_chars", "text_sha256")


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    found = (op1_html_main_text, op2_exact_dedup, op3_line_quality, op4_pivotal_mix, op5_simhash_near_dedup, op6_cnn_toxicity, op7_byte_bpe, op8_size_tiered_shards, op9_arc_to_warc, op10_token_store)
    return {f.__name__: f for f in found}


def oracle_sql() -> dict[str, str]:
    """What DuckDB can express. The others are held against brute force, libraries or held-out labels in tests/llm."""
    return {"op2_exact_dedup": exact_dedup.SQL, "op3_line_quality": line_quality.SQL, "op8_size_tiered_shards": compaction.SQL, "op9_arc_to_warc": arc_warc.SQL}
