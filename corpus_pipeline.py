"""The corpus pipeline: quality rules, exact dedup, near-dedup by SimHash and the byte-position index, mixing, byte-level BPE."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from tastegrid.llm import byte_bpe, exact_dedup, line_quality, mixing, shingle_dedup
from tastegrid.llm.shared import discard, discard_since, give_back_heaps, made_so_far, read_table, written

ORACLE_SQL = None


def quality_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the line rules keep, without their failing lines."""
    return line_quality.cleaned(docs)


def exact_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group of equal texts."""
    return exact_dedup.deduplicated(docs)


def near_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each component of near copies: SimHash, byte-position index and count over five-word shingles, then Jaccard 0.8 or more, verified."""
    give_back_heaps(spark)
    return shingle_dedup.near_deduplicated(docs)


def mixing_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Each document as often as the mix takes it."""
    give_back_heaps(spark)
    return mixing.mixed(docs)


def bpe_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Number and digest of each document's token ids, and the digest of what they decode to."""
    give_back_heaps(spark)
    return written(byte_bpe.digests(docs, *byte_bpe.public_files()), "bpe-digests")


STAGES: list[tuple[str, Callable[[SparkSession, DataFrame, str], DataFrame]]] = [
    ("quality_rules", quality_stage),
    ("exact_dedup", exact_stage),
    ("near_dedup", near_stage),
    ("mixing", mixing_stage),
    ("byte_bpe", bpe_stage),
]


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Each stage is written as Parquet and read again as the documents of the next. Tables that a stage made on its way, and the
    stage before, are removed as soon as it is written."""
    docs, before = read_table(spark, sf_dir, "documents"), None
    for name, stage in STAGES:
        mark = made_so_far()
        docs = written(stage(spark, docs, sf_dir), f"stage-{name}")
        discard_since(mark, docs)
        if before is not None:
            discard(before)
        before = docs
    return docs
