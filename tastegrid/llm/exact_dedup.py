"""Exact dedup in two Bloom passes: the first finds slots of the filter that more than one row hits, the second sends only
rows whose slots are all such on to a shuffle. The rest are known to be alone and pass straight through.

Only DataFrame functions. Texts are equal when they are identical without white space. Of equal texts the row with the most
code points stays, then the smallest doc_id (null last), then, for rows that repeat both, any one of them.

What is shuffled: 8-byte slots in the first pass (summed on the map side, so a hot group counts once a task), and in the
second the narrow rows of possibly repeated hashes. Groups are reduced by an aggregate that is summed on the map side; rows
get their group's result by a join, which Spark splits where a group is hot. The filter is broadcast only if a count finds it
small; else narrow rows (hash, length, id) are joined with it by its word number. Texts never take that way: `deduplicated` reads
the documents again, and only rows that a second, bounded filter over the losers' keys does not clear are shuffled.

Defined cases. Null text counts as empty, and all empty texts are equal. A null doc_id is carried and can be kept. Repeated
rows: one stays. An empty table gives an empty table. Extra columns, whatever their names, are ignored here and kept as they are
by `deduplicated`.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .shared import discard, filter_words, hit_words, strip_ws, without, written

#: Bits of the filter for each row, and rows of the filter (of 64 bits each) up to which it is broadcast: 16 MB.
BITS_PER_ROW = 16
BROADCAST_WORDS = 1_000_000


def signature(text: Column) -> Column:
    """SHA-256 of the text without white space, as bytes."""
    return F.unhex(F.sha2(strip_ws(F.coalesce(text, F.lit(""))), 256))


def slots(sha: Column, bits: int) -> list[Column]:
    """The two slots of a signature in a filter of so many bits."""
    return [F.pmod(F.xxhash64(sha, F.lit(k)), F.lit(bits)) for k in (1, 2)]


def repeat_filter(rows: DataFrame, bits: int) -> DataFrame:
    """(word, mask): the slots that two or more rows hit."""
    hit = rows.select(F.explode(F.array(*slots(F.col("sha"), bits))).alias("slot"))
    return filter_words(hit.groupBy("slot").agg(F.count("*").alias("n")).filter("n > 1").select("slot"))


def possibly_repeated(rows: DataFrame, masks: DataFrame, bits: int) -> DataFrame:
    """rows with `hit`: whether both slots are in the filter."""
    few = masks.limit(BROADCAST_WORDS + 1).count() <= BROADCAST_WORDS
    return hit_words(rows, masks, slots(F.col("sha"), bits), few)


def bits_for(n_rows: int) -> int:
    return max(1 << 16, 1 << (BITS_PER_ROW * n_rows - 1).bit_length()) if n_rows else 1 << 16


def _keys(text: str, doc_id: str) -> dict[str, Column]:
    return {"sha": signature(F.col(text)), "n_chars": F.coalesce(F.length(text), F.lit(0)).cast("long"), "id": F.col(doc_id)}


def _tested(docs: DataFrame, text: str, doc_id: str) -> tuple[DataFrame, DataFrame]:
    """(narrow rows sha, n_chars, id, row, hit; groups _sha, best, group_size of those that may be repeated)."""
    rows = written(docs.select(*[c.alias(k) for k, c in _keys(text, doc_id).items()]).withColumn("row", F.monotonically_increasing_id()), "exact-signatures")
    bits = bits_for(rows.count())
    tested = possibly_repeated(rows, written(repeat_filter(rows, bits), "exact-filter"), bits)
    best = F.min(F.struct((-F.col("n_chars")).alias("short"), F.col("id").isNull().alias("none"), F.col("id").alias("id"), F.col("row").alias("row")))
    return tested, written(tested.filter("hit").groupBy(F.col("sha").alias("_sha")).agg(best.alias("best"), F.count("*").alias("group_size")), "exact-groups")


def exact_dedup(docs: DataFrame, text: str = "text", doc_id: str = "doc_id") -> DataFrame:
    """One row for each document: doc_id, keep_id, group_size, kept, text_sha256, n_chars (code points)."""
    tested, groups = _tested(docs, text, doc_id)
    alone = tested.filter("NOT hit").withColumns({"keep_id": F.col("id"), "group_size": F.lit(1).cast("long"), "kept": F.lit(True)})
    joined = tested.filter("hit").join(groups, F.col("sha") == F.col("_sha")).withColumns({"keep_id": F.col("best.id"), "kept": F.col("best.row") == F.col("row")})
    out = [F.col("id").alias("doc_id"), "keep_id", "group_size", "kept", F.lower(F.hex("sha")).alias("text_sha256"), "n_chars"]
    return alone.select(*out).unionByName(joined.select(*out))


def deduplicated(docs: DataFrame, text: str = "text", doc_id: str = "doc_id") -> DataFrame:
    """The documents that stay, with their own columns. Losers are found among narrow rows; documents that the filter over the
    losers clears never leave their task."""
    tested, groups = _tested(docs, text, doc_id)
    joined = tested.filter("hit").join(groups.filter("group_size > 1"), F.col("sha") == F.col("_sha"))
    wins = (-F.col("best.short") == F.col("n_chars")) & F.col("best.id").eqNullSafe(F.col("id"))
    counted = joined.withColumn("drop", ~wins).groupBy("sha", "n_chars", "id", "drop").agg(F.count("*").alias("n"))
    touched = written(counted.filter("drop OR n > 1").drop("n"), "exact-touched")
    discard(groups)
    return without(docs, _keys(text, doc_id), touched)


#: The same in DuckDB.
SQL = """
WITH d AS (SELECT doc_id, coalesce(text, '') AS t FROM documents),
h AS (SELECT doc_id, length(t) AS n, sha256(regexp_replace(t, '[\\x20\\x09-\\x0D]', '', 'g')) AS s FROM d),
k AS (SELECT *, first_value(doc_id) OVER (PARTITION BY s ORDER BY n DESC, doc_id) AS keep_id, count(*) OVER (PARTITION BY s) AS group_size FROM h)
SELECT doc_id, keep_id, group_size::BIGINT AS group_size, doc_id = keep_id AS kept, s AS text_sha256 FROM k
"""
