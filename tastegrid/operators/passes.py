"""First pass: statistics of items, preprocessed values, norms; and the transpose between item and user layouts."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.measures import Measure, measure_named
from ..plans.staging import global_rank, staged


@dataclass(frozen=True)
class Prepared:
    """inter: (user, item, value) with preprocessed values. item_stats: (item, n_users, mean, norm, max_value).
    n_users: a frame of one row (m)."""

    inter: DataFrame
    item_stats: DataFrame
    n_users: DataFrame
    measure: Measure


def item_totals(inter: DataFrame) -> DataFrame:
    """(item, n_users, total, square, mean, spread): spread is the squared length after the mean is taken off."""
    sums = inter.groupBy("item").agg(F.count("*").alias("n_users"), F.sum("value").alias("total"), F.sum(F.col("value") * F.col("value")).alias("square"), F.avg("value").alias("mean"), (F.var_pop("value") * F.count("*")).alias("spread"))
    return sums


def binarize(inter: DataFrame) -> DataFrame:
    """Every known interaction, a stored 0 too, becomes 1."""
    return inter.withColumn("value", F.lit(1.0))


def user_count(inter: DataFrame) -> DataFrame:
    return inter.agg(F.countDistinct("user").cast("double").alias("m"))


def prepare(inter: DataFrame, measure: str | Measure, stage: bool = False) -> Prepared:
    """One pass over the items. A binary measure without statistics of values needs no join back. With stage, preprocessed values
    and statistics are written once, and what follows reads them there."""
    measure = measure_named(measure)
    if measure.binary:
        ready = binarize(inter)
    else:
        totals = item_totals(inter).withColumnRenamed("item", "_item")
        stats = {k: F.col(k) for k in ("n_users", "total", "square", "mean", "spread")}
        joined = inter.join(totals, F.col("item") == F.col("_item"))
        ready = joined.select("user", "item", measure.preprocess(F.col("value"), stats).cast("double").alias("value"))
    if stage and not measure.binary:
        ready = staged(ready, "values")
    stats = ready.groupBy("item").agg(F.count("*").alias("n_users"), F.avg("value").alias("mean"), measure.norm(F.col("value")).cast("double").alias("norm"), F.max(F.abs("value")).alias("max_value"))
    if stage:
        return Prepared(ready, staged(stats, "item-stats"), staged(user_count(inter), "user-count"), measure)
    return Prepared(ready, stats, user_count(inter), measure)


def to_histories(inter: DataFrame) -> DataFrame:
    """(user, history): a user's items and values, in item order."""
    return inter.groupBy("user").agg(F.sort_array(F.collect_list(F.struct("item", "value"))).alias("history"))


def from_histories(histories: DataFrame) -> DataFrame:
    return histories.select("user", F.explode("history").alias("x")).select("user", "x.item", "x.value")


def transpose_layout(inter: DataFrame, by: str, partitions: int | None = None) -> DataFrame:
    """The same rows, laid out by user or by item."""
    return inter.repartition(partitions, by) if partitions else inter.repartition(by)


def swapped(inter: DataFrame) -> DataFrame:
    """Users as items and items as users."""
    return inter.select(F.col("item").alias("user"), F.col("user").alias("item"), "value")


def ordered_codes(keys: DataFrame) -> DataFrame:
    """(key, code): dense longs in the order of the keys, for the distinct keys of a column `key`."""
    return staged(global_rank(keys.distinct(), [F.col("key").asc()], "code"), "codes")


def with_codes(inter: DataFrame, codes: DataFrame) -> DataFrame:
    """Items as their codes."""
    return inter.join(codes, F.col("item") == F.col("key")).select("user", F.col("code").alias("item"), "value")


def decode_ids(rows: DataFrame, codes: DataFrame, *columns: str) -> DataFrame:
    """The keys in place of their codes."""
    for k, c in enumerate(columns):
        side = codes.select(F.col("key").alias(f"_key{k}"), F.col("code").alias(f"_code{k}"))
        rows = rows.join(side, F.col(c) == F.col(f"_code{k}")).withColumn(c, F.col(f"_key{k}")).drop(f"_key{k}", f"_code{k}")
    return rows


def encode_ids(inter: DataFrame, column: str = "item") -> tuple[DataFrame, DataFrame]:
    """Longs in place of long keys by hash, and the dictionary (code, key). Raises if two keys share a hash."""
    coded = inter.withColumn("_code", F.xxhash64(column))
    dictionary = coded.select(F.col("_code").alias("code"), F.col(column).alias("key")).distinct()
    if not dictionary.groupBy("code").count().filter("count > 1").isEmpty():
        raise ValueError("two keys share a hash; join with a dense dictionary instead")
    return coded.drop(column).withColumnRenamed("_code", column).select(*inter.columns), dictionary
