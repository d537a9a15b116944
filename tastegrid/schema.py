"""Contracts of the frames that operators exchange, checked at the border."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


class ContractError(ValueError):
    """A frame that doesn't meet its contract."""


@dataclass(frozen=True)
class ColumnMap:
    """Names under which a table holds user, item and value (value None: 1.0 for every row)."""

    user: str = "user"
    item: str = "item"
    value: str | None = "value"


def require(df: DataFrame, *names: str) -> DataFrame:
    missing = [n for n in names if n not in df.columns]
    if missing:
        raise ContractError(f"columns {missing} are missing; there are {df.columns}")
    return df


#: How several rows of one (user, item) become one.
MERGES = {"sum": F.sum, "avg": F.avg, "max": F.max, "min": F.min, "count": F.count}


def canonical(df: DataFrame, columns: ColumnMap = ColumnMap(), merge: str = "sum") -> DataFrame:
    """One row (user, item, value) for each pair; keys keep their types, values become doubles."""
    value = F.lit(1.0) if columns.value is None else F.col(columns.value).cast("double")
    rows = require(df, columns.user, columns.item).select(F.col(columns.user).alias("user"), F.col(columns.item).alias("item"), value.alias("value"))
    return rows.groupBy("user", "item").agg(MERGES[merge]("value").cast("double").alias("value"))


def faults(inter: DataFrame) -> DataFrame:
    """One row: null_keys, bad_values (null, NaN or infinite) and duplicates of (user, item)."""
    require(inter, "user", "item", "value")
    bad = F.col("value").isNull() | F.isnan("value") | (F.abs("value") == float("inf"))
    counted = inter.groupBy("user", "item").agg(F.count("*").alias("n"), F.count_if(bad).alias("bad"))
    null_key = F.col("user").isNull() | F.col("item").isNull()
    return counted.agg(F.coalesce(F.sum(F.when(null_key, F.col("n")).otherwise(0)), F.lit(0)).alias("null_keys"), F.coalesce(F.sum("bad"), F.lit(0)).alias("bad_values"), F.coalesce(F.sum(F.col("n") - 1), F.lit(0)).alias("duplicates"))


def validated(inter: DataFrame) -> DataFrame:
    """inter, or ContractError. Costs one aggregate; pipelines call it once, where data enters."""
    found = faults(inter).first().asDict()
    if any(found.values()):
        raise ContractError(f"interactions break their contract: {found}")
    return inter


def rounded(c: Column | str, digits: int = 6) -> Column:
    """A double to compare across engines: rounded, and without negative zero."""
    return F.round(c, digits) + F.lit(0.0)


def rounded_half_up(c: Column | str, digits: int, settle: int = 9) -> Column:
    """As `rounded`, for values that often fall on a half of the last digit: what the order of a sum adds or takes there is
    rounded away first, so that a half always goes up and reruns agree."""
    return rounded(F.round(c, settle), digits)
