"""The interaction-cut: users with more than p interactions keep p of them; nobody else loses any."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

METHODS = ("hash", "xxhash", "bernoulli", "latest", "strongest")


def draw(seed: int, *keys: str, method: str = "hash") -> Column:
    """A reproducible random order of rows: equal in any engine (hash), or faster (xxhash)."""
    if method == "hash":
        return F.md5(F.concat_ws("|", F.lit(str(seed)), *[F.col(k).cast("string") for k in keys]))
    return F.xxhash64(F.lit(seed), *keys)


def interaction_cut(inter: DataFrame, p: int | None, seed: int = 42, method: str = "hash", by: str | None = None) -> DataFrame:
    """inter with at most p rows of each user. hash, xxhash: uniform samples, nested over p. bernoulli: p expected, without a
    sort. latest, strongest: the rows with the largest value of column `by` (or value), which are no sample. p None: no cut."""
    if p is None:
        return inter
    if p < 1:
        raise ValueError("p must be positive")
    if method not in METHODS:
        raise ValueError(f"no method {method}; known: {METHODS}")
    if method == "bernoulli":
        h = F.count("*").over(Window.partitionBy("user"))
        u = (F.shiftrightunsigned(F.xxhash64(F.lit(seed), "user", "item"), 11).cast("double") + 0.5) / float(1 << 53)
        return inter.withColumn("_h", h).filter((F.col("_h") <= p) | (u < p / F.col("_h"))).drop("_h")
    key = F.col(by or "value").desc() if method in ("latest", "strongest") else draw(seed, "user", "item", method=method)
    order = Window.partitionBy("user").orderBy(key, "item")
    return inter.withColumn("_n", F.row_number().over(order)).filter(F.col("_n") <= p).drop("_n")


def item_cut(inter: DataFrame, p: int, seed: int = 42) -> DataFrame:
    """At most p users of each item, by the same draw."""
    order = Window.partitionBy("item").orderBy(draw(seed, "user", "item"), "user")
    return inter.withColumn("_n", F.row_number().over(order)).filter(F.col("_n") <= p).drop("_n")
