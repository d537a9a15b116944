"""What a pass costs: co-occurrences, their bound, density, the tail of history lengths, and the probability of items."""

from __future__ import annotations

from collections.abc import Sequence
from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..plans.staging import global_rank
from .cut import interaction_cut


def history_lengths(inter: DataFrame) -> DataFrame:
    return inter.groupBy("user").agg(F.count("*").alias("h"))


def pair_cost(inter: DataFrame, p: int | None = None) -> DataFrame:
    """(users, interactions, cost_sq, emissions, max_history, bound): bound is users times p squared, null without p. With p
    the cost after a cut is counted from lengths alone."""
    h = F.col("h") if p is None else F.least(F.col("h"), F.lit(p))
    lengths = history_lengths(inter).withColumn("h", h.cast("double"))
    return lengths.agg(
        F.count("*").alias("users"),
        F.coalesce(F.sum("h"), F.lit(0.0)).cast("bigint").alias("interactions"),
        F.coalesce(F.sum(F.col("h") * F.col("h")), F.lit(0.0)).alias("cost_sq"),
        F.coalesce(F.sum(F.col("h") * (F.col("h") - 1) / 2), F.lit(0.0)).alias("emissions"),
        F.coalesce(F.max("h"), F.lit(0.0)).cast("bigint").alias("max_history"),
        (F.lit(None).cast("double") if p is None else F.count("*") * float(p) * float(p)).alias("bound"),
    )


def density(inter: DataFrame, exact: bool = True) -> DataFrame:
    """(interactions, users, items, density)."""
    count = F.countDistinct if exact else F.approx_count_distinct
    sizes = inter.agg(F.count("*").alias("interactions"), count("user").alias("users"), count("item").alias("items"))
    return sizes.withColumn("density", F.try_divide(F.col("interactions").cast("double"), F.col("users").cast("double") * F.col("items")))


def tail_curve(inter: DataFrame, points: Sequence[int]) -> DataFrame:
    """(n, share): the share of users with more than n interactions. One pass over the histories for all points."""
    lengths = history_lengths(inter)
    wide = lengths.agg(*[F.avg(F.when(F.col("h") > n, 1.0).otherwise(0.0)).alias(f"n{n}") for n in points])
    stacked = ", ".join(f"{n}, n{n}" for n in points)
    return wide.selectExpr(f"stack({len(points)}, {stacked}) AS (n, share)")


def interaction_probability(inter: DataFrame, denominator: str = "users") -> DataFrame:
    """(item, n_users, probability): over users, or over interactions."""
    total = inter.agg((F.countDistinct("user") if denominator == "users" else F.count("*")).cast("double").alias("total"))
    return inter.groupBy("item").agg(F.count("*").alias("n_users")).crossJoin(F.broadcast(total)).select("item", "n_users", (F.col("n_users") / F.col("total")).alias("probability"))


def cut_sensitivity(inter: DataFrame, ps: Sequence[int | None], seed: int = 42, denominator: str = "users", items: int | None = None) -> DataFrame:
    """(p, rank, item, probability): items in the order of the uncut data, and their probability after each cut (p 0: uncut)."""
    whole = interaction_probability(inter, denominator)
    ranked = global_rank(whole, [F.col("n_users").desc(), F.col("item").asc()], "rank").select(F.col("item").alias("_item"), "rank")
    ranked = ranked if items is None else ranked.filter(F.col("rank") <= items)
    one = lambda p: interaction_probability(interaction_cut(inter, p, seed), denominator).select(F.lit(p or 0).alias("p"), "item", "probability")
    every = reduce(DataFrame.unionByName, [ranked.join(one(p), F.col("_item") == F.col("item"), "left").select(F.lit(p or 0).alias("p"), "rank", F.col("_item").alias("item"), F.coalesce("probability", F.lit(0.0)).alias("probability")) for p in ps])
    return every


def cut_rank_correlation(inter: DataFrame, ps: Sequence[int | None], seed: int = 42) -> DataFrame:
    """(p, correlation): correlation of items' numbers of users before and after each cut; 1 where the cut does nothing."""
    whole = inter.groupBy("item").agg(F.count("*").alias("before")).withColumnRenamed("item", "_item")

    def one(p: int | None) -> DataFrame:
        after = interaction_cut(inter, p, seed).groupBy("item").agg(F.count("*").alias("after"))
        both = whole.join(after, F.col("_item") == F.col("item"), "left")
        return both.agg(F.lit(p or 0).alias("p"), F.corr("before", F.coalesce("after", F.lit(0))).alias("correlation"))

    return reduce(DataFrame.unionByName, [one(p) for p in ps])


def cost_by_cut(inter: DataFrame, ps: Sequence[int | None]) -> DataFrame:
    """(p, interactions, emissions, bound) for each cut (p 0: none), from one pass over history lengths."""
    lengths = history_lengths(inter)
    sums = []
    for p in ps:
        h = (F.col("h") if p is None else F.least(F.col("h"), F.lit(p))).cast("double")
        sums += [F.sum(h).alias(f"i{p or 0}"), F.sum(h * (h - 1) / 2).alias(f"e{p or 0}"), (F.count("*") * float(p or 0) ** 2).alias(f"b{p or 0}")]
    stacked = ", ".join(f"{p or 0}, i{p or 0}, e{p or 0}, b{p or 0}" for p in ps)
    return lengths.agg(*sums).selectExpr(f"stack({len(ps)}, {stacked}) AS (p, interactions, emissions, bound)")
