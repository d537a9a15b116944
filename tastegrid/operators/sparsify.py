"""Thinning: threshold, and the best neighbours of each item."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.measures import Measure, measure_named


def apply_threshold(sim: DataFrame, threshold: float, higher_is_closer: bool = True) -> DataFrame:
    """Keeps pairs that reach the threshold; distances keep those within it. Undefined similarities go."""
    return sim.filter(F.col("similarity") >= threshold if higher_is_closer else F.col("similarity") <= threshold)


def both_directions(sim: DataFrame, measure: Measure) -> DataFrame:
    """(item, neighbor, similarity) from each side of a pair."""
    forth = sim.select(F.col("item_i").alias("item"), F.col("item_j").alias("neighbor"), "similarity")
    if not measure.symmetric:
        return forth
    return forth.unionByName(sim.select(F.col("item_j").alias("item"), F.col("item_i").alias("neighbor"), "similarity"))


def top_k_neighbors(sim: DataFrame, k: int, measure: str | Measure = "cosine", digits: int | None = 9) -> DataFrame:
    """(item, neighbor, similarity, rank) of the k closest of each item, ties by neighbour. Similarities are rounded for the
    ranking, so that ties do not hang on the order of a sum. Spark limits groups before the shuffle where k allows it."""
    if k < 1:
        raise ValueError("k must be positive")
    measure = measure_named(measure)
    rows = both_directions(sim.filter(F.col("similarity").isNotNull()), measure)
    value = F.col("similarity") if digits is None else F.round("similarity", digits)
    order = Window.partitionBy("item").orderBy(value.desc() if measure.higher_is_closer else value.asc(), "neighbor")
    return rows.withColumn("rank", F.row_number().over(order)).filter(F.col("rank") <= k)


def top_pairs(sim: DataFrame, n: int, measure: str | Measure = "cosine", digits: int = 9) -> DataFrame:
    """The n closest pairs of all, ties by item; each task keeps n, and these meet in one place."""
    measure = measure_named(measure)
    value = F.round("similarity", digits)
    return sim.filter(F.col("similarity").isNotNull()).orderBy(value.desc() if measure.higher_is_closer else value.asc(), "item_i", "item_j").limit(n)


def tune_threshold(sim: DataFrame, grid: Sequence[float], score, higher_is_closer: bool = True) -> list[tuple[float, float]]:
    """(threshold, score) for each threshold of a grid; score gets the thinned similarities, which are computed once."""
    sim = sim.persist()
    try:
        return [(t, score(apply_threshold(sim, t, higher_is_closer))) for t in grid]
    finally:
        sim.unpersist()
