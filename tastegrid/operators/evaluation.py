"""Splits, errors, rankings, and curves over the cut."""

from __future__ import annotations

from collections.abc import Callable, Sequence
from functools import reduce

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..plans.staging import staged
from .cut import draw, interaction_cut
from .pairs import emissions
from .predict import estimate_biases, predict
from .similarity import item_similarity

MODES = ("within_user", "by_rating", "by_user")


def split(inter: DataFrame, test_share: float = 0.2, seed: int = 42, mode: str = "within_user") -> tuple[DataFrame, DataFrame]:
    """(train, test) by hash, equal in any engine. within_user: a share of each user's ratings, with the user in the draw;
    by_rating: a share of all ratings, by item too (the same draw of a pair); by_user: whole users, half of whose ratings stay
    in train so that they can be predicted."""
    if mode not in MODES:
        raise ValueError(f"no mode {mode}; known: {MODES}")
    bucket = lambda *keys: F.conv(F.substring(draw(seed, *keys), 1, 7), 16, 10).cast("bigint") % 1000
    limit = round(1000 * test_share)
    if mode == "by_user":
        in_test = (bucket("user") < limit) & (bucket("user", "item") < 500)
    elif mode == "by_rating":
        in_test = bucket("user", "item") < limit
    else:
        from pyspark.sql import Window

        order = Window.partitionBy("user").orderBy(draw(seed, "user", "item"), "item")
        ranked = inter.withColumn("_n", F.row_number().over(order)).withColumn("_h", F.count("*").over(Window.partitionBy("user")))
        in_test = F.col("_n") <= F.floor(F.col("_h") * F.lit(float(test_share)))
        return ranked.filter(~in_test).drop("_n", "_h"), ranked.filter(in_test).drop("_n", "_h")
    return inter.filter(~in_test), inter.filter(in_test)


def errors(predictions: DataFrame) -> DataFrame:
    """(n, mae, rmse, coverage): coverage is the share of predictions with a neighbour."""
    off = F.col("actual") - F.col("predicted")
    return predictions.agg(F.count("*").alias("n"), F.avg(F.abs(off)).alias("mae"), F.sqrt(F.avg(off * off)).alias("rmse"), F.avg(F.when(F.col("n_neighbors") > 0, 1.0).otherwise(0.0)).alias("coverage"))


def mae(predictions: DataFrame) -> float:
    return errors(predictions).first()["mae"]


def rmse(predictions: DataFrame) -> float:
    return errors(predictions).first()["rmse"]


def quality_report(predictions: DataFrame) -> DataFrame:
    """(n, no_neighbor, mean_neighbors, null_predictions, at_baseline)."""
    return predictions.agg(F.count("*").alias("n"), F.count_if(F.col("n_neighbors") == 0).alias("no_neighbor"), F.avg("n_neighbors").alias("mean_neighbors"), F.count_if(F.col("predicted").isNull()).alias("null_predictions"), F.count_if(F.col("predicted") == F.col("baseline")).alias("at_baseline"))


def error_by_user(predictions: DataFrame, measure: Callable[[pd.Series, pd.Series], float]) -> DataFrame:
    """(user, n, error) by an accuracy measure of one's own, from (actual, predicted) of one user at a time. Average over users
    for a figure of the whole; a group is one user's test rows, so no task gets an unbounded one."""

    @F.pandas_udf("double")
    def own(actual: pd.Series, predicted: pd.Series) -> float:
        return float(measure(actual, predicted))

    counts = predictions.groupBy(F.col("user").alias("_u")).agg(F.count("*").alias("n"))
    return predictions.groupBy("user").agg(own("actual", "predicted").alias("error")).join(counts, F.col("user") == F.col("_u")).select("user", "n", "error")


def similarity_report(sim: DataFrame) -> DataFrame:
    """(pairs, undefined, least, mean, most)."""
    return sim.agg(F.count("*").alias("pairs"), F.count_if(F.col("similarity").isNull()).alias("undefined"), F.min("similarity").alias("least"), F.avg("similarity").alias("mean"), F.max("similarity").alias("most"))


def cut_curve(train: DataFrame, test: DataFrame, ps: Sequence[int | None], measure: str = "pearson", k: int = 50, threshold: float | None = 0.01, seed: int = 42, strategy: str = "auto", history: str = "cut") -> DataFrame:
    """(p, interactions, mae, rmse, coverage) for each cut of train (p 0: none). history "full" predicts from uncut ratings.
    Each cut matrix is staged, as statistics, values, biases and predictions all read it."""

    def one(p: int | None) -> DataFrame:
        own = staged(interaction_cut(train, p, seed), "cut")
        neighbors = item_similarity(own, measure, threshold, k, strategy=strategy)
        known = own if history == "cut" else train
        found = errors(predict(test, known, neighbors, estimate_biases(known), k))
        sizes = own.agg(F.count("*").alias("interactions"))
        return found.crossJoin(F.broadcast(sizes)).select(F.lit(p or 0).alias("p"), "interactions", "mae", "rmse", "coverage")

    return reduce(DataFrame.unionByName, [one(p) for p in ps])


def tune_cut(train: DataFrame, test: DataFrame, ps: Sequence[int], tolerance: float, **options) -> tuple[int | None, list[dict]]:
    """The smallest cut whose error is within tolerance of the uncut one (None if none is), and the curve. Emissions that the
    cut saves stand beside each point."""
    curve = [r.asDict() for r in cut_curve(train, test, [*sorted(ps), None], **options).collect()]
    for r in curve:
        r["emissions"] = emissions(interaction_cut(train, r["p"] or None, options.get("seed", 42)))
    uncut = next(r["mae"] for r in curve if r["p"] == 0)
    good = [r["p"] for r in sorted(curve, key=lambda r: r["p"]) if r["p"] and abs(r["mae"] - uncut) <= tolerance]
    return (good[0] if good else None), curve


def ranking_metrics(recs: DataFrame, held: DataFrame, n: int = 10) -> DataFrame:
    """(users, precision, recall, catalog): means over users with held-out items; catalog: distinct items recommended."""
    truth = held.select(F.col("user").alias("_u"), F.col("item").alias("_i"))
    wanted = truth.groupBy("_u").agg(F.count("*").alias("wanted"))
    hits = recs.filter(F.col("rank") <= n).join(truth, (F.col("user") == F.col("_u")) & (F.col("item") == F.col("_i"))).groupBy(F.col("user").alias("_h")).agg(F.count("*").alias("hits"))
    each = wanted.join(hits, F.col("_u") == F.col("_h"), "left").withColumn("hits", F.coalesce("hits", F.lit(0)))
    sizes = recs.filter(F.col("rank") <= n).agg(F.countDistinct("item").alias("catalog"))
    return each.agg(F.count("*").alias("users"), F.avg(F.col("hits") / n).alias("precision"), F.avg(F.col("hits") / F.col("wanted")).alias("recall")).crossJoin(F.broadcast(sizes))
