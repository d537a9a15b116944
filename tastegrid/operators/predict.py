"""Rating prediction: biases, the baseline, and the neighbourhood term on top of it."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..plans.staging import broadcast_frame
from .recommend import BROADCAST_NEIGHBORS


@dataclass(frozen=True)
class Biases:
    """mean: a frame of one row (mu). users: (user, bias). items: (item, bias)."""

    mean: DataFrame
    users: DataFrame
    items: DataFrame


def estimate_biases(train: DataFrame, damping_user: float = 0.0, damping_item: float = 0.0) -> Biases:
    """Items first, from the overall mean; users from what is left. Damping pulls means of few ratings to 0."""
    mean = train.agg(F.avg("value").alias("mu"))
    centred = train.crossJoin(F.broadcast(mean)).withColumn("r", F.col("value") - F.col("mu"))
    items = centred.groupBy("item").agg((F.sum("r") / (F.count("*") + F.lit(float(damping_item)))).alias("bias"))
    left = centred.join(items.select(F.col("item").alias("_i"), "bias"), F.col("item") == F.col("_i"))
    users = left.groupBy("user").agg((F.sum(F.col("r") - F.col("bias")) / (F.count("*") + F.lit(float(damping_user)))).alias("bias"))
    return Biases(mean, users, items)


def predict_baseline(rows: DataFrame, biases: Biases) -> DataFrame:
    """rows with baseline: the mean and both biases; a bias that is not known counts 0."""
    u = biases.users.select(F.col("user").alias("_u"), F.col("bias").alias("_bu"))
    i = biases.items.select(F.col("item").alias("_i"), F.col("bias").alias("_bi"))
    both = rows.join(u, F.col("user") == F.col("_u"), "left").join(i, F.col("item") == F.col("_i"), "left").crossJoin(F.broadcast(biases.mean))
    total = F.col("mu") + F.coalesce("_bu", F.lit(0.0)) + F.coalesce("_bi", F.lit(0.0))
    return both.withColumn("baseline", total).drop("_u", "_bu", "_i", "_bi", "mu")


def predict_mean(test: DataFrame, train: DataFrame) -> DataFrame:
    """The mean of all training ratings for everything."""
    mean = train.agg(F.avg("value").alias("predicted"))
    rows = test.select("user", "item", F.col("value").alias("actual")).crossJoin(F.broadcast(mean))
    return rows.select("user", "item", "actual", F.col("predicted").alias("baseline"), "predicted", F.lit(0).cast("bigint").alias("n_neighbors"))


def predict(test: DataFrame, train: DataFrame, neighbors: DataFrame, biases: Biases | None = None, k: int | None = None, denominator: str = "signed", scope: str = "global", clip: tuple[float, float] | None = None) -> DataFrame:
    """(user, item, actual, baseline, predicted, n_neighbors) for the rows of test.

    The baseline plus the similarity-weighted mean of what the user's ratings of the item's neighbours exceed their own baselines
    by. scope "global": among the k stored neighbours; "rated": the k best of those the user rated. denominator "signed" sums
    similarities as they are, "abs" their absolute values. Without neighbours, or with a zero sum, the baseline stands."""
    biases = biases or estimate_biases(train)
    side = neighbors.select(F.col("item").alias("_i"), F.col("neighbor").alias("_j"), F.col("similarity").alias("s"), F.col("rank").alias("_rank"))
    side = side.filter(F.col("_rank") <= k) if k is not None and scope == "global" else side
    rest = predict_baseline(train, biases).select(F.col("user").alias("_u"), F.col("item").alias("_k"), (F.col("value") - F.col("baseline")).alias("v"))
    asked = test.select("user", "item", F.col("value").alias("actual"))
    few = broadcast_frame(side, BROADCAST_NEIGHBORS, "neighbors")
    if few is not None:  # by user first, so that rows are laid out once, and neighbours come to them
        found = asked.join(rest, F.col("user") == F.col("_u")).join(few, (F.col("item") == F.col("_i")) & (F.col("_j") == F.col("_k")))
    else:
        found = asked.join(side, F.col("item") == F.col("_i")).join(rest, (F.col("user") == F.col("_u")) & (F.col("_j") == F.col("_k")))
    if scope == "rated" and k is not None:
        found = found.withColumn("_n", F.row_number().over(Window.partitionBy("user", "item").orderBy("_rank", "_j"))).filter(F.col("_n") <= k)
    weight = F.sum(F.abs("s")) if denominator == "abs" else F.sum("s")
    terms = found.groupBy(F.col("user").alias("_tu"), F.col("item").alias("_ti")).agg(F.try_divide(F.sum(F.col("s") * F.col("v")), F.nullif(weight, F.lit(0.0))).alias("term"), F.count("*").alias("n"))
    based = predict_baseline(asked, biases).join(terms, (F.col("user") == F.col("_tu")) & (F.col("item") == F.col("_ti")), "left")
    predicted = F.col("baseline") + F.coalesce("term", F.lit(0.0))
    if clip is not None:
        predicted = F.least(F.greatest(predicted, F.lit(float(clip[0]))), F.lit(float(clip[1])))
    return based.select("user", "item", "actual", "baseline", predicted.alias("predicted"), F.coalesce("n", F.lit(0)).alias("n_neighbors"))


def user_knn_predict(test: DataFrame, train: DataFrame, neighbors: DataFrame, **options) -> DataFrame:
    """The dual: from the k most similar users who rated the item; neighbors come from user_similarity."""
    from .passes import swapped

    found = predict(swapped(test), swapped(train), neighbors, **options)
    return found.select(F.col("item").alias("user"), F.col("user").alias("item"), "actual", "baseline", "predicted", "n_neighbors")
