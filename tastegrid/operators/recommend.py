"""Recommendation in batch: score each user's candidates from stored neighbours, drop what is known, keep the best N.

join="broadcast" sends the neighbours to every executor; over a table bucketed by user, users' rows then never move.
join="repartition" shuffles both sides by item, for neighbours that don't fit. "auto" decides by the neighbours' number, which a
count checks."""

from __future__ import annotations

from collections.abc import Callable, Sequence

import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..plans.staging import in_slices, settled
from ..schema import rounded
from .product import overlap_scores

#: Neighbour rows up to which they are broadcast: some 24 bytes each, so about 100 MB.
BROADCAST_NEIGHBORS = 4_000_000
#: Rows that interactions make with neighbours which are shuffled at once, and neighbours from which those rows are counted.
SLICE_ROWS, MANY_NEIGHBORS = 25_000_000, 1_000_000
STRATEGIES = ("sum", "weighted_sum", "baseline_weighted_sum")


def choose_join(neighbors: DataFrame, most: int = BROADCAST_NEIGHBORS) -> str:
    """By a count of rows; neighbours that are still a plan should be settled first, as a count computes them."""
    return "broadcast" if neighbors.limit(most + 1).count() <= most else "repartition"


def _joinable(neighbors: DataFrame, join: str) -> tuple[DataFrame, str]:
    """Neighbours that are computed once, and the way to join them. A broadcast that is asked for is refused above the limit."""
    if join not in ("auto", "broadcast"):
        return neighbors, join
    neighbors = settled(neighbors, "neighbors")
    fits = choose_join(neighbors)
    if join == "broadcast" and fits != "broadcast":
        raise ValueError(f"over {BROADCAST_NEIGHBORS} neighbours; use join='repartition' or 'auto'")
    return neighbors, fits


def _estimate(strategy: str) -> Column:
    """Aggregate over columns s (similarity) and v (value, or value less baseline)."""
    if strategy == "sum":
        return F.sum(F.col("s") * F.col("v"))
    return F.try_divide(F.sum(F.col("s") * F.col("v")), F.sum(F.abs("s")))


def scores(inter: DataFrame, neighbors: DataFrame, strategy: str = "weighted_sum", join: str = "auto", biases=None) -> DataFrame:
    """(user, item, score, n_reasons) of every item that is a stored neighbour of one the user knows.

    neighbors: (item, neighbor, similarity): the list of an item says from which neighbours it is estimated."""
    if strategy not in STRATEGIES:
        raise ValueError(f"no strategy {strategy}; known: {STRATEGIES}")
    neighbors, join = _joinable(neighbors, join)
    side = neighbors.select(F.col("item").alias("_candidate"), F.col("neighbor").alias("_known"), F.col("similarity").alias("s"))
    side =F.broadcast(side) if join == "broadcast" else side.hint("shuffle_merge")
    rows = inter.select("user", "item", F.col("value").alias("v"))
    if strategy == "baseline_weighted_sum":
        from .predict import predict_baseline

        rows = predict_baseline(inter, biases).select("user", "item", (F.col("value") - F.col("baseline")).alias("v"))
    found = rows.join(side, F.col("item") == F.col("_known"))
    out = found.groupBy("user", F.col("_candidate").alias("item")).agg(_estimate(strategy).alias("score"), F.count("*").alias("n_reasons"))
    if strategy == "baseline_weighted_sum":
        out = predict_baseline(out, biases).select("user", "item", (F.col("score") + F.col("baseline")).alias("score"), "n_reasons")
    return out.filter(F.col("score").isNotNull())


def exclude_seen(recs: DataFrame, inter: DataFrame) -> DataFrame:
    seen = inter.select(F.col("user").alias("_u"), F.col("item").alias("_i"))
    return recs.join(seen, (F.col("user") == F.col("_u")) & (F.col("item") == F.col("_i")), "left_anti")


def top_n(recs: DataFrame, n: int, digits: int = 9) -> DataFrame:
    """(user, item, score, rank): the best n of each user by rounded score, then item."""
    order = Window.partitionBy("user").orderBy(F.round("score", digits).desc(), "item")
    return recs.withColumn("rank", F.row_number().over(order)).filter(F.col("rank") <= n).select("user", "item", "score", "rank")


def _by_users(inter: DataFrame, neighbors: DataFrame, one: Callable[[DataFrame, DataFrame], DataFrame]) -> DataFrame:
    """What one(interactions, neighbours) makes of all users; some users at a time where candidates are too many to be shuffled at once."""
    neighbors = settled(neighbors, "neighbors")
    many = neighbors.count()
    if many <= MANY_NEIGHBORS:
        return one(inter, neighbors)
    inter = settled(inter, "interactions")
    slices = int(-(-inter.count() * many // neighbors.select("neighbor").distinct().count() // SLICE_ROWS))
    if slices <= 1:
        return one(inter, neighbors)
    return in_slices(slices, lambda k: one(inter.filter(F.pmod(F.xxhash64("user"), F.lit(slices)) == k), neighbors), "lists")


def recommend(inter: DataFrame, neighbors: DataFrame, n: int = 10, strategy: str = "weighted_sum", join: str = "auto", unseen: bool = True, biases=None) -> DataFrame:
    """Top-N lists of all users; unseen False ranks known items as well."""

    def one(own: DataFrame, near: DataFrame) -> DataFrame:
        found = scores(own, near, strategy, join, biases)
        return top_n(exclude_seen(found, own) if unseen else found, n)

    return _by_users(inter, neighbors, one)


def recommend_for(histories: DataFrame, neighbors: DataFrame, n: int = 10, **options) -> DataFrame:
    """Lists for new users, from their interactions alone; the neighbours are not rebuilt."""
    return recommend(histories, neighbors, n, **options)


def recommend_diversified(inter: DataFrame, neighbors: DataFrame, categories: DataFrame, n: int = 10, most: int = 2, **options) -> DataFrame:
    """Lists with at most so many items of a category; categories: (item, category)."""
    found = exclude_seen(scores(inter, neighbors, **options), inter)
    named = found.join(categories.select(F.col("item").alias("_i"), "category"), F.col("item") == F.col("_i")).drop("_i")
    order = Window.partitionBy("user", "category").orderBy(F.round("score", 9).desc(), "item")
    return top_n(named.withColumn("_n", F.row_number().over(order)).filter(F.col("_n") <= most).drop("_n"), n)


def recommend_filtered(inter: DataFrame, neighbors: DataFrame, admissible: DataFrame, n: int = 10, **options) -> DataFrame:
    """Lists of admissible items only; admissible: (item)."""
    near = neighbors.join(admissible.select(F.col("item").alias("_i")).distinct(), F.col("item") == F.col("_i"), "left_semi")  # of no other item a score is asked for
    return _by_users(inter, near, lambda own, near: top_n(exclude_seen(scores(own, near, **options), own), n))


def explain_recommendation(recs: DataFrame, inter: DataFrame, neighbors: DataFrame, most: int = 3) -> DataFrame:
    """(user, item, reason, similarity, value, reason_rank): what the user knows that speaks most for an item."""
    side = neighbors.select(F.col("item").alias("_candidate"), F.col("neighbor").alias("reason"), "similarity")
    own = inter.select(F.col("user").alias("_user"), F.col("item").alias("_item"), "value")
    found = recs.select("user", "item").join(side, F.col("item") == F.col("_candidate")).join(own, (F.col("user") == F.col("_user")) & (F.col("reason") == F.col("_item")))
    order = Window.partitionBy("user", "item").orderBy(F.round(F.abs(F.col("similarity") * F.col("value")), 9).desc(), "reason")
    return found.withColumn("reason_rank", F.row_number().over(order)).filter(F.col("reason_rank") <= most).select("user", "item", "reason", "similarity", "value", "reason_rank")


def score_item_based(inter: DataFrame) -> DataFrame:
    """(user, item, score) of the simple model by items: shared users of the item and each item the user knows, itself included."""
    from .pairs import cooccurrence

    half = cooccurrence(inter)
    own = inter.groupBy("item").agg(F.count("*").alias("cooc"))
    every = half.select(F.col("item_i").alias("_a"), F.col("item_j").alias("_b"), "cooc").unionByName(half.select(F.col("item_j").alias("_a"), F.col("item_i").alias("_b"), "cooc")).unionByName(own.select(F.col("item").alias("_a"), F.col("item").alias("_b"), "cooc"))
    return inter.select("user", "item").join(every, F.col("item") == F.col("_a")).groupBy("user", F.col("_b").alias("item")).agg(F.sum("cooc").alias("score"))


def score_user_based(inter: DataFrame, users: DataFrame | None = None) -> DataFrame:
    """The same scores by users: for each user the overlap with every other, then the sum over what those know. For all users by
    blocks, so that overlaps stay in the tasks."""
    if users is None:
        return overlap_scores(inter)
    a = inter.select(F.col("user").alias("user"), F.col("item").alias("_i"))
    a = a.join(users.select(F.col("user").alias("_w")), F.col("user") == F.col("_w"), "left_semi")
    b = inter.select(F.col("user").alias("other"), F.col("item").alias("_j"))
    overlap = a.join(b, F.col("_i") == F.col("_j")).groupBy("user", "other").agg(F.count("*").alias("shared"))
    c = inter.select(F.col("user").alias("_o"), "item")
    return overlap.join(c, F.col("other") == F.col("_o")).groupBy("user", "item").agg(F.sum("shared").alias("score"))


def blend(lists: Sequence[tuple[DataFrame, float]], n: int = 10) -> DataFrame:
    """Weighted sum of the scores of several recommenders, each first scaled to its user's best score."""
    parts = []
    for recs, weight in lists:
        best = F.max(F.abs("score")).over(Window.partitionBy("user"))
        parts.append(recs.select("user", "item", (F.lit(float(weight)) * F.coalesce(F.try_divide(F.col("score"), best), F.lit(0.0))).alias("score")))
    every = parts[0]
    for p in parts[1:]:
        every = every.unionByName(p)
    return top_n(every.groupBy("user", "item").agg(F.sum("score").alias("score")), n)


def recommend_by(inter: DataFrame, neighbors: DataFrame, rank: Callable[[pa.Table], pa.Table], schema: str = "user long, item long, score double", join: str = "auto") -> DataFrame:
    """Lists by a user's own code, called once for each user with a table of all that speaks for a candidate: user, item (the
    candidate), known (the item the user has), similarity, value, seen (whether the user has the candidate). It returns rows of
    `schema`, any number, in any order. A call holds one user's rows: the interactions of the user times the neighbours of an
    item, which the interaction-cut and k bound."""
    neighbors, join = _joinable(neighbors, join)
    side = neighbors.select(F.col("item").alias("_candidate"), F.col("neighbor").alias("_known"), "similarity")
    side = F.broadcast(side) if join == "broadcast" else side.hint("shuffle_merge")
    found = inter.select("user", F.col("item").alias("known"), "value").join(side, F.col("known") == F.col("_known"))
    own = inter.select(F.col("user").alias("_u"), F.col("item").alias("_i"))
    rows = found.join(own, (F.col("user") == F.col("_u")) & (F.col("_candidate") == F.col("_i")), "left")
    rows = rows.select("user", F.col("_candidate").alias("item"), "known", "similarity", "value", F.col("_u").isNotNull().alias("seen"))
    return rows.groupBy("user").applyInArrow(rank, schema)


def rounded_lists(recs: DataFrame) -> DataFrame:
    return recs.select("user", "item", rounded("score", 8).alias("score"), F.col("rank").cast("int").alias("rank"))
