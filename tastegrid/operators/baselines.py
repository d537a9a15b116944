"""The plain ways that the operators are held against; each is exact, and refuses sizes it isn't meant for."""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.measures import Measure, Pair, measure_named
from .passes import prepare


class TooLarge(MemoryError):
    """An input that would not fit a plain method's memory."""


def sequential_cooccurrence(inter: DataFrame, max_interactions: int = 200_000) -> list[tuple]:
    """(item_i, item_j, count) by walking, on the driver, from each item to its users and on to their items, through an index
    of either orientation."""
    rows = inter.select("user", "item").limit(max_interactions + 1).collect()
    if len(rows) > max_interactions:
        raise TooLarge(f"over {max_interactions} interactions")
    items_of: dict = {}
    users_of: dict = {}
    for user, item in rows:
        items_of.setdefault(user, []).append(item)
        users_of.setdefault(item, []).append(user)
    out = []
    for item in sorted(users_of):
        counts: dict = {}
        for user in users_of[item]:
            for other in items_of[user]:
                if other > item:
                    counts[other] = counts.get(other, 0) + 1
        out += [(item, other, n) for other, n in sorted(counts.items())]
    return out


def sequential_cooccurrence_frame(inter: DataFrame) -> DataFrame:
    """The same walk as joins from items: all ordered pairs are counted, and half of them thrown away."""
    a = inter.select(F.col("item").alias("item_i"), F.col("user").alias("_u"))
    b = inter.select(F.col("user").alias("_v"), F.col("item").alias("item_j"))
    counted = a.join(b, F.col("_u") == F.col("_v")).groupBy("item_i", "item_j").agg(F.count("*").alias("cooc"))
    return counted.filter("item_i < item_j")


def bruteforce_similarity(inter: DataFrame, measure: str | Measure, max_items: int = 5000) -> DataFrame:
    """(item_i, item_j, similarity) of all pairs that share a user, by comparing each item's whole vector with each other's."""
    measure = measure_named(measure)
    prepared = prepare(inter, measure)
    if prepared.item_stats.count() > max_items:
        raise TooLarge(f"over {max_items} items")
    vectors = prepared.inter.groupBy("item").agg(F.map_from_entries(F.collect_list(F.struct("user", F.coalesce("value", F.lit(float("nan")))))).alias("v"))
    vectors = vectors.join(prepared.item_stats.select(F.col("item").alias("_i"), "norm"), F.col("item") == F.col("_i")).drop("_i")
    a = vectors.select(F.col("item").alias("item_i"), F.col("v").alias("a"), F.col("norm").alias("n_i"))
    b = vectors.select(F.col("item").alias("item_j"), F.col("v").alias("b"), F.col("norm").alias("n_j"))
    both = a.crossJoin(b).filter("item_i < item_j").withColumn("shared", F.array_intersect(F.map_keys("a"), F.map_keys("b"))).filter(F.size("shared") > 0)
    dot = F.aggregate("shared", F.lit(0.0), lambda s, u: s + F.element_at(F.col("a"), u) * F.element_at(F.col("b"), u))
    ready = both.withColumn("dot", F.nanvl(dot, F.lit(None).cast("double"))).withColumn("cooc", F.size("shared").cast("double")).crossJoin(F.broadcast(prepared.n_users))
    pair = Pair(F.col("dot"), F.col("cooc"), F.col("n_i"), F.col("n_j"), F.col("m"))
    forth = ready.select("item_i", "item_j", (measure.similarity(pair) + F.lit(0.0)).alias("similarity"))
    if measure.symmetric:
        return forth
    return forth.unionByName(ready.select(F.col("item_j").alias("item_i"), F.col("item_i").alias("item_j"), (measure.reversed(pair) + F.lit(0.0)).alias("similarity")))


def _ranges(starts: np.ndarray, which: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Places of all entries of some rows, and of each the row's number among them; starts: where the rows' entries begin."""
    sizes = starts[which + 1] - starts[which]
    own = np.repeat(np.arange(len(which)), sizes)
    return np.arange(len(own)) + np.repeat(starts[which] - np.cumsum(sizes) + sizes, sizes), own


def local_item_knn(train: DataFrame, test: DataFrame, k: int = 50, threshold: float | None = None, co_raters: bool = False, max_cells: int = 50_000_000):
    """A single-machine item-based recommender that walks from an item over its users to their items, and holds known ratings only:
    (user, item, actual, predicted) as a pandas frame. co_raters: correlation over shared users only. Raises TooLarge where known
    ratings or rows to predict exceed max_cells; both are counted on the cluster before anything comes to the driver."""
    import pandas as pd

    if train.limit(max_cells + 1).count() > max_cells:
        raise TooLarge(f"over {max_cells} known ratings")
    if test.limit(max_cells + 1).count() > max_cells:
        raise TooLarge(f"over {max_cells} rows to predict")
    rows, asked = (x.select("user", "item", "value").toArrow().to_pandas() for x in (train, test))
    (u, users), (i, items) = (pd.factorize(rows[c], sort=True) for c in ("user", "item"))
    order = np.lexsort((i, u))
    u, i, v = u[order].astype(np.int32), i[order].astype(np.int32), rows["value"].to_numpy(dtype=np.float64)[order]
    del rows, order
    n_users, n_items = len(users), len(items)
    by_user = np.concatenate([[0], np.cumsum(np.bincount(u, minlength=n_users))])
    by_item = np.concatenate([[0], np.cumsum(np.bincount(i, minlength=n_items))])
    of_item = np.argsort(i, kind="stable")  # entries in the order of items
    n_i, n_u = np.maximum(np.diff(by_item), 1), np.maximum(np.diff(by_user), 1)
    mu = v.mean() if len(v) else 0.0
    b_i = np.bincount(i, v - mu, n_items) / n_i
    b_u = np.bincount(u, v - mu - b_i[i], n_users) / n_u
    rest = v - (mu + b_u[u] + b_i[i])
    c = v - (np.bincount(i, v, n_items) / n_i)[i]
    length = np.sqrt(np.bincount(i, c * c, n_items))
    flat = np.maximum.reduceat(v[of_item], by_item[:-1]) == np.minimum.reduceat(v[of_item], by_item[:-1]) if n_items else np.zeros(0, dtype=bool)
    side = c if co_raters else c / np.where(flat, 1.0, length)[i]
    del c, v
    x, y = users.get_indexer(asked["user"]), items.get_indexer(asked["item"])
    known = (x >= 0) & (y >= 0)
    predicted = mu + np.where(x >= 0, b_u[x], 0.0) + np.where(y >= 0, b_i[y], 0.0) if n_users else np.full(len(asked), mu)
    places = np.nonzero(known)[0]
    places = places[np.argsort(y[places], kind="stable")]
    weights = np.zeros(n_items)
    for here in np.split(places, np.nonzero(np.diff(y[places]))[0] + 1) if len(places) else []:
        item = y[here[0]]
        entries = of_item[by_item[item] : by_item[item + 1]]
        at, own = _ranges(by_user, u[entries])
        others, mine = i[at], side[entries][own]
        sim = np.bincount(others, side[at] * mine, n_items)
        if co_raters:
            square = np.bincount(others, mine * mine, n_items) * np.bincount(others, side[at] ** 2, n_items)
            sim = np.where(np.isclose(square, 0), np.nan, sim / np.sqrt(np.maximum(square, 1e-300)))
        else:
            sim[flat] = np.nan
            sim[:] = np.nan if flat[item] else sim
        sim[np.bincount(others, minlength=n_items) == 0] = np.nan
        sim[item] = np.nan
        near = np.nonzero(~np.isnan(sim) if threshold is None else sim >= threshold)[0]
        near = near[np.argsort(-np.round(sim[near], 9), kind="stable")[:k]]
        weights[near] = sim[near]
        at, own = _ranges(by_user, x[here])
        s = weights[i[at]]
        weight, term = np.bincount(own, s, len(here)), np.bincount(own, s * rest[at], len(here))
        predicted[here] += np.divide(term, weight, out=np.zeros(len(here)), where=weight != 0)
        weights[near] = 0.0
    return pd.DataFrame({"user": asked["user"], "item": asked["item"], "actual": asked["value"], "predicted": predicted})


def als_reference(train: DataFrame, test: DataFrame, rank: int = 10, seed: int = 42) -> DataFrame:
    """Matrix factorisation of Spark's own library as a contrast; ids must be numbers that fit an integer."""
    from pyspark.ml.recommendation import ALS

    cast = lambda df: df.select(F.col("user").cast("int"), F.col("item").cast("int"), F.col("value").cast("float"))
    model = ALS(rank=rank, userCol="user", itemCol="item", ratingCol="value", seed=seed, coldStartStrategy="nan").fit(cast(train))
    found = model.transform(cast(test))
    return found.select("user", "item", F.col("value").cast("double").alias("actual"), F.col("prediction").cast("double").alias("predicted"))
