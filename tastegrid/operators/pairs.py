"""Second pass: generalised dot products of all pairs of items that share a user.

Every strategy gives the same frame (item_i, item_j, cooc, dot) with item_i < item_j. Work is the number of emissions, a half
of the squared history lengths; what differs is the shuffle. `expand` sums on the map side, which pays where many emissions
fall on one pair; `stripes` ships a row's tail once and needs one exchange; `selfjoin` keeps no history in a row, so it takes
any history length and lets Spark split skewed users; `blocked` bounds the memory of a huge item space; `product` (its own module)
ships blocks of items and no pairs, for matrices where a pair shares many users or a user has many items. `expand_full` and `expand_raw` are there to be compared with: all ordered pairs, and pairs that are shipped one by one without a sum before.

`stripes` sends an item's tails to one task. Items with over HOT_USERS users are spread over several, by user, and their sums are
put together in a second step; the others, and data without such items, keep the one exchange."""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.measures import Measure, Reach
from ..plans.staging import staged
from .passes import Prepared
from .product import pair_products

STRATEGIES = ("expand", "selfjoin", "stripes", "blocked", "product", "expand_full", "expand_raw")
#: Emissions for each pair from which summing on the map side beats shipping stripes.
DENSE_RATIO = 2.0
#: History length up to which rows hold histories, as a row's tails are quadratic in it.
LONGEST_HISTORY = 5_000
#: Users of an item above which stripes spreads its tails, and users of a share of them.
HOT_USERS = 100_000


class TooCostly(RuntimeError):
    """More emissions than allowed."""


def reaches(bound: Column, threshold: float, measure: Measure) -> Column:
    """False where a pair can't reach the threshold; unknown bounds pass. A hair is left for rounding."""
    slack = 1e-9 * max(1.0, abs(threshold))
    ok = bound >= threshold - slack if measure.higher_is_closer else bound <= threshold + slack
    return F.coalesce(ok, F.lit(True))


def _bound_filter(prepared: Prepared, prune: float | None, carry: bool) -> tuple[DataFrame, Column | None]:
    """Rows with what a bound needs (and with the norm, if it is to be carried) riding along, and the filter over columns
    prefixed a_ and b_."""
    rows, bound = prepared.inter, prepared.measure.bound if prune is not None else None
    if bound is None and not carry:
        return rows, None
    wanted = ([F.col("n_users").cast("double").alias("f"), F.col("max_value").alias("mx")] if bound is not None else []) + [F.col("norm").alias("nn")]
    stats = prepared.item_stats.select(F.col("item").alias("_item"), *wanted)
    rows = rows.join(stats, F.col("item") == F.col("_item")).drop("_item")
    if bound is None:
        return rows, None
    rows = rows.crossJoin(F.broadcast(prepared.n_users))
    reach = Reach(*(F.col(f"{s}_{c}") for c in ("f", "mx", "nn") for s in "ab"), F.col("a_m"))
    return rows, reaches(bound(reach), prune, prepared.measure)


def _summed(pairs: DataFrame, *keys: str) -> DataFrame:
    carried = [c for c in ("n_i", "n_j") if c in pairs.columns]
    out = pairs.groupBy(*keys, "item_i", "item_j").agg(F.count("*").alias("cooc"), F.sum("product").alias("dot"), *[F.max(c).alias(c) for c in carried])
    return out.select(*(k for k in keys if k == "salt"), "item_i", "item_j", "cooc", "dot", *carried)


def _carried(rows: DataFrame) -> list[str]:
    return [c for c in rows.columns if c not in ("user", "item", "value")]


def _tails(rows: DataFrame, order: str) -> DataFrame:
    """(user, a_item, a_value, .., tail): each entry of each history and the entries after it, in order of items or from rare to
    common."""
    entry = ["item", "value", *_carried(rows)]
    if order == "rarity":
        counts = rows.groupBy("item").agg(F.count("*").alias("_rare")).withColumnRenamed("item", "_it")
        rows = rows.join(counts, F.col("item") == F.col("_it")).drop("_it")
        entry = ["_rare", *entry]
    elif order != "id":
        raise ValueError(f"no order {order}")
    history = F.sort_array(F.collect_list(F.struct(*entry)))
    lists = rows.groupBy("user").agg(history.alias("h")).filter(F.size("h") > 1)
    entries = lists.select("user", "h", F.posexplode("h").alias("at", "a"))
    own = [F.col(f"a.{c}").alias(f"a_{c}") for c in ("item", "value", *_carried(rows)) if c != "_rare"]
    return entries.select("user", *own, F.slice("h", F.col("at") + 2, F.size("h")).alias("tail")).filter(F.size("tail") > 0)


def _side(column: str, own: Column, other: Column, order: str) -> list[Column]:
    """A carried column of the pair's first and second item."""
    if order == "id":
        return [own.alias(f"{column}_i"), other.alias(f"{column}_j")]
    first = F.col("a_item") < F.col("b_item")
    return [F.when(first, own).otherwise(other).alias(f"{column}_i"), F.when(first, other).otherwise(own).alias(f"{column}_j")]


def _paired(tails: DataFrame, extra: list[str], check: Column | None, order: str, carry: bool = False) -> DataFrame:
    own = [c for c in tails.columns if c not in ("tail", "user")]
    rows = tails.select(*own, F.explode("tail").alias("b")).select(*own, *[F.col(f"b.{c}").alias(f"b_{c}") for c in ("item", "value", *extra)])
    rows = rows if check is None else rows.filter(check)
    i, j = F.col("a_item"), F.col("b_item")
    i, j = (i, j) if order == "id" else (F.least(i, j), F.greatest(i, j))
    norms = _side("n", F.col("a_nn"), F.col("b_nn"), order) if carry else []
    return rows.select(*(c for c in own if c == "salt"), i.alias("item_i"), j.alias("item_j"), (F.col("a_value") * F.col("b_value")).alias("product"), *norms)


def _sides(rows: DataFrame) -> tuple[DataFrame, DataFrame]:
    return tuple(rows.select(*[F.col(c).alias(f"{s}_{c}") for c in rows.columns]) for s in "ab")


def _striped(rows: DataFrame, check: Column | None, order: str, carry: bool, hot_users: int) -> DataFrame:
    tails = _tails(rows, order)
    paired = lambda dealt: _paired(dealt, _carried(rows), check, order, carry)
    hot = staged(rows.groupBy("item").agg(F.count("*").alias("n")).filter(F.col("n") > hot_users).select(F.col("item").alias("_hot"), F.ceil(F.col("n") / hot_users).alias("_parts")), "hot-items")
    if hot.isEmpty():
        return _summed(paired(tails.repartition("a_item")))
    known = tails.join(hot, F.col("a_item") == F.col("_hot"), "left")
    cold = known.filter("_hot IS NULL").drop("_hot", "_parts")
    spread = known.filter("_hot IS NOT NULL").withColumn("salt", F.pmod(F.xxhash64("user"), F.col("_parts"))).drop("_hot", "_parts")
    parts = _summed(paired(spread.repartition("a_item", "salt")), "salt")
    carried = [F.max(c).alias(c) for c in ("n_i", "n_j") if carry]
    # in the order of ids a pair belongs to its first item, hot or not; by rarity both branches can hold it
    both = _summed(paired(cold.repartition("a_item"))).unionByName(parts.drop("salt"))
    return both.groupBy("item_i", "item_j").agg(F.sum("cooc").alias("cooc"), F.sum("dot").alias("dot"), *carried)


def pair_dots(prepared: Prepared, strategy: str = "auto", prune: float | None = None, order: str = "id", blocks: int = 8, carry: bool = False, hot_users: int = HOT_USERS, best: int | None = None) -> DataFrame:
    """(item_i, item_j, cooc, dot) of all pairs that share a user; with prune, of those that may reach that threshold; with
    carry, also the items' norms n_i and n_j, which ride along with the values (expand, stripes, selfjoin, product). product may leave
    out pairs that are not among the best so many of either item."""
    if strategy == "auto":
        strategy = choose_strategy(prepared.inter)
    if strategy == "product":
        found = pair_products(prepared, best, prune)
        return found if carry else found.drop("n_i", "n_j")
    rows, check = _bound_filter(prepared, prune, carry)
    if strategy == "expand":
        return _summed(_paired(_tails(rows, order), _carried(rows), check, order, carry))
    if strategy == "stripes":
        return _striped(rows, check, order, carry, hot_users)
    if strategy == "selfjoin":
        a, b = _sides(rows)
        both = a.join(b, (F.col("a_user") == F.col("b_user")) & (F.col("a_item") < F.col("b_item")))
        both = both if check is None else both.filter(check)
        norms = [F.col("a_nn").alias("n_i"), F.col("b_nn").alias("n_j")] if carry else []
        return _summed(both.select(F.col("a_item").alias("item_i"), F.col("b_item").alias("item_j"), (F.col("a_value") * F.col("b_value")).alias("product"), *norms))
    if carry:
        raise ValueError(f"strategy {strategy} does not carry norms")
    if strategy == "blocked":
        lists = rows.withColumn("block", F.pmod(F.xxhash64("item"), F.lit(blocks))).groupBy("user", "block").agg(F.collect_list(F.struct(*[c for c in rows.columns if c != "user"])).alias("h"))
        a, b = _sides(lists)
        both = a.join(b, (F.col("a_user") == F.col("b_user")) & (F.col("a_block") <= F.col("b_block"))).repartition(F.col("a_block"), F.col("b_block"))
        both = both.select("a_block", "b_block", F.explode("a_h").alias("a"), "b_h").select("a_block", "b_block", "a", F.explode("b_h").alias("b"))
        both = both.filter((F.col("a.item") < F.col("b.item")) | ((F.col("a.item") > F.col("b.item")) & (F.col("a_block") < F.col("b_block"))))
        if check is not None:
            both = both.select("a_block", "b_block", "a", "b", *[F.col(f"{s}.{c}").alias(f"{s}_{c}") for c in _carried(rows) for s in "ab"]).filter(check)
        i, j = F.col("a.item"), F.col("b.item")
        return _summed(both.select("a_block", "b_block", F.least(i, j).alias("item_i"), F.greatest(i, j).alias("item_j"), (F.col("a.value") * F.col("b.value")).alias("product")), "a_block", "b_block")
    if strategy == "expand_full":  # what the halves save: all ordered pairs, thrown away after the sum
        lists = rows.groupBy("user").agg(F.collect_list(F.struct("item", "value")).alias("h"))
        both = lists.select(F.explode("h").alias("a"), "h").select("a", F.explode("h").alias("b"))
        every = _summed(both.select(F.col("a.item").alias("item_i"), F.col("b.item").alias("item_j"), (F.col("a.value") * F.col("b.value")).alias("product")))
        return every.filter("item_i < item_j")
    if strategy == "expand_raw":  # what the sum before the shuffle saves: every emission is shipped
        return _summed(_paired(_tails(rows, order), _carried(rows), check, order).repartition("item_i", "item_j"))
    raise ValueError(f"no strategy {strategy}; known: {STRATEGIES}")


def cooccurrence(inter: DataFrame, strategy: str = "auto", order: str = "id", **options) -> DataFrame:
    """(item_i, item_j, cooc): users that two items share."""
    from .passes import prepare

    return pair_dots(prepare(inter, "common_neighbors"), strategy, order=order, **options).select("item_i", "item_j", "cooc")


def emissions(inter: DataFrame) -> int:
    """Number of pairs that histories emit, exactly; one aggregate."""
    lengths = inter.groupBy("user").agg(F.count("*").cast("decimal(20,0)").alias("h"))
    return int(lengths.agg(F.coalesce(F.sum(F.expr("h * (h - 1) / 2")), F.lit(0))).first()[0])


def estimated_pairs(inter: DataFrame) -> float:
    """About how many distinct pairs the emissions fall on, if items met at random: from the number of emissions and from how many
    items have how many users, in classes of a factor of two. Two aggregates; the driver gets a row for each class."""
    n = emissions(inter)
    counts = inter.groupBy("item").agg(F.count("*").alias("f"))
    classes = counts.groupBy(F.floor(F.log2("f")).alias("class")).agg(F.count("*").alias("items"), F.sum("f").alias("entries")).collect()
    total = sum(r["entries"] for r in classes)
    found = 0.0
    for k, a in enumerate(classes):
        for b in classes[k:]:
            cells = a["items"] * b["items"] if a is not b else a["items"] * (a["items"] - 1) / 2
            share = (a["entries"] / a["items"] / total) * (b["entries"] / b["items"] / total)
            found += cells * -math.expm1(-2 * n * share)
    return found


def guard(inter: DataFrame, max_emissions: int) -> DataFrame:
    """inter, or TooCostly: keeps a job from an uncut power user."""
    found = emissions(inter)
    if found > max_emissions:
        raise TooCostly(f"{found} emissions, {max_emissions} allowed; cut the histories first")
    return inter


def choose_strategy(inter: DataFrame) -> str:
    """expand where many emissions meet on one pair, else stripes; from counts over all histories. Histories too long for a row
    go to selfjoin."""
    lengths = inter.groupBy("user").agg(F.count("*").alias("h"))
    if (lengths.agg(F.max("h")).first()[0] or 0) > LONGEST_HISTORY:
        return "selfjoin"
    return "expand" if emissions(inter) > DENSE_RATIO * max(estimated_pairs(inter), 1.0) else "stripes"
