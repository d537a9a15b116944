"""Similarity of all pairs of items (or users), end to end."""

from __future__ import annotations

import math
from collections.abc import Sequence

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..functions.measures import Measure, Pair, _no_norm, measure_named
from ..plans import staging
from ..plans.staging import in_slices, staged
from .cut import interaction_cut
from .pairs import HOT_USERS, emissions, guard, pair_dots
from .passes import Prepared, decode_ids, ordered_codes, prepare, swapped, with_codes
from .sparsify import apply_threshold, top_k_neighbors

#: Items up to which norms="broadcast" may broadcast them.
BROADCAST_ITEMS = 2_000_000
#: Entries of histories that are shipped at once where the best k come from whole rows, and entries for a task.
SLICE_ENTRIES, TASK_ENTRIES = 150_000_000, 1_000_000
#: Ways of bringing norms to pairs.
NORMS = ("auto", "broadcast", "shuffle", "carry")


def _norms_joined(pairs: DataFrame, stats: DataFrame, norms: str) -> DataFrame:
    if norms not in NORMS:
        raise ValueError(f"no way {norms} for norms; known: {NORMS}")
    if norms == "carry":  # they came with the pairs
        return pairs
    side = stats.select("item", "norm")
    if norms == "broadcast":
        if side.limit(BROADCAST_ITEMS + 1).count() > BROADCAST_ITEMS:
            raise ValueError(f"over {BROADCAST_ITEMS} items; use norms='shuffle' or 'auto'")
        side = F.broadcast(side)
    elif norms == "shuffle":
        side = side.hint("merge")
    for own in "ij":
        named = side.select(F.col("item").alias(f"_{own}"), F.col("norm").alias(f"n_{own}"))
        pairs = pairs.join(named.hint("merge") if norms == "shuffle" else F.broadcast(named) if norms == "broadcast" else named, F.col(f"item_{own}") == F.col(f"_{own}")).drop(f"_{own}")
    return pairs


def finish(pairs: DataFrame, prepared: Prepared, norms: str = "auto", measures: Sequence[Measure] | None = None) -> DataFrame:
    """(item_i, item_j, similarity) from dot products. Asymmetric measures give both directions. Several measures of one kind
    share the pass over pairs, and then each is a column of its name."""
    own = list(measures or [prepared.measure])
    joined = _norms_joined(pairs, prepared.item_stats, norms).crossJoin(F.broadcast(prepared.n_users))
    pair = Pair(F.col("dot"), F.col("cooc").cast("double"), F.col("n_i"), F.col("n_j"), F.col("m"))
    name = lambda m: "similarity" if measures is None else m.name
    forth = joined.select("item_i", "item_j", *[(m.similarity(pair) + F.lit(0.0)).alias(name(m)) for m in own])
    if all(m.symmetric for m in own):
        return forth
    back = joined.select(F.col("item_j").alias("item_i"), F.col("item_i").alias("item_j"), *[(m.reversed(pair) + F.lit(0.0)).alias(name(m)) for m in own])
    return forth.unionByName(back)


def similarity(inter: DataFrame, measure: str | Measure, strategy: str = "auto", norms: str = "auto", prune: float | None = None, order: str = "id", stage: bool = False, best: int | None = None) -> DataFrame:
    """All pairs that share a user, with their similarity; stage as in `prepare`, best as in `pair_dots`. Norms come along with a product."""
    prepared = prepare(inter, measure, stage)
    norms = "carry" if strategy == "product" and norms == "auto" else norms
    return finish(pair_dots(prepared, strategy, prune, order, carry=norms == "carry", best=best), prepared, norms)


def similarities(inter: DataFrame, measures: Sequence[str | Measure], strategy: str = "auto", norms: str = "auto") -> DataFrame:
    """Several binary measures from one pass over the pairs, a column each."""
    own = [measure_named(m) for m in measures]
    if not all(m.binary for m in own):
        raise ValueError("only binary measures share a pass")
    prepared = prepare(inter, "jaccard")
    return finish(pair_dots(prepared, strategy, carry=norms == "carry"), prepared, norms, own)


def best_of_whole_rows(matrix: DataFrame, measure: Measure, threshold: float | None, k: int, shipped: int) -> DataFrame:
    """(item, neighbor, similarity, rank) of the k closest of each item, where pairs are too many to be shuffled. An item's task gets
    the whole histories of its users, and so all its neighbours: neither pairs nor their mirror images are shuffled, nor joined with norms,
    which ride along. Items are taken a slice at a time; what is staged on the way is removed."""
    spark, mark = matrix.sparkSession, len(staging._paths)
    prepared = prepare(matrix, measure, stage=True)
    normed = measure.norm is not _no_norm
    rows, entry = prepared.inter, ["item"] + ([] if measure.binary else ["value"]) + (["nn"] if normed else [])
    if normed:
        stats = prepared.item_stats.select(F.col("item").alias("_item"), F.col("norm").alias("nn"))
        rows = rows.join(stats, F.col("item") == F.col("_item"))
    lists = rows.groupBy("user").agg(F.sort_array(F.collect_list(F.struct(*entry))).alias("h")).filter(F.size("h") > 1)
    lists = staged(lists.select(*[F.col(f"h.{c}").alias(c) for c in entry]), "histories")
    slices = math.ceil(shipped / SLICE_ENTRIES)
    order = Window.partitionBy("item").orderBy(F.round("similarity", 9).desc() if measure.higher_is_closer else F.round("similarity", 9).asc(), "neighbor")

    def one(s: int) -> DataFrame:
        own = lists.select(F.explode(F.arrays_zip(*entry)).alias("a"), *entry).filter(F.pmod(F.xxhash64("a.item"), F.lit(slices)) == s)
        own = own.select(*[F.col(f"a.{c}").alias(f"a_{c}") for c in entry], *entry).repartition(max(12, math.ceil(shipped / slices / TASK_ENTRIES)), "a_item")
        both = own.select(*[f"a_{c}" for c in entry], F.explode(F.arrays_zip(*entry)).alias("b")).filter(F.col("a_item") != F.col("b.item"))
        product = F.lit(1.0) if measure.binary else F.col("a_value") * F.col("b.value")
        norms = [F.max("a_nn").alias("a_nn"), F.max("b_nn").alias("b_nn")] if normed else []
        found = both.select("a_item", F.col("b.item").alias("b_item"), product.alias("product"), *(["a_nn", F.col("b.nn").alias("b_nn")] if normed else []))
        found = found.groupBy("a_item", "b_item").agg(F.count("*").alias("cooc"), F.sum("product").alias("dot"), *norms).crossJoin(F.broadcast(prepared.n_users))
        a, b = (F.col("a_nn"), F.col("b_nn")) if normed else (F.lit(0.0), F.lit(0.0))
        if measure.symmetric:  # the same sum from either side
            a, b = (F.when(F.col("a_item") < F.col("b_item"), x).otherwise(y) for x, y in ((a, b), (b, a)))
        value = measure.similarity(Pair(F.col("dot"), F.col("cooc").cast("double"), a, b, F.col("m"))) + F.lit(0.0)
        found = found.select(F.col("a_item").alias("item"), F.col("b_item").alias("neighbor"), value.alias("similarity")).filter("similarity IS NOT NULL")
        found = found if threshold is None else apply_threshold(found, threshold, measure.higher_is_closer)
        return found.withColumn("rank", F.row_number().over(order)).filter(F.col("rank") <= k)

    found = in_slices(slices, one, "best")
    staging.drop_since(spark, mark, found)
    return found


def _entries_of_whole_rows(matrix: DataFrame, strategy: str) -> int:
    """Entries that whole rows would ship, or 0 where they are not for this matrix."""
    if strategy != "stripes":
        return 0
    shipped = 2 * emissions(matrix)
    if shipped <= SLICE_ENTRIES or not matrix.groupBy("item").agg(F.count("*").alias("n")).filter(F.col("n") > HOT_USERS).isEmpty():
        return 0
    return shipped


def item_similarity(inter: DataFrame, measure: str | Measure, threshold: float | None = None, top_k: int | None = None, cut: int | None = None, seed: int = 42, strategy: str = "auto", norms: str = "auto", max_emissions: int | None = None) -> DataFrame:
    """From interactions to neighbours (item, neighbor, similarity, rank); without top_k, to all similarities.

    A matrix that is cut, or whose items are strings, is staged once: statistics, number of users and values all read that table.
    String items become dense numbers in their own order, which the pairs are shipped with, and come back in the result. With
    max_emissions a matrix that would emit more is refused before the pass. The best k of a matrix that would ship over SLICE_ENTRIES
come from whole rows (stripes; no item with over HOT_USERS users)."""
    measure = measure_named(measure)
    matrix, codes = interaction_cut(inter, cut, seed), None
    if isinstance(matrix.schema["item"].dataType, T.StringType):
        matrix = staged(matrix, "matrix") if cut is not None else matrix
        codes = ordered_codes(matrix.select(F.col("item").alias("key")))
        matrix = staged(with_codes(matrix, codes), "coded-matrix")
    elif cut is not None:
        matrix = staged(matrix, "matrix")
    if max_emissions is not None:
        matrix = guard(matrix, max_emissions)
    shipped = _entries_of_whole_rows(matrix, strategy) if top_k is not None else 0
    if shipped:
        found = best_of_whole_rows(matrix, measure, threshold, top_k, shipped)
        return found if codes is None else decode_ids(found, codes, "item", "neighbor")
    found = similarity(matrix, measure, strategy, norms, prune=threshold, stage=cut is not None or codes is not None, best=top_k)
    if threshold is not None:
        found = apply_threshold(found, threshold, measure.higher_is_closer)
    if top_k is not None:
        found = top_k_neighbors(found, top_k, measure)
    if codes is None:
        return found
    return decode_ids(found, codes, *(("item", "neighbor") if top_k is not None else ("item_i", "item_j")))


def user_similarity(inter: DataFrame, measure: str | Measure, **options) -> DataFrame:
    """Neighbours among users: the same over the transposed matrix."""
    return item_similarity(swapped(inter), measure, **options)


def graph_similarity(edges: DataFrame, measure: str | Measure, **options) -> DataFrame:
    """Similarity of vertices by shared neighbours; edges (user, item, value) tie a vertex (item) to a neighbour (user)."""
    return item_similarity(edges, measure, **options)
