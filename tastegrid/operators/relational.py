"""Operators around the methods: as-of and range joins, sessions, cohorts, approximate statistics, set operations."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def asof_join(left: DataFrame, right: DataFrame, by: str, left_time: str, right_time: str, take: list[str]) -> DataFrame:
    """left with the columns `take` of the last row of right of the same key and no later time. Both sides are laid in one order
    and the last known row is carried on, so one shuffle by key does, without a comparison of all pairs."""
    packed = F.struct(*[F.col(c).alias(c) for c in take])
    a = left.select(F.col(by).alias("_k"), F.col(left_time).alias("_t"), F.lit(1).alias("_side"), F.struct(*left.columns).alias("_row"), F.lit(None).cast(right.select(packed.alias("x")).schema["x"].dataType).alias("_last"))
    b = right.select(F.col(by).alias("_k"), F.col(right_time).alias("_t"), F.lit(0).alias("_side"), F.lit(None).cast(a.schema["_row"].dataType).alias("_row"), packed.alias("_last"))
    order = Window.partitionBy("_k").orderBy("_t", "_side").rowsBetween(Window.unboundedPreceding, 0)
    done = a.unionByName(b).withColumn("_found", F.last("_last", ignorenulls=True).over(order)).filter("_side = 1")
    return done.select("_row.*", *[F.col(f"_found.{c}").alias(c) for c in take])


def range_join(points: DataFrame, spans: DataFrame, by: str, at: str, start: str, stop: str, width: int) -> DataFrame:
    """Rows of points inside spans (start <= at < stop) of the same key; times in whole seconds. Spans are cut at multiples of
    width, so that the join is one on equality with few candidates each. Names must not clash but for the key."""
    cell = lambda c: F.floor(c / width).cast("bigint")
    a = points.withColumn("_cell", cell(F.col(at)))
    b = spans.withColumn("_c", F.explode(F.sequence(cell(F.col(start)), cell(F.col(stop) - 1)))).withColumnRenamed(by, "_by")
    both = a.join(b, (F.col(by) == F.col("_by")) & (F.col("_cell") == F.col("_c")) & (F.col(at) >= F.col(start)) & (F.col(at) < F.col(stop)))
    return both.drop("_cell", "_c", "_by")


def sessions(events: DataFrame, user: str, at: str, gap: int) -> DataFrame:
    """events with session: numbers of runs of a user's events no more than gap seconds apart."""
    order = Window.partitionBy(user).orderBy(at, *[c for c in ("event_id",) if c in events.columns])
    fresh = F.coalesce((F.col(at) - F.lag(at).over(order) > gap).cast("int"), F.lit(1))
    return events.withColumn("_new", fresh).withColumn("session", F.sum("_new").over(order.rowsBetween(Window.unboundedPreceding, 0))).drop("_new")


def windowed_counts(events: DataFrame, at: str, width: str, slide: str | None = None, *keys: str) -> DataFrame:
    """(window_start, keys.., n): counts in tumbling windows, or sliding ones."""
    w = F.window(F.col(at), width, slide) if slide else F.window(F.col(at), width)
    return events.groupBy(w.alias("w"), *keys).agg(F.count("*").alias("n")).select(F.col("w.start").alias("window_start"), *keys, "n")


def cohorts(rows: DataFrame, keys: list[str], how: str, value: str, sets: list[list[str]] | None = None) -> DataFrame:
    """Count and mean of value by rollup, cube or grouping sets of keys; level tells which keys are summed over."""
    grouped = {"rollup": lambda: rows.rollup(*keys), "cube": lambda: rows.cube(*keys), "sets": lambda: rows.groupingSets([[F.col(c) for c in s] for s in sets or [keys]], *keys)}[how]()
    return grouped.agg(F.grouping_id().alias("level"), F.count("*").alias("n"), F.avg(value).alias("mean"))


def approximate_profile(inter: DataFrame) -> DataFrame:
    """(users, items, median_value, p99_history) by sketches, for tables where exact counts are too dear."""
    lengths = inter.groupBy("user").agg(F.count("*").alias("h"))
    return inter.agg(F.approx_count_distinct("user").alias("users"), F.approx_count_distinct("item").alias("items"), F.percentile_approx("value", 0.5).alias("median_value")).crossJoin(lengths.agg(F.percentile_approx("h", 0.99).alias("p99_history")))


def mergeable_users(inter: DataFrame, by: str) -> DataFrame:
    """(by, sketch, users): a mergeable sketch of distinct users for each group; union sketches to go up a hierarchy."""
    sketched = inter.groupBy(by).agg(F.hll_sketch_agg("user").alias("sketch"))
    return sketched.withColumn("users", F.hll_sketch_estimate("sketch"))


#: Items that the sketch of `frequent_items` tracks.
TRACKED = 10_000


def frequent_items(inter: DataFrame, k: int, tracked: int = TRACKED) -> DataFrame:
    """(item, count): the k items with the most rows, equal counts by item, from a sketch that tracks so many items. Counts are
    exact while there are no more distinct items than `tracked`; beyond that they are estimates, and items that the sketch cannot
    tell from the rest may be left out, so that fewer than k come."""
    found = inter.agg(F.call_function("approx_top_k", F.col("item"), F.lit(max(k, tracked)), F.lit(max(k, tracked))).alias("top"))
    return found.select(F.explode("top").alias("x")).select("x.item", "x.count").orderBy(F.desc("count"), "item").limit(k)


def compare_lists(a: DataFrame, b: DataFrame, columns: list[str]) -> dict[str, DataFrame]:
    """union, both, only_a, only_b of two lists with their multiplicities."""
    x, y = a.select(*columns), b.select(*columns)
    return {"union": x.unionByName(y), "both": x.intersectAll(y), "only_a": x.exceptAll(y), "only_b": y.exceptAll(x)}
