"""Connected components of an edge table by alternating stars, all in DataFrames; nothing is gathered on the driver."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .shared import discard, written


def _stars(edges: DataFrame, small: bool) -> DataFrame:
    """One half round. Large: every larger neighbour of a node is tied to the node's smallest neighbour (or itself). Small:
    so are the node and its smaller neighbours. Minima are summed on the map side, then joined back, so a hub can be split."""
    both = edges.select(F.col("a").alias("u"), F.col("b").alias("v"))
    if not small:
        both = both.unionByName(edges.select(F.col("b").alias("u"), F.col("a").alias("v")))
    least = both.groupBy("u").agg(F.min("v").alias("m")).withColumn("m", F.least("u", "m"))
    tied = both.join(least.withColumnRenamed("u", "_u"), F.col("u") == F.col("_u"))
    if small:  # here u > v in each row
        out = tied.select(F.col("v").alias("a"), F.col("m").alias("b")).unionByName(least.select(F.col("u").alias("a"), F.col("m").alias("b")))
    else:
        out = tied.filter("v > u").select(F.col("v").alias("a"), F.col("m").alias("b"))
    return out.filter("a != b").distinct()


def connected_components(edges: DataFrame, most_rounds: int = 60) -> DataFrame:
    """(node, root): for every node of an edge (a, b), the smallest node that can be reached. Each round is written to the
    shared folder, and the round before is removed; the edges are a forest of stars, and the work is done, when a round
    changes nothing. Rounds grow with the logarithm of the longest path; most_rounds is far above any that fits a cluster."""
    now = written(edges.filter("a != b").select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).distinct(), "links")
    mark = _mark(now)
    for _ in range(most_rounds):
        if mark[0] == 0:
            break
        last, now = now, written(_stars(_stars(now, small=False), small=True), "stars")
        discard(last)
        before, mark = mark, _mark(now)
        if mark == before:
            break
    else:
        raise RuntimeError(f"components did not settle in {most_rounds} rounds")
    return now.select(F.col("a").alias("node"), F.col("b").alias("root"))


def _mark(edges: DataFrame) -> tuple:
    """Number of edges and a sum over them that tells two edge tables apart."""
    return tuple(edges.agg(F.count("*"), F.sum(F.xxhash64("a", "b").cast("decimal(20,0)"))).first())
