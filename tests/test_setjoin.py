"""Counts of similar pairs against all pairs made."""

from __future__ import annotations

import pytest
from pyspark.sql import functions as F

from tastegrid.operators import setjoin, similarity, sparsify
from tastegrid.sources import views


def plain(inter, least):
    found = sparsify.apply_threshold(similarity.similarity(inter, "jaccard", "stripes"), least)
    return found.agg(F.count("*"), F.sum("similarity")).first()


@pytest.mark.parametrize("small, least", [(2, 0.2), (32, 0.5)])
def test_counts_equal_those_of_made_pairs(spark, sf, monkeypatch, small, least):
    monkeypatch.setattr(setjoin, "SMALL", small)
    monkeypatch.setattr(setjoin, "BLOCK_SETS", 40)
    inter = views.cust_supp(spark, sf)
    monkeypatch.setattr(setjoin, "SLICE_ENTRIES", inter.count())
    n, total = plain(inter, least)
    found = setjoin.similar_pairs(inter, least).first()
    assert found["pairs"] == n and (found["total"] or 0) == pytest.approx(total or 0, abs=1e-6)


def test_copies_are_counted_and_not_made(spark):
    """3,000 items that all have the same user are 4.5 million pairs, of which none is shuffled (F4)."""
    inter = spark.range(3000).select(F.lit(1).cast("long").alias("user"), F.col("id").alias("item"), F.lit(1.0).alias("value"))
    assert tuple(setjoin.similar_pairs(inter, 0.5).first()) == (4_498_500, 4_498_500.0)
    assert tuple(setjoin.similar_pairs(inter.limit(0), 0.5).first()) == (0, None)
