"""Products of blocks against the other strategies, and what they ship."""

from __future__ import annotations

import numpy as np
import pytest
from pyspark.sql import functions as F

from tastegrid.operators import baselines, pairs, passes, product, recommend, similarity, sparsify
from tastegrid.plans import staging
from tastegrid.plans.explain import plan_text
from tastegrid.sources import views


def same(a, b):
    a, b = (x.select(*[F.round(c, 8).alias(c) if t == "double" else c for c, t in sorted(x.dtypes)]) for x in (a, b))
    return a.exceptAll(b).isEmpty() and b.exceptAll(a).isEmpty()


@pytest.fixture
def small_blocks(monkeypatch):
    monkeypatch.setattr(product, "BLOCK_ITEMS", 20)
    monkeypatch.setattr(product, "LEAST_ITEMS", 20)


@pytest.mark.parametrize("share", [0.0, 0.05, 2.0])  # all columns dense, some, none
@pytest.mark.parametrize("measure", ["jaccard", "pearson", "euclidean", "salton_idf"])
def test_products_equal_stripes(spark, sf, small_blocks, monkeypatch, measure, share):
    monkeypatch.setattr(product, "DENSE_SHARE", share)
    inter = views.cust_supp(spark, sf).filter("user % 3 = 0")
    found = similarity.similarity(inter, measure, "product")
    assert found.count() > 0 and same(found, similarity.similarity(inter, measure, "stripes"))


@pytest.mark.parametrize("measure", ["jaccard", "cosine"])
def test_the_best_of_products_are_the_best(spark, sf, small_blocks, measure):
    for inter in (views.cust_part(spark, sf), views.cust_brand(spark, sf), views.worked_example(spark).limit(0)):
        found = similarity.item_similarity(inter, measure, top_k=3, strategy="product")
        assert same(found, similarity.item_similarity(inter, measure, top_k=3, strategy="selfjoin"))


def test_many_equal_scores_keep_the_smallest_ids():
    score = np.array([[1.0] * 50, [0.5] * 25 + [-np.inf] * 25])
    ids = np.arange(50)[::-1]
    found = product._best_of(score, ids, 4)
    assert [sorted(ids[r].tolist()) for r in found] == [[0, 1, 2, 3], [25, 26, 27, 28]]


def test_no_pair_is_shuffled(spark, sf):
    """Of users who share brands: no exchange stands above the step that makes pairs (F7)."""
    from tastegrid.catalog import QUERIES

    for name in ("sim_user_jaccard", "sim_embedding_cosine", "user_cooccurrence_user_event"):
        above = plan_text(QUERIES[name](spark, sf)).split("MapInArrow")[0]
        assert "hashpartitioning" not in above, name


def test_user_based_scores_make_no_table_of_overlaps(spark, sf, small_blocks):
    inter = views.cust_brand(spark, sf)
    found = recommend.score_user_based(inter)
    assert "Join" not in plan_text(found).split("MapInArrow")[0].replace("BroadcastHashJoin", "") and same(found, recommend.score_item_based(inter))
    assert same(recommend.score_user_based(inter, inter.select("user").distinct()), found)


def test_products_of_thresholds(spark, sf, small_blocks):
    inter = views.cust_part(spark, sf)
    ready = passes.prepare(inter, "jaccard")
    thin = pairs.pair_dots(ready, "product", prune=0.1)
    assert 0 < thin.count() < pairs.pair_dots(ready, "stripes").count()
    got, want = (sparsify.apply_threshold(similarity.similarity(inter, "jaccard", s, prune=p), 0.1) for s, p in (("product", 0.1), ("stripes", None)))
    assert same(got, want)


@pytest.mark.parametrize("measure", ["jaccard", "pearson", "euclidean", "salton_idf", "log_likelihood"])
def test_whole_rows_in_slices_give_the_same_best(spark, sf, monkeypatch, measure):
    inter = views.cust_supp(spark, sf)
    options = {"threshold": 0.05 if measure == "pearson" else None, "top_k": 4, "strategy": "stripes"}
    plain = similarity.item_similarity(inter, measure, **options).persist()
    assert plain.count() > 0
    monkeypatch.setattr(similarity, "SLICE_ENTRIES", pairs.emissions(inter) * 2 // 3 + 1)
    before = len(staging._paths)
    found = similarity.item_similarity(inter, measure, **options)
    assert len(staging._paths) == before + 3 and same(found, plain)  # a table for each slice; what they were made of is gone
    assert "Exchange" not in plan_text(found)  # written, and computed once
    plain.unpersist()


def test_lists_some_users_at_a_time(spark, sf, monkeypatch):
    inter = views.cust_supp(spark, sf)
    near = similarity.item_similarity(inter, "jaccard", top_k=5, strategy="stripes").persist()
    clean = inter.select("item").distinct().filter("item % 3 > 0")
    ways = [lambda j=j: recommend.recommend(inter, near, 3, join=j, unseen=False) for j in ("broadcast", "repartition")] + [lambda: recommend.recommend_filtered(inter, near, clean, 3)]
    plain = [w().persist() for w in ways]
    assert plain[0].count() > 0 and same(plain[0], plain[1])
    monkeypatch.setattr(recommend, "MANY_NEIGHBORS", 1)
    monkeypatch.setattr(recommend, "SLICE_ROWS", inter.count() * 2)
    for way, want in zip(ways, plain):
        before = len(staging._paths)
        found = way()
        assert len(staging._paths) > before + 1 and same(found, want)


def test_the_local_recommender_needs_no_dense_matrix(spark):
    """9,000 users times 6,000 items are more cells than it was allowed, of which 9,000 are known (F1)."""
    train = spark.range(9000).select(F.col("id").alias("user"), (F.col("id") % 6000).alias("item"), (F.col("id") % 5).cast("double").alias("value"))
    found = baselines.local_item_knn(train, train.filter("user < 5"), 3)
    assert len(found) == 5 and not found["predicted"].isna().any()
