"""Measures, pairs, thinning and the cut, against worked numbers, brute force and each other."""

from __future__ import annotations

import pytest
from pyspark.sql import functions as F

from tastegrid.functions.measures import MEASURES, Measure, register_measure
from tastegrid.functions.surface import llr_arrow
from tastegrid.operators import baselines, cost, cut, pairs, passes, similarity, sparsify
from tastegrid.schema import ColumnMap, ContractError, canonical, validated
from tastegrid.sources import views

INTER = "user bigint, item bigint, value double"
WORKED = {"cosine": 0.981495, "pearson": 0.720577, "euclidean": 2.44949, "common_neighbors": 2, "jaccard": 0.666667, "manhattan": 1, "pmi": -0.732408, "salton_idf": 0, "log_odds": -0.693147, "log_likelihood": 0}
GOLDEN = {"cosine": (0.164066, 0.249743, 0.333826), "pearson": (-0.087602, 0.002629, 0.113966), "euclidean": (918.74534, 1012.622932, 1107.685876), "jaccard": (0.153276, 0.209088, 0.263158), "pmi": (-1.020498, -0.810467, -0.617497), "salton_idf": (0.001833, 0.002506, 0.003206), "log_odds": (-6.333104, -6.113592, -5.910886), "log_likelihood": (0.0, 2.647813, 23.499295)}


def rows(df, *columns):
    return sorted(tuple(r) for r in df.select(*columns).collect())


@pytest.mark.parametrize("name", WORKED)
def test_worked_example(spark, name):
    found = similarity.similarity(views.worked_example(spark), name, "expand").filter("item_i = 1").first()
    assert found["similarity"] == pytest.approx(WORKED[name], abs=1e-6)


@pytest.mark.parametrize("name", GOLDEN)
def test_golden_values(spark, name):
    found = similarity.similarity(views.cust_supp(spark, "/root/testdata/sf0.01"), name, "stripes").filter("item_i < item_j")
    got = found.agg(F.min("similarity"), F.avg("similarity"), F.max("similarity"), F.count("*")).first()
    assert got[3] == 4950 and tuple(got)[:3] == pytest.approx(GOLDEN[name], abs=2e-6)


def test_strategies_agree_with_sequential_walk(spark, sf):
    inter = views.cust_supp(spark, sf)
    want = baselines.sequential_cooccurrence(inter)
    for strategy in (*pairs.STRATEGIES, "auto"):
        for order in ("id", "rarity"):
            assert rows(pairs.cooccurrence(inter, strategy, order), "item_i", "item_j", "cooc") == want, (strategy, order)
    assert rows(baselines.sequential_cooccurrence_frame(inter), "item_i", "item_j", "cooc") == want


@pytest.mark.parametrize("name", MEASURES)
def test_against_brute_force(spark, sf, name):
    inter = views.cust_supp(spark, sf).filter("item < 6")
    a = similarity.similarity(inter, name, "stripes").select("item_i", "item_j", F.round("similarity", 8))
    b = baselines.bruteforce_similarity(inter, name).select("item_i", "item_j", F.round("similarity", 8))
    assert a.count() > 0 and a.exceptAll(b).isEmpty() and b.exceptAll(a).isEmpty()


@pytest.mark.parametrize(("name", "t"), [("jaccard", 0.3), ("cosine", 0.4), ("pearson", 0.1), ("common_neighbors", 12), ("manhattan", 40), ("euclidean", 150), ("pmi", -0.5), ("log_likelihood", 2.0), ("salton_idf", 0.05), ("cosine_binary", 0.4)])
def test_pruning_loses_nothing(spark, sf, name, t):
    inter = cut.interaction_cut(views.cust_supp(spark, sf), 25)
    inter = inter.filter("item % 3 > 0 OR user % 4 = 0")  # item sizes differ
    m = MEASURES[name]
    for strategy in ("stripes", "selfjoin", "expand", "blocked"):
        full = sparsify.apply_threshold(similarity.similarity(inter, name, strategy), t, m.higher_is_closer)
        early = sparsify.apply_threshold(similarity.similarity(inter, name, strategy, prune=t), t, m.higher_is_closer)
        cols = ("item_i", "item_j", F.round("similarity", 8))
        assert full.select(*cols).exceptAll(early.select(*cols)).isEmpty(), strategy
        assert full.count() == early.count()


def test_asymmetric_measures_give_both_directions(spark, sf):
    found = similarity.similarity(views.cust_supp(spark, sf), "salton_idf", "expand")
    assert found.filter("item_i < item_j").count() == found.filter("item_i > item_j").count() > 0


def test_invariants(spark, sf):
    inter = views.cust_supp(spark, sf)
    s = similarity.similarities(inter, ["jaccard", "manhattan", "log_likelihood"], "stripes")
    assert s.filter("jaccard <= 0 OR jaccard > 1 OR log_likelihood < 0 OR manhattan < 0").isEmpty()
    full = similarity.similarity(views.user_event(spark, sf), "log_likelihood", "expand")
    assert full.filter("abs(similarity) > 1e-6").isEmpty()
    check = full.agg(F.count("*")).first()[0]
    assert check > 0


def test_llr_column_equals_arrow(spark, sf):
    inter = views.cust_supp(spark, sf)
    prepared = passes.prepare(inter, "log_likelihood")
    got = similarity.finish(pairs.pair_dots(prepared, "expand"), prepared)
    stats = prepared.item_stats.select("item", "norm")
    joined = pairs.pair_dots(prepared, "expand").join(stats.toDF("item_i", "n_i"), "item_i").join(stats.toDF("item_j", "n_j"), "item_j").crossJoin(prepared.n_users)
    other = joined.select("item_i", "item_j", llr_arrow(F.col("cooc").cast("double"), "n_i", "n_j", "m").alias("x"))
    assert got.join(other, ["item_i", "item_j"]).filter("abs(similarity - x) > 1e-6").isEmpty()


def test_top_k_is_prefix_with_ties_by_id(spark):
    sim = spark.createDataFrame([(1, 2, 0.5), (1, 3, 0.5), (1, 4, 0.9), (2, 3, None)], "item_i bigint, item_j bigint, similarity double")
    got = [tuple(r) for r in sparsify.top_k_neighbors(sim, 2, "jaccard").filter("item = 1").orderBy("rank").collect()]
    assert got == [(1, 4, 0.9, 1), (1, 2, 0.5, 2)]
    near = [r["neighbor"] for r in sparsify.top_k_neighbors(sim, 1, "manhattan").filter("item = 1").collect()]
    assert near == [2]


def test_cut_leaves_the_tail_alone(spark):
    inter = spark.createDataFrame([(u, i, 1.0) for u in range(20) for i in range(5)] + [(99, i, 1.0) for i in range(500)], INTER)
    before = cost.pair_cost(inter).first()
    for method in ("hash", "xxhash", "strongest"):
        got = cut.interaction_cut(inter, 50, method=method)
        assert got.filter("user = 99").count() == 50 and got.filter("user <> 99").count() == 100
        assert got.exceptAll(inter).isEmpty()
        after = cost.pair_cost(got, 50).first()
        assert after["cost_sq"] <= after["bound"] and after["emissions"] < before["emissions"]
        assert cost.pair_cost(inter, 50).first()["emissions"] == after["emissions"]
    small, large = (cut.interaction_cut(inter, p) for p in (20, 60))
    assert small.exceptAll(large).isEmpty()  # nested
    assert small.exceptAll(cut.interaction_cut(inter, 20)).isEmpty()  # by seed
    assert 20 <= cut.interaction_cut(inter, 50, method="bernoulli").filter("user = 99").count() <= 90
    assert cut.item_cut(inter, 3).groupBy("item").count().filter("count > 3").isEmpty()
    with pytest.raises(ValueError):
        cut.interaction_cut(inter, 0)


def test_cut_keeps_the_order_of_items(spark, sf):
    curve = {r["p"]: r["correlation"] for r in cost.cut_rank_correlation(views.doc_token(spark, sf), [50, 400, None]).collect()}
    assert curve[0] == pytest.approx(1) and curve[400] > curve[50] > 0.5


def test_emissions_and_guard(spark, sf):
    inter = views.cust_supp(spark, sf)
    n = pairs.emissions(inter)
    assert n == pairs.pair_dots(passes.prepare(inter, "jaccard"), "expand").agg(F.sum("cooc")).first()[0] == cost.pair_cost(inter).first()["emissions"]
    with pytest.raises(pairs.TooCostly):
        pairs.guard(inter, n - 1)
    assert pairs.guard(inter, n) is inter


@pytest.mark.parametrize("data", [[], [(1, 1, 2.0)], [(1, 1, 2.0), (1, 2, 3.0)], [(1, 1, 2.0), (2, 1, 2.0)]])
def test_small_inputs(spark, data):
    inter = spark.createDataFrame(data, INTER)
    n = 1 if len({i for _, i, _ in data}) > 1 else 0
    for name in MEASURES:
        found = similarity.similarity(inter, name, "stripes")
        assert found.count() == n * (1 if MEASURES[name].symmetric else 2)
    assert similarity.item_similarity(inter, "jaccard", top_k=3, strategy="auto").count() == 2 * n


def test_constant_item_and_string_keys(spark):
    inter = spark.createDataFrame([(1, "a", 3.0), (2, "a", 3.0), (1, "b", 1.0), (2, "b", 5.0)], "user bigint, item string, value double")
    assert similarity.similarity(inter, "pearson", "stripes").first()["similarity"] is None
    assert similarity.similarity(inter, "jaccard", "selfjoin").first()["similarity"] == 1.0
    coded, dictionary = passes.encode_ids(inter)
    assert coded.schema["item"].dataType.typeName() == "long" and dictionary.count() == 2


def test_contract(spark):
    with pytest.raises(ContractError):
        validated(spark.createDataFrame([(1, None, 1.0)], INTER))
    with pytest.raises(ContractError):
        validated(spark.createDataFrame([(1, 1, float("nan"))], INTER))
    twice = spark.createDataFrame([(1, 1, 2.0), (1, 1, 4.0)], INTER)
    with pytest.raises(ContractError):
        validated(twice)
    assert canonical(twice, merge="avg").first()["value"] == 3.0
    assert canonical(twice.withColumnRenamed("user", "who"), ColumnMap("who", "item", None)).first()["value"] == 2.0
    with pytest.raises(ContractError):
        canonical(twice, ColumnMap("nobody"))


def test_own_measure_and_norm_ways(spark, sf):
    if "dice" not in MEASURES:
        j = MEASURES["jaccard"]
        register_measure(Measure("dice", j.preprocess, j.norm, lambda p: 2 * p.cooc / (p.n_i + p.n_j)))
    inter = views.cust_supp(spark, sf)
    a, b, c = (similarity.similarity(inter, "dice", "expand", norms=n) for n in ("auto", "broadcast", "shuffle"))
    assert a.exceptAll(b).isEmpty() and a.exceptAll(c).isEmpty()
    with pytest.raises(ValueError):
        register_measure(MEASURES["dice"])
    MEASURES.pop("dice")


def test_user_similarity_is_item_similarity_of_the_transpose(spark, sf):
    inter = views.cust_brand(spark, sf).limit(400).persist()
    a = similarity.user_similarity(inter, "jaccard", top_k=3, strategy="expand")
    b = similarity.item_similarity(passes.swapped(inter), "jaccard", top_k=3, strategy="stripes")
    assert a.count() == b.count() > 0


def test_linear_emissions(spark):
    inter = spark.range(400).select(F.col("id").alias("user"), F.explode(F.sequence(F.lit(1).cast("bigint"), F.lit(6).cast("bigint"))).alias("item"), F.lit(1.0).alias("value"))
    n = [pairs.emissions(inter.filter(F.col("user") < k)) for k in (100, 200, 400)]
    assert n == [1500, 3000, 6000]
