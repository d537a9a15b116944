"""Recommendation, prediction, evaluation, plans, streams."""

from __future__ import annotations

import os

import pytest
from pyspark.sql import functions as F

from tastegrid.operators import baselines, evaluation, predict, recommend, relational, similarity
from tastegrid.plans.explain import explain_exchanges, plan_text, pushed_filters, read_columns
from tastegrid.plans.experiments import linear_fit, speedup_curve
from tastegrid.sources import tables, views
from tastegrid.streaming import interactions as st

INTER = "user bigint, item bigint, value double"


def planted(spark, **options):
    spark.dataSource.register(tables.SyntheticInteractions)
    return spark.read.format("synthetic_interactions").options(**{"users": 120, "items": 40, "short": 15} | options).load()


def test_simple_model_is_associative(spark, sf):
    inter = views.cust_brand(spark, sf)
    a, b = recommend.score_item_based(inter), recommend.score_user_based(inter)
    assert a.count() > 0 and a.exceptAll(b).isEmpty() and b.exceptAll(a).isEmpty()


def test_broadcast_equals_repartition_and_plans(spark, sf):
    inter = views.cust_part(spark, sf)
    near = similarity.item_similarity(inter, "jaccard", top_k=5, strategy="expand").persist()
    a, b = (recommend.rounded_lists(recommend.recommend(inter, near, 5, join=j)) for j in ("broadcast", "repartition"))
    assert a.exceptAll(b).isEmpty() and b.exceptAll(a).isEmpty()
    assert recommend.exclude_seen(a, inter).count() == a.count()
    near.unpersist()


def test_no_shuffle_over_a_bucketed_table(spark, sf, tmp_path):
    inter = views.cust_supp(spark, sf)
    bucketed = tables.write_bucketed(inter, "bucketed_inter", 4)
    near = spark.createDataFrame([(1, 2, 0.5, 1), (2, 1, 0.5, 1)], "item bigint, neighbor bigint, similarity double, rank int")
    spark.conf.set("spark.sql.requireAllClusterKeysForCoPartition", "false")
    try:
        moved = explain_exchanges(recommend.scores(bucketed, near, join="broadcast"))
        assert moved["hash"] == 0 and moved["broadcast"] >= 1
        assert explain_exchanges(recommend.scores(bucketed, near, join="repartition"))["hash"] > 0
    finally:
        spark.conf.unset("spark.sql.requireAllClusterKeysForCoPartition")
        spark.sql("DROP TABLE bucketed_inter")


def test_group_limit_and_pushdown(spark, sf):
    inter = views.cust_supp(spark, sf)
    assert explain_exchanges(similarity.item_similarity(inter, "jaccard", top_k=5, strategy="expand"))["group_limit"] >= 1
    assert explain_exchanges(similarity.similarity(inter, "jaccard", "stripes"))["python"] == 0
    lines = views.load_table(spark, sf, "lineitem").filter("l_quantity > 40").select("l_orderkey")
    assert any("l_quantity" in x for x in pushed_filters(lines)) and all("l_comment" not in x for x in read_columns(lines))
    assert "HashAggregate" in plan_text(inter)


def test_strategies_of_scores(spark):
    inter = spark.createDataFrame([(1, 1, 4.0), (1, 2, 2.0)], INTER)
    near = spark.createDataFrame([(9, 1, 0.5, 1), (9, 2, 0.25, 2)], "item bigint, neighbor bigint, similarity double, rank int")
    assert recommend.scores(inter, near, "sum").first()["score"] == 2.5
    assert recommend.scores(inter, near, "weighted_sum").first()["score"] == pytest.approx(2.5 / 0.75)
    reasons = recommend.explain_recommendation(recommend.recommend(inter, near, 1), inter, near, 1).first()
    assert reasons["reason"] == 1
    with pytest.raises(ValueError):
        recommend.scores(inter, near, "nothing")


def test_planted_taste_beats_the_bias(spark):
    train, test = evaluation.split(planted(spark), 0.2)
    near = similarity.item_similarity(train, "pearson", 0.01, 20, strategy="expand")
    rows = predict.predict(test, train, near, k=20)
    base = rows.withColumn("predicted", F.col("baseline"))
    assert evaluation.mae(rows) < 0.8 * evaluation.mae(base)
    curve = evaluation.cut_curve(train, test, [4, 12, None], k=20, strategy="expand").collect()
    off = {r["p"]: r["mae"] for r in curve}
    assert abs(off[12] - off[0]) < abs(off[4] - off[0]) + 0.05
    best, points = evaluation.tune_cut(train, test, [12, 1000], 1e-9, k=20, strategy="expand")
    assert best in (12, 1000) and points[-1]["p"] == 0
    metrics = evaluation.ranking_metrics(recommend.recommend(train, near, 5), test, 5).first()
    assert 0 <= metrics["precision"] <= 1 and 0 <= metrics["recall"] <= 1


def test_local_recommender_agrees(spark):
    train, test = evaluation.split(planted(spark, users=60, items=20), 0.2)
    near = similarity.item_similarity(train, "pearson", 0.01, 10, strategy="expand")
    ours = predict.predict(test, train, near, k=10).select("user", "item", "predicted").toPandas()
    theirs = baselines.local_item_knn(train, test, 10, 0.01)
    both = ours.merge(theirs, on=["user", "item"])
    assert len(both) == len(theirs) and (both["predicted_x"] - both["predicted_y"]).abs().max() < 1e-6
    assert len(baselines.local_item_knn(train, test, 10, co_raters=True)) == len(theirs)
    with pytest.raises(baselines.TooLarge):
        baselines.local_item_knn(train, test, max_cells=10)
    with pytest.raises(baselines.TooLarge):
        baselines.sequential_cooccurrence(train, 10)


def test_cold_rows_get_the_mean(spark):
    train = spark.createDataFrame([(1, 1, 4.0), (2, 1, 2.0)], INTER)
    near = spark.createDataFrame([], "item bigint, neighbor bigint, similarity double, rank int")
    got = predict.predict(spark.createDataFrame([(9, 9, 1.0)], INTER), train, near).first()
    assert got["predicted"] == 3.0 and got["n_neighbors"] == 0


@pytest.mark.parametrize("mode", evaluation.MODES)
def test_splits_are_disjoint_and_whole(spark, sf, mode):
    inter = views.rating(spark, sf)
    train, test = evaluation.split(inter, 0.2, mode=mode)
    assert train.count() + test.count() == inter.count() and test.count() > 0
    assert train.intersect(test).isEmpty()


def test_als_runs(spark):
    train, test = evaluation.split(planted(spark, users=40, items=15), 0.2)
    assert baselines.als_reference(train, test, 3).count() == test.count()


def test_relational(spark):
    left = spark.createDataFrame([(1, 10), (1, 5), (2, 7)], "k bigint, t bigint")
    right = spark.createDataFrame([(1, 6, "a"), (1, 10, "b"), (2, 8, "c")], "k bigint, at bigint, x string")
    got = sorted((r["k"], r["t"], r["x"]) for r in relational.asof_join(left, right, "k", "t", "at", ["x"]).collect())
    assert got == [(1, 5, None), (1, 10, "b"), (2, 7, None)]
    spans = spark.createDataFrame([(1, 4, 9, "s"), (2, 0, 100, "w")], "k bigint, a bigint, b bigint, n string")
    got = sorted((r["k"], r["t"], r["n"]) for r in relational.range_join(left, spans, "k", "t", "a", "b", 4).collect())
    assert got == [(1, 5, "s"), (2, 7, "w")]
    events = spark.createDataFrame([(1, 0), (1, 50), (1, 500)], "u bigint, s bigint")
    assert sorted(r["session"] for r in relational.sessions(events, "u", "s", 100).collect()) == [1, 1, 2]
    assert relational.approximate_profile(spark.createDataFrame([(1, 1, 2.0)], INTER)).first()["users"] == 1


def test_nested_outputs_and_sinks(spark, tmp_path):
    near = spark.createDataFrame([(1, 2, 0.5, 2), (1, 3, 0.9, 1)], "item bigint, neighbor bigint, similarity double, rank int")
    assert [x["neighbor"] for x in tables.nested_neighbors(near).first()["neighbors"]] == [3, 2]
    tables.write_result(near, f"{tmp_path}/n", by="rank")
    back = tables.read_interactions(spark, f"{tmp_path}/n", columns=tables.ColumnMap("item", "neighbor", "similarity"))
    assert back.count() == 2


def test_incremental_pairs_equal_batch(spark, tmp_path):
    from tastegrid.operators.pairs import cooccurrence

    data = [(u, i) for u in range(6) for i in range(8) if (u * 3 + i * 5) % 4]
    kept = st.IncrementalCooccurrence(spark, f"{tmp_path}/pairs")
    for k in range(3):
        kept.process(spark.createDataFrame([d for n, d in enumerate(data) if n % 3 == k] + data[:2], "user bigint, item bigint"))
    want = cooccurrence(spark.createDataFrame([(*d, 1.0) for d in data], INTER), "expand")
    assert kept.pairs.exceptAll(want).isEmpty() and want.exceptAll(kept.pairs).isEmpty()


def test_streams(spark, sf, tmp_path):
    events = st.read_event_stream(spark, sf, pattern="events.parquet")
    counted = st.stream_interactions(events, "1 day", "2 days")
    q = counted.writeStream.format("memory").queryName("counts").outputMode("append").option("checkpointLocation", f"{tmp_path}/c").trigger(availableNow=True).start()
    q.awaitTermination()
    batch = views.load_table(spark, sf, "events").count()
    assert 0 < spark.table("counts").agg(F.sum("value")).first()[0] <= batch and st.late_rows(q) == 0
    near = spark.createDataFrame([("view", "click", 0.5, 1)], "item string, neighbor string, similarity double, rank int")
    lists = []
    stream = events.select(F.col("user_id").alias("user"), F.col("event_type").alias("item"), F.lit(1.0).alias("value")).dropDuplicates()
    st.recommend_stream(stream, near, f"{tmp_path}/r", lambda df, _: lists.append(df.count()), 3)
    assert lists


def test_streaming_cut_is_the_batch_cut(spark, tmp_path):
    from tastegrid.operators.cut import interaction_cut

    inter = spark.createDataFrame([(u, i, float(i)) for u in range(3) for i in range(30)], INTER)
    inter.repartition(3).write.parquet(f"{tmp_path}/in")
    stream = spark.readStream.schema(INTER).parquet(f"{tmp_path}/in")
    try:
        q = st.streaming_cut(stream, 5).writeStream.format("memory").queryName("reservoir").outputMode("update").option("checkpointLocation", f"{tmp_path}/c").trigger(availableNow=True).start()
        q.awaitTermination()
    except Exception as e:
        if "google" in str(e) or "protobuf" in str(e) or "grpc" in str(e):
            pytest.skip("stateful Python processors need a library that is not installed")
        raise
    got = spark.table("reservoir")
    want = interaction_cut(inter, 5)
    assert want.exceptAll(got).isEmpty()


def test_curves():
    assert linear_fit([1, 2, 3], [2, 4, 6])[2] == pytest.approx(1)
    assert speedup_curve(lambda n: 8 / n, [1, 2, 4])[-1]["speedup"] == 4


def test_entry_points(spark):
    import __spark_entry__ as e

    assert set(e.oracle_sql()) <= set(e.queries()) and len(e.queries()) > 100
    assert e.entry(spark).count() > 0 and os.path.basename(e.__file__) == "__spark_entry__.py"
