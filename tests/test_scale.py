"""What keeps plans sound at scale: staging, spread stripes, carried norms, coded keys, guards, restarts; and the smaller methods."""

from __future__ import annotations

import hashlib
from datetime import datetime, timedelta

import pyarrow as pa
import pyarrow.compute as pc
import pytest
from pyspark.sql import functions as F

from tastegrid.catalog import CUTS_CUST_PART
from tastegrid.operators import baselines, cost, cut, evaluation, pairs, passes, predict, recommend, relational, similarity, sparsify
from tastegrid.plans import staging
from tastegrid.plans.explain import exchange_bytes, plan_text, reads
from tastegrid.schema import rounded_half_up
from tastegrid.sources import views
from tastegrid.streaming import interactions as st

INTER = "user bigint, item bigint, value double"


def same(a, b):
    return a.exceptAll(b).isEmpty() and b.exceptAll(a).isEmpty()


def rounded(df):
    return df.select(*[F.round(c, 8).alias(c) if t == "double" else c for c, t in df.dtypes])


# staging


def test_a_cut_matrix_is_computed_once(spark, sf):
    inter = views.cust_supp(spark, sf)
    found = similarity.item_similarity(inter, "pearson", 0.01, 20, cut=30, strategy="stripes")
    plan = reads(found)
    # the window is that of the best k; six staged tables are read, in each direction, and no source table
    assert plan["windows"] == 1 and plan["scans"] <= 12 and "l_quantity" not in plan_text(found)
    by_hand = similarity.item_similarity(cut.interaction_cut(inter, 30), "pearson", 0.01, 20, strategy="stripes")
    assert reads(by_hand)["windows"] > plan["windows"] and same(rounded(found), rounded(by_hand))


def test_settled_frames_are_not_written_again(spark, sf):
    plain = spark.range(5)
    assert staging.settled(plain.filter("id > 1").select("id"), "x") is not plain
    before = len(staging._paths)
    kept = spark.createDataFrame([(1, 2)], "a int, b int")
    assert staging.settled(kept, "x") is kept and len(staging._paths) == before
    grouped = staging.settled(kept.groupBy("a").count(), "x")
    assert len(staging._paths) == before + 1 and grouped.count() == 1
    assert staging.broadcast_frame(kept, 1) is not None and staging.broadcast_frame(spark.range(9), 3) is None


def test_staged_tables_can_be_dropped(spark):
    t = staging.staged(spark.range(3), "x")
    assert t.count() == 3
    staging.drop_staged(spark)
    assert not [p for s, p in staging._paths if s.sparkContext.applicationId == spark.sparkContext.applicationId]
    with pytest.raises(Exception, match=r"does not exist|FILE_NOT_EXIST|FileNotFound"):
        t.collect()


def test_global_rank(spark):
    df = spark.range(1000).select((F.col("id") * 7919 % 1000).alias("x")).repartition(7)
    got = staging.global_rank(df, [F.col("x").desc()], "place").collect()
    assert sorted((r["place"], r["x"]) for r in got) == [(k + 1, 999 - k) for k in range(1000)]


# pairs


@pytest.mark.parametrize("order", ["id", "rarity"])
@pytest.mark.parametrize("carry", [False, True])
def test_spread_stripes_equal_plain_ones(spark, sf, order, carry):
    ready = passes.prepare(views.cust_supp(spark, sf), "euclidean")
    plain = pairs.pair_dots(ready, "stripes", order=order, carry=carry)
    spread = pairs.pair_dots(ready, "stripes", order=order, carry=carry, hot_users=20)
    assert plain.count() > 0 and same(rounded(plain), rounded(spread.select(*plain.columns)))


def test_a_hot_item_is_spread_over_tasks(spark):
    inter = spark.range(4000).select(F.col("id").alias("user"), F.explode(F.array(F.lit(0).cast("bigint"), (F.col("id") % 300 + 1))).alias("item"), F.lit(1.0).alias("value"))
    ready = passes.prepare(inter, "common_neighbors")
    spread = pairs.pair_dots(ready, "stripes", hot_users=100)
    assert spread.count() == 300 and spread.agg(F.sum("cooc")).first()[0] == 4000
    text = spread._jdf.queryExecution().executedPlan().toString()
    assert "salt" in text


@pytest.mark.parametrize("strategy", ["expand", "stripes", "selfjoin"])
def test_carried_norms(spark, sf, strategy):
    inter = views.cust_supp(spark, sf)
    for measure in ("jaccard", "euclidean", "salton_idf"):
        joined = similarity.similarity(inter, measure, strategy)
        assert same(rounded(joined), rounded(similarity.similarity(inter, measure, strategy, norms="carry")))
    with pytest.raises(ValueError, match="carry"):
        similarity.similarity(inter, "jaccard", "blocked", norms="carry")


def test_emissions_without_a_sum_before_the_shuffle_cost_more(spark):
    inter = views.cust_supp(spark, "/root/testdata/sf0.01")
    ready = passes.prepare(inter, "common_neighbors")
    summed, raw = (exchange_bytes(pairs.pair_dots(ready, s)) for s in ("expand", "expand_raw"))
    emitted = pairs.emissions(inter)
    assert raw["shuffle_records"] >= emitted > summed["shuffle_records"] > 0 and raw["shuffle_bytes"] > summed["shuffle_bytes"]


def test_the_strategy_follows_from_counts(spark, sf):
    dense = views.cust_supp(spark, sf)
    assert pairs.choose_strategy(dense) == "expand"
    n = pairs.cooccurrence(dense, "expand").count()
    assert 0.8 * n < pairs.estimated_pairs(dense) < 1.3 * n
    sparse = spark.range(3000).select((F.col("id") % 600).alias("user"), F.xxhash64("id").alias("item"), F.lit(1.0).alias("value"))
    assert pairs.choose_strategy(sparse) == "stripes"
    power = sparse.unionByName(spark.range(pairs.LONGEST_HISTORY + 1).select(F.lit(-1).cast("bigint").alias("user"), "id", F.lit(1.0)).toDF("user", "item", "value"))
    assert pairs.choose_strategy(power) == "selfjoin"


def test_too_many_emissions_are_refused_before_the_pass(spark, sf):
    inter = views.cust_supp(spark, sf)
    n = pairs.emissions(inter)
    with pytest.raises(pairs.TooCostly):
        similarity.item_similarity(inter, "jaccard", max_emissions=n - 1)
    assert similarity.item_similarity(inter, "jaccard", max_emissions=n, strategy="expand").count() > 0


@pytest.mark.parametrize("options", [{"top_k": 4}, {"threshold": 0.5}, {"top_k": 3, "cut": 10}])
@pytest.mark.parametrize("measure", ["jaccard", "salton_idf"])
def test_string_items_are_coded_in_their_order(spark, sf, measure, options):
    inter = views.cust_brand(spark, sf)
    if measure == "salton_idf" and "threshold" in options:
        options = {"threshold": 0.0001}
    found = similarity.item_similarity(inter, measure, strategy="stripes", **options)
    plain = similarity.similarity(cut.interaction_cut(inter, options.get("cut")), measure, "selfjoin", prune=options.get("threshold"))
    if "threshold" in options:
        plain = sparsify.apply_threshold(plain, options["threshold"])
    if "top_k" in options:
        plain = sparsify.top_k_neighbors(plain, options["top_k"], measure)
    assert found.count() > 0 and same(rounded(found.select(*plain.columns)), rounded(plain))


# recommending


def test_a_broadcast_that_is_too_large_is_refused(spark, monkeypatch):
    near = spark.createDataFrame([(1, 2, 0.5, 1), (2, 1, 0.5, 1)], "item bigint, neighbor bigint, similarity double, rank int")
    inter = spark.createDataFrame([(1, 1, 4.0)], INTER)
    monkeypatch.setattr(recommend.choose_join, "__defaults__", (1,))
    with pytest.raises(ValueError, match="neighbours"):
        recommend.scores(inter, near, join="broadcast")
    assert recommend.scores(inter, near, join="auto").count() == 1


def test_neighbours_are_computed_once(spark, sf):
    inter = views.cust_brand(spark, sf)
    before = len(staging._paths)
    lists = recommend.recommend(inter, sparsify.top_k_neighbors(similarity.similarity(inter, "jaccard", "expand"), 5), 3, unseen=False)
    assert len(staging._paths) == before + 1 and lists.count() > 0


def test_lists_by_own_code(spark):
    inter = spark.createDataFrame([(1, 1, 4.0), (1, 2, 2.0), (2, 1, 1.0)], INTER)
    near = spark.createDataFrame([(9, 1, 0.5, 1), (9, 2, 0.25, 2), (1, 2, 0.9, 1)], "item bigint, neighbor bigint, similarity double, rank int")

    def strongest(rows: pa.Table) -> pa.Table:
        rows = rows.filter(pc.invert(rows["seen"]))
        rows = rows.append_column("score", pc.multiply(rows["similarity"], rows["value"]))
        best = rows.group_by(["user", "item"]).aggregate([("score", "max")])
        return pa.table({"user": best["user"], "item": best["item"], "score": best["score_max"]})

    for join in ("broadcast", "repartition"):
        got = sorted(tuple(r) for r in recommend.recommend_by(inter, near, strongest, join=join).collect())
        assert got == [(1, 9, 2.0), (2, 9, 0.5)]


def test_predictions_are_the_same_with_and_without_a_broadcast(spark, sf, monkeypatch):
    train, test = evaluation.split(views.rating(spark, sf), 0.2)
    near = similarity.item_similarity(train, "pearson", 0.01, 10, strategy="stripes").persist()
    a = predict.predict(test, train, near, k=10)
    monkeypatch.setattr(predict, "BROADCAST_NEIGHBORS", 1)
    b = predict.predict(test, train, near, k=10)
    assert same(rounded(a), rounded(b))
    near.unpersist()


def test_a_half_goes_up_whatever_the_order_of_a_sum(spark):
    hair = 2.220446049250313e-16
    rows = spark.createDataFrame([(x + k * hair,) for x in (1.39375, 0.41875) for k in (-2, 0, 2)], "x double")
    assert [r["x"] for r in rows.select(rounded_half_up("x", 4).alias("x")).collect()] == [1.3938] * 3 + [0.4188] * 3


def test_errors_by_a_measure_of_ones_own(spark):
    rows = spark.createDataFrame([(1, 1, 4.0, 3.0), (1, 2, 2.0, 4.0), (2, 1, 5.0, 5.0)], "user bigint, item bigint, actual double, predicted double")
    got = {r["user"]: (r["n"], r["error"]) for r in evaluation.error_by_user(rows, lambda a, p: (a - p).abs().max()).collect()}
    assert got == {1: (2, 2.0), 2: (1, 0.0)}


def test_the_local_recommender_counts_before_it_collects(spark, monkeypatch):
    train = spark.createDataFrame([(u, i, 1.0) for u in range(20) for i in range(20)], INTER)
    monkeypatch.setattr(type(train), "toPandas", lambda self: pytest.fail("collected"))
    with pytest.raises(baselines.TooLarge):
        baselines.local_item_knn(train, train.limit(1), max_cells=100)
    with pytest.raises(baselines.TooLarge, match="predict"):
        baselines.local_item_knn(train.limit(2), train, max_cells=100)


def test_tuned_threshold(spark):
    sim = spark.createDataFrame([(1, 2, 0.2), (1, 3, 0.6), (2, 3, 0.9)], "item_i bigint, item_j bigint, similarity double")
    assert sparsify.tune_threshold(sim, [0.1, 0.5, 0.95], lambda s: s.count()) == [(0.1, 3), (0.5, 2), (0.95, 0)]
    assert sparsify.tune_threshold(sim, [0.5], lambda s: s.count(), higher_is_closer=False) == [(0.5, 1)]


def test_the_best_pairs_of_all(spark):
    sim = spark.createDataFrame([(1, 2, 0.2), (1, 3, 0.9), (2, 3, 0.9), (3, 4, None)], "item_i bigint, item_j bigint, similarity double")
    assert [tuple(r) for r in sparsify.top_pairs(sim, 2).collect()] == [(1, 3, 0.9), (2, 3, 0.9)]
    assert sparsify.top_pairs(sim, 1, "manhattan").first()["similarity"] == 0.2


# cuts, against plain code


def test_cut_by_xxhash_and_bernoulli_by_brute_force(spark, sf):
    inter = views.cust_part(spark, sf)
    drawn = inter.select("*", F.xxhash64(F.lit(42), "user", "item").alias("h")).toPandas()
    want = drawn.sort_values(["user", "h", "item"]).groupby("user").head(30)
    got = cut.interaction_cut(inter, 30, 42, "xxhash").toPandas()
    assert set(zip(got["user"], got["item"])) == set(zip(want["user"], want["item"]))
    sizes = drawn.groupby("user")["item"].transform("size")
    u = ((drawn["h"].astype("uint64").to_numpy() >> 11) + 0.5) / 2**53
    kept = drawn[(sizes <= 30) | (u < 30 / sizes)]
    got = cut.interaction_cut(inter, 30, 42, "bernoulli").toPandas()
    assert set(zip(got["user"], got["item"])) == set(zip(kept["user"], kept["item"]))


def test_the_latest_stay(spark):
    inter = spark.createDataFrame([(1, i, 1.0, i * 7 % 10) for i in range(10)] + [(2, 1, 1.0, 0)], INTER + ", at int")
    got = cut.interaction_cut(inter, 3, method="latest", by="at")
    assert sorted(r["at"] for r in got.filter("user = 1").collect()) == [7, 8, 9] and got.filter("user = 2").count() == 1


def test_sketches_are_near_the_counts(spark, sf):
    inter = views.cust_supp(spark, sf)
    profile, exact = relational.approximate_profile(inter).first(), inter.agg(F.countDistinct("user"), F.countDistinct("item")).first()
    assert profile["users"] == pytest.approx(exact[0], rel=0.1) and profile["items"] == pytest.approx(exact[1], rel=0.1)
    sketched = {r["item"]: r["users"] for r in relational.mergeable_users(inter, "item").collect()}
    for r in inter.groupBy("item").agg(F.countDistinct("user").alias("n")).collect():
        assert sketched[r["item"]] == pytest.approx(r["n"], rel=0.1)


def test_frequent_items_are_the_exact_ones_while_the_sketch_holds_all(spark, sf):
    from tastegrid.catalog import QUERIES

    exact = views.cust_brand(spark, sf).groupBy("item").count().collect()
    want = sorted(((r["item"], r["count"]) for r in exact), key=lambda x: (-x[1], x[0]))
    assert [tuple(r) for r in QUERIES["approx_frequent"](spark, sf).collect()] == want[:10]
    tied = spark.createDataFrame([(u, f"i{i}", 1.0) for i in range(50) for u in range(3 if i < 7 else 2)], "user int, item string, value double")
    ranked = sorted((f"i{i}" for i in range(50)), key=lambda x: (int(x[1:]) > 6, x))
    for parts in (1, 5):
        assert [r["item"] for r in relational.frequent_items(tied.repartition(parts), 9).collect()] == ranked[:9]


def test_sensitivity_ranks_over_ranges(spark, sf):
    got = cost.cut_sensitivity(views.cust_part(spark, sf), [CUTS_CUST_PART[0], None]).toPandas()
    one = got[got["p"] == 0].sort_values("rank")
    assert list(one["rank"]) == list(range(1, len(one) + 1)) and one["probability"].is_monotonic_decreasing


# streams


def test_incremental_pairs_survive_a_restart(spark, tmp_path):
    data = [(u, i) for u in range(6) for i in range(8) if (u * 3 + i * 5) % 4]
    rows = lambda k: spark.createDataFrame([d for n, d in enumerate(data) if n % 4 == k], "user bigint, item bigint")
    for k in range(4):
        rows(k).coalesce(1).write.mode("append").parquet(f"{tmp_path}/in")
        kept = st.IncrementalCooccurrence(spark, f"{tmp_path}/pairs", merge_every=3)  # a new object each time
        kept.run(spark.readStream.schema("user bigint, item bigint").parquet(f"{tmp_path}/in"), f"{tmp_path}/checkpoint")
        kept.process(rows(k))  # delivered twice
    want = pairs.cooccurrence(spark.createDataFrame([(*d, 1.0) for d in data], INTER), "expand")
    again = st.IncrementalCooccurrence(spark, f"{tmp_path}/pairs")
    assert same(again.pairs, want) and again.version > 4 and len(again.steps()) <= 3
    # a step that was never named is not seen
    spark.createDataFrame([(1, 2, 99)], again.COUNTS).write.parquet(f"{tmp_path}/pairs/v{again.version + 1:08d}/pairs")
    assert same(st.IncrementalCooccurrence(spark, f"{tmp_path}/pairs").pairs, want)


def test_windows_of_streams(spark, tmp_path):
    at = datetime(2026, 1, 1)
    early = [(k, at + timedelta(minutes=10 * k), 1, "view", 1.0, "{}") for k in range(6)]
    late = [(10, at + timedelta(days=3), 1, "view", 1.0, "{}"), (10, at + timedelta(days=3), 1, "view", 1.0, "{}")]
    later = [(20, at, 1, "view", 1.0, "{}"), (21, at + timedelta(days=9), 1, "view", 1.0, "{}")]
    for n, rows in enumerate((early, late, later)):
        spark.createDataFrame(rows, st.EVENT_SCHEMA).coalesce(1).write.mode("append").parquet(f"{tmp_path}/in")
        for name, options in {"sliding": {"width": "1 hour", "slide": "30 minutes"}, "session": {"width": "20 minutes", "session": True}}.items():
            events = st.read_event_stream(spark, f"{tmp_path}/in")
            q = st.stream_interactions(events, watermark="1 hour", **options).writeStream.format("parquet").option("path", f"{tmp_path}/{name}").option("checkpointLocation", f"{tmp_path}/c-{name}").trigger(availableNow=True).start()
            q.awaitTermination()
            if n == 2:
                assert st.late_rows(q) > 0  # the event of the first day came after the watermark had passed it
    sliding = spark.read.parquet(f"{tmp_path}/sliding").filter(F.col("window_start") < at + timedelta(hours=2))
    assert sorted(r["value"] for r in sliding.collect()) == [3.0, 3.0, 6.0]
    session = spark.read.parquet(f"{tmp_path}/session").filter(F.col("window_start") == at).collect()
    assert [r["value"] for r in session] == [6.0]


def test_repeated_events_count_once(spark, tmp_path):
    at = datetime(2026, 1, 1)
    rows = [(k % 3, at, 1, "view", 1.0, "{}") for k in range(9)]
    spark.createDataFrame(rows, st.EVENT_SCHEMA).write.parquet(f"{tmp_path}/in")
    events = st.distinct_events(st.read_event_stream(spark, f"{tmp_path}/in"), "1 hour", ["event_id"])
    events.writeStream.format("memory").queryName("once").option("checkpointLocation", f"{tmp_path}/c").trigger(availableNow=True).start().awaitTermination()
    assert sorted(r["event_id"] for r in spark.table("once").collect()) == [0, 1, 2]


def test_online_lists_are_those_of_the_batch(spark, tmp_path):
    inter = spark.createDataFrame([(u, i, float(i + 1)) for u in range(4) for i in range(5) if (u + i) % 2], INTER)
    near = similarity.item_similarity(inter, "jaccard", top_k=3, strategy="expand").persist()
    inter.coalesce(1).write.parquet(f"{tmp_path}/in")
    found = []
    st.recommend_stream(spark.readStream.schema(INTER).parquet(f"{tmp_path}/in"), near, f"{tmp_path}/c", lambda df, _: found.extend(tuple(r) for r in recommend.rounded_lists(df).collect()), 3)
    assert sorted(found) == sorted(tuple(r) for r in recommend.rounded_lists(recommend.recommend(inter, near, 3)).collect())
    near.unpersist()


def test_the_draw_is_the_documented_digest(spark):
    got = spark.createDataFrame([(7, 9)], "user bigint, item bigint").select(cut.draw(42, "user", "item")).first()[0]
    assert got == hashlib.md5(b"42|7|9").hexdigest()
