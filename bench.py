"""Times headline queries at $BENCH_SF_DIR on local[$BENCH_CPUS] and prints one line of JSON. Notes go to stderr."""

from __future__ import annotations

import json
import os
import subprocess
import sys
import time

from pyspark.sql import functions as F

from tastegrid.operators import baselines, cost, evaluation, pairs, passes, predict, recommend, similarity
from tastegrid.operators.cut import interaction_cut
from tastegrid.plans.experiments import growth_curve, linear_fit, runtime_curve, seconds, speedup_curve
from tastegrid.session import build
from tastegrid.sources import views

SF_DIR = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
CPUS = int(os.environ.get("BENCH_CPUS", os.cpu_count() or 8))
LIMIT = float(os.environ.get("BENCH_SECONDS", 900))


#: Cuts of the runtime curve, and the fixed cut of the runs over more users and more cores.
CUTS = (25, 50, 100, 200, 400, 600, 750, 1000)
GROWTH_CUT = 30
#: What a run of its own does: the similarity pass at the fixed cut, twice, the second of which counts.
ONE_SPEED = """
import sys, time
sys.path.insert(0, sys.argv[1])
from tastegrid.operators import similarity
from tastegrid.plans.experiments import seconds
from tastegrid.session import build
from tastegrid.sources import views
n = int(sys.argv[3])
spark = build(f"local[{n}]", 8, **{"spark.driver.memory": "6g", "spark.ui.showConsoleProgress": "false"})
spark.sparkContext.setLogLevel("ERROR")
inter = views.cust_part(spark, sys.argv[2]).persist()
inter.count()
for _ in range(2):
    began = time.perf_counter()
    seconds(similarity.item_similarity(inter, "pearson", 0.01, 50, cut=int(sys.argv[4]), strategy="stripes"))
    took = time.perf_counter() - began
print("took", took)
spark.stop()
"""


def one_speed(cores: int) -> float:
    """Seconds of the similarity pass in a session of its own with so many cores."""
    run = subprocess.run([sys.executable, "-c", ONE_SPEED, os.path.dirname(os.path.abspath(__file__)), SF_DIR, str(cores), str(GROWTH_CUT)], capture_output=True, text=True, timeout=300, check=True)
    return float(run.stdout.split("took")[-1])


def main() -> None:
    began = time.perf_counter()
    spark = build(f"local[{CPUS}]", CPUS, **{"spark.driver.memory": os.environ.get("BENCH_MEMORY", "12g"), "spark.ui.showConsoleProgress": "false"})
    spark.sparkContext.setLogLevel("ERROR")
    found: dict[str, float] = {}
    extra: dict[str, object] = {}

    def note(name: str, run) -> None:
        if time.perf_counter() - began > LIMIT:
            print(f"{name}: left out, over {LIMIT} s", file=sys.stderr)
            return
        found[name] = round(run(), 3)
        print(f"{name}: {found[name]} s", file=sys.stderr, flush=True)

    held = {}
    for name in ("cust_part", "cust_supp", "rating"):
        held[name] = views.VIEWS[name](spark, SF_DIR).persist()
        held[name].count()
    seconds(pairs.pair_dots(passes.prepare(held["cust_supp"], "jaccard"), "expand"))  # compiles code, not counted
    for view in ("cust_part", "cust_supp"):
        for strategy in ("expand", "selfjoin", "stripes"):
            note(f"dots_{view}_{strategy}", lambda v=view, s=strategy: seconds(pairs.pair_dots(passes.prepare(held[v], "euclidean"), s)))
    note("sim_pearson_top50", lambda: seconds(similarity.item_similarity(held["cust_supp"], "pearson", 0.01, 50, strategy="stripes")))
    note("sim_jaccard_cust_part_top20", lambda: seconds(similarity.item_similarity(held["cust_part"], "jaccard", top_k=20, strategy="stripes")))
    neighbors = similarity.item_similarity(held["cust_part"], "jaccard", top_k=20, strategy="stripes").persist()
    neighbors.count()
    for join in ("broadcast", "repartition"):
        note(f"recommend_{join}", lambda j=join: seconds(recommend.recommend(held["cust_part"], neighbors, 10, join=j)))
    train, test = evaluation.split(held["rating"], 0.2, 42)
    train, test = train.persist(), test.persist()

    def predicted() -> float:
        t = time.perf_counter()
        near = similarity.item_similarity(train, "pearson", 0.01, 50, strategy="stripes")
        extra["errors"] = {k: round(v, 5) for k, v in evaluation.errors(predict.predict(test, train, near, k=50)).first().asDict().items()}
        return time.perf_counter() - t

    note("predict_neighborhood", predicted)
    doc = views.doc_token(spark, SF_DIR).persist()
    note("tail_curve_doc_token", lambda: seconds(cost.tail_curve(doc, [100, 400, 600, 1000])))
    note("cut_doc_token_p100", lambda: seconds(interaction_cut(doc, 100)))

    def by_cut() -> float:
        curve = runtime_curve(doc, CUTS[:3])
        extra["runtime_by_cut"] = [{k: round(v, 3) for k, v in r.items()} for r in curve]
        return sum(r["seconds"] for r in curve)

    note("runtime_by_cut", by_cut)
    doc.unpersist()
    # the whole curve takes minutes at sf0.1, where an uncut pass has 773 million emissions; it runs over all documents of the scale below
    below = os.path.join(os.path.dirname(SF_DIR.rstrip("/")), "sf0.01")
    small = views.doc_token(spark, below if os.path.isdir(below) else SF_DIR).persist()

    def by_cut_to_1000() -> float:
        curve = runtime_curve(small, CUTS)
        extra["runtime_by_cut_to_1000"] = {"sf": os.path.basename(below), "points": [{k: round(v, 3) for k, v in r.items()} for r in curve]}
        slope, _, r2 = linear_fit([r["emissions"] for r in curve], [r["seconds"] for r in curve])
        extra["runtime_by_cut_fit"] = {"seconds_per_million_emissions": round(slope * 1e6, 4), "r2": round(r2, 4)}
        return sum(r["seconds"] for r in curve)

    note("runtime_by_cut_to_1000", by_cut_to_1000)
    small.unpersist()

    def growth() -> float:
        curve = growth_curve(held["cust_part"], 9, cut=GROWTH_CUT, top_k=50, threshold=0.01, measure="pearson")
        slope, _, r2 = linear_fit([r["users"] for r in curve], [r["seconds"] for r in curve])
        extra["growth"] = {"points": [[r["users"], r["emissions"], round(r["seconds"], 3)] for r in curve], "r2": round(r2, 4), "emissions_r2": round(linear_fit([r["users"] for r in curve], [r["emissions"] for r in curve])[2], 6)}
        return sum(r["seconds"] for r in curve)

    note("growth_by_users", growth)

    def speedup() -> float:
        found = speedup_curve(one_speed, [n for n in (1, 2, 4, 8) if n <= CPUS])
        extra["speedup"] = [{k: round(v, 3) for k, v in r.items()} for r in found]
        return sum(r["seconds"] for r in found)

    if not os.environ.get("BENCH_NO_SPEEDUP"):
        note("speedup", speedup)

    def local() -> float:
        t = time.perf_counter()
        try:
            baselines.local_item_knn(held["cust_part"], test.limit(1))
            extra["local_knn"] = "finished"
        except baselines.TooLarge as e:
            extra["local_knn"] = f"refused: {e}"
        return time.perf_counter() - t

    note("local_knn_refusal", local)
    emitted = cost.pair_cost(held["cust_part"]).first()["emissions"]
    if found.get("dots_cust_part_stripes"):
        extra["pair_emissions_per_second"] = round(emitted / found["dots_cust_part_stripes"])
        extra["interactions_per_second"] = round(held["cust_part"].agg(F.count("*")).first()[0] / found["sim_jaccard_cust_part_top20"])
    print(json.dumps({"metric": "total_seconds", "value": round(sum(found.values()), 3), "unit": "sec", "queries": found, "sf": os.path.basename(SF_DIR.rstrip("/")), "cpus": CPUS, "extra": extra}))
    spark.stop()


if __name__ == "__main__":
    main()
