"""Experiments that time a plan over parameters. They run jobs one after another and return plain rows."""

from __future__ import annotations

import time
from collections.abc import Callable, Sequence

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..operators.cost import pair_cost
from ..operators.cut import interaction_cut
from ..operators.similarity import item_similarity


def seconds(df: DataFrame) -> float:
    """Time to compute all rows of df, which go nowhere."""
    began = time.perf_counter()
    df.write.format("noop").mode("overwrite").save()
    return time.perf_counter() - began


def runtime_curve(inter: DataFrame, ps: Sequence[int | None], measure: str = "pearson", k: int = 50, threshold: float | None = 0.01, strategy: str = "stripes") -> list[dict]:
    """Seconds and emissions of the similarity pass for each cut, the cut itself and the staging of its matrix included."""
    out = []
    for p in ps:
        began = time.perf_counter()
        seconds(item_similarity(inter, measure, threshold, k, cut=p, strategy=strategy))  # staging happens as the plan is made, and counts
        out.append({"p": p, "seconds": time.perf_counter() - began, "emissions": pair_cost(inter, p).first()["emissions"]})
    return out


def growth_curve(inter: DataFrame, parts: int = 9, **options) -> list[dict]:
    """Seconds and emissions for a growing share of the users, chosen by hash: 1 of parts, 2 of parts, and so on. With an option
    cut, emissions are those after it."""
    own = F.pmod(F.xxhash64("user"), F.lit(parts))
    options = {"measure": "pearson", "threshold": 0.01, "top_k": 50, "strategy": "stripes"} | options
    out = []
    for n in range(1, parts + 1):
        some = inter.filter(own < n)
        cost = pair_cost(some, options.get("cut")).first()
        began = time.perf_counter()
        seconds(item_similarity(some, **options))  # staging happens as the plan is made, and counts
        out.append({"share": n / parts, "users": cost["users"], "emissions": cost["emissions"], "seconds": time.perf_counter() - began})
    return out


def linear_fit(x: Sequence[float], y: Sequence[float]) -> tuple[float, float, float]:
    """Slope, intercept and R squared."""
    import numpy as np

    slope, intercept = np.polyfit(x, y, 1)
    rest = np.asarray(y) - (slope * np.asarray(x) + intercept)
    return float(slope), float(intercept), float(1 - (rest**2).sum() / ((np.asarray(y) - np.mean(y)) ** 2).sum())


def speedup_curve(run: Callable[[int], float], cores: Sequence[int]) -> list[dict]:
    """Seconds and speed-up for each number of cores; run(n) does the work with n and gives its seconds."""
    timed = [(n, run(n)) for n in cores]
    return [{"cores": n, "seconds": s, "speedup": timed[0][1] / s} for n, s in timed]


def cut_halves(inter: DataFrame, p: int, seed: int = 42) -> DataFrame:
    """Interactions, users and emissions before and after a cut, side by side."""
    before, after = pair_cost(inter), pair_cost(interaction_cut(inter, p, seed))
    return before.withColumn("state", F.lit("uncut")).unionByName(after.withColumn("state", F.lit("cut")))
