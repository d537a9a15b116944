"""What a plan does: exchanges, broadcasts, filters that reach the scan."""

from __future__ import annotations

import re

from pyspark.sql import DataFrame, SparkSession


def plan_text(df: DataFrame, executed: bool = False) -> str:
    """The physical plan; executed runs it first, so that adaptive execution has settled it."""
    if executed:
        df.write.format("noop").mode("overwrite").save()
    return df._jdf.queryExecution().executedPlan().toString()


def explain_exchanges(df: DataFrame) -> dict[str, int]:
    """Numbers of hash, range, single and broadcast exchanges, of Python operators, and of group limits before a shuffle."""
    text = plan_text(df)
    count = lambda p: len(re.findall(p, text))
    return {
        "hash": count(r"Exchange hashpartitioning"), "range": count(r"Exchange rangepartitioning"), "single": count(r"Exchange SinglePartition"),
        "broadcast": count(r"BroadcastExchange"), "python": count(r"(MapInArrow|MapInPandas|FlatMapGroupsInPandas|ArrowEvalPython|BatchEvalPython)"), "group_limit": count(r"WindowGroupLimit"),
    }


def reads(df: DataFrame) -> dict[str, int]:
    """Numbers of file scans, windows and joins of a plan, before exchanges are reused."""
    text = plan_text(df)
    count = lambda p: len(re.findall(p, text))
    return {"scans": count(r"FileScan|InMemoryTableScan|LocalTableScan"), "windows": count(r"\bWindow \["), "joins": count(r"(SortMergeJoin|HashJoin|NestedLoopJoin)")}


def exchange_bytes(df: DataFrame) -> dict[str, int]:
    """Runs df and sums over its plan: shuffle_bytes and shuffle_records written. What a strategy costs the network, in figures."""
    spark = df.sparkSession
    before = max(_executions(spark), default=-1)
    df.write.format("noop").mode("overwrite").save()
    found = {"shuffle_bytes": 0, "shuffle_records": 0}
    store = spark._jsparkSession.sharedState().statusStore()
    for execution in (x for k, x in _executions(spark).items() if k > before):
        values = store.executionMetrics(execution.executionId())
        metrics = execution.metrics()
        named = {m.accumulatorId(): m.name() for m in (metrics.apply(i) for i in range(metrics.size()))}  # adaptive plans repeat them
        for k, own in named.items():
            name = {"shuffle bytes written": "shuffle_bytes", "shuffle records written": "shuffle_records"}.get(own)
            shown = values.get(k)
            if name and shown.isDefined():
                found[name] += _number(shown.get())
    return found


def _executions(spark: SparkSession) -> dict[int, object]:
    """Spark's records of what has run, by number. It forgets the oldest (spark.sql.ui.retainedExecutions), so places and counts shift."""
    spark.sparkContext._jsc.sc().listenerBus().waitUntilEmpty()
    known = spark._jsparkSession.sharedState().statusStore().executionsList()
    return {x.executionId(): x for x in (known.apply(k) for k in range(known.size()))}


def _number(shown: str) -> int:
    """The total of a metric as Spark shows it, with its unit; sums over tasks stand on the second line."""
    text = shown.split("\n")[-1].split("(")[0].strip().replace(",", "")
    value, _, unit = text.partition(" ")
    return round(float(value) * {"": 1, "B": 1, "KiB": 1 << 10, "MiB": 1 << 20, "GiB": 1 << 30, "TiB": 1 << 40}[unit.strip()])


def pushed_filters(df: DataFrame) -> list[str]:
    return re.findall(r"PushedFilters: \[([^\]]*)\]", plan_text(df))


def read_columns(df: DataFrame) -> list[str]:
    return re.findall(r"ReadSchema: struct<([^>]*)>", plan_text(df))
