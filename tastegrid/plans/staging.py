"""Tables between the steps of a job, in the folder that driver and executors share.

A staged table cuts lineage, survives lost executors, is computed once however often a plan reads it, and gives joins a known
size. It stays until `drop_staged` or the end of the driver's process."""

from __future__ import annotations

import atexit
import gc
import tempfile
import uuid
from collections.abc import Callable
from functools import reduce

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

_paths: list[tuple[SparkSession, str]] = []
_local: list[str] = []

#: Logical nodes that cost no more than reading what they stand on.
CHEAP = frozenset("Project Filter SubqueryAlias View LogicalRelation HiveTableRelation DataSourceV2Relation DataSourceV2ScanRelation InMemoryRelation LocalRelation LogicalRDD OneRowRelation Range ResolvedHint Union".split())


def shared_folder(spark: SparkSession) -> str:
    """spark.checkpoint.dir, or a local folder of our own where that is unset (a single machine)."""
    shared = spark.sparkContext.getConf().get("spark.checkpoint.dir") or spark.conf.get("spark.checkpoint.dir", None)
    if shared:
        return shared.rstrip("/")
    if not _local:
        _local.append("file://" + tempfile.mkdtemp(prefix="tastegrid-"))
    return _local[0]


def scratch(spark: SparkSession, name: str) -> str:
    """A fresh path in the shared folder."""
    return f"{shared_folder(spark)}/tastegrid-engine/{spark.sparkContext.applicationId}/{name}-{uuid.uuid4().hex[:12]}"


def remove(spark: SparkSession, path: str) -> None:
    where = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
    where.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(where, True)


def staged(df: DataFrame, name: str) -> DataFrame:
    """df, written once and read from there."""
    spark = df.sparkSession
    path = scratch(spark, name)
    _paths.append((spark, path))
    df.write.parquet(path)
    return spark.read.schema(df.schema).parquet(path)


def settled(df: DataFrame, name: str) -> DataFrame:
    """df as it is where reading it computes nothing (a scan, a cached or local frame, columns and filters of one); else staged."""
    todo = [df._jdf.queryExecution().withCachedData()]
    while todo:
        node = todo.pop()
        if node.nodeName().split(" ")[0] not in CHEAP:
            return staged(df, name)
        children = node.children()
        todo += [children.apply(k) for k in range(children.size())]
    return df


def in_slices(slices: int, make: Callable[[int], DataFrame], name: str) -> DataFrame:
    """The rows of make(0), make(1) and so on, each written before the next is begun, so that what is shuffled for one is gone then."""
    done = []
    for k in range(slices):
        done.append(staged(make(k), name))
        gc.collect()  # shuffle files go with the frames that stand for them
        done[0].sparkSession.sparkContext._jvm.System.gc()
    return reduce(DataFrame.unionByName, done)


def drop_since(spark: SparkSession, mark: int, but: DataFrame) -> None:
    """Removes the tables staged since there were `mark` of them, except those that `but` reads."""
    kept = set(but.inputFiles())
    for s, p in [x for x in _paths[mark:] if x[0] is spark]:
        if not any(f.startswith((p, p.replace("file:///", "file:/"))) or p in f for f in kept):
            remove(s, p)
            _paths.remove((s, p))


def drop_staged(spark: SparkSession) -> None:
    """Removes all staged tables of this session's application; frames that read them can't be used afterwards."""
    own = [(s, p) for s, p in _paths if s.sparkContext.applicationId == spark.sparkContext.applicationId]
    for s, p in own:
        remove(s, p)
        _paths.remove((s, p))


@atexit.register
def _at_exit() -> None:
    for spark, path in _paths:
        try:
            remove(spark, path)
        except Exception:  # the session may be gone already
            return


def global_rank(df: DataFrame, order: list[Column], name: str) -> DataFrame:
    """df with its rows' places, from 1, in an order over all of them. Rows are sorted into ranges, a range is numbered by one task,
    and only the ranges' sizes meet in one place."""
    ranges = staged(df.repartitionByRange(*order).withColumn("_part", F.spark_partition_id()), "ranges")
    before = Window.orderBy("_of").rowsBetween(Window.unboundedPreceding, -1)  # a row for each range
    sizes = ranges.groupBy(F.col("_part").alias("_of")).agg(F.count("*").alias("_n")).select("_of", F.coalesce(F.sum("_n").over(before), F.lit(0)).alias("_begin"))
    placed = ranges.withColumn("_no", F.row_number().over(Window.partitionBy("_part").orderBy(*order))).join(F.broadcast(sizes), F.col("_part") == F.col("_of"))
    return placed.withColumn(name, (F.col("_begin") + F.col("_no")).cast("long")).drop("_part", "_of", "_no", "_begin")


def broadcast_frame(df: DataFrame, most_rows: int, name: str = "side") -> DataFrame | None:
    """df marked for broadcast if a count finds at most so many rows, else None. df is staged first where counting it would
    compute it a second time."""
    df = settled(df, name)
    return F.broadcast(df) if df.limit(most_rows + 1).count() <= most_rows else None
