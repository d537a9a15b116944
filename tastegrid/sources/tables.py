"""Reading and writing interactions, histories and results."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

from ..schema import ColumnMap, canonical


def read_interactions(spark: SparkSession, path: str | list[str], fmt: str = "parquet", columns: ColumnMap = ColumnMap(), merge: str = "sum", schema: str | None = None, **options: str) -> DataFrame:
    """Interactions from files of any format that Spark reads (several paths: user-disjoint parts), or a catalog table (fmt "table")."""
    if fmt == "table":
        return canonical(spark.table(path), columns, merge)
    reader = spark.read.format(fmt).options(**options)
    reader = reader.schema(schema) if schema else reader
    return canonical(reader.load(path), columns, merge)


def write_bucketed(inter: DataFrame, table: str, buckets: int) -> DataFrame:
    """Stores interactions by user in buckets, sorted: later jobs by user need no shuffle of them."""
    inter.write.mode("overwrite").bucketBy(buckets, "user").sortBy("user", "item").format("parquet").saveAsTable(table)
    return inter.sparkSession.table(table)


def write_result(df: DataFrame, path: str, by: str | None = None, mode: str = "overwrite") -> None:
    """A result as Parquet, in dated or other partitions if a column is named. Overwriting makes a periodic job idempotent."""
    writer = df.write.mode(mode)
    (writer.partitionBy(by) if by else writer).parquet(path)


def nested_neighbors(neighbors: DataFrame) -> DataFrame:
    """For serving: item and its neighbours as an array, best first."""
    packed = F.array_sort(F.collect_list(F.struct("rank", "neighbor", "similarity")))
    return neighbors.groupBy("item").agg(F.transform(packed, lambda x: F.struct(x["neighbor"].alias("neighbor"), x["similarity"].alias("similarity"))).alias("neighbors"))


def nested_recommendations(recs: DataFrame) -> DataFrame:
    """For delivery: user and the list of items with scores, best first."""
    packed = F.array_sort(F.collect_list(F.struct("rank", "item", "score")))
    return recs.groupBy("user").agg(F.transform(packed, lambda x: F.struct(x["item"].alias("item"), x["score"].alias("score"))).alias("items"))


class _Users(InputPartition):
    def __init__(self, first: int, last: int) -> None:
        self.first, self.last = first, last


class _Reader(DataSourceReader):
    def __init__(self, options: dict[str, str]) -> None:
        read = lambda k, d: int(options.get(k, d))
        self.users, self.items, self.parts, self.seed = read("users", 100), read("items", 50), read("parts", 4), read("seed", 7)
        self.groups, self.short, self.tail = read("groups", 2), read("short", 8), read("tail", 50)

    def partitions(self) -> list[InputPartition]:
        step = -(-self.users // self.parts)
        return [_Users(a, min(a + step, self.users)) for a in range(0, self.users, step)]

    def read(self, partition: InputPartition):
        import random

        for user in range(partition.first, partition.last):
            rng = random.Random(self.seed * 1_000_003 + user)
            n = min(self.items, self.short * (self.tail if rng.random() < 0.02 else 1))
            for item in sorted(rng.sample(range(self.items), n)):
                liked = item % self.groups == user % self.groups
                yield user, item, float(max(1, min(5, round(rng.gauss(4.5 if liked else 1.5, 0.6)))))


class SyntheticInteractions(DataSource):
    """Ratings with planted taste: users like the items of their own group; a few users have long histories. For tests and
    demonstrations; register with spark.dataSource.register. Options: users, items, groups, short, tail, parts, seed."""

    @classmethod
    def name(cls) -> str:
        return "synthetic_interactions"

    def schema(self) -> str:
        return "user bigint, item bigint, value double"

    def reader(self, schema) -> DataSourceReader:
        return _Reader(self.options)
