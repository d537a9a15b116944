"""Interaction views over the given tables. A view has one row (user, item, value) for each pair it knows."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..schema import ColumnMap, canonical


def load_table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def _lines_of_customers(spark: SparkSession, sf_dir: str, *columns: str) -> DataFrame:
    lines = load_table(spark, sf_dir, "lineitem").select("l_orderkey", *columns)
    orders = load_table(spark, sf_dir, "orders").select("o_orderkey", "o_custkey")
    return lines.join(orders, F.col("l_orderkey") == F.col("o_orderkey"))


def cust_part(spark: SparkSession, sf_dir: str) -> DataFrame:
    return canonical(_lines_of_customers(spark, sf_dir, "l_partkey", "l_quantity"), ColumnMap("o_custkey", "l_partkey", "l_quantity"))


def cust_supp(spark: SparkSession, sf_dir: str) -> DataFrame:
    return canonical(_lines_of_customers(spark, sf_dir, "l_suppkey", "l_quantity"), ColumnMap("o_custkey", "l_suppkey", "l_quantity"))


def order_part(spark: SparkSession, sf_dir: str) -> DataFrame:
    return canonical(load_table(spark, sf_dir, "lineitem"), ColumnMap("l_orderkey", "l_partkey", "l_quantity"))


def cust_brand(spark: SparkSession, sf_dir: str) -> DataFrame:
    parts = load_table(spark, sf_dir, "part").select("p_partkey", "p_brand")
    lines = _lines_of_customers(spark, sf_dir, "l_partkey", "l_quantity").join(parts, F.col("l_partkey") == F.col("p_partkey"))
    return canonical(lines, ColumnMap("o_custkey", "p_brand", "l_quantity"))


def user_event(spark: SparkSession, sf_dir: str) -> DataFrame:
    return canonical(load_table(spark, sf_dir, "events"), ColumnMap("user_id", "event_type", None))


def user_k(spark: SparkSession, sf_dir: str) -> DataFrame:
    events = load_table(spark, sf_dir, "events").select("user_id", F.get_json_object("props", "$.k").cast("bigint").alias("k"))
    return canonical(events.filter("k IS NOT NULL"), ColumnMap("user_id", "k", None))


def _tokens(df: DataFrame, key: str, text: str) -> DataFrame:
    words = df.select(F.col(key), F.explode(F.split(F.lower(text), " ")).alias("token")).filter("token <> ''")
    return canonical(words, ColumnMap(key, "token", None))


def doc_token(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _tokens(load_table(spark, sf_dir, "documents"), "doc_id", "text")


def conv_token(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _tokens(load_table(spark, sf_dir, "conversations"), "conv_id", "text")


def bench_token(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _tokens(load_table(spark, sf_dir, "benchmark"), "item_id", "text")


def page_token(spark: SparkSession, sf_dir: str) -> DataFrame:
    pages = load_table(spark, sf_dir, "pages").select("page_id", F.regexp_replace("html", "<[^>]*>", " ").alias("text"))
    return _tokens(pages, "page_id", "text")


def dim_vector(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Components of vectors: the dimension plays the user, so item similarity compares vectors."""
    vectors = load_table(spark, sf_dir, "embeddings").select("vec_id", F.posexplode("embedding").alias("dim", "x"))
    return canonical(vectors.select(F.col("dim").cast("bigint").alias("dim"), "vec_id", "x"), ColumnMap("dim", "vec_id", "x"))


def rating(spark: SparkSession, sf_dir: str) -> DataFrame:
    lines = _lines_of_customers(spark, sf_dir, "l_suppkey", "l_quantity").withColumn("stars", F.ceil(F.col("l_quantity") / 10).cast("double"))
    return canonical(lines, ColumnMap("o_custkey", "l_suppkey", "stars"), merge="avg")


def customer_supplier_graph(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Edges (user, item, 1.0) between customers and the suppliers they bought from."""
    return cust_supp(spark, sf_dir).withColumn("value", F.lit(1.0))


VIEWS: dict[str, Callable[[SparkSession, str], DataFrame]] = {f.__name__: f for f in (cust_part, cust_supp, order_part, cust_brand, user_event, user_k, doc_token, conv_token, page_token, bench_token, dim_vector, rating)}


def worked_example(spark: SparkSession) -> DataFrame:
    """Two items and three users, small enough to check by hand."""
    return spark.createDataFrame([(1, 1, 1.0), (3, 1, 3.0), (1, 2, 2.0), (2, 2, 1.0), (3, 2, 5.0)], "user bigint, item bigint, value double")
