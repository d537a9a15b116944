"""SQL surface: views and table functions for users of SQL, and a cross-check of a measure in Arrow."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.functions import pandas_udf, udtf


@udtf(returnType=T.StructType([T.StructField("item_i", T.LongType()), T.StructField("item_j", T.LongType()), T.StructField("value_i", T.DoubleType()), T.StructField("value_j", T.DoubleType())]))
class PairsOf:
    """Rows of all ordered pairs of one history, an array of (item, value) in item order."""

    def eval(self, history):
        rows = history or []
        for k, a in enumerate(rows):
            for b in rows[k + 1 :]:
                yield a["item"], b["item"], a["value"], b["value"]


@pandas_udf(T.DoubleType())
def llr_arrow(c: pd.Series, f_i: pd.Series, f_j: pd.Series, m: pd.Series) -> pd.Series:
    """The log-likelihood ratio in numpy, to hold the Column form against."""
    import numpy as np

    def xlx(x):
        x = np.asarray(x, dtype=float)
        return np.where(x > 0, x * np.log(np.where(x > 0, x, 1)), 0.0)

    table = xlx(c) + xlx(f_j - c) + xlx(f_i - c) + xlx(m - f_i - f_j + c) - xlx(m)
    return pd.Series(np.maximum(2 * (table - (xlx(f_j) + xlx(m - f_j) - xlx(m)) - (xlx(f_i) + xlx(m - f_i) - xlx(m))), 0.0))


def register(spark: SparkSession) -> None:
    """pairs_of(history) as a table function and llr_arrow(c, f_i, f_j, m) as a function."""
    spark.udtf.register("pairs_of", PairsOf)
    spark.udf.register("llr_arrow", llr_arrow)


def register_views(spark: SparkSession, sf_dir: str, names: list[str] | None = None) -> list[str]:
    """The interaction views as temporary views."""
    from ..sources.views import VIEWS

    chosen = names or list(VIEWS)
    for name in chosen:
        VIEWS[name](spark, sf_dir).createOrReplaceTempView(name)
    return chosen


def pairs_by_udtf(histories: DataFrame, name: str = "histories_for_pairs") -> DataFrame:
    """(item_i, item_j, cooc, dot) through the table function; for SQL users, slower than pair_dots."""
    spark = histories.sparkSession
    register(spark)
    histories.createOrReplaceTempView(name)
    rows = spark.sql(f"SELECT p.* FROM {name} AS h, LATERAL pairs_of(h.history) AS p")
    return rows.groupBy("item_i", "item_j").agg(F.count("*").alias("cooc"), F.sum(F.col("value_i") * F.col("value_j")).alias("dot"))
