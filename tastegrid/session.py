"""A session with the settings the engine likes. Operators work with any session and change none of its settings."""

from __future__ import annotations

from pyspark.sql import SparkSession

SETTINGS = {
    "spark.sql.adaptive.enabled": "true",
    "spark.sql.adaptive.skewJoin.enabled": "true",
    "spark.sql.session.timeZone": "UTC",
    "spark.sql.optimizer.windowGroupLimitThreshold": "1000",
    "spark.sql.objectHashAggregate.sortBased.fallbackThreshold": "4096",
    "spark.ui.enabled": "false",
}


def build(master: str | None = None, shuffle_partitions: int | None = None, **more: str) -> SparkSession:
    """A session, made or found. shuffle_partitions: about the bytes of the pair shuffle over 200 MB."""
    maker = SparkSession.builder.appName("tastegrid")
    if master:
        maker = maker.master(master)
    settings = SETTINGS | more | ({"spark.sql.shuffle.partitions": str(shuffle_partitions)} if shuffle_partitions else {})
    for key, value in settings.items():
        maker = maker.config(key, value)
    return maker.getOrCreate()
