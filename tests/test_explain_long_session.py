"""Reading what a plan shuffled in a session that has run more than Spark remembers."""

from __future__ import annotations

import os
import subprocess
import sys
from pathlib import Path

CODE = """
from pyspark.sql import SparkSession
from tastegrid.plans.explain import exchange_bytes

spark = SparkSession.builder.master("local[2]").config(map={"spark.ui.enabled": "false", "spark.sql.ui.retainedExecutions": "5", "spark.sql.shuffle.partitions": "2"}).getOrCreate()
dealt = spark.range(0, 700, 1, 2).repartition(3, "id")
print("MET", *[exchange_bytes(dealt)["shuffle_records"] for _ in range(20)])
"""


def test_shuffles_are_found_when_spark_has_forgotten_older_runs():
    root = Path(__file__).resolve().parents[1]
    run = subprocess.run([sys.executable, "-c", CODE], cwd=root, env=os.environ | {"PYTHONPATH": str(root)}, capture_output=True, text=True, timeout=200)
    assert "MET " + " ".join(["700"] * 20) in run.stdout, run.stdout + run.stderr[-2000:]
