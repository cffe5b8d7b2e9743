"""A local session for tests and benches; cluster sessions are used as they are given."""

from __future__ import annotations

import os

from pyspark.sql import SparkSession


def local(cpus: int | None = None, app: str = "grammargraph") -> SparkSession:
    n = cpus or int(os.environ.get("BENCH_CPUS", "8"))
    builder = SparkSession.builder.master(f"local[{n}]").appName(app)
    settings = {"spark.sql.shuffle.partitions": str(n), "spark.sql.session.timeZone": "UTC", "spark.ui.enabled": "false", "spark.driver.memory": "8g", "spark.ui.showConsoleProgress": "false"}
    for key, value in settings.items():
        builder = builder.config(key, value)
    spark = builder.getOrCreate()
    spark.sparkContext.setLogLevel("ERROR")
    return spark
