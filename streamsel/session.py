"""A session with the settings that the library expects."""

from __future__ import annotations

from pyspark.sql import SparkSession


def local_session(cpus: str | int = "*", shuffle_partitions: int = 8, memory: str = "8g", **settings: str) -> SparkSession:
    builder = SparkSession.builder.master(f"local[{cpus}]")
    fixed = {
        "spark.sql.shuffle.partitions": shuffle_partitions, "spark.driver.memory": memory, "spark.sql.session.timeZone": "UTC",
        "spark.sql.adaptive.enabled": "true", "spark.ui.enabled": "false", "spark.ui.showConsoleProgress": "false",
        "spark.sql.execution.arrow.pyspark.enabled": "true", "spark.executorEnv.OMP_NUM_THREADS": "1",
    }
    for key, value in {**fixed, **settings}.items():
        builder = builder.config(key, str(value))
    return builder.getOrCreate()
