"""A session for tests and benchmarks; on a cluster the session is given."""

from __future__ import annotations

from pyspark.sql import SparkSession


def local(cores: int = 8, memory: str = "8g", partitions: int = 8) -> SparkSession:
    conf = {
        "spark.driver.memory": memory, "spark.sql.shuffle.partitions": str(partitions), "spark.ui.enabled": "false", "spark.ui.showConsoleProgress": "false",
        "spark.sql.session.timeZone": "UTC", "spark.sql.adaptive.enabled": "true", "spark.sql.execution.arrow.pyspark.enabled": "true", "spark.driver.host": "127.0.0.1",
    }
    spark = SparkSession.builder.master(f"local[{cores}]").config(map=conf).getOrCreate()
    spark.sparkContext.setLogLevel("ERROR")
    return spark
