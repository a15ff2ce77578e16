"""Session settings that suit the engine; an existing session is used as it is."""

from __future__ import annotations

from pyspark.sql import SparkSession

SETTINGS = {
    "spark.sql.adaptive.enabled": "true",
    "spark.sql.adaptive.coalescePartitions.enabled": "true",
    "spark.sql.adaptive.skewJoin.enabled": "true",
    "spark.sql.session.timeZone": "UTC",
    "spark.sql.execution.arrow.pyspark.enabled": "true",
    "spark.ui.enabled": "false",
}


def session(master: str = "local[8]", partitions: int = 8, **settings: str) -> SparkSession:
    """A session for tests and benchmarks."""
    builder = SparkSession.builder.master(master).appName("ngraph").config(map={**SETTINGS, "spark.sql.shuffle.partitions": str(partitions), **settings})
    spark = builder.getOrCreate()
    spark.sparkContext.setLogLevel("ERROR")
    return spark
