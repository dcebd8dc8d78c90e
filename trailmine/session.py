"""A session profile for local work; on a cluster the session is given."""

from __future__ import annotations

from pyspark.sql import SparkSession


def get_spark(master: str = "local[*]", partitions: int = 8, memory: str = "8g") -> SparkSession:
    conf = {
        "spark.sql.shuffle.partitions": str(partitions), "spark.driver.memory": memory, "spark.sql.session.timeZone": "UTC", "spark.sql.adaptive.enabled": "true",
        "spark.sql.adaptive.skewJoin.enabled": "true", "spark.ui.enabled": "false", "spark.ui.showConsoleProgress": "false",
    }
    return SparkSession.builder.master(master).config(map=conf).getOrCreate()
