"""A session for local work; on a cluster any session will do."""

from __future__ import annotations

from pyspark.sql import SparkSession


def local_session(cores: int | str = "*", *, memory: str = "4g", partitions: int = 8, name: str = "letterlink") -> SparkSession:
    return (
        SparkSession.builder.master(f"local[{cores}]").appName(name)
        .config("spark.sql.shuffle.partitions", str(partitions)).config("spark.sql.adaptive.enabled", "true")
        .config("spark.sql.session.timeZone", "UTC").config("spark.driver.memory", memory)
        .config("spark.ui.enabled", "false").getOrCreate()
    )
