"""Session builder for local use and tests; on a cluster the given session is used as it is."""

from __future__ import annotations

from pyspark.sql import SparkSession


def build_session(app: str = "flowengine", master: str = "local[*]", **extra: str) -> SparkSession:
    """A UTC session with adaptive execution; `extra` overrides any setting (dots as double underscores)."""
    conf = {
        "spark.sql.session.timeZone": "UTC",
        "spark.sql.adaptive.enabled": "true",
        "spark.sql.shuffle.partitions": "8",
        "spark.sql.execution.arrow.pyspark.enabled": "true",
        "spark.ui.enabled": "false",
        "spark.ui.showConsoleProgress": "false",
        "spark.driver.memory": "8g",
    } | {k.replace("__", "."): v for k, v in extra.items()}
    spark = SparkSession.builder.master(master).appName(app).config(map=conf).getOrCreate()
    spark.sparkContext.setLogLevel("ERROR")
    return spark
