"""Measures: repeated timing, sizes, rates, ratios."""

from __future__ import annotations

import time
from collections.abc import Callable
from statistics import mean, median

from pyspark.sql import DataFrame, SparkSession


def timed(fn: Callable[[], object], runs: int = 7) -> dict[str, float]:
    """Mean, median, least and most seconds of several runs of one task."""
    seconds = []
    for _ in range(runs):
        began = time.perf_counter()
        fn()
        seconds.append(time.perf_counter() - began)
    return {"mean": mean(seconds), "median": median(seconds), "min": min(seconds), "max": max(seconds)}


def run(df: DataFrame) -> None:
    """Execute a plan in full and throw its rows away."""
    df.write.format("noop").mode("overwrite").save()


def store_bytes(spark: SparkSession, path: str) -> int:
    """Bytes of all files below a path, in any file system that Spark reads."""
    where = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
    return int(where.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).getContentSummary(where).getLength())


def bytes_per_second(size: int, seconds: float) -> float:
    return size / seconds


def speedup(baseline: float, ours: float) -> float:
    return baseline / ours


def spread(seconds: list[float]) -> float:
    """Largest over smallest time of a family of queries over one span: 1 is perfectly predictable."""
    return max(seconds) / min(seconds)


def ingest_rate(progress: list[dict]) -> float:
    """Flows per second over the progress reports of a streaming query."""
    rows = sum(p["numInputRows"] for p in progress)
    ms = sum(p["durationMs"].get("triggerExecution", 0) for p in progress)
    return rows / (ms / 1000) if ms else 0.0
