"""Partitioning of flows into pass and fail, refinement of results, and the history kept with them."""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: Column whose metadata carries the history through a Parquet write.
_CARRIER = "start_ms"


@dataclass(frozen=True)
class FlowSet:
    """Flows and the steps that made them."""

    df: DataFrame
    history: tuple[str, ...] = field(default=())

    def partition(self, criteria: Column, note: str | None = None) -> Split:
        """Two lazy outputs; only those that are used cost a scan. A criterion that is NULL fails."""
        text = note or str(criteria)
        sound = F.coalesce(criteria, F.lit(False))
        return Split(FlowSet(self.df.where(sound), (*self.history, f"pass: {text}")), FlowSet(self.df.where(~sound), (*self.history, f"fail: {text}")), self, sound, text)

    def limit(self, n: int) -> FlowSet:
        """At most `n` records, where the caller asks for a cap."""
        return FlowSet(self.df.limit(n), (*self.history, f"limit {n}"))

    def write(self, path: str, mode: str = "errorifexists") -> None:
        """Parquet with the history in the metadata of a column."""
        self.df.withMetadata(_CARRIER, {"history": list(self.history)}).write.mode(mode).parquet(path)


@dataclass(frozen=True)
class Split:
    passed: FlowSet
    failed: FlowSet
    source: FlowSet
    criteria: Column
    note: str

    def counts(self) -> DataFrame:
        """verdict, records, in one scan."""
        verdict = F.when(self.criteria, "pass").otherwise("fail").alias("verdict")
        return self.source.df.groupBy(verdict).agg(F.count(F.lit(1)).alias("records"))

    def write(self, path: str, outputs: tuple[str, ...] = ("pass", "fail")) -> None:
        """The wanted outputs in one scan, below verdict=pass and verdict=fail."""
        tagged = self.source.df.withColumn("verdict", F.when(self.criteria, "pass").otherwise("fail"))
        if set(outputs) != {"pass", "fail"}:
            tagged = tagged.where(F.col("verdict").isin(*outputs))
        history = [*self.source.history, f"split: {self.note}"]
        tagged.withMetadata(_CARRIER, {"history": history}).write.partitionBy("verdict").parquet(path)


def read(spark: SparkSession, path: str) -> FlowSet:
    df = spark.read.parquet(path)
    return FlowSet(df, read_history(df))


def read_history(df: DataFrame) -> tuple[str, ...]:
    """Steps kept in a stored or unstored flow table."""
    return tuple(step for f in df.schema.fields if f.name == _CARRIER for step in f.metadata.get("history", []))
