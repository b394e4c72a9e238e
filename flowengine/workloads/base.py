"""Registration of queries with their SQL, and fragments that several modules use."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from flowengine.operators import packing
from flowengine.sources import fixtures as fx

Query = Callable[[SparkSession, str], DataFrame]

EVT, BULK = fx.duck(fx.EVENT_FLOWS), fx.duck(fx.BULK_FLOWS)
PACKETS = fx.duck(fx.EVENT_PACKETS)


class Book:
    def __init__(self) -> None:
        self.queries: dict[str, Query] = {}
        self.oracles: dict[str, str] = {}

    def add(self, name: str, query: Query, sql: str | None = None) -> None:
        if name in self.queries:
            raise ValueError(f"{name} is registered twice")
        self.queries[name] = query
        if sql is not None:
            self.oracles[name] = sql


def evt(spark: SparkSession, d: str) -> DataFrame:
    return fx.derived(spark, d, "flow_evt")


def bulk(spark: SparkSession, d: str) -> DataFrame:
    return fx.derived(spark, d, "flow_bulk")


def packets(spark: SparkSession, d: str) -> DataFrame:
    return fx.derived(spark, d, "packet_evt")


def packed(spark: SparkSession, d: str) -> DataFrame:
    return packing.classify(evt(spark, d), packing.default_policy())


def summary(df: DataFrame, id_column: str = "flow_id") -> DataFrame:
    """Number and sum of ids: one row that says which records were chosen."""
    return df.agg(F.count(F.lit(1)).alias("n"), F.coalesce(F.sum(id_column), F.lit(0)).cast("long").alias("id_sum"))


def summary_sql(with_: str, rows: str) -> str:
    return f"{with_} SELECT count(*) AS n, cast(coalesce(sum(flow_id), 0) AS bigint) AS id_sum FROM ({rows})"


#: The default policy, said once more in SQL for the oracles.
OUTSIDE, INSIDE, NULLS = "BETWEEN 1073741824 AND 3221225471", "BETWEEN 167772160 AND 184549375", "BETWEEN 4026531840 AND 4294967295"
_WEB = "proto = 6 AND (src_port IN (80, 443, 8080) OR dst_port IN (80, 443, 8080))"


def category_sql(se: str, si: str, dn: str, di: str, de: str) -> str:
    """CASE over conditions for source external, internal, destination null, internal, external."""
    service = "CASE WHEN proto IN (1, 58) THEN '{0}icmp' WHEN " + _WEB + " THEN '{0}web' ELSE '{0}' END"
    return f"""CASE
        WHEN {se} THEN CASE WHEN {dn} THEN 'innull' WHEN {di} THEN {service.format('in')} WHEN {de} THEN 'ext2ext' ELSE 'other' END
        WHEN {si} THEN CASE WHEN {dn} THEN 'outnull' WHEN {de} THEN {service.format('out')} WHEN {di} THEN 'int2int' ELSE 'other' END
        ELSE 'other' END"""


CATEGORY = category_sql(f"(src_ip {OUTSIDE} OR in_if = 20)", f"(src_ip {INSIDE})", f"(dst_ip {NULLS} OR out_if = 30)", f"(dst_ip {INSIDE})", f"(dst_ip {OUTSIDE} OR out_if = 20)")
KEPT = "NOT (proto = 1 AND packets = 1)"
PACKED = f"{EVT}, packed AS (SELECT *, {CATEGORY} AS flow_type FROM flow_evt WHERE {KEPT})"
