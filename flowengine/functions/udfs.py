"""The user-defined surface: table functions and registration for SQL users."""

from __future__ import annotations

from collections.abc import Iterator

from pyspark.sql import SparkSession
from pyspark.sql.functions import udtf

from flowengine.functions.addresses import register_sql


def cover(lo: int, hi: int) -> Iterator[tuple[int, int]]:
    """Fewest aligned blocks (base, len) of [lo, hi], lowest first."""
    while lo <= hi:
        bits = min((lo & -lo).bit_length() - 1 if lo else 32, (hi - lo + 1).bit_length() - 1)
        yield lo, 32 - bits
        lo += 1 << bits


@udtf(returnType="base: bigint, len: int")
class RangeToCidrs:
    """Table function for SQL: one range to its blocks, row by row (ranges_to_cidrs is the plan-level form)."""

    def eval(self, lo: int, hi: int):
        if lo is not None and hi is not None:
            yield from cover(lo, hi)


def register(spark: SparkSession) -> None:
    """ip_text, ip_num, cidr_lo, cidr_hi as SQL functions and range_to_cidrs as a table function."""
    register_sql(spark)
    spark.udtf.register("range_to_cidrs", RangeToCidrs)
