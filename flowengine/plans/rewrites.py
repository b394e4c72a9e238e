"""Choices made while a plan is built, where PySpark offers no hook into the optimizer."""

from __future__ import annotations

from functools import reduce
from operator import or_

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from flowengine.operators.ipset import match_ipset
from flowengine.operators.prefixmap import label_join, label_ranges

#: Ranges that become literal tests, which reach the scan's filters; beyond it the labels are joined.
MOST_RANGES = 64


def ranges_to_condition(field: str, ranges: list[tuple[int, int]]) -> Column:
    return reduce(or_, [F.col(field).between(lo, hi) for lo, hi in ranges], F.lit(False))


def where_label(flows: DataFrame, field: str, leaves: DataFrame, dictionary: DataFrame, labels: list[str]) -> DataFrame:
    """Flows whose address carries one of the labels: a pushed-down condition for few leaves, a join for many."""
    found = label_ranges(leaves, dictionary, labels)
    rows = found.limit(MOST_RANGES + 1).collect()
    if len(rows) <= MOST_RANGES:
        return flows.where(ranges_to_condition(field, [(r.lo, r.hi) for r in rows]))
    return label_join(flows, field, found.withColumn("value", F.lit(1)), "_hit").where("_hit = 1").drop("_hit")


def where_in_set(flows: DataFrame, members: DataFrame, field: str = "any") -> DataFrame:
    """Flows with an address in a set: literal tests for few blocks, broadcast or shuffle by size otherwise."""
    blocks = members.limit(2).collect()
    if not blocks:
        return flows.where(F.lit(False))
    return match_ipset(flows, members, field)
