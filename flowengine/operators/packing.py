"""Packing: the category of a flow from where its ends lie, as one chain of conditions without a shuffle.

The side of the source is decided first, external before internal. What the destination is called depends on that
side, because the tests come in another order (an outside source asks for null, internal, external; an inside
source for null, external, internal). Web and ICMP traffic is told apart within the two main directions.
"""

from __future__ import annotations

from dataclasses import dataclass, field
from functools import reduce
from operator import or_

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from flowengine.functions.addresses import in_cidr

CATEGORIES = ("in", "inicmp", "inweb", "innull", "out", "outicmp", "outweb", "outnull", "int2int", "ext2ext", "other")
#: Block lists up to this length become conditions; longer ones belong in an address set that is joined beforehand.
MOST_BLOCKS = 50


@dataclass(frozen=True)
class Side:
    """Three kinds of evidence for one side of the network; any of them suffices."""

    blocks: tuple[str, ...] = ()
    interfaces: tuple[int, ...] = ()
    sensors: tuple[int, ...] = ()  # probes whose network was declared to be this side

    def test(self, ip: str, interface: str) -> Column:
        if len(self.blocks) > MOST_BLOCKS:
            raise ValueError(f"more than {MOST_BLOCKS} blocks: join an address set instead")
        tests = [in_cidr(ip, b) for b in self.blocks]
        if self.interfaces:
            tests.append(F.col(interface).isin(*self.interfaces))
        if self.sensors:
            tests.append(F.col("sensor").isin(*self.sensors))
        return F.coalesce(reduce(or_, tests), F.lit(False)) if tests else F.lit(False)


@dataclass(frozen=True)
class PackingPolicy:
    source_external: Side = Side()
    source_internal: Side = Side()
    dest_null: Side = Side()
    dest_internal: Side = Side()
    dest_external: Side = Side()
    web_ports: tuple[int, ...] = (80, 443, 8080)
    icmp: tuple[int, ...] = (1, 58)
    discard: str | None = None  # SQL condition
    rules: tuple[tuple[str, str], ...] = field(default=())  # (category, SQL condition), ahead of the built-in ones

    def register(self, category: str, condition: str) -> PackingPolicy:
        """A policy with one more rule of its own; rules apply in the order of registration."""
        return PackingPolicy(**{**self.__dict__, "rules": (*self.rules, (category, condition))})


def default_policy() -> PackingPolicy:
    """The fixtures' network: 64.0.0.0-191.255.255.255 outside, 10/8 inside, 240/4 not routed."""
    outside = ("64.0.0.0/2", "128.0.0.0/2")
    return PackingPolicy(
        source_external=Side(outside, (20,)), source_internal=Side(("10.0.0.0/8",)), dest_null=Side(("240.0.0.0/4",), (30,)),
        dest_internal=Side(("10.0.0.0/8",)), dest_external=Side(outside, (20,)), discard="proto = 1 AND packets = 1",
    )


def _service(prefix: str, policy: PackingPolicy) -> Column:
    web = (F.col("proto") == 6) & (F.col("src_port").isin(*policy.web_ports) | F.col("dst_port").isin(*policy.web_ports))
    return F.when(F.col("proto").isin(*policy.icmp), f"{prefix}icmp").when(web, f"{prefix}web").otherwise(prefix)


def category(policy: PackingPolicy) -> Column:
    null, inside, outside = (s.test("dst_ip", "out_if") for s in (policy.dest_null, policy.dest_internal, policy.dest_external))
    from_outside = F.when(null, "innull").when(inside, _service("in", policy)).when(outside, "ext2ext").otherwise("other")
    from_inside = F.when(null, "outnull").when(outside, _service("out", policy)).when(inside, "int2int").otherwise("other")
    built_in = (
        F.when(policy.source_external.test("src_ip", "in_if"), from_outside)
        .when(policy.source_internal.test("src_ip", "in_if"), from_inside)
        .otherwise("other")
    )
    if not policy.rules:
        return built_in
    (first, condition), *rest = policy.rules
    chain = F.when(F.expr(condition), first)
    for name, condition in rest:
        chain = chain.when(F.expr(condition), name)
    return chain.otherwise(built_in)


def discarded(policy: PackingPolicy) -> Column:
    return F.coalesce(F.expr(policy.discard), F.lit(False)) if policy.discard else F.lit(False)


def classify(flows: DataFrame, policy: PackingPolicy) -> DataFrame:
    """`flows` with flow_type; discarded flows are left out first."""
    kept = flows.where(~discarded(policy)) if policy.discard else flows
    return kept.withColumn("flow_type", category(policy))


def pack_health(packed: DataFrame) -> DataFrame:
    """Per sensor the flows, and the share filed as ext2ext or other, which hints at a wrong configuration."""
    odd = F.col("flow_type").isin("ext2ext", "other")
    return packed.groupBy("sensor").agg(F.count(F.lit(1)).alias("flows"), F.count_if(odd).alias("suspect"), F.round(F.count_if(odd) / F.count(F.lit(1)), 6).alias("share"))
