"""Sets of 128-bit addresses: the upper 120 bits are the block key, lanes hold the low eight bits."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from flowengine.operators.ipset import BROADCAST_BLOCKS, LANES, _bit, explode_bits


def _low(ip: Column) -> Column:
    return F.conv(F.hex(F.substring(ip, 16, 1)), 16, 10).cast("long")


def _lanes(rows: DataFrame, *keys: str) -> DataFrame:
    """Bitmaps of the rows (keys, low: the last byte) by their keys."""
    zero = F.lit(0).cast("long")
    lane, bit = F.shiftright("low", 6), _bit(F.col("low"))
    return rows.groupBy(*keys).agg(*[F.coalesce(F.bit_or(F.when(lane == i, bit)), zero).alias(w) for i, w in enumerate(LANES)])


def ipset6_from(df: DataFrame, column: str, name: str = "set") -> DataFrame:
    """Distinct BINARY(16) values."""
    ip = F.col(column)
    rows = df.where(ip.isNotNull()).select(F.lit(name).alias("set_name"), F.substring(ip, 1, 15).alias("block120"), _low(ip).alias("low"))
    return _lanes(rows, "set_name", "block120")


def ipset6_members(s: DataFrame) -> DataFrame:
    rows = explode_bits(s, ["set_name", "block120"], [F.col(w) for w in LANES])
    return rows.select("set_name", F.unhex(F.concat(F.hex("block120"), F.lpad(F.hex("i"), 2, "0"))).alias("ip"))


def _rekey(op, *sets: DataFrame) -> DataFrame:
    """The 32-bit operations only compare block keys, so they serve for 120-bit keys as well."""
    return op(*[s.withColumnRenamed("block120", "block24") for s in sets]).withColumnRenamed("block24", "block120")


def ipset6_union(*sets: DataFrame) -> DataFrame:
    from flowengine.operators.ipset import ipset_union

    return _rekey(ipset_union, *sets)


def ipset6_intersect(*sets: DataFrame) -> DataFrame:
    from flowengine.operators.ipset import ipset_intersect

    return _rekey(ipset_intersect, *sets)


def ipset6_difference(base: DataFrame, *minus: DataFrame) -> DataFrame:
    from flowengine.operators.ipset import ipset_difference

    return _rekey(ipset_difference, base, *minus)


def contains6(df: DataFrame, column: str, s: DataFrame, name: str = "is_member", broadcast: bool | None = None) -> DataFrame:
    """`df` with a membership flag for a BINARY(16) column: a join by block and a bit test; sets beyond BROADCAST_BLOCKS are shuffled."""
    blocks = s.select(F.col("block120").alias("_b"), F.array(*LANES).alias("_w"))
    if broadcast is None:
        broadcast = s.limit(BROADCAST_BLOCKS + 1).count() <= BROADCAST_BLOCKS
    joined = df.join(F.broadcast(blocks) if broadcast else blocks, F.substring(column, 1, 15) == F.col("_b"), "left")
    low = _low(F.col(column))
    hit = F.element_at("_w", (F.shiftright(low, 6) + 1).cast("int")).bitwiseAND(_bit(low)) != 0
    return joined.withColumn(name, F.coalesce(hit, F.lit(False))).drop("_b", "_w")


def match_ipset6(flows: DataFrame, s: DataFrame, field: str = "any", negate: bool = False, broadcast: bool | None = None) -> DataFrame:
    """Flows with 128-bit addresses that have one of `field` (src, dst, any) in the set, or none."""
    fields = {"src": ["src_ip"], "dst": ["dst_ip"], "any": ["src_ip", "dst_ip"]}[field]
    if broadcast is None:
        broadcast = s.limit(BROADCAST_BLOCKS + 1).count() <= BROADCAST_BLOCKS
    out = flows
    for f in fields:
        out = contains6(out, f, s, f"_in_{f}", broadcast)
    hit = reduce(lambda a, b: a | b, [F.col(f"_in_{f}") for f in fields])
    return out.where(~hit if negate else hit).drop(*[f"_in_{f}" for f in fields])


def build_hour_index6(packed: DataFrame, keys: tuple[str, ...] = ("flow_type", "flow_date", "flow_hour")) -> DataFrame:
    """The hour index over 128-bit addresses: (keys, side, block120, w0..w3)."""
    ends = F.explode(F.array(*[F.struct(F.lit(side).alias("side"), F.col(f"{side}_ip").alias("ip")) for side in ("src", "dst")]))
    rows = packed.select(*keys, ends.alias("x")).where("x.ip is not null")
    rows = rows.select(*keys, "x.side", F.substring("x.ip", 1, 15).alias("block120"), _low(F.col("x.ip")).alias("low"))
    return _lanes(rows, *keys, "side", "block120")


def prune_hours6(store: DataFrame, index: DataFrame, probe: DataFrame, side: str = "any") -> DataFrame:
    """`store` limited to partitions that can hold a member of a 128-bit set."""
    from flowengine.operators.store import prune_hours

    return prune_hours(store, *[x.withColumnRenamed("block120", "block24") for x in (index, probe)], side)
