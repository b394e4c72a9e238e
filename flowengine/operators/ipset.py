"""Address sets as bitmaps: one row for each populated /24 with four 64-bit lanes.

A set is a DataFrame (set_name, block24, w0..w3); address `ip` is bit `ip & 63` of lane `(ip & 255) >> 6` in block
`ip >> 8`. Set operations are bit operations on lanes behind one shuffle by block, whatever the number of sets; blocks
without members never stay. Nothing here depends on flows: any whole numbers below 2^32 can be members.
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

LANES = ("w0", "w1", "w2", "w3")
#: A set is broadcast up to so many blocks (about 50 bytes each); beyond it, shuffled.
BROADCAST_BLOCKS = 500_000


def _bit(ip: Column) -> Column:
    return F.call_function("shiftleft", F.lit(1).cast("long"), ip.bitwiseAND(63).cast("int"))


def _some(lanes: list[Column]) -> Column:
    return reduce(lambda a, b: a.bitwiseOR(b), lanes) != 0


def _named(s: DataFrame, name: str | Column) -> Column:
    return (F.lit(name) if isinstance(name, str) else name).alias("set_name")


def ipset_from(df: DataFrame, column: str = "ip", name: str | Column = "set") -> DataFrame:
    """The distinct values of an integer column; partial bit-or leaves a row for each block and task to shuffle. NULL is no member."""
    ip = F.col(column).cast("long")
    lane = F.shiftright(ip.bitwiseAND(255), 6)
    rows = df.where(F.col(column).isNotNull()).select(_named(df, name), F.shiftright(ip, 8).cast("int").alias("block24"), lane.alias("lane"), _bit(ip).alias("bit"))
    zero = F.lit(0).cast("long")
    return rows.groupBy("set_name", "block24").agg(*[F.coalesce(F.bit_or(F.when(F.col("lane") == i, F.col("bit"))), zero).alias(w) for i, w in enumerate(LANES)])


def _lane_mask(low: Column, high: Column, lane: int) -> Column:
    """Bits of a lane for the members low..high (0 to 255 inside the block)."""
    a, b = F.greatest(low - 64 * lane, F.lit(0)), F.least(high - 64 * lane, F.lit(63))
    ones = F.call_function("shiftrightunsigned", F.lit(-1).cast("long"), (63 - (b - a)).cast("int"))
    return F.when((b < 0) | (a > 63) | (a > b), F.lit(0).cast("long")).otherwise(F.call_function("shiftleft", ones, a.cast("int")))


def ipset_from_ranges(ranges: DataFrame, name: str | Column = "set") -> DataFrame:
    """A set from (lo, hi) ranges without listing members; a row for each /24 touched."""
    rows = ranges.select(_named(ranges, name), "lo", "hi", F.explode(F.sequence(F.shiftright("lo", 8), F.shiftright("hi", 8))).alias("b"))
    low = F.greatest(F.col("lo") - F.col("b") * 256, F.lit(0))
    high = F.least(F.col("hi") - F.col("b") * 256, F.lit(255))
    masks = rows.select("set_name", F.col("b").cast("int").alias("block24"), *[_lane_mask(low, high, i).alias(w) for i, w in enumerate(LANES)])
    return masks.groupBy("set_name", "block24").agg(*[F.bit_or(w).alias(w) for w in LANES])


def explode_bits(s: DataFrame, keys: list[str], lanes: list[Column], name: str = "i") -> DataFrame:
    """The places (0 to 255) of the set bits of four lanes, one row each: only lanes with a bit are spread out, as 64 digits."""
    listed = s.select(*keys, F.explode(F.array(*[F.struct(F.lit(64 * i).alias("at"), w.alias("w")) for i, w in enumerate(lanes)])).alias("_lane")).where("_lane.w <> 0")
    digits = F.split(F.reverse(F.lpad(F.bin("_lane.w"), 64, "0")), "")
    bits = listed.select(*keys, F.col("_lane.at").alias("_at"), F.posexplode(digits).alias("_bit", "_digit")).where("_digit = '1'")
    return bits.select(*keys, (F.col("_at") + F.col("_bit")).alias(name))


def ipset_members(s: DataFrame) -> DataFrame:
    """(set_name, ip) of every member."""
    bits = explode_bits(s, ["set_name", "block24"], [F.col(w) for w in LANES])
    return bits.select("set_name", (F.col("block24").cast("long") * 256 + F.col("i")).alias("ip"))


def members_in_block() -> Column:
    return reduce(lambda a, b: a + b, [F.bit_count(w) for w in LANES]).cast("long")


def ipset_count(s: DataFrame, by: int | None = None) -> DataFrame:
    """Members of each set, or of each of its blocks of `by` bits (8, 16 or 24)."""
    if by is None:
        return s.groupBy("set_name").agg(F.sum(members_in_block()).alias("n_members"))
    return s.groupBy("set_name", F.shiftright("block24", 24 - by).cast("long").alias("block")).agg(F.sum(members_in_block()).alias("n_members"))


def ipset_union(*sets: DataFrame, name: str = "union") -> DataFrame:
    """Union of any number of sets (or of all sets in one table): one exchange."""
    stacked = reduce(DataFrame.unionByName, sets)
    return stacked.groupBy("block24").agg(*[F.bit_or(w).alias(w) for w in LANES]).select(F.lit(name).alias("set_name"), "block24", *LANES)


def ipset_intersect(*sets: DataFrame, name: str = "intersection") -> DataFrame:
    """Intersection of two sets or more; each argument is one set."""
    if len(sets) == 2:
        a, b = sets
        both = a.select("block24", *LANES).join(b.select("block24", *[F.col(w).alias(f"_{w}") for w in LANES]), "block24")
        out = both.select("block24", *[F.col(w).bitwiseAND(F.col(f"_{w}")).alias(w) for w in LANES])
    else:
        stacked = reduce(DataFrame.unionByName, [s.withColumn("_n", F.lit(i)) for i, s in enumerate(sets)])
        return intersect_family(stacked.withColumn("set_name", F.col("_n").cast("string")).drop("_n"), len(sets), name)
    return out.where(_some([F.col(w) for w in LANES])).select(F.lit(name).alias("set_name"), "block24", *LANES)


def intersect_family(family: DataFrame, n_sets: int, name: str = "intersection") -> DataFrame:
    """Intersection of the `n_sets` sets in one table: one aggregate over blocks that all of them have."""
    out = family.groupBy("block24").agg(*[F.bit_and(w).alias(w) for w in LANES], F.count(F.lit(1)).alias("_n"))
    return out.where((F.col("_n") == n_sets) & _some([F.col(w) for w in LANES])).select(F.lit(name).alias("set_name"), "block24", *LANES)


def ipset_difference(base: DataFrame, *minus: DataFrame, name: str = "difference") -> DataFrame:
    """Members of `base` in none of the others."""
    gone = ipset_union(*minus).select("block24", *[F.col(w).alias(f"_{w}") for w in LANES])
    left = base.select("block24", *LANES).join(gone, "block24", "left")
    zero = F.lit(0).cast("long")
    out = left.select("block24", *[F.col(w).bitwiseAND(F.bitwise_not(F.coalesce(F.col(f"_{w}"), zero))).alias(w) for w in LANES])
    return out.where(_some([F.col(w) for w in LANES])).select(F.lit(name).alias("set_name"), "block24", *LANES)


def ipset_xor(a: DataFrame, b: DataFrame, name: str = "xor") -> DataFrame:
    stacked = a.unionByName(b).groupBy("block24").agg(*[F.bit_xor(w).alias(w) for w in LANES])
    return stacked.where(_some([F.col(w) for w in LANES])).select(F.lit(name).alias("set_name"), "block24", *LANES)


def ipset_complement(s: DataFrame, low: int = 0, high: int = (1 << 32) - 1) -> DataFrame:
    """Addresses of [low, high] outside the set; a row for each /24 of the range."""
    whole = s.sparkSession.range(1).select(F.lit(low).cast("long").alias("lo"), F.lit(high).cast("long").alias("hi"))
    return ipset_difference(ipset_from_ranges(whole), s, name="complement")


def ipset_equal(a: DataFrame, b: DataFrame) -> DataFrame:
    """One row: equal, a_in_b, b_in_a."""
    in_a, in_b = ipset_difference(a, b).agg(F.count(F.lit(1)).alias("x")), ipset_difference(b, a).agg(F.count(F.lit(1)).alias("y"))
    return in_a.crossJoin(in_b).select(((F.col("x") == 0) & (F.col("y") == 0)).alias("equal"), (F.col("x") == 0).alias("a_in_b"), (F.col("y") == 0).alias("b_in_a"))


def contains(df: DataFrame, column: str, s: DataFrame, name: str = "is_member", broadcast: bool | None = None) -> DataFrame:
    """`df` with a membership flag for an address column: a join by block and a bit test.

    `broadcast` follows the set's size unless given: beyond BROADCAST_BLOCKS the set is shuffled."""
    blocks = s.select(F.col("block24").alias("_b"), F.array(*LANES).alias("_w"))
    if broadcast is None:
        broadcast = s.limit(BROADCAST_BLOCKS + 1).count() <= BROADCAST_BLOCKS
    ip = F.col(column)
    joined = df.join(F.broadcast(blocks) if broadcast else blocks, F.shiftright(ip, 8).cast("int") == F.col("_b"), "left")
    lane = F.element_at("_w", (F.shiftright(ip.bitwiseAND(255), 6) + 1).cast("int"))
    return joined.withColumn(name, F.coalesce(lane.bitwiseAND(_bit(ip)) != 0, F.lit(False))).drop("_b", "_w")


def match_ipset(flows: DataFrame, s: DataFrame, field: str = "any", negate: bool = False, broadcast: bool | None = None) -> DataFrame:
    """Flows with an address of `field` (src, dst, any) in the set, or with none."""
    fields = {"src": ["src_ip"], "dst": ["dst_ip"], "any": ["src_ip", "dst_ip"]}[field]
    if broadcast is None:
        broadcast = s.limit(BROADCAST_BLOCKS + 1).count() <= BROADCAST_BLOCKS
    out = flows
    for f in fields:
        out = contains(out, f, s, f"_in_{f}", broadcast)
    hit = reduce(lambda a, b: a | b, [F.col(f"_in_{f}") for f in fields])
    return out.where(~hit if negate else hit).drop(*[f"_in_{f}" for f in fields])


def unique_addresses(flows: DataFrame, field: str = "src_ip", name: str = "unique") -> DataFrame:
    return ipset_from(flows, field, name)


def memory_kb(sets: int, slots: int, copied: int = 0) -> int:
    """Cost model of the two-level form in memory: a table of 65,536 eight-byte pointers for each set, 8 kB for each
    populated /16, and 8 kB for each /16 that a union has to copy."""
    return 512 * sets + 8 * slots + 8 * copied


def memory_model(*sets: DataFrame) -> DataFrame:
    """One row: sets, slots (populated /16 of all), copied (/16 the first set lacks), intersect_kb, union_kb."""
    tagged = reduce(DataFrame.union, [s.select(F.lit(i).alias("i"), F.shiftright("block24", 8).alias("b16")) for i, s in enumerate(sets)])
    slots = tagged.distinct()
    each = slots.groupBy("b16").agg(F.count(F.lit(1)).alias("n"), F.max((F.col("i") == 0).cast("int")).alias("first"))
    rows = each.agg(F.coalesce(F.sum("n"), F.lit(0)).alias("slots"), F.coalesce(F.sum(1 - F.col("first")), F.lit(0)).alias("copied"))
    n = len(sets)
    return rows.select(F.lit(n).cast("long").alias("sets"), "slots", "copied", (512 * n + 8 * F.col("slots")).alias("intersect_kb"), (512 * n + 8 * F.col("slots") + 8 * F.col("copied")).alias("union_kb"))
