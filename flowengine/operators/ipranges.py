"""Address sets as disjoint ranges, and their cover by the fewest aligned blocks."""

from __future__ import annotations

from functools import reduce
from operator import or_

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from flowengine.functions.addresses import cidr_bounds
from flowengine.operators.ipset import LANES, _lane_mask, explode_bits, ipset_from_ranges

#: Ranges that are broadcast to bitmap sets, at most (some 20 bytes each).
MOST_RANGES = 100_000


def ranges_from_cidrs(spark, cidrs: tuple[str, ...]) -> DataFrame:
    rows = ", ".join(f"({lo}L, {hi}L)" for lo, hi in map(cidr_bounds, cidrs))
    return merge_ranges(spark.sql(f"SELECT * FROM VALUES {rows} AS t(lo, hi)"))


def _islands(ranges: DataFrame, *keys: str) -> DataFrame:
    """Merge overlapping and adjoining (lo, hi) within equal keys."""
    order = Window.partitionBy(*keys).orderBy("lo", "hi")
    reach = F.max("hi").over(order.rowsBetween(Window.unboundedPreceding, -1))
    marked = ranges.withColumn("_new", F.coalesce((F.col("lo") > reach + 1).cast("int"), F.lit(1)))
    marked = marked.withColumn("_island", F.sum("_new").over(order))
    return marked.groupBy(*keys, "_island").agg(F.min("lo").alias("lo"), F.max("hi").alias("hi")).drop("_island")


def merge_ranges(ranges: DataFrame) -> DataFrame:
    """Disjoint ranges that do not adjoin, by windows over /8 blocks.

    Ranges are cut at /8 borders and merged inside; at most two pieces of each of the 256 blocks touch a border, and only
    those meet in the last, small window."""
    a, b = F.shiftright("lo", 24), F.shiftright("hi", 24)
    cut = ranges.select("lo", "hi", F.explode(F.sequence(a, b)).alias("b8"))
    cut = cut.select("b8", F.greatest("lo", F.col("b8") * (1 << 24)).alias("lo"), F.least("hi", F.col("b8") * (1 << 24) + ((1 << 24) - 1)).alias("hi"))
    inside = _islands(cut, "b8")
    edge = (F.col("lo") % (1 << 24) == 0) | (F.col("hi") % (1 << 24) == (1 << 24) - 1)
    border = _islands(inside.where(edge).withColumn("one", F.lit(1)), "one").select("lo", "hi")
    return inside.where(~edge).select("lo", "hi").unionByName(border)


def ipset_to_ranges(s: DataFrame) -> DataFrame:
    """Ranges of a bitmap set; a full /24 is one range and is never listed."""
    full = (F.col("w0") == -1) & (F.col("w1") == -1) & (F.col("w2") == -1) & (F.col("w3") == -1)
    base = F.col("block24").cast("long") * 256
    whole = s.where(full).select(base.alias("lo"), (base + 255).alias("hi"))
    # Bits whose lower neighbour is clear begin a run, those whose upper neighbour is clear end it. Shifts carry over the lanes.
    part, keys = s.where(~full), ["block24"]
    lanes = [F.col(w) for w in LANES]
    zero = F.lit(0).cast("long")
    up = [_shift("shiftleft", w, 1).bitwiseOR(_shift("shiftrightunsigned", lanes[i - 1], 63) if i else zero) for i, w in enumerate(lanes)]
    down = [_shift("shiftrightunsigned", w, 1).bitwiseOR(_shift("shiftleft", lanes[i + 1], 63) if i < 3 else zero) for i, w in enumerate(lanes)]
    first = explode_bits(part, keys, [w.bitwiseAND(F.bitwise_not(u)) for w, u in zip(lanes, up, strict=True)])
    last = explode_bits(part, keys, [w.bitwiseAND(F.bitwise_not(d)) for w, d in zip(lanes, down, strict=True)])
    # The n-th begin of a block fits its n-th end.
    ends = first.select("block24", "i", F.lit(0).alias("end")).unionByName(last.select("block24", "i", F.lit(1).alias("end")))
    order = Window.partitionBy("block24").orderBy("i", "end")
    runs = ends.withColumn("to", F.lead("i").over(order)).where("end = 0")
    at = F.col("block24").cast("long") * 256
    return merge_ranges(whole.unionByName(runs.select((at + F.col("i")).alias("lo"), (at + F.col("to")).alias("hi"))))


def _shift(name: str, lane: Column, bits: int) -> Column:
    return F.call_function(name, lane, F.lit(bits))


def ranges_union(*ranges: DataFrame) -> DataFrame:
    out = ranges[0].select("lo", "hi")
    for r in ranges[1:]:
        out = out.unionByName(r.select("lo", "hi"))
    return merge_ranges(out)


def ranges_intersect(a: DataFrame, b: DataFrame) -> DataFrame:
    """Overlaps of two sets of disjoint ranges: a sweep over the sorted borders of both in each /8 block, linear in their number."""
    both = a.select("lo", "hi").unionByName(b.select("lo", "hi"))
    cut = both.select("lo", "hi", F.explode(F.sequence(F.shiftright("lo", 24), F.shiftright("hi", 24))).alias("b8"))
    first, last = F.col("b8") * (1 << 24), F.col("b8") * (1 << 24) + ((1 << 24) - 1)
    step = lambda at, by: F.struct(at.alias("at"), F.lit(by).alias("by"))
    borders = cut.select("b8", F.explode(F.array(step(F.greatest("lo", first), 1), step(F.least("hi", last) + 1, -1))).alias("x")).select("b8", "x.*")
    order = Window.partitionBy("b8").orderBy("at")
    swept = borders.select(F.col("at").alias("lo"), (F.lead("at").over(order) - 1).alias("hi"), F.sum("by").over(order.rowsBetween(Window.unboundedPreceding, 0)).alias("open"))
    return merge_ranges(swept.where("open = 2 AND lo <= hi").select("lo", "hi"))


def ipset_in_ranges(s: DataFrame, ranges: DataFrame, negate: bool = False, most: int = MOST_RANGES) -> DataFrame:
    """The members of one bitmap set that lie in disjoint ranges (or outside): the set stays in bitmaps and space is never listed.

    Up to `most` ranges are broadcast; beyond it both sides are swept as ranges."""
    if ranges.limit(most + 1).count() > most:
        ours = ipset_to_ranges(s)
        return ipset_from_ranges(ranges_difference(ours, ranges) if negate else ranges_intersect(ours, ranges), name="selection")
    dealt = ranges.select("lo", "hi", F.explode(F.sequence(F.shiftright("lo", 24), F.shiftright("hi", 24))).alias("b8"))
    base = F.col("block24").cast("long") * 256
    rows = s.select("block24", *LANES).join(F.broadcast(dealt), (F.shiftright("block24", 16) == F.col("b8")) & (F.col("lo") <= base + 255) & (F.col("hi") >= base), "left" if negate else "inner")
    low, high = F.greatest(F.col("lo"), base) - base, F.least(F.col("hi"), base + 255) - base
    zero = F.lit(0).cast("long")
    masks = [F.bit_or(F.when(F.col("lo").isNull(), zero).otherwise(_lane_mask(low, high, i))).alias(f"m{i}") for i in range(4)]
    masked = rows.groupBy("block24").agg(*[F.first(w).alias(w) for w in LANES], *masks)
    kept = [F.col(w).bitwiseAND(F.bitwise_not(F.col(f"m{i}")) if negate else F.col(f"m{i}")).alias(w) for i, w in enumerate(LANES)]
    out = masked.select(F.lit("selection").alias("set_name"), "block24", *kept)
    return out.where(reduce(or_, [F.col(w) != 0 for w in LANES]))


def ranges_complement(r: DataFrame, low: int = 0, high: int = (1 << 32) - 1) -> DataFrame:
    """Gaps: in each /8 block between the ranges cut to it; the 256 blocks give the skeleton."""
    skeleton = r.sparkSession.range(low >> 24, (high >> 24) + 1).select(F.col("id").alias("b8"))
    cut = r.select("lo", "hi", F.explode(F.sequence(F.shiftright("lo", 24), F.shiftright("hi", 24))).alias("b8"))
    first, last = F.greatest(F.col("b8") * (1 << 24), F.lit(low)), F.least(F.col("b8") * (1 << 24) + ((1 << 24) - 1), F.lit(high))
    points = cut.select("b8", F.greatest("lo", first).alias("lo"), F.least("hi", last).alias("hi"))
    ends = skeleton.select("b8", (first - 1).alias("hi"))
    order = Window.partitionBy("b8").orderBy("at")
    marks = points.select("b8", F.col("lo").alias("at"), "hi").unionByName(ends.select("b8", F.col("hi").alias("at"), "hi"))
    gaps = marks.select((F.col("hi") + 1).alias("lo"), (F.coalesce(F.lead("at").over(order), last + 1) - 1).alias("hi"))
    return merge_ranges(gaps.where("lo <= hi"))


def ranges_difference(a: DataFrame, b: DataFrame) -> DataFrame:
    return ranges_intersect(a, ranges_complement(b))


def ranges_count(r: DataFrame) -> DataFrame:
    return r.agg(F.coalesce(F.sum(F.col("hi") - F.col("lo") + 1), F.lit(0)).alias("n_members"))


def _bits(x: Column) -> Column:
    return F.filter(F.sequence(F.lit(0), F.lit(32)), lambda i: F.call_function("shiftright", x, i).bitwiseAND(1) == 1)


def ranges_to_cidrs(r: DataFrame) -> DataFrame:
    """(base, len): the fewest aligned blocks that make up the ranges.

    Between lo and hi + 1 there is one point aligned to the highest power of two; block sizes below it are the bits of its
    distance to lo in rising order, those above it the bits of the distance to hi + 1 in falling order."""
    end = F.col("hi") + 1
    top = F.length(F.bin(F.col("lo").bitwiseXOR(end))) - 1
    x = r.select("lo", end.alias("e"), top.alias("t"))
    x = x.withColumn("c", F.expr("shiftleft(shiftright(e, t), t)"))
    rising = x.select("lo", "c", "e", F.explode(_bits(F.col("c") - F.col("lo"))).alias("i"))
    rising = rising.select((F.col("lo") + F.expr("(c - lo) & (shiftleft(1L, i) - 1)")).alias("base"), (32 - F.col("i")).alias("len"))
    falling = x.select("c", "e", F.explode(_bits(F.col("e") - F.col("c"))).alias("i"))
    falling = falling.select((F.col("c") + F.expr("shiftleft(shiftright(e - c, i + 1), i + 1)")).alias("base"), (32 - F.col("i")).alias("len"))
    return rising.unionByName(falling)
