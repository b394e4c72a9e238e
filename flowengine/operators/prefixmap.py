"""Prefix maps: leaf tables built with joins and windows, and lookups by join.

A map is a table of prefixes (base, len, seq, value). Where prefixes nest, the longest one wins, or the last
one in `seq`, which is the same when prefixes come from general to specific.
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from flowengine.functions.addresses import head_bits

#: Leaves are broadcast up to so many bucket rows (about 40 bytes each); beyond it the join shuffles by bucket.
BROADCAST_LEAVES = 2_000_000


def build_leaves(prefixes: DataFrame, rule: str = "longest", nbits: int = 32, split_bits: int = 8) -> DataFrame:
    """Disjoint (lo, hi, value) leaves of the map.

    Prefixes shorter than `split_bits` are cut at that length, so that borders are sorted in 2^split_bits windows. The
    stretches between borders never straddle a prefix: what covers a stretch is found by one equi-join, a key for each
    length that occurs (at most nbits + 1). The empty key range is not listed; neighbours of equal value are merged."""
    if rule not in ("longest", "last"):
        raise ValueError("rule is 'longest' or 'last'")
    wide = nbits - split_bits
    p = prefixes.select("base", F.col("len").cast("int").alias("len"), "seq", "value")
    size = F.expr(f"shiftleft(1L, {nbits} - len)")
    part = F.explode(F.sequence(F.shiftright("base", wide), F.shiftright(F.col("base") + size - 1, wide)))
    cut = p.withColumn("part", part).select(
        "part", F.greatest("base", F.expr(f"shiftleft(part, {wide})")).alias("lo"), (F.least(F.col("base") + size, F.expr(f"shiftleft(part + 1, {wide})"))).alias("end")
    )
    borders = cut.select("part", F.col("lo").alias("at")).unionByName(cut.select("part", F.col("end").alias("at"))).distinct()
    order = Window.partitionBy("part").orderBy("at")
    pieces = borders.select("part", F.col("at").alias("lo"), (F.lead("at").over(order) - 1).alias("hi")).where("hi is not null")
    lengths = sorted(r.len for r in p.select("len").distinct().collect())  # nbits + 1 at most
    keyed = pieces.withColumn("len", F.explode(F.array(*[F.lit(x) for x in lengths] or [F.lit(-1)]))).withColumn("key", F.expr(f"shiftright(lo, {nbits} - len)"))
    rank = F.struct("len", "seq") if rule == "longest" else F.struct("seq")
    known = p.select("len", F.expr(f"shiftright(base, {nbits} - len)").alias("key"), rank.alias("rank"), "value")
    won = keyed.join(known, ["len", "key"]).groupBy("part", "lo", "hi").agg(F.max_by("value", "rank").alias("value"))
    inner = Window.partitionBy("part").orderBy("lo")
    fresh = (F.lag("hi").over(inner) + 1 != F.col("lo")) | (F.lag("value").over(inner) != F.col("value"))
    merged = won.withColumn("n", F.sum(F.coalesce(fresh, F.lit(True)).cast("int")).over(inner))
    merged = merged.groupBy("part", "n", "value").agg(F.min("lo").alias("lo"), F.max("hi").alias("hi")).select("lo", "hi", "value")
    # Merge over the cuts: only leaves that touch one can continue in the next part.
    step = 1 << wide
    edge = (F.col("lo") % step == 0) | ((F.col("hi") + 1) % step == 0)
    touching = merged.where(edge)
    outer = Window.orderBy("lo")  # two leaves for each part at most
    fresh = (F.lag("hi").over(outer) + 1 != F.col("lo")) | (F.lag("value").over(outer) != F.col("value"))
    joined = touching.withColumn("n", F.sum(F.coalesce(fresh, F.lit(True)).cast("int")).over(outer))
    joined = joined.groupBy("n", "value").agg(F.min("lo").alias("lo"), F.max("hi").alias("hi")).select("lo", "hi", "value")
    return merged.where(~edge).unionByName(joined)


def label_join(df: DataFrame, column: str, leaves: DataFrame, name: str = "value", default=None, bucket_bits: int = 16, broadcast: bool | None = None) -> DataFrame:
    """`df` with the value of its address: leaves dealt to buckets of equal upper bits, an equi-join on them with the range as
    residual. A broadcast of the leaves leaves the facts where they are."""
    buckets = leaves.select(
        F.col("lo").alias("_lo"), F.col("hi").alias("_hi"), F.col("value").alias("_v"), F.explode(F.sequence(F.shiftright("lo", bucket_bits), F.shiftright("hi", bucket_bits))).alias("_b")
    )
    if broadcast is None:
        broadcast = buckets.limit(BROADCAST_LEAVES + 1).count() <= BROADCAST_LEAVES
    ip = F.col(column)
    on = (F.shiftright(ip, bucket_bits) == F.col("_b")) & ip.between(F.col("_lo"), F.col("_hi"))
    value = F.col("_v") if default is None else F.coalesce("_v", F.lit(default))
    return df.join(F.broadcast(buckets) if broadcast else buckets, on, "left").withColumn(name, value).drop("_lo", "_hi", "_v", "_b")


def label_by_length(df: DataFrame, column: str, prefixes: DataFrame, name: str = "value", nbits: int = 32) -> DataFrame:
    """The same by one join for each length that occurs, longest first. Keys of more than 63 bits are BINARY, in `base` too."""
    lengths = sorted((r["len"] for r in prefixes.select("len").distinct().collect()), reverse=True)
    head = head_bits if nbits > 63 else lambda c, x: F.shiftright(c, nbits - x)
    out, found = df, []
    for x in lengths:
        last = prefixes.where(F.col("len") == x).groupBy(head("base", x).alias(f"_k{x}")).agg(F.max_by("value", "seq").alias(f"_v{x}"))
        out = out.join(last, head(column, x) == F.col(f"_k{x}"), "left")
        found.append(f"_v{x}")
    drop = [f"_k{x}" for x in lengths] + found
    return out.withColumn(name, F.coalesce(*found) if found else F.lit(None)).drop(*drop)


def label_nested(df: DataFrame, column: str, prefixes: DataFrame, key: str, name: str = "value") -> DataFrame:
    """Baseline: every row against every prefix, then the longest that fits (`key` identifies rows). For small inputs only."""
    p = prefixes.select(F.col("base").alias("_base"), F.col("len").alias("_len"), F.col("seq").alias("_seq"), F.col("value").alias("_v"))
    end = F.col("_base") + F.expr("shiftleft(1L, cast(32 - _len AS int))")
    fit = df.join(p, (F.col(column) >= F.col("_base")) & (F.col(column) < end), "left")
    best = fit.groupBy(key).agg(F.max_by("_v", F.struct("_len", "_seq")).alias(name))
    return df.join(best, key, "left")


def decode_label(df: DataFrame, dictionary: DataFrame, column: str = "value", name: str = "label", default: str | None = None) -> DataFrame:
    """Numbers to texts by the map's dictionary (value, label)."""
    d = dictionary.select(F.col("value").alias(column), F.col("label").alias(name)).distinct()
    out = df.join(d, column, "left")
    return out if default is None else out.withColumn(name, F.coalesce(name, F.lit(default)))


def label_ranges(leaves: DataFrame, dictionary: DataFrame, labels: list[str]) -> DataFrame:
    """(lo, hi) of the leaves that carry one of the labels."""
    wanted = dictionary.where(F.col("label").isin(*labels)).select("value").distinct()
    return leaves.join(wanted, "value", "left_semi").select("lo", "hi")


def split_to_length(prefixes: DataFrame, nbits: int) -> DataFrame:
    """Prefixes of a general bit string given as (bits STRING of 0 and 1, seq, value), as (base, len, seq, value)."""
    base = F.conv(F.rpad("bits", nbits, "0"), 2, 10).cast("long")
    return prefixes.select(base.alias("base"), F.length("bits").alias("len"), "seq", "value")


def longest_prefix_bits(df: DataFrame, column: str, prefixes: DataFrame, name: str = "value") -> DataFrame:
    """Lookup for bit strings of any width (64-bit codes, 128-bit addresses) held as text of 0 and 1: a join by each length."""
    lengths = sorted((r.n for r in prefixes.select(F.length("bits").alias("n")).distinct().collect()), reverse=True)
    out, found = df, []
    for x in lengths:
        last = prefixes.where(F.length("bits") == x).groupBy(F.col("bits").alias(f"_k{x}")).agg(F.max_by("value", "seq").alias(f"_v{x}"))
        out = out.join(last, F.substring(column, 1, x) == F.col(f"_k{x}"), "left")
        found.append(f"_v{x}")
    return out.withColumn(name, F.coalesce(*found) if found else F.lit(None)).drop(*[f"_k{x}" for x in lengths], *found)


def traffic_by_label(flows: DataFrame, leaves: DataFrame, dictionary: DataFrame, field: str = "src_ip") -> DataFrame:
    labelled = decode_label(label_join(flows, field, leaves), dictionary, default="none")
    return labelled.groupBy("label").agg(F.count(F.lit(1)).alias("flows"), F.sum("packets").alias("packets"), F.sum("bytes").alias("bytes"))


def label_matrix(flows: DataFrame, leaves: DataFrame, dictionary: DataFrame) -> DataFrame:
    """Flows and bytes between labels of source and destination."""
    out = label_join(label_join(flows, "src_ip", leaves, "sv"), "dst_ip", leaves, "dv")
    for v, name in (("sv", "src_label"), ("dv", "dst_label")):
        out = decode_label(out, dictionary, v, name, "none")
    return out.groupBy("src_label", "dst_label").agg(F.count(F.lit(1)).alias("flows"), F.sum("bytes").alias("bytes"))


def steps_to_leaf(prefixes: DataFrame, probes: DataFrame, column: str, nbits: int = 32) -> DataFrame:
    """`probes` with `steps`, the depth of the leaf a trie walk ends in.

    A node at depth d is inner if a prefix longer than d starts with its bits, so the walk's depth is the longest common
    start of the key and any prefix, plus one if the prefix goes on, at most the prefix's own length."""
    lengths = sorted(r["len"] for r in prefixes.select("len").distinct().collect())
    depths = range(max(lengths, default=0))
    inner = reduce(DataFrame.union, [prefixes.where(F.col("len") > d).select(F.lit(d).alias("d"), F.shiftright("base", nbits - d).alias("k") if d else F.lit(0).cast("long").alias("k")) for d in depths]).distinct()
    keys = probes.withColumn("_d", F.explode(F.sequence(F.lit(0), F.lit(max(lengths, default=1) - 1))))
    k = F.when(F.col("_d") == 0, F.lit(0).cast("long")).otherwise(F.expr(f"shiftright({column}, {nbits} - _d)"))
    hit = keys.withColumn("_k", k).join(inner, (F.col("_d") == F.col("d")) & (F.col("_k") == F.col("k")), "left")
    return hit.groupBy(*probes.columns).agg(F.count("d").alias("steps"))
