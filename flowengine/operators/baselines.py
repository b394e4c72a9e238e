"""What the methods are compared with: text tools, sampling, bidirectional records, plain distinct lists."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from flowengine.functions.addresses import ip_text, mix32

TEXT_FIELDS = ["src_ip", "dst_ip", "proto", "src_port", "dst_port", "packets", "bytes", "start_ms"]


def as_text(flows: DataFrame, keep: tuple[str, ...] = ("flow_id",)) -> DataFrame:
    """Records as delimited lines, the input of the text baselines."""
    return flows.select(*keep, F.concat_ws("|", *[ip_text(f) if f.endswith("_ip") else F.col(f).cast("string") for f in TEXT_FIELDS]).alias("line"))


def search_text(lines: DataFrame, address: str) -> DataFrame:
    """Lines with one dotted address as a whole field."""
    return lines.where(F.col("line").rlike(rf"(^|\|){address.replace('.', '[.]')}(\||$)"))


def search_text_list(lines: DataFrame, addresses: DataFrame) -> DataFrame:
    """Lines with an address of a list (text column `address`) among their fields: split, explode, semi-join."""
    tokens = lines.select("flow_id", F.explode(F.split("line", r"\|")).alias("address"))
    return tokens.join(addresses.select("address").distinct(), "address", "left_semi").select("flow_id").distinct()


def cut_sort_unique(lines: DataFrame, field: int = 0) -> DataFrame:
    """One field of each line, sorted as text, repeats dropped by comparing neighbours: no partial aggregation on purpose."""
    cut = lines.select(F.split("line", r"\|")[field].alias("value"))
    order = Window.partitionBy(F.substring("value", 1, 2)).orderBy("value")
    return cut.withColumn("before", F.lag("value").over(order)).where(F.col("before").isNull() | (F.col("before") != F.col("value"))).select("value")


def dump_and_count(packets: DataFrame, fields: list[str]) -> DataFrame:
    """A line of text for each packet, then the number of lines and characters."""
    lines = packets.select(F.concat_ws(" ", *[F.col(f).cast("string") for f in fields]).alias("line"))
    return lines.agg(F.count("line").alias("lines"), F.coalesce(F.sum(F.length("line")), F.lit(0)).alias("chars"))


def sample_one_in(df: DataFrame, n: int, key: str) -> DataFrame:
    """Deterministic 1:n sample by the high bits of the mixed key (low bits keep the key's parity)."""
    return df.where(mix32(key) * n < F.lit(1 << 32))


def sample_bernoulli(df: DataFrame, n: int, seed: int = 1) -> DataFrame:
    return df.sample(1 / n, seed)


def sampling_recall(flows: DataFrame, rates: tuple[int, ...] = (10, 100, 1000), key: str = "flow_id") -> DataFrame:
    """For each rate the share of flows, destinations and bytes that a sample still shows."""
    whole = flows.agg(F.count(F.lit(1)).alias("f"), F.count_distinct("dst_ip").alias("d"), F.sum("bytes").alias("b"))
    out = None
    for n in rates:
        got = sample_one_in(flows, n, key).agg(F.count(F.lit(1)).alias("sf"), F.count_distinct("dst_ip").alias("sd"), F.coalesce(F.sum("bytes"), F.lit(0)).alias("sb"))
        row = got.crossJoin(whole).select(
            F.lit(n).cast("long").alias("rate"), F.col("sf").alias("flows"), F.col("sd").alias("hosts"), F.round(F.col("sf") / F.col("f"), 6).alias("flow_recall"), F.round(F.col("sd") / F.col("d"), 6).alias("host_recall"), F.round(F.col("sb") / F.col("b"), 6).alias("byte_recall"),
        )
        out = row if out is None else out.unionByName(row)
    return out


def biflows(flows: DataFrame, hidden_sensors: tuple[int, ...] = ()) -> DataFrame:
    """Bidirectional records: both directions of a five-tuple in one row, per hour; `hidden_sensors` lose their replies, as with
    asymmetric routing. A record without its other half is counted as unmatched."""
    seen = flows if not hidden_sensors else flows.where(~(F.col("sensor").isin(*hidden_sensors) & (F.col("flow_id") >= 1_000_000_000)))
    forward = (F.col("src_ip") < F.col("dst_ip")) | ((F.col("src_ip") == F.col("dst_ip")) & (F.col("src_port") <= F.col("dst_port")))
    pick = lambda a, b: F.when(forward, F.col(a)).otherwise(F.col(b))
    rows = seen.select(
        "proto", pick("src_ip", "dst_ip").alias("a_ip"), pick("dst_ip", "src_ip").alias("b_ip"), pick("src_port", "dst_port").alias("a_port"), pick("dst_port", "src_port").alias("b_port"),
        F.floor(F.col("start_ms") / 3_600_000).cast("long").alias("hour"), forward.alias("fwd"), "packets", "bytes",
    )
    side = lambda c, f: F.coalesce(F.sum(F.when(F.col("fwd") == f, F.col(c))), F.lit(0))
    return rows.groupBy("proto", "a_ip", "b_ip", "a_port", "b_port", "hour").agg(
        side("packets", True).alias("fwd_packets"), side("packets", False).alias("rev_packets"), side("bytes", True).alias("fwd_bytes"), side("bytes", False).alias("rev_bytes"),
        F.count_if("fwd").alias("n_fwd"), F.count_if(~F.col("fwd")).alias("n_rev"),
    )


def biflow_summary(flows: DataFrame, hidden_sensors: tuple[int, ...] = ()) -> DataFrame:
    both = (F.col("n_fwd") > 0) & (F.col("n_rev") > 0)
    return biflows(flows, hidden_sensors).agg(F.count(F.lit(1)).alias("records"), F.count_if(both).alias("matched"), F.round(F.count_if(~both) / F.count(F.lit(1)), 6).alias("unmatched_share"))


def list_union(*sets: DataFrame) -> DataFrame:
    out = sets[0]
    for s in sets[1:]:
        out = out.union(s)
    return out.distinct()


def list_intersect(*sets: DataFrame) -> DataFrame:
    out = sets[0]
    for s in sets[1:]:
        out = out.intersect(s)
    return out.distinct()


def list_difference(base: DataFrame, *minus: DataFrame) -> DataFrame:
    return base.subtract(list_union(*minus))
