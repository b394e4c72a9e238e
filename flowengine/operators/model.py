"""Schemas of flows and packets, conformance, and adapters from foreign record formats."""

from __future__ import annotations

from collections.abc import Mapping

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

FLOW = T.StructType([
    T.StructField("start_ms", T.LongType()), T.StructField("dur_ms", T.LongType()),
    T.StructField("src_port", T.IntegerType()), T.StructField("dst_port", T.IntegerType()), T.StructField("proto", T.ShortType()),
    T.StructField("sensor", T.IntegerType()), T.StructField("flags_all", T.ShortType()), T.StructField("flags_first", T.ShortType()),
    T.StructField("flags_rest", T.ShortType()), T.StructField("attrs", T.ShortType()), T.StructField("app", T.IntegerType()),
    T.StructField("in_if", T.IntegerType()), T.StructField("out_if", T.IntegerType()),
    T.StructField("packets", T.LongType()), T.StructField("bytes", T.LongType()),
    T.StructField("src_ip", T.LongType()), T.StructField("dst_ip", T.LongType()), T.StructField("next_hop", T.LongType()),
])
#: The same with IPv6 addresses: BINARY(16), whose byte order is that of the addresses.
FLOW6 = T.StructType([T.StructField(f.name, T.BinaryType()) if f.name in ("src_ip", "dst_ip", "next_hop") else f for f in FLOW.fields])
FIVE_TUPLE = ("proto", "src_ip", "dst_ip", "src_port", "dst_port")
SELDOM_USED = ("in_if", "out_if", "next_hop")


def conform(df: DataFrame, drop: tuple[str, ...] = (), schema: T.StructType = FLOW) -> DataFrame:
    """The flow schema's columns in order, missing ones as zero, others (such as ids) behind; `drop` trims fields."""
    have = set(df.columns)
    ours = [f for f in schema.fields if f.name not in drop]
    known = {f.name for f in schema.fields}
    zero = lambda f: F.lit(bytearray(16)) if isinstance(f.dataType, T.BinaryType) else F.lit(0)
    columns = [(F.col(f.name) if f.name in have else zero(f)).cast(f.dataType).alias(f.name) for f in ours]
    return df.select(*columns, *[c for c in df.columns if c not in known])


def adapt(df: DataFrame, mapping: Mapping[str, Column | str], keep: tuple[str, ...] = ()) -> DataFrame:
    """Foreign records as flows: `mapping` gives an expression for each flow field it can fill, `keep` passes columns on."""
    exprs = [(F.expr(x) if isinstance(x, str) else x).alias(name) for name, x in mapping.items()]
    return conform(df.select(*exprs, *keep))


def merge_sensors(sources: Mapping[int, DataFrame]) -> DataFrame:
    """One table from the flows of several sensors, without a shuffle."""
    out = None
    for number, flows in sources.items():
        tagged = flows.withColumn("sensor", F.lit(number).cast("long"))
        out = tagged if out is None else out.unionByName(tagged)
    if out is None:
        raise ValueError("no sources")
    return out


def guess_app(flows: DataFrame, port_map: DataFrame, name: str = "app_label") -> DataFrame:
    """Label by (proto, port) of either side, destination first; the map (65,536 x 256 rows at most) joins by key twice."""
    to = port_map.select(F.col("proto"), F.col("port").alias("dst_port"), F.col("label").alias("_to"))
    back = port_map.select(F.col("proto"), F.col("port").alias("src_port"), F.col("label").alias("_back"))
    labelled = flows.join(to, ["proto", "dst_port"], "left").join(back, ["proto", "src_port"], "left")
    return labelled.withColumn(name, F.coalesce("_to", "_back")).drop("_to", "_back")
