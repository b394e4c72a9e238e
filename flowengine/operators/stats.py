"""Summary tools: top and bottom lists, unique bins, time bins, sorting, text columns, joins of flows."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from flowengine.functions.addresses import ip_text
from flowengine.functions.scalars import hour_of
from flowengine.operators import timeline

MEASURES = {"flows": "count(1)", "packets": "sum(packets)", "bytes": "sum(bytes)"}


def top_stats(flows: DataFrame, keys: list[str], by: str = "bytes", n: int = 10, bottom: bool = False, distinct: str | None = None) -> DataFrame:
    """The n largest (or smallest) keys by flows, packets, bytes or a distinct count, with the share of the whole and the running share.

    Ties are broken by the keys. The whole is one row from the same partial sums, the list a take-ordered."""
    measure = F.count_distinct(distinct) if distinct else F.expr(MEASURES[by])
    grouped = flows.groupBy(*keys).agg(measure.cast("long").alias("value"))
    whole = grouped.agg(F.sum("value").alias("_whole"))
    order = [F.asc("value") if bottom else F.desc("value"), *keys]
    listed = grouped.orderBy(*order).limit(n).crossJoin(F.broadcast(whole))  # one row
    rank = Window.orderBy(*order)  # over the n listed rows
    running = F.sum("value").over(rank.rowsBetween(Window.unboundedPreceding, 0))
    return listed.select(*keys, "value", F.row_number().over(rank).alias("rank"), F.round(F.col("value") / F.col("_whole"), 6).alias("share"), F.round(running / F.col("_whole"), 6).alias("running_share"))


def unique_bins(flows: DataFrame, keys: list[str], min_flows: int = 1, sort: bool = False) -> DataFrame:
    """One row for each key: flows, packets, bytes, first and last time; `min_flows` is a threshold on the count."""
    out = flows.groupBy(*keys).agg(
        F.count(F.lit(1)).alias("flows"), F.sum("packets").alias("packets"), F.sum("bytes").alias("bytes"), F.min("start_ms").alias("first_ms"),
        F.max(F.col("start_ms") + F.col("dur_ms")).alias("last_ms"),
    )
    out = out.where(F.col("flows") >= min_flows) if min_flows > 1 else out
    return out.orderBy(*keys) if sort else out


def cut(flows: DataFrame, fields: list[str], sep: str = "|", name: str = "line") -> DataFrame:
    """Records as lines of text; addresses in dotted form."""
    return flows.select(F.concat_ws(sep, *[ip_text(f) if f.endswith("_ip") or f == "next_hop" else F.col(f).cast("string") for f in fields]).alias(name))


def sort_flows(flows: DataFrame, keys: list[str], descending: bool = False) -> DataFrame:
    return flows.orderBy(*[F.desc(k) if descending else F.asc(k) for k in keys])


def bin_counts(flows: DataFrame, width_ms: int, slide_ms: int | None = None) -> DataFrame:
    """Flows, packets and bytes in tumbling bins of `width_ms`, or in bins that begin every `slide_ms`."""
    step = slide_ms or width_ms
    last = F.floor(F.col("start_ms") / step).cast("long")
    if slide_ms:
        flows = flows.withColumn("bin_ms", F.explode(F.transform(F.sequence(F.lit(0), F.lit(-(-width_ms // step) - 1)), lambda i: (last - i) * step)))
        flows = flows.where(F.col("start_ms") < F.col("bin_ms") + width_ms)
    else:
        flows = flows.withColumn("bin_ms", last * step)
    return flows.groupBy("bin_ms").agg(*[F.expr(m).cast("long").alias(n) for n, m in MEASURES.items()])


def dimension_fill(flows: DataFrame, column: str) -> DataFrame:
    """In how many hours each value occurs, and the share of all hours that have flows."""
    hours = flows.select(column, hour_of().alias("hour")).distinct()
    whole = hours.select("hour").distinct().agg(F.count(F.lit(1)).alias("_all"))
    return hours.groupBy(column).agg(F.count(F.lit(1)).alias("hours")).crossJoin(F.broadcast(whole)).select(column, "hours", F.round(F.col("hours") / F.col("_all"), 6).alias("fill"))


def unexpected_sensors(flows: DataFrame, label: Column, allowed: DataFrame) -> DataFrame:
    """Labels seen by a sensor that is not among their (label, sensor) pairs."""
    seen = flows.groupBy(label.alias("label"), "sensor").agg(F.count(F.lit(1)).alias("flows")).where("label is not null")
    return seen.join(allowed, ["label", "sensor"], "left_anti")


def previous_flow(flows: DataFrame, host: str = "src_ip", bucket_ms: int = timeline.HOUR_MS) -> DataFrame:
    """As-of: each flow with the latest earlier flow of the same host (flow_id, previous_id, idle_ms). A host's flows are cut by time."""
    marked = timeline.with_previous(flows.select("flow_id", "start_ms", host), (host,), "start_ms", "flow_id", bucket_ms)
    return marked.select("flow_id", F.col("_prev.flow_id").alias("previous_id"), (F.col("start_ms") - F.col("_prev.start_ms")).alias("idle_ms"))


def overlapping(left: DataFrame, right: DataFrame, keys: list[str], bucket_ms: int) -> DataFrame:
    """Range join: pairs of flows of equal keys whose times overlap (left_id, right_id).

    Intervals are cut at bucket borders, joined by bucket, and a pair counts in the bucket where the later one begins."""

    def dealt(df: DataFrame, name: str) -> DataFrame:
        df = df.select(*keys, F.col("flow_id").alias(f"{name}_id"), F.col("start_ms").alias(f"{name}_a"), (F.col("start_ms") + F.col("dur_ms")).alias(f"{name}_b"))
        return df.withColumn("_k", F.explode(F.sequence(F.floor(F.col(f"{name}_a") / bucket_ms), F.floor(F.col(f"{name}_b") / bucket_ms))))

    both = dealt(left, "left").join(dealt(right, "right"), [*keys, "_k"])
    later = F.greatest("left_a", "right_a")
    return both.where((later <= F.least("left_b", "right_b")) & (F.floor(later / bucket_ms) == F.col("_k"))).select("left_id", "right_id")
