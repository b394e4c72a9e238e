"""Packets to flows, direction pairing, sessions of a capture."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from flowengine.operators import timeline
from flowengine.operators.model import FIVE_TUPLE


def _aggregates(order: str) -> list:
    return [
        F.min("ts_ms").alias("start_ms"),
        (F.max("ts_ms") - F.min("ts_ms")).alias("dur_ms"),
        F.count(F.lit(1)).alias("packets"),
        F.sum("size").alias("bytes"),
        F.bit_or("flags").alias("flags_all"),
        F.min_by("flags", order).alias("flags_first"),
    ]


def mark_flows(packets: DataFrame, idle_ms: int, keys: tuple[str, ...] = FIVE_TUPLE, active_ms: int | None = None, bucket_ms: int = timeline.HOUR_MS) -> DataFrame:
    """Number each key's flows: a gap of more than `idle_ms` opens a new one; `active_ms` cuts a flow into stretches of that
    length from its first packet. Adds flow_no, segment, and is_first (of flow and segment).

    A key's packets are cut at borders of `bucket_ms`; each stretch takes the last packet, the number of flows and the begin of the open
    flow from a summary of one row a bucket, so no task holds all packets of a busy key."""
    inside, across = timeline.inside(), timeline.across()
    earlier = across.rowsBetween(Window.unboundedPreceding, -1)
    rows = timeline.dealt(packets, keys, "ts_ms", "packet_id", bucket_ms).withColumn("_last", F.lag("ts_ms").over(inside))
    gap = F.coalesce(F.col("ts_ms") - F.col("_last") > idle_ms, F.lit(False))
    buckets = rows.groupBy(*timeline.PART).agg(
        F.min("ts_ms").alias("_head"), F.max("ts_ms").alias("_tail"), F.count_if(gap).alias("_gaps"), F.max(F.when(gap, F.col("ts_ms"))).alias("_opened")
    )
    before = F.lag("_tail").over(across)
    buckets = buckets.withColumn("_before", before).withColumn("_cut", F.coalesce(F.col("_head") - F.col("_before") > idle_ms, F.lit(False)))
    buckets = buckets.withColumn("_open", F.coalesce("_opened", F.when(F.col("_cut") | F.col("_before").isNull(), F.col("_head"))))
    carried = buckets.select(
        *timeline.PART,
        "_before",
        F.coalesce(F.sum(F.col("_gaps") + F.col("_cut").cast("long")).over(earlier), F.lit(0).cast("long")).alias("_flows"),
        F.last("_open", ignorenulls=True).over(earlier).alias("_begin"),
    )
    rows = rows.join(carried, timeline.PART, "left").withColumn("_last", F.coalesce("_last", "_before")).withColumn("_gap", gap)
    begins = F.when(F.col("_gap") | F.col("_last").isNull(), F.col("ts_ms"))
    rows = rows.withColumns({
        "flow_no": F.col("_flows") + F.sum(F.col("_gap").cast("long")).over(inside),
        "_begin": F.coalesce(F.last(begins, ignorenulls=True).over(inside), F.col("_begin")),
    })
    stretch = lambda ts: F.floor((F.col(ts) - F.col("_begin")) / active_ms).cast("long")
    first = F.col("_gap") | F.col("_last").isNull()
    if active_ms is not None:
        first = first | (stretch("_last") != stretch("ts_ms"))
    segment = F.lit(0).cast("long") if active_ms is None else stretch("ts_ms")
    return rows.withColumns({"segment": segment, "is_first": first}).drop("_at", "_last", "_before", "_flows", "_begin", "_gap", *timeline.PART)


def assemble_flows(packets: DataFrame, idle_ms: int, keys: tuple[str, ...] = FIVE_TUPLE, active_ms: int | None = None, bucket_ms: int = timeline.HOUR_MS) -> DataFrame:
    """Unidirectional flows of the packets (ts_ms, size, flags, packet_id, keys): numbered stretches of time, then one
    aggregate that combines before its shuffle."""
    marked = mark_flows(packets, idle_ms, keys, active_ms, bucket_ms).withColumn("_order", F.struct("ts_ms", "packet_id"))
    rest = F.coalesce(F.bit_or(F.when(~F.col("is_first"), F.col("flags"))), F.lit(0).cast("long")).alias("flags_rest")
    return marked.groupBy(*keys, "flow_no", "segment").agg(*_aggregates("_order"), rest)


def assemble_flows_session(packets: DataFrame, idle_ms: int, keys: tuple[str, ...] = FIVE_TUPLE) -> DataFrame:
    """The same by Spark's session windows (partial aggregation before the shuffle). Windows keep packets exactly a gap apart
    together and so does the rule 'more than idle', since the window's end is exclusive by one microsecond."""
    timed = packets.withColumn("_ts", F.timestamp_millis("ts_ms")).withColumn("_order", F.struct("ts_ms", "packet_id"))
    session = F.session_window("_ts", f"{idle_ms * 1000 + 1} microseconds")
    return timed.groupBy(*keys, session).agg(*_aggregates("_order")).drop("session_window")


def assemble_flows_greedy(packets: DataFrame, idle_ms: int, active_ms: int, keys: tuple[str, ...] = FIVE_TUPLE) -> DataFrame:
    """Active timeout that restarts with the first packet after a cut, as a meter does: a fold over each key's packets in order.

    The order matters, so built-in aggregates cannot say it. Sorted packets stream through a task in Arrow batches, and only the open
    flow is carried from one batch to the next, so that a busy key needs no more memory than others."""
    schema = ", ".join(f"{k} long" for k in keys) + ", start_ms long, dur_ms long, packets long, bytes long, flags_all long"
    names = [*keys, "start_ms", "dur_ms", "packets", "bytes", "flags_all"]

    def fold(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        held, begin, last, packets_, size_, flags_ = None, 0, 0, 0, 0, 0
        for rows in batches:
            done = []
            for *key, t, size, flags in zip(*[rows[c].tolist() for c in (*keys, "ts_ms", "size", "flags")], strict=True):
                if key != held or t - last > idle_ms or t - begin >= active_ms:
                    if held is not None:
                        done.append((*held, begin, last - begin, packets_, size_, flags_))
                    held, begin, packets_, size_, flags_ = key, t, 0, 0, 0
                last, packets_, size_, flags_ = t, packets_ + 1, size_ + size, flags_ | flags
            yield pd.DataFrame(done, columns=names)
        if held is not None:
            yield pd.DataFrame([(*held, begin, last - begin, packets_, size_, flags_)], columns=names)

    ordered = packets.select(*[F.col(k).cast("long").alias(k) for k in keys], "ts_ms", "packet_id", "size", F.col("flags").cast("long").alias("flags"))
    return ordered.repartition(*keys).sortWithinPartitions(*keys, "ts_ms", "packet_id").mapInPandas(fold, schema)


def pair_flows(flows: DataFrame, max_gap_ms: int) -> DataFrame:
    """Each flow with the nearest flow of the opposite direction that starts within `max_gap_ms` after it: flow_id, partner_id, gap_ms.

    Equi-join on the swapped five-tuple and a time bucket (own and next), so that a busy pair of hosts is spread over time."""
    bucket = max(1, max_gap_ms)
    ours = flows.select("flow_id", "start_ms", *FIVE_TUPLE).withColumn("_b", F.floor(F.col("start_ms") / bucket).cast("long"))
    swapped = flows.select(
        F.col("flow_id").alias("partner_id"), F.col("start_ms").alias("_start"), F.col("proto"), F.col("dst_ip").alias("src_ip"), F.col("src_ip").alias("dst_ip"),
        F.col("dst_port").alias("src_port"), F.col("src_port").alias("dst_port"),
    )
    b = F.floor(F.col("_start") / bucket).cast("long")
    swapped = swapped.withColumn("_b", F.explode(F.array(b, b - 1)))
    gap = F.col("_start") - F.col("start_ms")
    near = ours.join(swapped, [*FIVE_TUPLE, "_b"]).where((gap >= 0) & (gap <= max_gap_ms) & (F.col("partner_id") != F.col("flow_id")))
    best = F.min(F.struct(gap.alias("gap_ms"), F.col("partner_id"))).alias("best")
    return near.groupBy("flow_id").agg(best).select("flow_id", "best.partner_id", "best.gap_ms")


def count_sessions(packets: DataFrame, idle_ms: int, keys: tuple[str, ...] = FIVE_TUPLE) -> DataFrame:
    """One row: packets, sessions, bytes of a capture."""
    flows = assemble_flows_session(packets, idle_ms, keys)
    return flows.agg(F.coalesce(F.sum("packets"), F.lit(0)).alias("packets"), F.count(F.lit(1)).alias("sessions"), F.coalesce(F.sum("bytes"), F.lit(0)).alias("bytes"))


def packets_for(flows: DataFrame, packets: DataFrame) -> DataFrame:
    """Packets behind the selected flows: semi-join on the five-tuple with the time inside the flow."""
    spans = flows.select(*[F.col(k).alias(f"_{k}") for k in FIVE_TUPLE], F.col("start_ms").alias("_from"), (F.col("start_ms") + F.col("dur_ms")).alias("_to"))
    same = F.col("ts_ms").between(F.col("_from"), F.col("_to"))
    for k in FIVE_TUPLE:
        same = same & (F.col(k) == F.col(f"_{k}"))
    return packets.join(spans, same, "left_semi")
