"""Streams: assembly of flows, packing into the store, watch lists, pairing, windows."""

from __future__ import annotations

import pickle
from collections.abc import Iterator
from functools import reduce

import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming import StreamingQuery
from pyspark.sql.streaming.state import GroupState

from flowengine.operators.ipset import contains
from flowengine.operators.model import FIVE_TUPLE
from flowengine.operators.packing import PackingPolicy, classify
from flowengine.operators.store import Layout, build_hour_index, deal, with_partitions


def assemble_flows_stream(packets: DataFrame, idle_ms: int, watermark: str, keys: tuple[str, ...] = FIVE_TUPLE) -> DataFrame:
    """Flows of a packet stream (ts TIMESTAMP, ts_ms, size, flags, keys): session windows behind a watermark, in append mode.

    State is the open flows; a flow comes out once the watermark has passed its last packet by the idle time."""
    session = F.session_window("ts", f"{idle_ms * 1000 + 1} microseconds")
    grouped = packets.withWatermark("ts", watermark).groupBy(*keys, session)
    out = grouped.agg(F.min("ts_ms").alias("start_ms"), (F.max("ts_ms") - F.min("ts_ms")).alias("dur_ms"), F.count(F.lit(1)).alias("packets"), F.sum("size").alias("bytes"), F.bit_or("flags").alias("flags_all"))
    return out.drop("session_window")


def assemble_flows_stateful(packets: DataFrame, idle_ms: int, active_ms: int, watermark: str, keys: tuple[str, ...] = FIVE_TUPLE, groups: int = 1024) -> DataFrame:
    """Flows with an idle and an active timeout that restarts at the first packet behind a cut: the open flows of a key are state.

    A batch's packets of a key are folded in order of time; a packet that is older than the open flow's last one counts to it. An
    open flow comes out, and its state goes, once the watermark has passed its last packet by the idle time. Keys are dealt by hash to
    `groups` entries of state, each with the open flows of its keys, since a call for every key costs far more than the fold."""
    columns = [*keys, "_nulls", "start_ms", "dur_ms", "packets", "bytes", "flags_all"]
    out = ", ".join(f"{c} long" for c in columns)

    def fold(_: tuple, batches: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        flows: dict[tuple, list[int]] = pickle.loads(state.get[0]) if state.exists else {}  # key: begin, last, packets, bytes, flags
        done: list[tuple] = []

        def close(key: tuple) -> None:
            begin, last, *rest = flows.pop(key)
            done.append((*key, begin, last - begin, *rest))

        if not state.hasTimedOut:
            rows = pd.concat(list(batches)).sort_values(["ts_ms", "packet_id"])
            for *names, t, size, flags in zip(*[rows[c].tolist() for c in (*keys, "_nulls", "ts_ms", "size", "flags")], strict=True):
                flow, t, size, flags = flows.get(key := tuple(names)), int(t), int(size), int(flags)  # a missing number is an error
                if flow is not None and (t - flow[1] > idle_ms or t - flow[0] >= active_ms):
                    close(key)
                    flow = None
                if flow is None:
                    flows[key] = [t, t, 1, size, flags]
                else:
                    flow[:] = [min(flow[0], t), max(flow[1], t), flow[2] + 1, flow[3] + size, flow[4] | flags]
        now = state.getCurrentWatermarkMs()
        for key in [k for k, flow in flows.items() if flow[1] + idle_ms + 1 <= now]:  # packets to come are later than the watermark
            close(key)
        if flows:
            state.update((pickle.dumps(flows),))
            state.setTimeoutTimestamp(max(min(flow[1] for flow in flows.values()) + idle_ms + 1, now + 1))
        elif state.exists:
            state.remove()
        if done:
            yield pd.DataFrame(done, columns=columns)

    bits = reduce(Column.__add__, [F.when(F.col(k).isNull(), 1 << i).otherwise(0) for i, k in enumerate(keys)])
    filled = [F.coalesce(F.col(k).cast("long"), F.lit(0).cast("long")).alias(k) for k in keys]  # _nulls tells nulls from zeros
    dealt = packets.withWatermark("ts", watermark).select(
        F.pmod(F.xxhash64(*keys), F.lit(groups)).alias("_group"), *filled, bits.cast("long").alias("_nulls"), "ts", "ts_ms", "packet_id", "size", F.col("flags").cast("long").alias("flags")
    )
    folded = dealt.groupBy("_group").applyInPandasWithState(fold, out, "flows binary", "append", "EventTimeTimeout")
    named = [F.when(F.col("_nulls").bitwiseAND(F.lit(1 << i)) == 0, F.col(k)).alias(k) for i, k in enumerate(keys)]
    return folded.select(*named, *columns[len(keys) + 1 :])


def pack_stream(flows: DataFrame, policy: PackingPolicy, path: str, checkpoint: str, index_path: str | None = None, layout: Layout = Layout()) -> StreamingQuery:
    """Micro-batches of flows appended to the store, and to the hour index where one is kept.

    A batch is written below its number, so a repeated batch replaces itself; late flows land in the hour they began in."""

    def save(batch: DataFrame, number: int) -> None:
        packed = with_partitions(classify(batch, policy)).withColumn("batch", F.lit(number))
        packed = deal(packed, layout)
        writer = packed.write.mode("overwrite").option("partitionOverwriteMode", "dynamic").option("compression", layout.codec)
        writer.partitionBy("batch", *layout.keys).parquet(path)
        if index_path:
            build_hour_index(packed).withColumn("batch", F.lit(number)).write.mode("overwrite").option("partitionOverwriteMode", "dynamic").partitionBy("batch").parquet(index_path)

    return flows.writeStream.foreachBatch(save).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def watch(stream: DataFrame, column: str, members: DataFrame) -> DataFrame:
    """Rows of a stream whose address is in a (static) set."""
    return contains(stream, column, members, "_watched").where("_watched").drop("_watched")


def dedup_stream(stream: DataFrame, keys: list[str], watermark: str, time: str = "ts") -> DataFrame:
    """Drop repeats of a key that arrive within the watermark."""
    return stream.withWatermark(time, watermark).dropDuplicatesWithinWatermark(keys)


def window_counts(stream: DataFrame, width: str, slide: str | None, watermark: str, time: str = "ts") -> DataFrame:
    """Tumbling (slide None) or sliding counts and bytes."""
    w = F.window(time, width, slide) if slide else F.window(time, width)
    return stream.withWatermark(time, watermark).groupBy(w).agg(F.count(F.lit(1)).alias("packets"), F.sum("size").alias("bytes")).select(F.unix_millis("window.start").alias("bin_ms"), "packets", "bytes")


def pair_streams(left: DataFrame, right: DataFrame, keys: list[str], within: str, watermark: str) -> DataFrame:
    """Requests with their responses: stream-stream join on the keys, the response at most `within` later."""
    a = left.withWatermark("ts", watermark).select(*keys, F.col("ts").alias("l_ts"), F.col("packet_id").alias("l_id"))
    b = right.withWatermark("ts", watermark).select(*[F.col(k).alias(f"_{k}") for k in keys], F.col("ts").alias("r_ts"), F.col("packet_id").alias("r_id"))
    on = (F.col("r_ts") >= F.col("l_ts")) & (F.col("r_ts") <= F.col("l_ts") + F.expr(f"INTERVAL {within}"))
    for k in keys:
        on = on & (F.col(k) == F.col(f"_{k}"))
    return a.join(b, on).select("l_id", "r_id")


def replay(spark: SparkSession, df: DataFrame, path: str, files: int = 4, order: str = "ts_ms") -> DataFrame:
    """Write `df` as `files` time-ordered Parquet files below `path`, and read them as a stream, one file a batch.

    Files are written one after the other, so that their times follow the order of the rows."""
    edges = [r[0] for r in df.selectExpr(f"explode(percentile_approx({order}, array({', '.join(str(i / files) for i in range(1, files))}), 10000))").collect()] if files > 1 else []
    lows, highs = [None, *edges], [*edges, None]
    for lo, hi in zip(lows, highs, strict=True):
        part = df if lo is None else df.where(F.col(order) > lo)
        part = part if hi is None else part.where(F.col(order) <= hi)
        part.coalesce(1).write.mode("append").parquet(path)
    return spark.readStream.schema(df.schema).option("maxFilesPerTrigger", 1).parquet(path)


def drain(stream: DataFrame, name: str, checkpoint: str) -> DataFrame:
    """Run a stream to the end of its present input, and give its rows as a table.

    Rows go to Parquet files below the checkpoint, whose log names those of finished batches, so none passes through the driver."""
    rows = f"{checkpoint}/rows"
    query = stream.writeStream.format("parquet").option("path", rows).queryName(name).outputMode("append").option("checkpointLocation", checkpoint).trigger(availableNow=True).start()
    query.awaitTermination()
    spark = stream.sparkSession
    where = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(rows)
    if not where.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).exists(where):  # no batch ran
        return spark.createDataFrame([], stream.schema)
    return spark.read.schema(stream.schema).parquet(rows)
