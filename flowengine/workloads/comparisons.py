"""Queries on the baselines and the measures, and streams replayed as tables."""

from __future__ import annotations

import uuid

from pyspark.sql import functions as F

from flowengine import scratch
from flowengine.functions.addresses import ip_text
from flowengine.operators import baselines as b
from flowengine.operators import ipset
from flowengine.operators.packing import default_policy
from flowengine.sources import fixtures as fx
from flowengine.streaming import flows as st
from flowengine.workloads.analysis import PROBE_SQL, SRC, TEXT, probe
from flowengine.workloads.base import BULK, EVT, PACKED, PACKETS, Book, bulk, evt, packets
from flowengine.workloads.capture_store import IDLE, USER, _flows_sql, restarting_sql

BOOK = Book()
add = BOOK.add
_DOTTED = ".".join(str(SRC >> s & 255) for s in (24, 16, 8, 0))

# -- text tools ------------------------------------------------------------------------------------------------------

add("q_base_text_one", lambda s, d: b.search_text(b.as_text(bulk(s, d)), _DOTTED).select("flow_id"), f"{BULK} SELECT flow_id FROM flow_bulk WHERE src_ip = {SRC} OR dst_ip = {SRC}")
add(
    "q_base_text_set",
    lambda s, d: b.search_text_list(b.as_text(bulk(s, d)), ipset.ipset_members(probe(s, d)).select(ip_text("ip").alias("address"))),
    f"{BULK}, probe AS ({PROBE_SQL}) SELECT DISTINCT flow_id FROM flow_bulk WHERE src_ip IN (FROM probe) OR dst_ip IN (FROM probe)",
)
add("q_base_sort_unique", lambda s, d: b.cut_sort_unique(b.as_text(bulk(s, d))), f"{BULK} SELECT DISTINCT {TEXT.format('src_ip')} AS value FROM flow_bulk")
_DUMP = ["ts_ms", "src_ip", "dst_ip", "proto", "src_port", "dst_port", "size"]
add(
    "q_base_dump_count",
    lambda s, d: b.dump_and_count(packets(s, d), _DUMP),
    f"{PACKETS} SELECT count(*) AS lines, cast(sum(length(concat_ws(' ', {', '.join(_DUMP)}))) AS bigint) AS chars FROM packet_evt",
)

# -- sampling, bidirectional records, volume -------------------------------------------------------------------------

add(
    "q_base_sampling_recall",
    lambda s, d: b.sampling_recall(evt(s, d)),
    " UNION ALL ".join(
        f"""(WITH x AS ({EVT} SELECT *, (((flow_id % 2147483648) * 2654435761) % 4294967296) * {n} < 4294967296 AS seen FROM flow_evt)
        SELECT {n} AS rate, count(*) FILTER (WHERE seen) AS flows, count(DISTINCT dst_ip) FILTER (WHERE seen) AS hosts, round(count(*) FILTER (WHERE seen) / count(*), 6) AS flow_recall,
        round(count(DISTINCT dst_ip) FILTER (WHERE seen) / count(DISTINCT dst_ip), 6) AS host_recall, round(coalesce(sum(bytes) FILTER (WHERE seen), 0) / sum(bytes), 6) AS byte_recall FROM x)"""
        for n in (10, 100, 1000)
    ),
)
add("q_base_bernoulli", lambda s, d: b.sample_bernoulli(evt(s, d), 10).agg(F.count(F.lit(1)).alias("flows")))
_BI = """{evt}, f AS (SELECT *, (src_ip < dst_ip OR (src_ip = dst_ip AND src_port <= dst_port)) AS fwd FROM flow_evt {where}),
    r AS (SELECT count(*) FILTER (WHERE fwd) AS n_fwd, count(*) FILTER (WHERE NOT fwd) AS n_rev FROM f
          GROUP BY proto, least(src_ip, dst_ip), greatest(src_ip, dst_ip), CASE WHEN fwd THEN src_port ELSE dst_port END, CASE WHEN fwd THEN dst_port ELSE src_port END, start_ms // 3600000)
    SELECT count(*) AS records, count(*) FILTER (WHERE n_fwd > 0 AND n_rev > 0) AS matched, round(count(*) FILTER (WHERE n_fwd = 0 OR n_rev = 0) / count(*), 6) AS unmatched_share FROM r"""
add("q_base_biflow", lambda s, d: b.biflow_summary(evt(s, d)), _BI.format(evt=EVT, where=""))
add("q_base_biflow_asym", lambda s, d: b.biflow_summary(evt(s, d), (1, 2)), _BI.format(evt=EVT, where="WHERE NOT (sensor IN (1, 2) AND flow_id >= 1000000000)"))


def _volume(s, d):
    from flowengine.operators.capture import assemble_flows_session

    flows = assemble_flows_session(packets(s, d), IDLE)
    whole = packets(s, d).agg(F.sum("size").alias("packet_bytes"), F.count(F.lit(1)).alias("packets"))
    return flows.agg((F.count(F.lit(1)) * 52).alias("flow_bytes")).crossJoin(whole).select("packets", "packet_bytes", "flow_bytes", F.round(F.col("packet_bytes") / F.col("flow_bytes"), 6).alias("ratio"))


add(
    "q_base_volume_ratio",
    _volume,
    _flows_sql("proto, src_ip, dst_ip, src_port, dst_port", IDLE)
    + """, t AS (SELECT count(*) AS packets, cast(sum(size) AS bigint) AS packet_bytes, 52 * (SELECT count(*) FROM flows) AS flow_bytes FROM packet_evt) SELECT *, round(packet_bytes / flow_bytes, 6) AS ratio FROM t""",
)

# -- streams, replayed to their end ----------------------------------------------------------------------------------

#: A packet far behind all others, which lets the watermark close every flow.
_FLUSH_MS = 4102444800000


def _timed(s, d, flush=True):
    rows = packets(s, d)
    if flush:
        last = {"packet_id": -1, "ts_ms": _FLUSH_MS, "user_id": -1, "event_type": "flush"}
        rows = rows.unionByName(s.range(1).select(*[F.lit(last.get(c, 0)).cast(t).alias(c) for c, t in rows.dtypes]))
    return rows.withColumn("ts", F.timestamp_millis("ts_ms"))


def _stream(s, d, flush=True):
    return st.replay(s, _timed(s, d, flush), scratch.new_path(s, "replay"))


def _drain(stream):
    s = stream.sparkSession
    return st.drain(stream, f"stream_{uuid.uuid4().hex}", scratch.new_path(s, "checkpoint"))


add(
    "q_stream_assemble",
    lambda s, d: _drain(st.assemble_flows_stream(_stream(s, d), IDLE, "2 hours", USER)).where("user_id >= 0"),
    _flows_sql("user_id, event_type", IDLE) + " SELECT user_id, event_type, start_ms, dur_ms, packets, bytes, flags_all FROM flows",
)
add("q_stream_assemble_active", lambda s, d: _drain(st.assemble_flows_stateful(_stream(s, d), IDLE, 24 * 3_600_000, "2 hours")).where(F.col("start_ms") < _FLUSH_MS), restarting_sql(IDLE, 24 * 3_600_000))
add(
    "q_stream_tumbling",
    lambda s, d: _drain(st.window_counts(_stream(s, d), "1 hour", None, "2 hours")).where(F.col("bin_ms") < _FLUSH_MS - 86_400_000),
    f"{PACKETS} SELECT ts_ms // 3600000 * 3600000 AS bin_ms, count(*) AS packets, cast(sum(size) AS bigint) AS bytes FROM packet_evt GROUP BY 1",
)
add(
    "q_stream_sliding",
    lambda s, d: _drain(st.window_counts(_stream(s, d), "6 hours", "1 hour", "2 hours")).where(F.col("bin_ms") < _FLUSH_MS - 86_400_000),
    f"{PACKETS}, x AS (SELECT (ts_ms // 3600000 - i) * 3600000 AS bin_ms, size FROM packet_evt, range(6) AS t(i)) SELECT bin_ms, count(*) AS packets, cast(sum(size) AS bigint) AS bytes FROM x GROUP BY 1",
)
add(
    "q_stream_watch",
    lambda s, d: _drain(st.watch(_stream(s, d, False), "src_ip", ipset.ipset_from(s.range(0, 50).select((F.col("id") * 2 + 167772160).alias("ip")), "ip"))).select("packet_id", "src_ip"),
    f"{PACKETS} SELECT packet_id, src_ip FROM packet_evt WHERE src_ip BETWEEN 167772160 AND 167772259 AND src_ip % 2 = 0",
)


def _stream_dedup(s, d):
    twice = _timed(s, d, False)
    twice = twice.unionByName(twice.where("packet_id % 7 = 0"))
    return _drain(st.dedup_stream(st.replay(s, twice, scratch.new_path(s, "replay")), ["packet_id"], "2 hours")).groupBy("event_type").agg(F.count(F.lit(1)).alias("packets"))


add("q_stream_dedup", _stream_dedup, "SELECT event_type, count(*) AS packets FROM events GROUP BY 1")


def _stream_pairs(s, d):
    rows = st.replay(s, _timed(s, d, False), scratch.new_path(s, "replay"))
    return _drain(st.pair_streams(rows.where("event_type = 'view'"), rows.where("event_type = 'purchase'"), ["user_id"], "6 hours", "12 hours"))


add(
    "q_stream_pairs",
    _stream_pairs,
    f"""{PACKETS} SELECT l.packet_id AS l_id, r.packet_id AS r_id FROM packet_evt l JOIN packet_evt r ON l.user_id = r.user_id AND l.event_type = 'view' AND r.event_type = 'purchase'
    AND r.ts_ms BETWEEN l.ts_ms AND l.ts_ms + 21600000""",
)


def _stream_pack(s, d):
    from flowengine.operators.store import Layout

    flows = evt(s, d)
    path = scratch.new_path(s, "stream-store")
    st.pack_stream(st.replay(s, flows, scratch.new_path(s, "replay"), order="start_ms"), default_policy(), path, scratch.new_path(s, "checkpoint"), layout=Layout(("flow_date",), ("flow_type", "start_ms"))).awaitTermination()
    return s.read.parquet(path).groupBy("flow_type", F.col("flow_date").cast("string").alias("flow_date")).agg(F.count(F.lit(1)).alias("flows"), F.sum("bytes").alias("bytes"))


add("q_stream_pack", _stream_pack, f"{PACKED} SELECT flow_type, strftime(epoch_ms(start_ms), '%Y-%m-%d') AS flow_date, count(*) AS flows, cast(sum(bytes) AS bigint) AS bytes FROM packed GROUP BY 1, 2")
QUERIES, ORACLES = BOOK.queries, BOOK.oracles
