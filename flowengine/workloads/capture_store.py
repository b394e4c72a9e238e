"""Queries on capture, packing and storage."""

from __future__ import annotations

from pyspark.sql import functions as F

from flowengine import scratch
from flowengine.functions.addresses import mix32
from flowengine.operators import capture, ipset, model, packing, stats, store
from flowengine.operators.packing import PackingPolicy, Side
from flowengine.sources import fixtures as fx
from flowengine.sources import rowcodec
from flowengine.workloads.base import BULK, CATEGORY, EVT, INSIDE, KEPT, NULLS, OUTSIDE, PACKED, PACKETS, Book, bulk, category_sql, evt, packed, packets, summary, summary_sql

BOOK = Book()
add = BOOK.add
HOUR = 3_600_000
IDLE, ACTIVE = 6 * HOUR, 24 * HOUR
USER = ("user_id", "event_type")

# -- capture ---------------------------------------------------------------------------------------------------------


def _flows_sql(keys: str, idle: int, active: int | None = None, source: str = "packet_evt", with_: str = PACKETS) -> str:
    segment = "0" if active is None else f"cast(floor((ts_ms - min(ts_ms) OVER (PARTITION BY {keys}, flow_no)) / {active}) AS bigint)"
    return f"""{with_},
    gaps AS (SELECT *, CASE WHEN ts_ms - lag(ts_ms) OVER w > {idle} THEN 1 ELSE 0 END AS opens FROM {source} WINDOW w AS (PARTITION BY {keys} ORDER BY ts_ms, packet_id)),
    numbered AS (SELECT *, sum(opens) OVER (PARTITION BY {keys} ORDER BY ts_ms, packet_id) AS flow_no FROM gaps),
    cut AS (SELECT *, {segment} AS segment FROM numbered),
    nth AS (SELECT *, row_number() OVER (PARTITION BY {keys}, flow_no, segment ORDER BY ts_ms, packet_id) AS k FROM cut),
    flows AS (
        SELECT {keys}, min(ts_ms) AS start_ms, max(ts_ms) - min(ts_ms) AS dur_ms, count(*) AS packets, cast(sum(size) AS bigint) AS bytes, bit_or(flags) AS flags_all,
               max(CASE WHEN k = 1 THEN flags END) AS flags_first, coalesce(bit_or(CASE WHEN k > 1 THEN flags END), 0) AS flags_rest
        FROM nth GROUP BY {keys}, flow_no, segment)"""


def restarting_sql(idle: int, active: int) -> str:
    """Flows whose active timeout restarts at the packet behind a cut: a walk from packet to packet of a five-tuple."""
    keys = "proto, src_ip, dst_ip, src_port, dst_port"
    same = " AND ".join(f"p.{k} = w.{k}" for k in keys.split(", "))
    walked = ", ".join(f"p.{k}" for k in keys.split(", "))
    return f"""{PACKETS.replace("WITH", "WITH RECURSIVE", 1)},
    nth AS (SELECT *, row_number() OVER (PARTITION BY {keys} ORDER BY ts_ms, packet_id) AS n FROM packet_evt),
    walk AS (
        SELECT {keys}, n, ts_ms, ts_ms AS begin_ms, size, flags FROM nth WHERE n = 1
        UNION ALL
        SELECT {walked}, p.n, p.ts_ms, CASE WHEN p.ts_ms - w.ts_ms > {idle} OR p.ts_ms - w.begin_ms >= {active} THEN p.ts_ms ELSE w.begin_ms END, p.size, p.flags
        FROM walk w JOIN nth p ON {same} AND p.n = w.n + 1)
    SELECT {keys}, begin_ms AS start_ms, max(ts_ms) - begin_ms AS dur_ms, count(*) AS packets, cast(sum(size) AS bigint) AS bytes, bit_or(flags) AS flags_all
    FROM walk GROUP BY {keys}, begin_ms"""


_COLUMNS = "start_ms, dur_ms, packets, bytes, flags_all"
add("q_assemble_idle", lambda s, d: capture.assemble_flows(packets(s, d), IDLE, USER).drop("flow_no", "segment"), _flows_sql("user_id, event_type", IDLE) + " SELECT * FROM flows")
add(
    "q_assemble_session",
    lambda s, d: capture.assemble_flows_session(packets(s, d), IDLE, USER).select(*USER, *_COLUMNS.split(", "), "flags_first"),
    _flows_sql("user_id, event_type", IDLE) + f" SELECT user_id, event_type, {_COLUMNS}, flags_first FROM flows",
)
add(
    "q_assemble_active",
    lambda s, d: capture.assemble_flows(packets(s, d), 10 * ACTIVE, ("event_type", "user_id"), ACTIVE).select(*USER, *_COLUMNS.split(", ")),
    _flows_sql("user_id, event_type", 10 * ACTIVE, ACTIVE) + f" SELECT user_id, event_type, {_COLUMNS} FROM flows",
)
add("q_assemble_active_greedy", lambda s, d: capture.assemble_flows_greedy(packets(s, d), 10 * ACTIVE, ACTIVE), restarting_sql(10 * ACTIVE, ACTIVE))
add(
    "q_flow_flags",
    lambda s, d: capture.assemble_flows(packets(s, d), IDLE).groupBy("flags_first", "flags_rest", "flags_all").agg(F.count(F.lit(1)).alias("flows")),
    _flows_sql("proto, src_ip, dst_ip, src_port, dst_port", IDLE) + " SELECT flags_first, flags_rest, flags_all, count(*) AS flows FROM flows GROUP BY ALL",
)
_PAIRS = """SELECT a.flow_id, b.flow_id AS partner_id, b.start_ms - a.start_ms AS gap_ms,
        row_number() OVER (PARTITION BY a.flow_id ORDER BY b.start_ms - a.start_ms, b.flow_id) AS k
    FROM flow_evt a JOIN flow_evt b ON a.proto = b.proto AND a.src_ip = b.dst_ip AND a.dst_ip = b.src_ip AND a.src_port = b.dst_port AND a.dst_port = b.src_port
         AND b.start_ms - a.start_ms BETWEEN 0 AND 1000 AND a.flow_id <> b.flow_id"""
add("q_pair_flows", lambda s, d: capture.pair_flows(evt(s, d), 1000), f"{EVT}, pairs AS ({_PAIRS}) SELECT flow_id, partner_id, gap_ms FROM pairs WHERE k = 1")

_FOREIGN = {
    "start_ms": "unix_millis(cast(l_shipdate AS timestamp))", "proto": "CASE WHEN l_returnflag = 'A' THEN 17 ELSE 6 END", "sensor": "l_suppkey % 16",
    "src_ip": "167772160 + l_suppkey", "dst_ip": "1073741824 + l_partkey", "src_port": "1024 + l_orderkey % 64512", "dst_port": "443", "packets": "cast(l_quantity AS bigint)", "bytes": "cast(l_quantity AS bigint) * 40",
}
add(
    "q_adapt_foreign",
    lambda s, d: model.adapt(fx.table(s, d, "lineitem"), _FOREIGN).groupBy("proto", "sensor", "flags_all").agg(F.count(F.lit(1)).alias("flows"), F.sum("bytes").alias("bytes"), F.sum("src_ip").alias("src_sum"), F.min("start_ms").alias("first_ms")),
    """SELECT CASE WHEN l_returnflag = 'A' THEN 17 ELSE 6 END AS proto, l_suppkey % 16 AS sensor, 0 AS flags_all, count(*) AS flows,
       cast(sum(cast(l_quantity AS bigint) * 40) AS bigint) AS bytes, cast(sum(167772160 + l_suppkey) AS bigint) AS src_sum, min(epoch_us(l_shipdate) // 1000) AS first_ms
       FROM lineitem GROUP BY 1, 2""",
)
_PORTS = "VALUES (6, 80, 'web'), (6, 443, 'web'), (6, 8443, 'shop'), (17, 53, 'names')"
add(
    "q_app_label",
    lambda s, d: model.guess_app(evt(s, d), s.sql(f"SELECT cast(proto AS bigint) AS proto, cast(port AS bigint) AS port, label FROM {_PORTS} AS t(proto, port, label)")).groupBy("app_label").agg(F.count(F.lit(1)).alias("flows")),
    f"""{EVT}, ports(proto, port, label) AS ({_PORTS})
    SELECT coalesce(a.label, b.label) AS app_label, count(*) AS flows FROM flow_evt f
    LEFT JOIN ports a ON f.proto = a.proto AND f.dst_port = a.port LEFT JOIN ports b ON f.proto = b.proto AND f.src_port = b.port GROUP BY 1""",
)
_SESSIONS = " SELECT cast(sum(packets) AS bigint) AS packets, count(*) AS sessions, cast(sum(bytes) AS bigint) AS bytes FROM flows"
_TUPLE = "proto, src_ip, dst_ip, src_port, dst_port"
add("q_count_packets_sessions", lambda s, d: capture.count_sessions(packets(s, d), IDLE), _flows_sql(_TUPLE, IDLE) + _SESSIONS)
add(
    "q_count_packets_sessions_bulk",
    lambda s, d: capture.count_sessions(fx.derived(s, d, "packet_bulk"), 30 * 24 * HOUR),
    _flows_sql(_TUPLE, 30 * 24 * HOUR, source="packet_bulk", with_=fx.duck(fx.BULK_FLOWS, fx.BULK_PACKETS)) + _SESSIONS,
)
add(
    "q_count_packets_sessions_conv",
    lambda s, d: fx.derived(s, d, "packet_conv").groupBy("direction").agg(F.count(F.lit(1)).alias("packets"), F.count_distinct("conv_id").alias("sessions"), F.sum("size").alias("bytes")),
    fx.duck(fx.CONVERSATION_PACKETS) + " SELECT direction, count(*) AS packets, count(DISTINCT conv_id) AS sessions, cast(sum(size) AS bigint) AS bytes FROM packet_conv GROUP BY 1",
)


def _packets_for(s, d):
    flows = capture.assemble_flows(packets(s, d), IDLE).where("bytes > 3000")
    return capture.packets_for(flows, packets(s, d)).select("packet_id", "ts_ms", "size")


add(
    "q_packets_for_flows",
    _packets_for,
    _flows_sql(_TUPLE, IDLE)
    + f""" SELECT packet_id, ts_ms, size FROM packet_evt p WHERE EXISTS (SELECT 1 FROM flows f WHERE f.bytes > 3000 AND {' AND '.join(f'p.{k} = f.{k}' for k in _TUPLE.split(', '))}
      AND p.ts_ms BETWEEN f.start_ms AND f.start_ms + f.dur_ms)""",
)
add(
    "q_merge_sensors",
    lambda s, d: model.merge_sensors({100 + k: evt(s, d).where(F.col("sensor") == k) for k in range(4)}).groupBy("sensor").agg(F.count(F.lit(1)).alias("flows"), F.sum("bytes").alias("bytes")),
    f"{EVT} SELECT 100 + sensor AS sensor, count(*) AS flows, cast(sum(bytes) AS bigint) AS bytes FROM flow_evt GROUP BY 1",
)

# -- packing ---------------------------------------------------------------------------------------------------------


def _counts():
    return [F.count(F.lit(1)).alias("flows"), F.sum("packets").alias("packets"), F.sum("bytes").alias("bytes"), F.min("start_ms").alias("first_ms")]


_COUNTS_SQL = "count(*) AS flows, cast(sum(packets) AS bigint) AS packets, cast(sum(bytes) AS bigint) AS bytes, min(start_ms) AS first_ms"
add("q_pack_counts", lambda s, d: packed(s, d).groupBy("flow_type").agg(*_counts()), f"{PACKED} SELECT flow_type, {_COUNTS_SQL} FROM packed GROUP BY 1")
add("q_pack_rows", lambda s, d: packed(s, d).select("flow_id", "flow_type"), f"{PACKED} SELECT flow_id, flow_type FROM packed")
add(
    "q_pack_discarded",
    lambda s, d: evt(s, d).agg(F.count_if(packing.discarded(packing.default_policy())).alias("discarded"), F.count(F.lit(1)).alias("flows")),
    f"{EVT} SELECT count(*) FILTER (WHERE NOT ({KEPT})) AS discarded, count(*) AS flows FROM flow_evt",
)
_OUT, _IN, _NULL = ("64.0.0.0/2", "128.0.0.0/2"), ("10.0.0.0/8",), ("240.0.0.0/4",)
_BY = {
    "block": (
        PackingPolicy(Side(_OUT), Side(_IN), Side(_NULL), Side(_IN), Side(_OUT)),
        category_sql(f"(src_ip {OUTSIDE})", f"(src_ip {INSIDE})", f"(dst_ip {NULLS})", f"(dst_ip {INSIDE})", f"(dst_ip {OUTSIDE})"),
    ),
    "iface": (
        PackingPolicy(Side(interfaces=(20,)), Side(interfaces=(0, 30)), Side(interfaces=(30,)), Side(interfaces=(0,)), Side(interfaces=(20,))),
        category_sql("(in_if = 20)", "(in_if IN (0, 30))", "(out_if = 30)", "(out_if = 0)", "(out_if = 20)"),
    ),
    "probe": (
        PackingPolicy(Side(sensors=(3,)), Side(_IN), Side(_NULL), Side(_IN), Side(_OUT)),
        category_sql("(sensor = 3)", f"(src_ip {INSIDE})", f"(dst_ip {NULLS})", f"(dst_ip {INSIDE})", f"(dst_ip {OUTSIDE})"),
    ),
}
for _name, (_policy, _sql) in _BY.items():
    add(
        f"q_pack_by_{_name}",
        lambda s, d, p=_policy: packing.classify(evt(s, d), p).groupBy("flow_type").agg(*_counts()),
        f"{EVT} SELECT {_sql} AS flow_type, {_COUNTS_SQL} FROM flow_evt GROUP BY 1",
    )
add(
    "q_pack_plugin",
    lambda s, d: packing.classify(evt(s, d), packing.default_policy().register("names", "dst_port = 53 OR src_port = 53").register("large", "bytes > 100000")).groupBy("flow_type").agg(*_counts()),
    f"{EVT} SELECT CASE WHEN dst_port = 53 OR src_port = 53 THEN 'names' WHEN bytes > 100000 THEN 'large' ELSE {CATEGORY} END AS flow_type, {_COUNTS_SQL} FROM flow_evt WHERE {KEPT} GROUP BY 1",
)
add(
    "q_pack_health",
    lambda s, d: packing.pack_health(packed(s, d)),
    f"""{PACKED} SELECT sensor, count(*) AS flows, count(*) FILTER (WHERE flow_type IN ('ext2ext', 'other')) AS suspect,
        round(count(*) FILTER (WHERE flow_type IN ('ext2ext', 'other')) / count(*), 6) AS share FROM packed GROUP BY 1""",
)

# -- storage ---------------------------------------------------------------------------------------------------------

_STAMP = "epoch_ms(start_ms)"
STORED = f"{PACKED}, stored AS (SELECT *, strftime({_STAMP}, '%Y-%m-%d') AS flow_date, extract(hour FROM {_STAMP}) AS flow_hour FROM packed)"


#: One file an hour, types side by side inside: a store of a few thousand flows needs no finer files.
BY_HOUR = store.Layout(("flow_date", "flow_hour"), ("flow_type", "sensor", "start_ms"))


def new_store(s, d, layout=store.Layout(), flows=None):
    path = scratch.new_path(s, "store")
    store.write_store(packed(s, d) if flows is None else flows, path, layout)
    return path


def _store_counts(s, d):
    rows = store.open_store(s, new_store(s, d))
    return rows.groupBy("flow_type", F.col("flow_date").cast("string").alias("flow_date"), "flow_hour").agg(F.count(F.lit(1)).alias("flows"), F.sum("bytes").alias("bytes"))


add("q_store_roundtrip", _store_counts, f"{STORED} SELECT flow_type, flow_date, flow_hour, count(*) AS flows, cast(sum(bytes) AS bigint) AS bytes FROM stored GROUP BY 1, 2, 3")


def _layout_variant(s, d):
    path = new_store(s, d, store.Layout(("sensor", "flow_date"), ("flow_type", "start_ms")), store.with_partitions(packed(s, d)))
    return store.open_store(s, path, sensors=[1, 2]).groupBy("sensor", F.col("flow_date").cast("string").alias("flow_date")).agg(F.count(F.lit(1)).alias("flows"))


add("q_layout_variants", _layout_variant, f"{STORED} SELECT sensor, flow_date, count(*) AS flows FROM stored WHERE sensor IN (1, 2) GROUP BY 1, 2")
add(
    "q_select_hours",
    lambda s, d: store.open_store(s, new_store(s, d, BY_HOUR), ["in", "inweb", "other"], "2024-01-05", "2024-01-06", list(range(12)), [1, 2]).select("flow_id", "flow_type", "flow_hour", "sensor"),
    f"{STORED} SELECT flow_id, flow_type, flow_hour, sensor FROM stored WHERE flow_type IN ('in', 'inweb', 'other') AND flow_date BETWEEN '2024-01-05' AND '2024-01-06' AND flow_hour < 12 AND sensor IN (1, 2)",
)
add(
    "q_hour_index",
    lambda s, d: store.build_hour_index(store.with_partitions(packed(s, d))).groupBy("flow_type", "flow_date", "flow_hour", "side").agg(F.count(F.lit(1)).alias("blocks"), F.sum(ipset.members_in_block()).alias("hosts")),
    f"""{STORED}, ends AS (SELECT flow_type, flow_date, flow_hour, 'src' AS side, src_ip AS ip FROM stored UNION ALL SELECT flow_type, flow_date, flow_hour, 'dst', dst_ip FROM stored)
    SELECT flow_type, flow_date, flow_hour, side, count(DISTINCT ip // 256) AS blocks, count(DISTINCT ip) AS hosts FROM ends GROUP BY 1, 2, 3, 4""",
)
_PROBE = "SELECT src_ip AS ip FROM flow_evt WHERE flow_id % 997 = 0"


def _pruned(s, d):
    path = new_store(s, d, BY_HOUR)
    rows = store.open_store(s, path)
    probe = ipset.ipset_from(evt(s, d).where("flow_id % 997 = 0"), "src_ip")
    index = store.build_hour_index(rows)
    return ipset.match_ipset(store.prune_hours(rows, index, probe), probe).select("flow_id", "flow_type")


add("q_pruned_scan", _pruned, f"{PACKED}, probe AS ({_PROBE}) SELECT flow_id, flow_type FROM packed WHERE src_ip IN (FROM probe) OR dst_ip IN (FROM probe)")


def _clustered(s, d):
    path = scratch.new_path(s, "clustered")
    store.write_clustered(bulk(s, d), path, "src_ip")
    return summary(s.read.parquet(path).where(F.col("src_ip") == 167837731))


add("q_clustered_scan", _clustered, summary_sql(BULK, "SELECT flow_id FROM flow_bulk WHERE src_ip = 167837731"))


def _indexed(s, d):
    path = scratch.new_path(s, "indexed")
    bulk(s, d).repartitionByRange(8, "start_ms").write.parquet(path)
    return summary(store.read_by_index(s, path, store.build_value_index(s.read.parquet(path), "src_ip"), "src_ip", [167837731, 167772167]))


add("q_index_scan", _indexed, summary_sql(BULK, "SELECT flow_id FROM flow_bulk WHERE src_ip IN (167837731, 167772167)"))
add(
    "q_port_fill",
    lambda s, d: stats.dimension_fill(evt(s, d), "dst_port").where("dst_port < 1024"),
    f"""{EVT}, h AS (SELECT DISTINCT dst_port, start_ms // 3600000 AS hour FROM flow_evt)
    SELECT dst_port, count(*) AS hours, round(count(*) / (SELECT count(DISTINCT hour) FROM h), 6) AS fill FROM h WHERE dst_port < 1024 GROUP BY 1""",
)
_FIELDS = "start_ms, dur_ms, src_port, dst_port, proto, sensor, flags_all, flags_first, flags_rest, attrs, app, in_if, out_if, packets, bytes, src_ip, dst_ip, next_hop"
add(
    "q_codec_roundtrip",
    lambda s, d: rowcodec.decode(rowcodec.encode(evt(s, d).withColumn("type_code", F.lit(0))).select("flow_id", "record")).drop("type_code"),
    f"{EVT} SELECT flow_id, {_FIELDS} FROM flow_evt",
)
add(
    "q_codec_bytes",
    lambda s, d: rowcodec.encode(bulk(s, d), 4).agg(F.sum(F.octet_length("record")).alias("v4_bytes"), F.count(F.lit(1)).alias("records")),
    "SELECT count(*) * 52 AS v4_bytes, count(*) AS records FROM lineitem",
)
QUERIES, ORACLES = BOOK.queries, BOOK.oracles
