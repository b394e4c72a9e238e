"""Queries on retrieval, criteria, statistics, joins, windows and scalar functions."""

from __future__ import annotations

from pyspark.sql import Window
from pyspark.sql import functions as F

from flowengine import scratch
from flowengine.functions import addresses as ad
from flowengine.functions import scalars
from flowengine.functions.udfs import register
from flowengine.operators import criteria as c
from flowengine.operators import flowset, ipset, prefixmap, stats, timeline
from flowengine.sources import fixtures as fx
from flowengine.workloads.base import BULK, EVT, PACKED, Book, bulk, evt, packed, summary, summary_sql

BOOK = Book()
add = BOOK.add
SRC = 167837731  # a source of FLOW_BULK
DST = 1073741824 + (7 * 2654435761 % (1 << 32)) % (1 << 31)  # a destination of FLOW_BULK

# -- pass and fail ---------------------------------------------------------------------------------------------------


def _criteria():
    return c.proto_in(6) & c.port_in("any", 80, 443) & c.volume_between("bytes", 1000, 10**9)
_CRITERIA_SQL = "proto = 6 AND (src_port IN (80, 443) OR dst_port IN (80, 443)) AND bytes >= 1000"


def _split(s, d):
    return flowset.FlowSet(evt(s, d)).partition(_criteria(), "large web")


add("q_partition_pass", lambda s, d: _split(s, d).passed.df.select("flow_id", "bytes"), f"{EVT} SELECT flow_id, bytes FROM flow_evt WHERE {_CRITERIA_SQL}")
add("q_partition_fail", lambda s, d: _split(s, d).failed.df.select("flow_id", "bytes"), f"{EVT} SELECT flow_id, bytes FROM flow_evt WHERE NOT ({_CRITERIA_SQL})")
add("q_partition_counts", lambda s, d: _split(s, d).counts(), f"{EVT} SELECT CASE WHEN {_CRITERIA_SQL} THEN 'pass' ELSE 'fail' END AS verdict, count(*) AS records FROM flow_evt GROUP BY 1")


def _written(s, d):
    path = scratch.new_path(s, "verdicts")
    _split(s, d).write(path)
    return s.read.parquet(path).groupBy("verdict", "proto").agg(F.count(F.lit(1)).alias("records"))


add("q_partition_written", _written, f"{EVT} SELECT CASE WHEN {_CRITERIA_SQL} THEN 'pass' ELSE 'fail' END AS verdict, proto, count(*) AS records FROM flow_evt GROUP BY 1, 2")
add(
    "q_iterative_refine",
    lambda s, d: _split(s, d).passed.partition(c.ip_in("src", "10.0.0.0/8")).passed.partition(c.flags_match("flags_all", 16, 16)).failed.df.select("flow_id"),
    f"{EVT} SELECT flow_id FROM flow_evt WHERE {_CRITERIA_SQL} AND src_ip BETWEEN 167772160 AND 184549375 AND flags_all & 16 <> 16",
)
for _f, _ip, _w in (("src", SRC, f"src_ip = {SRC}"), ("dst", DST, f"dst_ip = {DST}"), ("any", SRC, f"(src_ip = {SRC} OR dst_ip = {SRC})")):
    add(f"q_find_ip_{_f}", lambda s, d, f=_f, ip=_ip: summary(bulk(s, d).where(c.ip_in(f, ip))), summary_sql(BULK, f"SELECT flow_id FROM flow_bulk WHERE {_w}"))

PROBE_SQL = f"SELECT 1073741824 + (((l_partkey % 2147483648) * 2654435761) % 4294967296) % 2147483648 AS ip FROM lineitem WHERE l_partkey % 50 = 0 UNION ALL {fx.SETS['rand']}"


def probe(s, d):
    parts = fx.table(s, d, "lineitem").where("l_partkey % 50 = 0").select((F.lit(1073741824) + ad.mix32("l_partkey") % (1 << 31)).alias("ip"))
    return ipset.ipset_from(parts.unionByName(fx.raw_set(s, d, "rand")), "ip", "probe")


for _f, _w in (("src", "src_ip IN (FROM probe)"), ("dst", "dst_ip IN (FROM probe)"), ("any", "(src_ip IN (FROM probe) OR dst_ip IN (FROM probe))")):
    add(f"q_find_set_{_f}", lambda s, d, f=_f: summary(ipset.match_ipset(bulk(s, d), probe(s, d), f)), summary_sql(f"{BULK}, probe AS ({PROBE_SQL})", f"SELECT flow_id FROM flow_bulk WHERE {_w}"))
add("q_find_set_not", lambda s, d: summary(ipset.match_ipset(bulk(s, d), probe(s, d), "any", negate=True)), summary_sql(f"{BULK}, probe AS ({PROBE_SQL})", "SELECT flow_id FROM flow_bulk WHERE NOT (src_ip IN (FROM probe) OR dst_ip IN (FROM probe))"))

# -- criteria --------------------------------------------------------------------------------------------------------

_DAY = 1704412800000  # 2024-01-05
_C = {
    "time": (lambda: c.active_during(_DAY, _DAY + 86_400_000) & c.started_in(_DAY - 3_600_000, _DAY + 86_400_000) & c.ended_in(_DAY, _DAY + 90_000_000), f"start_ms < {_DAY + 86_400_000} AND start_ms + dur_ms >= {_DAY} AND start_ms BETWEEN {_DAY - 3_600_000} AND {_DAY + 86_400_000 - 1} AND start_ms + dur_ms BETWEEN {_DAY} AND {_DAY + 90_000_000 - 1}"),
    "duration": (lambda: c.duration_between(1000, 60_000), "dur_ms BETWEEN 1000 AND 60000"),
    "cidr": (lambda: c.ip_in("any", "10.1.0.0/16", "200.0.0.0/24"), "src_ip BETWEEN 167837696 AND 167903231 OR dst_ip BETWEEN 167837696 AND 167903231 OR src_ip BETWEEN 3355443200 AND 3355443455 OR dst_ip BETWEEN 3355443200 AND 3355443455"),
    "not_cidr": (lambda: ~c.ip_in("src", "10.0.0.0/8"), "NOT src_ip BETWEEN 167772160 AND 184549375"),
    "ports": (lambda: c.port_in("any", 53, (8000, 9000)), "src_port = 53 OR dst_port = 53 OR src_port BETWEEN 8000 AND 9000 OR dst_port BETWEEN 8000 AND 9000"),
    "proto": (lambda: c.proto_in(1, 17), "proto IN (1, 17)"),
    "flags": (lambda: c.flags_match("flags_first", 2, 18) & c.flags_match("flags_rest", 4, 4), "flags_first & 18 = 2 AND flags_rest & 4 = 4"),
    "volume": (lambda: c.volume_between("packets", 2, 50) & c.volume_between("bytes_per_packet", 100, 600), "packets BETWEEN 2 AND 50 AND bytes / packets BETWEEN 100 AND 600"),
    "sensor": (lambda: c.sensor_in(0, 3), "sensor IN (0, 3)"),
    "iface": (lambda: c.iface_in(20, 30) | c.next_hop_in("11.0.0.1/32"), "in_if IN (20, 30) OR out_if IN (20, 30) OR next_hop = 184549377"),
    "app": (lambda: c.app_in(53, 8443), "app IN (53, 8443)"),
    "attrs": (lambda: c.attrs_have(5), "attrs & 5 = 5"),
    "version": (lambda: c.ip_version(4), "src_ip BETWEEN 0 AND 4294967295"),
}
for _name, (_column, _where) in _C.items():
    add(f"q_c_{_name}", lambda s, d, x=_column: summary(evt(s, d).where(x())), summary_sql(EVT, f"SELECT flow_id FROM flow_evt WHERE {_where}"))
add("q_c_type", lambda s, d: summary(packed(s, d).where(c.type_in("in", "inweb", "inicmp"))), summary_sql(PACKED, "SELECT flow_id FROM packed WHERE flow_type IN ('in', 'inweb', 'inicmp')"))
add(
    "q_c_tuple",
    lambda s, d: summary(c.tuple_in(evt(s, d), evt(s, d).where("flow_id % 101 = 0"))),
    summary_sql(EVT, "SELECT flow_id FROM flow_evt WHERE (proto, src_ip, dst_ip, src_port, dst_port) IN (SELECT (proto, src_ip, dst_ip, src_port, dst_port) FROM flow_evt WHERE flow_id % 101 = 0)"),
)
add(
    "q_c_tuple_not",
    lambda s, d: summary(c.tuple_in(evt(s, d), evt(s, d).where("flow_id % 101 = 0"), negate=True)),
    summary_sql(EVT, "SELECT flow_id FROM flow_evt WHERE (proto, src_ip, dst_ip, src_port, dst_port) NOT IN (SELECT (proto, src_ip, dst_ip, src_port, dst_port) FROM flow_evt WHERE flow_id % 101 = 0)"),
)


def _label(s, d):
    from flowengine.plans.rewrites import where_label

    p = fx.derived(s, d, "prefixes")
    return summary(where_label(evt(s, d), "dst_ip", prefixmap.build_leaves(p), p.select("value", "label"), ["ASIA", "EUROPE"]))


_BEST = "SELECT label FROM prefixes p WHERE dst_ip >= p.base AND dst_ip < p.base + cast(power(2, 32 - p.len) AS bigint) ORDER BY len DESC, seq DESC LIMIT 1"
add("q_c_label", _label, summary_sql(f"{EVT}, {fx.PREFIXES}", f"SELECT flow_id FROM flow_evt WHERE ({_BEST}) IN ('ASIA', 'EUROPE')"))

# -- statistics ------------------------------------------------------------------------------------------------------


def _top_sql(with_: str, source: str, keys: str, value: str, n: int, direction: str = "DESC") -> str:
    order = f"value {direction}, {keys}"
    return f"""{with_}, g AS (SELECT {keys}, cast({value} AS bigint) AS value FROM {source} GROUP BY {keys}),
    t AS (SELECT *, row_number() OVER (ORDER BY {order}) AS rank, sum(value) OVER (ORDER BY {order} ROWS UNBOUNDED PRECEDING) AS running, (SELECT sum(value) FROM g) AS whole FROM g)
    SELECT {keys}, value, rank, round(value / whole, 6) AS share, round(running / whole, 6) AS running_share FROM t WHERE rank <= {n}"""


add("q_top_talkers", lambda s, d: stats.top_stats(bulk(s, d), ["src_ip"], "bytes", 10), _top_sql(BULK, "flow_bulk", "src_ip", "sum(bytes)", 10))
add("q_bottom_n", lambda s, d: stats.top_stats(bulk(s, d), ["dst_ip"], "packets", 15, bottom=True), _top_sql(BULK, "flow_bulk", "dst_ip", "sum(packets)", 15, "ASC"))
add("q_stats_share", lambda s, d: stats.top_stats(evt(s, d), ["proto", "dst_port"], "flows", 20), _top_sql(EVT, "flow_evt", "proto, dst_port", "count(*)", 20))
add("q_top_distinct_peers", lambda s, d: stats.top_stats(evt(s, d), ["src_ip"], n=10, distinct="dst_ip"), _top_sql(EVT, "flow_evt", "src_ip", "count(DISTINCT dst_ip)", 10))
add(
    "q_top_dns_source",
    lambda s, d: stats.top_stats(evt(s, d).where(c.started_in(_DAY, _DAY + 86_400_000) & c.proto_in(17) & c.port_in("dst", 53)), ["src_ip"], "packets", 5),
    _top_sql(f"{EVT}, names AS (SELECT * FROM flow_evt WHERE start_ms BETWEEN {_DAY} AND {_DAY + 86_400_000 - 1} AND proto = 17 AND dst_port = 53)", "names", "src_ip", "sum(packets)", 5),
)
TEXT = "concat_ws('.', {0} >> 24, ({0} >> 16) & 255, ({0} >> 8) & 255, {0} & 255)"
add(
    "q_cut_text",
    lambda s, d: stats.cut(evt(s, d), ["src_ip", "dst_ip", "proto", "bytes"]),
    f"{EVT} SELECT concat_ws('|', {TEXT.format('src_ip')}, {TEXT.format('dst_ip')}, proto, bytes) AS line FROM flow_evt",
)


def _sorted(s, d):
    rows = stats.sort_flows(evt(s, d), ["bytes", "flow_id"], descending=True).select("flow_id", "bytes")
    return rows.limit(1000).withColumn("rank", F.row_number().over(Window.orderBy(F.desc("bytes"), F.desc("flow_id"))))


add("q_sort_rank", _sorted, f"{EVT}, r AS (SELECT flow_id, bytes, row_number() OVER (ORDER BY bytes DESC, flow_id DESC) AS rank FROM flow_evt) SELECT * FROM r WHERE rank <= 1000")
_BINS = "count(*) AS flows, cast(sum(packets) AS bigint) AS packets, cast(sum(bytes) AS bigint) AS bytes, min(start_ms) AS first_ms, max(start_ms + dur_ms) AS last_ms"
add("q_unique_bins", lambda s, d: stats.unique_bins(evt(s, d), ["proto", "sensor", "dst_port"]), f"{EVT} SELECT proto, sensor, dst_port, {_BINS} FROM flow_evt GROUP BY 1, 2, 3")
add("q_unique_threshold", lambda s, d: stats.unique_bins(evt(s, d), ["src_ip"], 5, sort=True), f"{EVT} SELECT src_ip, {_BINS} FROM flow_evt GROUP BY 1 HAVING count(*) >= 5")
add(
    "q_unique_src",
    lambda s, d: ipset.unique_addresses(bulk(s, d)).select("block24", ipset.members_in_block().alias("n_members")),
    f"{BULK} SELECT src_ip // 256 AS block24, count(DISTINCT src_ip) AS n_members FROM flow_bulk GROUP BY 1",
)
_VOLUME = "count(*) AS flows, cast(sum(packets) AS bigint) AS packets, cast(sum(bytes) AS bigint) AS bytes"
add("q_hourly_volume", lambda s, d: stats.bin_counts(evt(s, d), 3_600_000), f"{EVT} SELECT start_ms // 3600000 * 3600000 AS bin_ms, {_VOLUME} FROM flow_evt GROUP BY 1")
add(
    "q_sliding_volume",
    lambda s, d: stats.bin_counts(evt(s, d), 6 * 3_600_000, 3_600_000),
    f"{EVT}, b AS (SELECT f.*, (start_ms // 3600000 - i) * 3600000 AS bin_ms FROM flow_evt f, range(6) AS t(i)) SELECT bin_ms, {_VOLUME} FROM b GROUP BY 1",
)


def _unexpected(s, d):
    label = F.when(c.ip_in("src", "10.0.0.0/8"), F.concat(F.lit("net"), ad.octet("src_ip", 2).cast("string")))
    home = s.range(4).select(F.concat(F.lit("net"), F.col("id").cast("string")).alias("label"), F.col("id").alias("sensor"))
    return stats.unexpected_sensors(evt(s, d), label, home)


add(
    "q_unexpected_sensor",
    _unexpected,
    f"""{EVT}, seen AS (SELECT concat('net', (src_ip >> 16) & 255) AS label, sensor, count(*) AS flows FROM flow_evt WHERE src_ip BETWEEN 167772160 AND 184549375 GROUP BY 1, 2)
    SELECT * FROM seen WHERE label <> concat('net', sensor)""",
)

# -- joins -----------------------------------------------------------------------------------------------------------

_HALF = 1705276800000  # 2024-01-15
add(
    "q_join_pair",
    lambda s, d: evt(s, d).where("flow_id < 1000000000").alias("a").join(evt(s, d).where("flow_id >= 1000000000").alias("b"), F.expr("a.flow_id + 1000000000 = b.flow_id")).groupBy("a.proto").agg(F.count(F.lit(1)).alias("pairs"), F.sum(F.expr("a.bytes + b.bytes")).alias("bytes")),
    f"{EVT} SELECT a.proto, count(*) AS pairs, cast(sum(a.bytes + b.bytes) AS bigint) AS bytes FROM flow_evt a JOIN flow_evt b ON a.flow_id + 1000000000 = b.flow_id WHERE a.flow_id < 1000000000 GROUP BY 1",
)
add(
    "q_join_asof",
    lambda s, d: stats.previous_flow(evt(s, d)),
    f"{EVT} SELECT flow_id, lag(flow_id) OVER w AS previous_id, start_ms - lag(start_ms) OVER w AS idle_ms FROM flow_evt WINDOW w AS (PARTITION BY src_ip ORDER BY start_ms, flow_id)",
)
add(
    "q_join_overlap",
    lambda s, d: stats.overlapping(evt(s, d).where("flow_id < 1000000000"), evt(s, d).where("flow_id >= 1000000000"), ["sensor", "proto"], 120_000),
    f"""{EVT} SELECT a.flow_id AS left_id, b.flow_id AS right_id FROM flow_evt a JOIN flow_evt b ON a.sensor = b.sensor AND a.proto = b.proto
    AND a.start_ms <= b.start_ms + b.dur_ms AND b.start_ms <= a.start_ms + a.dur_ms WHERE a.flow_id < 1000000000 AND b.flow_id >= 1000000000""",
)
add(
    "q_join_anti_new_hosts",
    lambda s, d: evt(s, d).where(F.col("start_ms") >= _HALF).select("src_ip").distinct().join(evt(s, d).where(F.col("start_ms") < _HALF).select("src_ip"), "src_ip", "left_anti"),
    f"{EVT} SELECT DISTINCT src_ip FROM flow_evt WHERE start_ms >= {_HALF} AND src_ip NOT IN (SELECT src_ip FROM flow_evt WHERE start_ms < {_HALF})",
)
add(
    "q_join_full_outer_unmatched",
    lambda s, d: evt(s, d).where(F.col("start_ms") < _HALF).groupBy("dst_ip").agg(F.count(F.lit(1)).alias("a")).join(evt(s, d).where(F.col("start_ms") >= _HALF).groupBy("dst_ip").agg(F.count(F.lit(1)).alias("b")), "dst_ip", "full").agg(F.count_if(F.col("b").isNull()).alias("only_before"), F.count_if(F.col("a").isNull()).alias("only_after"), F.count_if(F.col("a").isNotNull() & F.col("b").isNotNull()).alias("both")),
    f"""{EVT}, a AS (SELECT DISTINCT dst_ip FROM flow_evt WHERE start_ms < {_HALF}), b AS (SELECT DISTINCT dst_ip FROM flow_evt WHERE start_ms >= {_HALF})
    SELECT (SELECT count(*) FROM (FROM a EXCEPT FROM b)) AS only_before, (SELECT count(*) FROM (FROM b EXCEPT FROM a)) AS only_after, (SELECT count(*) FROM (FROM a INTERSECT FROM b)) AS both""",
)

# -- aggregates and windows ------------------------------------------------------------------------------------------

add(
    "q_cube_proto_type",
    lambda s, d: packed(s, d).cube("proto", "flow_type").agg(F.count(F.lit(1)).alias("flows"), F.sum("bytes").alias("bytes")),
    f"{PACKED} SELECT proto, flow_type, count(*) AS flows, cast(sum(bytes) AS bigint) AS bytes FROM packed GROUP BY CUBE (proto, flow_type)",
)
add("q_distinct_peers", lambda s, d: evt(s, d).groupBy("sensor").agg(F.count_distinct("src_ip").alias("sources"), F.count_distinct("dst_ip").alias("targets")), f"{EVT} SELECT sensor, count(DISTINCT src_ip) AS sources, count(DISTINCT dst_ip) AS targets FROM flow_evt GROUP BY 1")
add(
    "q_percentiles",
    lambda s, d: evt(s, d).groupBy("proto").agg(F.percentile("bytes", F.array(F.lit(0.5), F.lit(0.9))).alias("p")).select("proto", F.round(F.col("p")[0], 6).alias("p50"), F.round(F.col("p")[1], 6).alias("p90")),
    f"{EVT} SELECT proto, round(quantile_cont(bytes, 0.5), 6) AS p50, round(quantile_cont(bytes, 0.9), 6) AS p90 FROM flow_evt GROUP BY 1",
)
add("q_bit_aggregates", lambda s, d: evt(s, d).groupBy("sensor", "proto").agg(F.bit_or("flags_all").alias("any_flags"), F.bit_and("attrs").alias("common_attrs"), F.bit_xor("flow_id").alias("id_xor")), f"{EVT} SELECT sensor, proto, bit_or(flags_all) AS any_flags, bit_and(attrs) AS common_attrs, bit_xor(flow_id) AS id_xor FROM flow_evt GROUP BY 1, 2")
add("q_hll_hosts", lambda s, d: evt(s, d).groupBy("sensor").agg(F.hll_sketch_estimate(F.hll_sketch_agg("src_ip")).alias("about_sources"), F.approx_count_distinct("dst_ip").alias("about_targets")))
add(
    "q_win_rank",
    lambda s, d: evt(s, d).groupBy(scalars.hour_of().alias("hour"), "src_ip").agg(F.sum("bytes").alias("bytes")).withColumn("rank", F.rank().over(Window.partitionBy("hour").orderBy(F.desc("bytes")))).where("rank <= 3"),
    f"""{EVT}, g AS (SELECT start_ms // 3600000 AS hour, src_ip, cast(sum(bytes) AS bigint) AS bytes FROM flow_evt GROUP BY 1, 2),
    r AS (SELECT *, rank() OVER (PARTITION BY hour ORDER BY bytes DESC) AS rank FROM g) SELECT * FROM r WHERE rank <= 3""",
)
add(
    "q_topk_per_hour",
    lambda s, d: evt(s, d).withColumn("hour", scalars.hour_of()).withColumn("k", F.row_number().over(Window.partitionBy("hour").orderBy(F.desc("bytes"), "flow_id"))).where("k <= 2").select("hour", "k", "flow_id", "bytes"),
    f"{EVT}, r AS (SELECT start_ms // 3600000 AS hour, row_number() OVER (PARTITION BY start_ms // 3600000 ORDER BY bytes DESC, flow_id) AS k, flow_id, bytes FROM flow_evt) SELECT * FROM r WHERE k <= 2",
)


def _by_src():
    return Window.partitionBy("src_ip").orderBy("start_ms", "flow_id")


add("q_win_lag", lambda s, d: bulk(s, d).select("flow_id", "src_ip", "start_ms").distinct().withColumn("gap_ms", F.col("start_ms") - F.lag("start_ms").over(_by_src())).groupBy("src_ip").agg(F.max("gap_ms").alias("longest_gap"), F.count("gap_ms").alias("gaps")), f"{BULK}, u AS (SELECT DISTINCT flow_id, src_ip, start_ms FROM flow_bulk), g AS (SELECT src_ip, start_ms - lag(start_ms) OVER (PARTITION BY src_ip ORDER BY start_ms, flow_id) AS gap_ms FROM u) SELECT src_ip, max(gap_ms) AS longest_gap, count(gap_ms) AS gaps FROM g GROUP BY 1")
add("q_win_running", lambda s, d: evt(s, d).select("flow_id", F.sum("bytes").over(_by_src().rowsBetween(Window.unboundedPreceding, 0)).alias("running_bytes"), F.ntile(4).over(Window.partitionBy("sensor").orderBy("flow_id")).alias("quarter")), f"{EVT} SELECT flow_id, cast(sum(bytes) OVER (PARTITION BY src_ip ORDER BY start_ms, flow_id ROWS UNBOUNDED PRECEDING) AS bigint) AS running_bytes, ntile(4) OVER (PARTITION BY sensor ORDER BY flow_id) AS quarter FROM flow_evt")


def _trailing(s, d):
    rows = evt(s, d).select("flow_id", "sensor", "start_ms", "bytes")
    rows = timeline.trailing_sum(rows, ("sensor",), "start_ms", "bytes", 6 * timeline.HOUR_MS, "bytes_6h")
    return timeline.first_of_last(rows, ("sensor",), "start_ms", "flow_id", 24, "first_of_24").select("flow_id", "bytes_6h", "first_of_24")


add(
    "q_win_range",
    _trailing,
    f"{EVT} SELECT flow_id, cast(sum(bytes) OVER (PARTITION BY sensor ORDER BY start_ms RANGE BETWEEN 21600000 PRECEDING AND CURRENT ROW) AS bigint) AS bytes_6h, first(flow_id) OVER (PARTITION BY sensor ORDER BY start_ms, flow_id ROWS BETWEEN 23 PRECEDING AND CURRENT ROW) AS first_of_24 FROM flow_evt",
)

# -- scalars ---------------------------------------------------------------------------------------------------------

add(
    "q_ip_text",
    lambda s, d: evt(s, d).select("flow_id", ad.ip_text("src_ip").alias("t"), ad.ip_number(ad.ip_text("src_ip")).alias("back"), ad.ip_number(F.concat(ad.ip_text("dst_ip"), F.lit(".1"))).alias("bad")),
    f"{EVT} SELECT flow_id, {TEXT.format('src_ip')} AS t, src_ip AS back, cast(NULL AS bigint) AS bad FROM flow_evt",
)
add(
    "q_ip_mask",
    lambda s, d: evt(s, d).select("flow_id", ad.block_base("src_ip", 20).alias("base"), ad.block_last("src_ip", 20).alias("last"), ad.octet("src_ip", 3).alias("third"), ad.is_private("src_ip").alias("private"), F.hex(ad.to_v6("src_ip")).alias("v6"), ad.v6_text(ad.to_v6("src_ip")).alias("v6_text")),
    f"""{EVT}, v AS (SELECT flow_id, src_ip, lpad(printf('%X', src_ip), 8, '0') AS h FROM flow_evt)
    SELECT flow_id, src_ip - src_ip % 4096 AS base, src_ip - src_ip % 4096 + 4095 AS last, (src_ip >> 8) & 255 AS third,
        src_ip BETWEEN 167772160 AND 184549375 OR src_ip BETWEEN 2886729728 AND 2887778303 OR src_ip BETWEEN 3232235520 AND 3232301055 AS private,
        '20010DB80000000000000000' || h AS v6, '2001:0db8:0000:0000:0000:0000:' || lower(h[1:4]) || ':' || lower(h[5:8]) AS v6_text FROM v""",
)
add("q_flag_text", lambda s, d: evt(s, d).groupBy(scalars.flag_text("flags_all").alias("flags")).agg(F.count(F.lit(1)).alias("flows")), f"{EVT} SELECT " + " || ".join(f"CASE WHEN flags_all & {1 << i} <> 0 THEN '{x}' ELSE '' END" for i, x in enumerate(scalars.FLAGS)) + " AS flags, count(*) AS flows FROM flow_evt GROUP BY 1")
add("q_time_parts", lambda s, d: evt(s, d).groupBy(scalars.hour_path().alias("hour_path")).agg(F.count(F.lit(1)).alias("flows"), F.max(scalars.end_ms()).alias("last_ms"), F.round(F.avg(scalars.bytes_per_packet()), 6).alias("mean_size")), f"{EVT} SELECT strftime(epoch_ms(start_ms), '%Y/%m/%d/%H') AS hour_path, count(*) AS flows, max(start_ms + dur_ms) AS last_ms, round(avg(bytes / packets), 6) AS mean_size FROM flow_evt GROUP BY 1")
add("q_peer_array", lambda s, d: evt(s, d).groupBy("src_ip").agg(F.array_sort(F.collect_set("dst_port")).alias("p")).select("src_ip", F.concat_ws(",", F.col("p").cast("array<string>")).alias("ports"), F.size("p").alias("n")), f"{EVT} SELECT src_ip, array_to_string(list_sort(list(DISTINCT dst_port)), ',') AS ports, count(DISTINCT dst_port) AS n FROM flow_evt GROUP BY 1")
add(
    "q_port_map",
    lambda s, d: evt(s, d).where("dst_port < 1024").groupBy("sensor", "dst_port").agg(F.count(F.lit(1)).alias("n")).groupBy("sensor").agg(F.map_from_entries(F.array_sort(F.collect_list(F.struct("dst_port", "n")))).alias("m")).select("sensor", F.element_at("m", F.lit(80).cast("long")).alias("web"), F.element_at("m", F.lit(53).cast("long")).alias("names"), F.size("m").alias("n")),
    f"{EVT} SELECT sensor, count(*) FILTER (WHERE dst_port = 80) AS web, count(*) FILTER (WHERE dst_port = 53) AS names, count(DISTINCT dst_port) AS n FROM flow_evt WHERE dst_port < 1024 GROUP BY 1",
)
add("q_json_props", lambda s, d: fx.table(s, d, "events").select("event_id", F.from_json("props", "k long").alias("j")).select("event_id", F.col("j.k").alias("k")), "SELECT event_id, cast(json_extract(props, '$.k') AS bigint) AS k FROM events")


def _sql_surface(s, d):
    register(s)
    prefixes = fx.derived(s, d, "prefixes")
    return s.sql("SELECT label, ip_text(base) AS first, ip_text(cidr_hi(base, cast(len AS int))) AS last, ip_num(ip_text(cidr_lo(base + 5, cast(len AS int)))) AS base FROM {p}", p=prefixes)


_LAST = "base + cast(power(2, 32 - len) AS bigint) - 1"
add("q_sql_surface", _sql_surface, f"{fx.duck(fx.PREFIXES)} SELECT label, {TEXT.format('base')} AS first, {TEXT.format(f'({_LAST})')} AS last, base FROM prefixes")

# -- sources ---------------------------------------------------------------------------------------------------------


def _csv(s, d):
    path = scratch.new_path(s, "csv")
    flows = evt(s, d).select("flow_id", "start_ms", "src_ip", "dst_ip", "bytes")
    flows.write.option("header", True).csv(path)
    return s.read.schema(flows.schema).option("header", True).csv(path)


def _json(s, d):
    path = scratch.new_path(s, "json")
    flows = evt(s, d).select("flow_id", "proto", "sensor", F.struct("src_ip", "src_port").alias("source"))
    flows.write.json(path)
    return s.read.schema(flows.schema).json(path).groupBy("proto", "sensor").agg(F.count(F.lit(1)).alias("flows"), F.sum("source.src_port").alias("ports"))


add("q_src_csv_roundtrip", _csv, f"{EVT} SELECT flow_id, start_ms, src_ip, dst_ip, bytes FROM flow_evt")
add("q_src_json_props", _json, f"{EVT} SELECT proto, sensor, count(*) AS flows, cast(sum(src_port) AS bigint) AS ports FROM flow_evt GROUP BY 1, 2")
QUERIES, ORACLES = BOOK.queries, BOOK.oracles
