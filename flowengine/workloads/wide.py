"""Queries on flows with IPv6 addresses: the given flows with their addresses at the end of a documentation block.

The embedding keeps order, so the SQL is that of the narrow flows."""

from __future__ import annotations

from pyspark.sql import functions as F

from flowengine import scratch
from flowengine.functions.addresses import cidr_bounds, to_v6
from flowengine.operators import capture, criteria, ipset, ipset6, packing, prefixmap, store
from flowengine.operators.packing import PackingPolicy, Side
from flowengine.workloads.base import EVT, PACKED, Book, evt, packets
from flowengine.workloads.capture_store import _COUNTS_SQL, _PROBE, BY_HOUR, IDLE, STORED, _counts, _flows_sql
from flowengine.workloads.prefixes import _LOOKUP, prefixes, probes

BOOK = Book()
add = BOOK.add


def wide_block(block: str) -> str:
    """The IPv6 block that holds the embedded addresses of an IPv4 block."""
    base, length = block.split("/")
    return f"2001:db8::{base}/{96 + int(length)}"


def wide(df, *columns: str):
    return df.withColumns({c: to_v6(c) for c in columns})


def flows6(s, d):
    return wide(evt(s, d), "src_ip", "dst_ip", "next_hop")


def policy6() -> PackingPolicy:
    """The default network with its blocks embedded."""
    sides = {k: v for k, v in packing.default_policy().__dict__.items() if isinstance(v, Side)}
    moved = {k: Side(tuple(wide_block(b) for b in v.blocks), v.interfaces, v.sensors) for k, v in sides.items()}
    return PackingPolicy(**{**packing.default_policy().__dict__, **moved})


def packed6(s, d):
    return packing.classify(flows6(s, d), policy6())


add("q_pack_v6", lambda s, d: packed6(s, d).groupBy("flow_type").agg(*_counts()), f"{PACKED} SELECT flow_type, {_COUNTS_SQL} FROM packed GROUP BY 1")
_LO, _HI = cidr_bounds("10.1.0.0/16")
add(
    "q_find_v6",
    lambda s, d: flows6(s, d).where(criteria.ip_in("any", wide_block("10.1.0.0/16")) & criteria.ip_version(6, "src_ip", "binary")).select("flow_id"),
    f"{EVT} SELECT flow_id FROM flow_evt WHERE src_ip BETWEEN {_LO} AND {_HI} OR dst_ip BETWEEN {_LO} AND {_HI}",
)


def _probe6(s, d):
    return ipset6.ipset6_from(flows6(s, d).where("flow_id % 997 = 0"), "src_ip")


add("q_find_set_v6", lambda s, d: ipset6.match_ipset6(flows6(s, d), _probe6(s, d)).select("flow_id"), f"{EVT}, probe AS ({_PROBE}) SELECT flow_id FROM flow_evt WHERE src_ip IN (FROM probe) OR dst_ip IN (FROM probe)")
add(
    "q_hour_index_v6",
    lambda s, d: ipset6.build_hour_index6(store.with_partitions(packed6(s, d))).groupBy("flow_type", "flow_date", "flow_hour", "side").agg(F.count(F.lit(1)).alias("blocks"), F.sum(ipset.members_in_block()).alias("hosts")),
    f"""{STORED}, ends AS (SELECT flow_type, flow_date, flow_hour, 'src' AS side, src_ip AS ip FROM stored UNION ALL SELECT flow_type, flow_date, flow_hour, 'dst', dst_ip FROM stored)
    SELECT flow_type, flow_date, flow_hour, side, count(DISTINCT ip // 256) AS blocks, count(DISTINCT ip) AS hosts FROM ends GROUP BY 1, 2, 3, 4""",
)


def _pruned(s, d):
    path = scratch.new_path(s, "store6")
    store.write_store(packed6(s, d), path, BY_HOUR)
    rows, probe = store.open_store(s, path), _probe6(s, d)
    return ipset6.match_ipset6(ipset6.prune_hours6(rows, ipset6.build_hour_index6(rows), probe), probe).select("flow_id", "flow_type")


add("q_pruned_scan_v6", _pruned, f"{PACKED}, probe AS ({_PROBE}) SELECT flow_id, flow_type FROM packed WHERE src_ip IN (FROM probe) OR dst_ip IN (FROM probe)")
add("q_unique_v6", lambda s, d: ipset6.ipset6_from(flows6(s, d), "src_ip").agg(F.sum(ipset.members_in_block()).alias("n_members")), f"{EVT} SELECT count(DISTINCT src_ip) AS n_members FROM flow_evt")
add(
    "q_assemble_v6",
    lambda s, d: capture.assemble_flows(wide(packets(s, d), "src_ip", "dst_ip"), IDLE).select(F.hex("src_ip").alias("src"), "proto", "start_ms", "dur_ms", "packets", "bytes"),
    _flows_sql("proto, src_ip, dst_ip, src_port, dst_port", IDLE) + " SELECT '20010DB80000000000000000' || lpad(printf('%X', src_ip), 8, '0') AS src, proto, start_ms, dur_ms, packets, bytes FROM flows",
)
add(
    "q_pm_v6",
    lambda s, d: prefixmap.label_by_length(probes(s, d).withColumn("ip6", to_v6("ip")), "ip6", wide(prefixes(s, d), "base").withColumn("len", F.col("len") + 96), nbits=128).drop("ip6"),
    _LOOKUP,
)
QUERIES, ORACLES = BOOK.queries, BOOK.oracles
