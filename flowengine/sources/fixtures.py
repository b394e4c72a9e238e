"""Flows, packets, address sets and prefixes derived from the given tables by whole-number arithmetic.

The derivations are SQL text in the part of the language that Spark and DuckDB share; `spark_sql` and
`duck_sql` differ in the one expression that reads milliseconds. The engine's operators never see this text, only the
resulting DataFrames.
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame, SparkSession

_MS = {"spark": "unix_millis(cast({ts} AS timestamp))", "duck": "(epoch_us({ts}) // 1000)"}


def _mix(x: str) -> str:
    return f"((({x}) % 2147483648) * 2654435761) % 4294967296"


def _div(a: str, b: str) -> str:
    return f"cast(floor(({a}) / {b}) AS bigint)"


EVENT_FLOWS = f"""
evt_base AS (
    SELECT event_id AS e, user_id AS u, event_type AS kind, value, cast(regexp_extract(props, '[0-9]+', 0) AS bigint) AS k, @MS(ts) AS ms
    FROM events),
evt_mix AS (
    SELECT *, {_mix("u * 128 + k")} AS m, {_mix("e")} AS me, e % 7 AS cs, {_div("e", "7")} % 9 AS cd,
           cast(CASE WHEN kind = 'error' THEN 1 WHEN kind = 'signup' THEN 17 ELSE 6 END AS bigint) AS proto
    FROM evt_base),
evt_out AS (
    SELECT e AS flow_id, ms AS start_ms, me % 120000 AS dur_ms, proto, u % 4 AS sensor,
           CASE WHEN cs < 3 THEN 167772160 + (u % 4) * 65536 + (u * 37 + k) % 1024
                WHEN cs < 6 THEN 1073741824 + m % 2147483648 ELSE 3355443200 + (u * 37 + k) % 1024 END AS src_ip,
           CASE WHEN cd < 3 THEN 167772160 + ((u + 1) % 4) * 65536 + (u * 41 + k) % 1024
                WHEN cd < 6 THEN 1073741824 + (m * 3) % 2147483648
                WHEN cd < 8 THEN 4026531840 + m % 1024 ELSE 3355443200 + (u * 41 + k) % 1024 END AS dst_ip,
           cast(CASE WHEN cs = 6 AND k % 2 = 0 THEN 20 ELSE 0 END AS bigint) AS in_if,
           cast(CASE WHEN cd = 8 AND k % 2 = 0 THEN 30 ELSE 0 END AS bigint) AS out_if,
           CASE WHEN proto = 1 THEN 0 ELSE 1024 + me % 64512 END AS src_port,
           cast(CASE WHEN proto = 1 THEN 0 WHEN proto = 17 THEN 53 WHEN kind = 'purchase' THEN 8443 WHEN k % 2 = 0 THEN 80 ELSE 443 END AS bigint) AS dst_port,
           1 + cast(floor(value) AS bigint) AS packets, (1 + cast(floor(value) AS bigint)) * (40 + 14 * k) AS bytes,
           cast(CASE WHEN proto = 6 THEN 2 ELSE 0 END AS bigint) AS flags_first,
           cast(CASE WHEN proto <> 6 THEN 0 WHEN k % 3 = 0 THEN 25 WHEN k % 3 = 1 THEN 24 ELSE 4 END AS bigint) AS flags_rest,
           k % 8 AS attrs, 184549120 + u % 4 AS next_hop, k
    FROM evt_mix),
evt_both AS (
    SELECT flow_id, start_ms, dur_ms, proto, sensor, src_ip, dst_ip, in_if, out_if, src_port, dst_port, packets, bytes, flags_first, flags_rest, attrs, next_hop,
           CASE WHEN k % 5 <> 0 THEN dst_port ELSE 0 END AS app
    FROM evt_out
    UNION ALL
    SELECT flow_id + 1000000000, start_ms + k + 1, dur_ms, proto, sensor, dst_ip, src_ip, out_if, in_if, dst_port, src_port, packets, bytes, flags_first, flags_rest, attrs, next_hop,
           CASE WHEN k % 5 <> 0 THEN dst_port ELSE 0 END
    FROM evt_out WHERE k % 4 <> 0),
flow_evt AS (
    SELECT flow_id, start_ms, dur_ms, proto, sensor, src_ip, dst_ip, in_if, out_if, src_port, dst_port, packets, bytes,
           flags_first | flags_rest AS flags_all, flags_first, flags_rest, attrs, app, next_hop
    FROM evt_both)"""

BULK_FLOWS = f"""
bulk_base AS (
    SELECT l_orderkey AS o, cast(l_linenumber AS bigint) AS ln, l_partkey AS p, l_suppkey AS s, cast(l_quantity AS bigint) AS q,
           cast(floor(l_extendedprice) AS bigint) AS pr, l_returnflag AS rf, @MS(l_shipdate) AS ms
    FROM lineitem),
bulk_proto AS (
    SELECT *, cast(CASE WHEN rf = 'A' THEN 17 WHEN rf = 'N' AND ln = 7 THEN 1 ELSE 6 END AS bigint) AS proto FROM bulk_base),
flow_bulk AS (
    SELECT o * 8 + ln AS flow_id, ms + ((o * 7919 + ln) % 86400) * 1000 AS start_ms, (pr * 13) % 120000 AS dur_ms, proto, s % 16 AS sensor,
           167772160 + (s % 4) * 65536 + (s * 7) % 4096 AS src_ip, 1073741824 + ({_mix("p")}) % 2147483648 AS dst_ip,
           CASE WHEN proto = 1 THEN 0 ELSE 1024 + (o * 31) % 64512 END AS src_port,
           cast(CASE WHEN proto = 1 THEN 0 WHEN proto = 17 THEN 53 WHEN ln % 2 = 0 THEN 443 ELSE 80 END AS bigint) AS dst_port,
           q AS packets, q * 40 + pr % 1460 AS bytes
    FROM bulk_proto)"""

EVENT_PACKETS = f"""
packet_evt AS (
    SELECT event_id AS packet_id, @MS(ts) AS ts_ms, user_id, event_type, 167772160 + user_id AS src_ip, cast(1073741825 AS bigint) AS dst_ip,
           cast(CASE WHEN event_type = 'error' THEN 1 WHEN event_type = 'signup' THEN 17 ELSE 6 END AS bigint) AS proto,
           cast(CASE WHEN event_type = 'error' THEN 0 ELSE 40000 END AS bigint) AS src_port,
           cast(CASE WHEN event_type = 'error' THEN 0 WHEN event_type = 'signup' THEN 53 WHEN event_type = 'purchase' THEN 8443 WHEN event_type = 'view' THEN 80 ELSE 443 END AS bigint) AS dst_port,
           40 + 14 * cast(regexp_extract(props, '[0-9]+', 0) AS bigint) AS size,
           cast(CASE WHEN event_type IN ('error', 'signup') THEN 0 ELSE 2 + 8 * ({_div("event_id", "3")} % 4) END AS bigint) AS flags
    FROM events)"""

BULK_PACKETS = """
packet_bulk AS (
    SELECT flow_id AS packet_id, start_ms AS ts_ms, 167772160 + src_ip % 20 AS src_ip, 1073741824 + dst_ip % 50 AS dst_ip, proto,
           cast(CASE WHEN proto = 1 THEN 0 ELSE 40000 END AS bigint) AS src_port, dst_port, bytes AS size, cast(CASE WHEN proto = 6 THEN 24 ELSE 0 END AS bigint) AS flags
    FROM flow_bulk)"""

CONVERSATION_PACKETS = """
packet_conv AS (
    SELECT conv_id, turn AS seq, CASE WHEN role = 'user' THEN 'out' ELSE 'in' END AS direction, cast(@BYTES(text) AS bigint) AS size FROM conversations)"""

_ORDER_MIX = _mix("o_orderkey")
_LINE_MIX = _mix("l_orderkey * 8 + l_linenumber")
# Blocks that are not routed.
UNROUTED = ("0.0.0.0/8", "10.0.0.0/8", "127.0.0.0/8", "169.254.0.0/16", "172.16.0.0/12", "192.0.2.0/24", "192.168.0.0/16", "224.0.0.0/3")

#: Raw members of the named sets: (set_name, ip), repeats possible.
SETS = {
    "odd": "SELECT 2 * i + 1 AS ip FROM space_half",
    "even": "SELECT 2 * i AS ip FROM space_half",
    "all": "SELECT i AS ip FROM space_all",
    "host_all": "SELECT src_ip AS ip FROM flow_evt UNION ALL SELECT dst_ip FROM flow_evt",
    "host_src": "SELECT src_ip AS ip FROM flow_evt",
    "host_dst": "SELECT dst_ip AS ip FROM flow_evt",
    "rand": f"SELECT {_ORDER_MIX} AS ip FROM orders WHERE o_orderkey % 7 < 2",
    "rand_small": f"SELECT ({_ORDER_MIX}) % 65536 AS ip FROM orders WHERE o_orderkey % 7 < 2",
    "ten_a": f"SELECT {_ORDER_MIX} AS ip FROM orders WHERE o_orderkey % 15 = 0",
    "ten_b": f"SELECT {_ORDER_MIX} AS ip FROM orders WHERE o_orderkey % 15 = 1",
    "half_a": f"SELECT {_ORDER_MIX} AS ip FROM orders WHERE o_orderkey % 15 IN (0, 1)",
    "half_b": f"SELECT {_ORDER_MIX} AS ip FROM orders WHERE o_orderkey % 15 IN (1, 2)",
    "mil_a": f"SELECT {_LINE_MIX} AS ip FROM lineitem WHERE l_returnflag IN ('A', 'N')",
    "mil_b": f"SELECT {_LINE_MIX} AS ip FROM lineitem WHERE l_returnflag IN ('N', 'R')",
    "cust_all": "SELECT 167772160 + o_custkey * 3 AS ip FROM orders",
    "cust_even": "SELECT 167772160 + o_custkey * 3 AS ip FROM orders WHERE o_orderkey % 2 = 0",
    "cust_odd": "SELECT 167772160 + o_custkey * 3 AS ip FROM orders WHERE o_orderkey % 2 = 1",
}
MANY = f"SELECT concat('many_', cast(l_partkey % 128 AS varchar(9))) AS set_name, {_mix('l_orderkey')} AS ip FROM lineitem"
DENSE = "SELECT concat('dense_', cast(l_suppkey % 8 AS varchar(9))) AS set_name, 167772160 + l_partkey % 50 AS ip FROM lineitem"

_BASE_N = "1073741824 + cast(n_regionkey AS bigint) * 67108864 + cast(n_nationkey AS bigint) * 1048576"
PREFIXES = f"""
prefix_parts AS (
    SELECT 1073741824 + cast(r_regionkey AS bigint) * 67108864 AS base, 6 AS len, r_name AS label, 0 AS level, cast(r_regionkey AS bigint) AS nr FROM region
    UNION ALL SELECT {_BASE_N}, 12, n_name, 1, cast(n_nationkey AS bigint) FROM nation
    UNION ALL SELECT {_BASE_N} + (s_suppkey % 4096) * 256, 24, s_name, 2, s_suppkey FROM supplier JOIN nation ON s_nationkey = n_nationkey),
prefixes AS (
    SELECT base, len, label, cast(row_number() OVER (ORDER BY len, base, nr) AS bigint) AS seq, cast(row_number() OVER (ORDER BY len, base, nr) - 1 AS bigint) AS value
    FROM prefix_parts)"""
PROBES = f"probes AS (SELECT c_custkey, {_BASE_N} + (c_custkey * 17) % 65536 AS ip FROM customer JOIN nation ON c_nationkey = n_nationkey)"


def _dialect(text: str, engine: str) -> str:
    import re

    text = re.sub(r"@MS\((\w+)\)", lambda m: _MS[engine].format(ts=m[1]), text)
    text = re.sub(r"@BYTES\((\w+)\)", lambda m: f"{'octet_length' if engine == 'spark' else 'strlen'}({m[1]})", text)
    return text.replace("varchar(9)", "string") if engine == "spark" else text


def duck(*parts: str) -> str:
    """A WITH clause of the given derivations for DuckDB."""
    return "WITH " + ",\n".join(_dialect(p.strip(), "duck") for p in parts)


_USES = {
    "flow_evt": ["events"], "flow_bulk": ["lineitem"], "packet_evt": ["events"], "packet_bulk": ["lineitem"], "packet_conv": ["conversations"],
    "prefixes": ["region", "nation", "supplier"], "probes": ["customer", "nation"],
}
_PARTS = {
    "flow_evt": (EVENT_FLOWS,), "flow_bulk": (BULK_FLOWS,), "packet_evt": (EVENT_PACKETS,), "packet_bulk": (BULK_FLOWS, BULK_PACKETS), "packet_conv": (CONVERSATION_PACKETS,),
    "prefixes": (PREFIXES,), "probes": (PROBES,),
}


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def _run(spark: SparkSession, sf_dir: str, text: str, tables: list[str]) -> DataFrame:
    import re

    for t in tables:
        text = re.sub(rf"\b(FROM|JOIN) {t}\b", rf"\1 {{{t}}}", text)
    return spark.sql(text, **{t: table(spark, sf_dir, t) for t in tables})


def derived(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """flow_evt, flow_bulk, packet_evt, packet_bulk, packet_conv, prefixes or probes."""
    parts = ",\n".join(_dialect(p.strip(), "spark") for p in _PARTS[name])
    return _run(spark, sf_dir, f"WITH {parts} SELECT * FROM {name}", _USES[name])


SMALL_SPACE = 1 << 16


def raw_set(spark: SparkSession, sf_dir: str, name: str, space: int = SMALL_SPACE) -> DataFrame:
    """Members (ip) of a named set; odd, even and all cover `space` addresses."""
    if name in ("odd", "even", "all"):
        ids = spark.range(space if name == "all" else space // 2)
        return ids.selectExpr({"odd": "2 * id + 1 AS ip", "even": "2 * id AS ip", "all": "id AS ip"}[name])
    if name.startswith("host_"):
        flows = derived(spark, sf_dir, "flow_evt")
        fields = {"host_all": ["src_ip", "dst_ip"], "host_src": ["src_ip"], "host_dst": ["dst_ip"]}[name]
        return reduce(DataFrame.union, [flows.selectExpr(f"{f} AS ip") for f in fields])
    text = _dialect(SETS[name], "spark")
    return _run(spark, sf_dir, text, [t for t in ("orders", "lineitem") if f"FROM {t}" in text])


def raw_family(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """(set_name, ip) of the 128 sets `many` or the eight sets `dense`."""
    return _run(spark, sf_dir, _dialect(MANY if name == "many" else DENSE, "spark"), ["lineitem"])


def duck_set(name: str) -> str:
    """SQL for the distinct members of a named set; needs EVENT_FLOWS in the WITH clause for host sets."""
    text = SETS[name]
    half, whole = f"range(0, {SMALL_SPACE // 2}) AS t(i)", f"range(0, {SMALL_SPACE}) AS t(i)"
    return f"SELECT DISTINCT cast(ip AS bigint) AS ip FROM ({text.replace('space_half', half).replace('space_all', whole)})"
