"""Queries on prefix maps."""

from __future__ import annotations

from pyspark.sql import functions as F

from flowengine.operators import ipset, prefixmap, trie
from flowengine.sources import fixtures as fx
from flowengine.workloads.base import EVT, Book, evt

BOOK = Book()
add = BOOK.add


def prefixes(s, d):
    return fx.derived(s, d, "prefixes")


def dictionary(s, d):
    return prefixes(s, d).select("value", "label")


def leaves(s, d, rule="longest"):
    return prefixmap.build_leaves(prefixes(s, d), rule)


def probes(s, d):
    return fx.derived(s, d, "probes")


_PM, _PROBES = fx.duck(fx.PREFIXES), fx.duck(fx.PREFIXES, fx.PROBES)
_END = "base + cast(power(2, 32 - len) AS bigint)"


def _leaves_sql(rank: str) -> str:
    """Stretches between borders, their best prefix by `rank`, neighbours of equal value merged."""
    return f"""{_PM}, b AS (SELECT base AS x FROM prefixes UNION SELECT {_END} FROM prefixes), s AS (SELECT x AS lo, lead(x) OVER (ORDER BY x) - 1 AS hi FROM b),
    w AS (SELECT lo, hi, arg_max(value, {rank}) AS value FROM s JOIN prefixes p ON s.lo >= p.base AND s.lo < {_END} WHERE hi IS NOT NULL GROUP BY lo, hi),
    n AS (SELECT *, CASE WHEN lag(hi) OVER (ORDER BY lo) + 1 = lo AND lag(value) OVER (ORDER BY lo) = value THEN 0 ELSE 1 END AS opens FROM w),
    g AS (SELECT *, sum(opens) OVER (ORDER BY lo) AS k FROM n) SELECT min(lo) AS lo, max(hi) AS hi, any_value(value) AS value FROM g GROUP BY k"""


add("q_pm_leaves", lambda s, d: leaves(s, d), _leaves_sql("len * 1000000 + seq"))
# Insertion from specific to general: the last prefix covers all that came before.
add("q_pm_last_wins", lambda s, d: prefixmap.build_leaves(prefixes(s, d).withColumn("seq", -F.col("seq")), "last"), _leaves_sql("-seq"))
_BEST = "(SELECT {what} FROM prefixes p WHERE {ip} >= p.base AND {ip} < p.base + cast(power(2, 32 - p.len) AS bigint) ORDER BY len DESC, seq DESC LIMIT 1)"


def best(ip: str, what: str = "value") -> str:
    return _BEST.format(what=what, ip=ip)


_LOOKUP = f"{_PROBES} SELECT c_custkey, ip, {best('ip')} AS value FROM probes"
add("q_pm_lookup", lambda s, d: prefixmap.label_join(probes(s, d), "ip", leaves(s, d)), _LOOKUP)
add("q_pm_lookup_len", lambda s, d: prefixmap.label_by_length(probes(s, d), "ip", prefixes(s, d)), _LOOKUP)
add("q_pm_lookup_trie", lambda s, d: trie.label_trie(probes(s, d), "ip", trie.collect_trie(prefixes(s, d))), _LOOKUP)
add("q_base_pm_nested", lambda s, d: prefixmap.label_nested(probes(s, d), "ip", prefixes(s, d), "c_custkey").select("c_custkey", "ip", "value"), _LOOKUP)
add("q_pm_dict", lambda s, d: prefixmap.decode_label(prefixmap.label_join(probes(s, d), "ip", leaves(s, d)), dictionary(s, d)).select("c_custkey", "label"), f"{_PROBES} SELECT c_custkey, {best('ip', 'label')} AS label FROM probes")
add("q_pm_default", lambda s, d: prefixmap.label_join(evt(s, d).select("flow_id", "src_ip"), "src_ip", leaves(s, d), default=-1), f"{fx.duck(fx.EVENT_FLOWS, fx.PREFIXES)} SELECT flow_id, src_ip, coalesce({best('src_ip')}, -1) AS value FROM flow_evt")
_BOTH = fx.duck(fx.EVENT_FLOWS, fx.PREFIXES)
add(
    "q_pm_traffic_by_label",
    lambda s, d: prefixmap.traffic_by_label(evt(s, d), leaves(s, d), dictionary(s, d)),
    f"{_BOTH} SELECT coalesce({best('src_ip', 'label')}, 'none') AS label, count(*) AS flows, cast(sum(packets) AS bigint) AS packets, cast(sum(bytes) AS bigint) AS bytes FROM flow_evt GROUP BY 1",
)
add(
    "q_pm_label_matrix",
    lambda s, d: prefixmap.label_matrix(evt(s, d), leaves(s, d), dictionary(s, d)),
    f"{_BOTH} SELECT coalesce({best('src_ip', 'label')}, 'none') AS src_label, coalesce({best('dst_ip', 'label')}, 'none') AS dst_label, count(*) AS flows, cast(sum(bytes) AS bigint) AS bytes FROM flow_evt GROUP BY 1, 2",
)
add(
    "q_rollup_labels",
    lambda s, d: fx.table(s, d, "supplier").join(fx.table(s, d, "nation"), F.expr("s_nationkey = n_nationkey")).join(fx.table(s, d, "region"), F.expr("n_regionkey = r_regionkey")).rollup("r_name", "n_name").agg(F.count(F.lit(1)).alias("prefixes")),
    "SELECT r_name, n_name, count(*) AS prefixes FROM supplier JOIN nation ON s_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY ROLLUP (r_name, n_name)",
)

# -- other bit strings -----------------------------------------------------------------------------------------------

# 24-bit keys: protocol (8 bits) and destination port (16 bits); well-known ports share the prefix of six zero bits.
_SERVICES = "VALUES (6 * 65536, 8, 1, 1), (17 * 65536, 8, 2, 2), (1 * 65536, 8, 3, 3), (6 * 65536, 14, 4, 4), (17 * 65536 + 53, 24, 5, 5), (6 * 65536 + 80, 24, 6, 6), (6 * 65536 + 443, 24, 7, 7)"


def _proto_port(s, d):
    p = s.sql(f"SELECT cast(base AS bigint) AS base, len, cast(seq AS bigint) AS seq, cast(value AS bigint) AS value FROM {_SERVICES} AS t(base, len, seq, value)")
    nodes = trie.collect_trie(p, 24)
    keys = evt(s, d).select("flow_id", (F.col("proto") * 65536 + F.col("dst_port")).alias("key"))
    by_trie = trie.label_trie(keys, "key", nodes, "by_trie", nbits=24)
    both = prefixmap.label_by_length(by_trie, "key", p, "by_length", 24)
    return both.groupBy("by_trie", "by_length").agg(F.count(F.lit(1)).alias("flows"))


_KEYED = f"""{EVT}, services(base, len, seq, value) AS ({_SERVICES}), k AS (SELECT flow_id, proto * 65536 + dst_port AS key FROM flow_evt),
    v AS (SELECT (SELECT value FROM services WHERE key >> (24 - len) = base >> (24 - len) ORDER BY len DESC LIMIT 1) AS value FROM k)"""
add("q_pm_proto_port", _proto_port, f"{_KEYED} SELECT value AS by_trie, value AS by_length, count(*) AS flows FROM v GROUP BY 1")
_SIGNS = "array_to_string(list_transform(embedding, lambda x: CASE WHEN x > 0 THEN '1' ELSE '0' END), '')"


def codes(s, d):
    signs = F.array_join(F.transform("embedding", lambda x: F.when(x > 0, "1").otherwise("0")), "")
    return fx.table(s, d, "embeddings").where("embedding is not null").select("vec_id", "label", signs.alias("code"))


def _bits(s, d):
    c = codes(s, d)
    stems = [c.where("vec_id % 3 = 0").groupBy(F.substring("code", 1, n).alias("bits")).agg(F.max("label").cast("long").alias("value")).withColumn("seq", F.lit(n)) for n in (2, 8, 16)]
    p = stems[0].unionByName(stems[1]).unionByName(stems[2])
    return prefixmap.longest_prefix_bits(c.select("vec_id", "code"), "code", p).select("vec_id", "value")


add(
    "q_pm_bitstring64",
    _bits,
    f"""WITH c AS (SELECT vec_id, label, {_SIGNS} AS code FROM embeddings WHERE embedding IS NOT NULL),
    p AS (SELECT code[1:n] AS bits, n, max(label) AS value FROM c, (VALUES (2), (8), (16)) AS t(n) WHERE vec_id % 3 = 0 GROUP BY 1, 2)
    SELECT vec_id, cast((SELECT value FROM p WHERE c.code[1:n] = bits ORDER BY n DESC LIMIT 1) AS bigint) AS value FROM c""",
)

# -- cost ------------------------------------------------------------------------------------------------------------


def _cost(s, d):
    nodes = trie.collect_trie(prefixes(s, d))
    walked = trie.label_trie(probes(s, d), "ip", nodes, steps="steps")
    cost = trie.trie_cost(nodes)
    return walked.agg(F.lit(cost["nodes"]).cast("long").alias("inner_nodes"), F.lit(cost["size_bytes"]).cast("long").alias("size_bytes"), F.round(F.avg("steps"), 6).alias("mean_steps"), F.max("steps").alias("max_steps"))


# An inner node at depth d is a start of d bits of some longer prefix; a walk takes one step for each inner node on its way.
_INNER = "inner_nodes AS (SELECT DISTINCT i AS depth, base >> (32 - i) AS k FROM prefixes, range(0, 32) AS t(i) WHERE len > i)"
add(
    "q_pm_cost",
    _cost,
    f"""{_PROBES}, {_INNER}, s AS (SELECT c_custkey, count(*) AS steps FROM probes JOIN inner_nodes ON ip >> (32 - depth) = k GROUP BY 1)
    SELECT (SELECT count(*) FROM inner_nodes) AS inner_nodes, 8 * (SELECT count(*) FROM inner_nodes) AS size_bytes, round(avg(steps), 6) AS mean_steps, max(steps) AS max_steps FROM s""",
)
add("q_pm_steps", lambda s, d: prefixmap.steps_to_leaf(prefixes(s, d), probes(s, d), "ip").groupBy("steps").agg(F.count(F.lit(1)).alias("probes")), f"{_PROBES}, {_INNER}, s AS (SELECT c_custkey, count(*) AS steps FROM probes JOIN inner_nodes ON ip >> (32 - depth) = k GROUP BY 1) SELECT steps, count(*) AS probes FROM s GROUP BY 1")
add(
    "q_pm_to_set",
    lambda s, d: ipset.ipset_count(ipset.ipset_from_ranges(prefixmap.label_ranges(leaves(s, d), dictionary(s, d).where("value < 30"), [f"NATION_{i}" for i in range(4)]), "nations"), 16).select("block", "n_members"),
    f"""{_leaves_sql('len * 1000000 + seq').replace('SELECT min(lo) AS lo', ', l AS (SELECT min(lo) AS lo').strip()} ),
    t AS (SELECT unnest(range(lo // 65536, hi // 65536 + 1)) AS block, lo, hi FROM l JOIN prefixes USING (value) WHERE label IN ('NATION_0', 'NATION_1', 'NATION_2', 'NATION_3'))
    SELECT block, cast(sum(least(hi, block * 65536 + 65535) - greatest(lo, block * 65536) + 1) AS bigint) AS n_members FROM t GROUP BY 1""",
)
QUERIES, ORACLES = BOOK.queries, BOOK.oracles
