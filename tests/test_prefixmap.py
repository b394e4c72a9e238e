"""Prefix maps: leaf table, trie walk, per-length joins and the rule itself must agree."""

import random

import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from flowengine.operators import prefixmap, trie


def rule(prefixes, key, nbits, last=False):
    fit = [(n if last else (length, n), value) for n, (base, length, value) in enumerate(prefixes) if key >> (nbits - length) == base >> (nbits - length)]
    return max(fit)[1] if fit else None


def random_map(rng, nbits, n):
    out = []
    for value in range(n):
        length = rng.randint(0, nbits)
        out.append((rng.getrandbits(nbits) >> (nbits - length) << (nbits - length), length, value))
    return out


@settings(max_examples=150, deadline=None)
@given(st.integers(0, 10**9), st.integers(0, 12))
def test_trie_is_last_insertion(seed, n):
    prefixes = random_map(random.Random(seed), 8, n)
    nodes = trie.build_trie(prefixes, 8)
    for key in range(256):
        value, steps = trie.lookup_scalar(nodes, key, 8)
        assert value == rule(prefixes, key, 8, last=True)
        assert 1 <= steps <= 8
    values, steps = trie.lookup_batch(nodes, np.arange(256, dtype=np.uint64), None, 8)
    assert [None if v == trie.NONE else v for v in values] == [rule(prefixes, k, 8, last=True) for k in range(256)]


@settings(max_examples=80, deadline=None)
@given(st.integers(0, 10**9))
def test_sorted_insertion_is_longest_match(seed):
    prefixes = sorted(random_map(random.Random(seed), 8, 10), key=lambda p: p[1])
    nodes = trie.build_trie(prefixes, 8)
    assert [trie.lookup_scalar(nodes, k, 8)[0] for k in range(256)] == [rule(prefixes, k, 8) for k in range(256)]


def test_rules_differ_on_unsorted_input():
    specific_first = [(0b10100000, 3, 1), (0b10000000, 1, 2)]
    assert trie.lookup_scalar(trie.build_trie(specific_first, 8), 0b10100001, 8)[0] == 2
    assert trie.lookup_scalar(trie.build_trie(specific_first[::-1], 8), 0b10100001, 8)[0] == 1


def test_node_encoding():
    nodes = trie.build_trie([(0, 1, 5), (0b11 << 30, 2, 7)])
    assert nodes.dtype == np.uint32 and nodes.shape == (2, 2)
    assert nodes[0, 0] == trie.LEAF | 5 and nodes[0, 1] == 1  # a leaf with its value, then a child's place
    assert nodes[1, 0] == trie.LEAF | trie.NONE and nodes[1, 1] == trie.LEAF | 7
    with pytest.raises(ValueError):
        trie.build_trie([(0, 1, trie.NONE)])


@pytest.mark.parametrize("rule_name", ["longest", "last"])
def test_leaves_agree_with_rule(spark, rule_name):
    rng = random.Random(3)
    prefixes = []
    for value in range(60):
        length = rng.choice([0, 1, 3, 6, 8, 9, 12, 16, 20, 24, 30, 32])
        base = (167772160 + rng.getrandbits(22) if rng.random() < 0.7 else rng.getrandbits(32)) >> (32 - length) << (32 - length)
        prefixes.append((base, length, value, value))
    rng.shuffle(prefixes)
    prefixes = [(b, n, i, v) for i, (b, n, _, v) in enumerate(prefixes)]
    df = spark.createDataFrame(prefixes, "base long, len int, seq long, value long")
    leaves = prefixmap.build_leaves(df, rule_name)
    rows = sorted(leaves.collect())
    assert all(a.hi < b.lo for a, b in zip(rows, rows[1:], strict=False))
    assert all(a.hi + 1 < b.lo or a.value != b.value for a, b in zip(rows, rows[1:], strict=False))
    keys = {k for b, n, _, _ in prefixes for k in (b, b + (1 << (32 - n)) - 1, max(0, b - 1), min((1 << 32) - 1, b + (1 << (32 - n))))}
    probes = spark.createDataFrame([(k,) for k in sorted(keys)], "ip long")
    want = {k: rule([(b, n, v) for b, n, _, v in prefixes], k, 32, rule_name == "last") for k in keys}
    assert {r.ip: r.value for r in prefixmap.label_join(probes, "ip", leaves).collect()} == want
    assert {r.ip: r.value for r in prefixmap.label_join(probes, "ip", leaves, broadcast=False).collect()} == want
    if rule_name == "longest":
        assert {r.ip: r.value for r in prefixmap.label_by_length(probes, "ip", df).collect()} == want
        nodes = trie.build_trie([(b, n, v) for b, n, _, v in sorted(prefixes, key=lambda p: (p[1], p[2]))])
        walked = trie.label_trie(probes, "ip", nodes, steps="steps").collect()
        assert {r.ip: r.value for r in walked} == want
        assert max(r.steps for r in walked) <= 32
        assert {r.ip: r.steps for r in prefixmap.steps_to_leaf(df.where("len > 0"), probes, "ip").collect()} == {r.ip: r.steps for r in walked}


def test_wide_keys():
    rng = random.Random(5)
    for nbits in (24, 64, 128):
        prefixes = sorted(random_map(rng, nbits, 40), key=lambda p: p[1])
        nodes = trie.build_trie(prefixes, nbits)
        keys = [b for b, _, _ in prefixes] + [rng.getrandbits(nbits) for _ in range(50)]
        high = np.array([k >> 64 if nbits == 128 else k for k in keys], np.uint64)
        low = np.array([k & ((1 << 64) - 1) for k in keys], np.uint64) if nbits == 128 else None
        values, steps = trie.lookup_batch(nodes, high, low, nbits)
        assert [None if v == trie.NONE else v for v in values] == [rule(prefixes, k, nbits) for k in keys]
        assert steps.max() <= nbits


def test_empty_map_and_default(spark):
    none = spark.createDataFrame([], "base long, len int, seq long, value long")
    leaves = prefixmap.build_leaves(none)
    assert prefixmap.label_join(spark.createDataFrame([(1,)], "ip long"), "ip", leaves, default=-1).first()["value"] == -1
    assert trie.lookup_scalar(trie.build_trie([]), 7)[0] is None


def test_lookup_does_not_shuffle_facts(spark):
    leaves = spark.createDataFrame([(0, 100, 1)], "lo long, hi long, value long")
    plan = prefixmap.label_join(spark.range(10).withColumnRenamed("id", "ip"), "ip", leaves)._jdf.queryExecution().executedPlan().toString()
    assert "BroadcastHashJoin" in plan and "hashpartitioning" not in plan


def test_node_table_round_trip(spark):
    nodes = trie.build_trie([(0, 3, 1), (1 << 31, 1, 2)])
    assert (trie.from_node_table(trie.to_node_table(spark, nodes)) == nodes).all()
    assert trie.trie_cost(nodes)["size_bytes"] == 8 * len(nodes)


def test_wide_prefixes_of_odd_lengths(spark):
    """128-bit lookup at lengths that end inside a byte, against whole-number arithmetic."""
    rng = random.Random(11)
    table = [(rng.getrandbits(128) >> (128 - n) << (128 - n), n, k) for k, n in enumerate([1, 3, 8, 9, 47, 64, 65, 127, 128] * 3)]
    asked = [base | rng.getrandbits(128 - n) if n < 128 else base for base, n, _ in table] + [rng.getrandbits(128) for _ in range(20)]
    prefixes = spark.createDataFrame([(bytearray(b.to_bytes(16, "big")), n, k, k) for b, n, k in table], "base binary, len int, seq long, value long")
    rows = spark.createDataFrame([(i, bytearray(a.to_bytes(16, "big"))) for i, a in enumerate(asked)] + [(-1, None)], "id long, ip binary")
    got = {r.id: r.value for r in prefixmap.label_by_length(rows, "ip", prefixes, nbits=128).collect()}
    fits = lambda a: [(n, k) for b, n, k in table if a >> (128 - n) == b >> (128 - n)]
    assert got == {-1: None} | {i: max(fits(a))[1] if fits(a) else None for i, a in enumerate(asked)}
