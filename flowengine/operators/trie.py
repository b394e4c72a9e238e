"""The binary trie itself, as an array of node pairs, with scalar and vectorised walks.

A node is two unsigned 32-bit numbers, one for each child. With the top bit clear the number is the child's place in the
array; with it set, the child is a leaf and the lower 31 bits are its value. Values 0 to 2^31 - 2 are free for use; the last
one stands for 'no value'. Bits are read from the most significant one.
"""

from __future__ import annotations

from collections.abc import Iterable

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

LEAF = 1 << 31
NONE = LEAF - 1
#: Nodes that one map may have when it is built on the driver (8 bytes each).
MOST_NODES = 50_000_000


def build_trie(prefixes: Iterable[tuple[int, int, int]], nbits: int = 32) -> np.ndarray:
    """Array (n, 2) of uint32 from (base, len, value) in the order of insertion: a later prefix replaces what it covers."""
    nodes: list[list[int]] = [[LEAF | NONE, LEAF | NONE]]
    whole = LEAF | NONE  # the value of the empty prefix, kept in both children of the root
    for base, length, value in prefixes:
        if not 0 <= value < NONE:
            raise ValueError("a value has 31 bits, and the last one is taken")
        if length == 0:
            whole = LEAF | value
            nodes[:] = [[whole, whole]]
            continue
        at = 0
        for depth in range(length - 1):
            side = (base >> (nbits - 1 - depth)) & 1
            child = nodes[at][side]
            if child & LEAF:
                nodes.append([child, child])  # an inner node whose halves keep the leaf's value
                nodes[at][side] = child = len(nodes) - 1
                if child >= MOST_NODES:
                    raise ValueError("too many nodes for one map; use the leaf table")
            at = child
        nodes[at][(base >> (nbits - length)) & 1] = LEAF | value
    return _compact(nodes)


def _compact(nodes: list[list[int]]) -> np.ndarray:
    """Leave out nodes that a shorter prefix cut off, in breadth-first order."""
    place, order = {0: 0}, [0]
    for at in order:
        for child in nodes[at]:
            if not child & LEAF:
                place[child] = len(order)
                order.append(child)
    out = np.empty((len(order), 2), np.uint32)
    for new, old in enumerate(order):
        out[new] = [c if c & LEAF else place[c] for c in nodes[old]]
    return out


def lookup_scalar(nodes: np.ndarray, key: int, nbits: int = 32) -> tuple[int | None, int]:
    """(value or None, steps) of one key; at most nbits steps."""
    at = steps = 0
    while True:
        child = int(nodes[at, (key >> (nbits - 1 - steps)) & 1])
        steps += 1
        if child & LEAF:
            value = child & NONE
            return (None if value == NONE else value), steps
        at = child


def lookup_batch(nodes: np.ndarray, high: np.ndarray, low: np.ndarray | None = None, nbits: int = 32) -> tuple[np.ndarray, np.ndarray]:
    """Values (NONE where there is none) and steps of many keys at once; keys above 64 bits come as high and low words."""
    at = np.zeros(len(high), np.int64)
    value, steps = np.full(len(high), NONE, np.int64), np.zeros(len(high), np.int64)
    walking = np.arange(len(high))
    for depth in range(nbits):
        if not len(walking):
            break
        if low is None:
            bit = (high[walking] >> np.uint64(nbits - 1 - depth)) & np.uint64(1)
        else:
            word = high if depth < nbits - 64 else low
            bit = (word[walking] >> np.uint64((nbits - 1 - depth) % 64)) & np.uint64(1)
        child = nodes[at[walking], bit.astype(np.int64)].astype(np.int64)
        leaf = child >= LEAF
        done = walking[leaf]
        value[done], steps[walking] = child[leaf] & NONE, depth + 1
        walking = walking[~leaf]
        at[walking] = child[~leaf]
    return value, steps


def collect_trie(prefixes: DataFrame, nbits: int = 32, limit: int = 1_000_000) -> np.ndarray:
    """Build on the driver from (base, len, seq, value) in order of seq, for maps of at most `limit` prefixes."""
    rows = prefixes.select("base", "len", "value").orderBy("seq").limit(limit + 1).collect()
    if len(rows) > limit:
        raise ValueError(f"more than {limit} prefixes: use build_leaves")
    return build_trie([(r.base, r.len, r.value) for r in rows], nbits)


def label_trie(df: DataFrame, column: str, nodes: np.ndarray, name: str = "value", steps: str | None = None, nbits: int = 32) -> DataFrame:
    """`df` with the value of its key by a vectorised walk in Arrow batches; the node array is broadcast."""
    held = df.sparkSession.sparkContext.broadcast(nodes)

    @F.pandas_udf("struct<value: long, steps: int>")
    def walk(keys: pd.Series) -> pd.DataFrame:
        known = keys.notna().to_numpy()
        value, n = lookup_batch(held.value, keys.fillna(0).to_numpy(np.int64).view(np.uint64), None, nbits)
        return pd.DataFrame({"value": pd.Series(value).where(known & (value != NONE)).astype("Int64"), "steps": pd.Series(n, dtype="int32")})

    out = df.withColumn("_walk", walk(F.col(column)))
    out = out.withColumn(name, F.col("_walk.value"))
    return (out.withColumn(steps, F.col("_walk.steps")) if steps else out).drop("_walk")


def trie_cost(nodes: np.ndarray) -> dict[str, int]:
    leaves = int((nodes >= LEAF).sum())
    return {"nodes": len(nodes), "leaves": leaves, "size_bytes": 8 * len(nodes)}


def to_node_table(spark, nodes: np.ndarray) -> DataFrame:
    """(node, left, right) with signed 32-bit children, as the array is stored."""
    rows = nodes.view(np.int32)
    return spark.createDataFrame(pd.DataFrame({"node": np.arange(len(rows)), "left_child": rows[:, 0], "right_child": rows[:, 1]}))


def from_node_table(table: DataFrame) -> np.ndarray:
    rows = table.orderBy("node").collect()
    return np.array([[r.left_child, r.right_child] for r in rows], np.int32).view(np.uint32)
