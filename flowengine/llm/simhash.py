"""SimHash near-duplicates by a self-join of a binary trie.

Fingerprint: words of the lower-cased (A-Z) text, all runs of `shingle` words with repeats, XXH64 (seed 42) of
each; a bit is set where over half of the hashes have it. Distinct fingerprints form a binary trie by their bits
from the top. The self-join walks pairs of nodes at equal depth together, starting with the root and itself; a
step to children of unlike bits adds one to the pair's error, and a pair is given up once the error exceeds the
budget. Pairs of small nodes are compared at once.

The 64 bits are turned four ways, each with another quarter in front: of two fingerprints within three bits, some quarter is
equal. So each distinct fingerprint goes to four tries, whatever the size of the table, and a walk errs only behind the
leading quarter. Tasks hold the tries' subtrees of about `BLOCK` fingerprints; a subtree that is much larger is turned again by
quarters of its open bits (`LEVELS`), which makes four copies of its fingerprints alone.
Inside a task pairs are walked in chunks of bounded size, linked in a union-find, and only a spanning
forest leaves the task: copies of one text, or a crowd of near copies, never become all their pairs.

Defined results: null and empty texts, and texts of white space, have fingerprint zero and link like others; a text of
fewer words than a shingle hashes its whole word sequence; equal rows share a component; a null doc_id never names a
component unless all its ids are null; an empty table gives an empty result; other columns are ignored, or passed
through by `one_of_each`.
"""

from __future__ import annotations

import math
from collections.abc import Callable, Iterator
from fractions import Fraction
from itertools import accumulate

import numpy as np
import pandas as pd
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from flowengine.llm.common import fresh, materialise, only, raw_bytes, slices, word_hashes
from flowengine.llm.components import components

SHINGLE = 3
BUDGET = 3
#: Distinct fingerprints of a task on average at most; groups of more than HOT times as many go to the next level.
BLOCK, HOT = 16_384, 4
#: Equal leading bits at each level: a quarter of the bits that were open before.
LEVELS = (16, 28, 37)
LEAF = 8
CHUNK = 1 << 17
#: Keys of a leaf from which its own pairs are looked at around pivots.
CROWD = 256
#: Broadcast the ids of rows to drop up to so many; beyond it, shuffle.
BROADCAST_IDS = 500_000


def simhash(text: bytes, shingle: int = SHINGLE) -> int:
    """64-bit fingerprint of a text in UTF-8."""
    words = text.lower().split()
    n = len(words)
    if not n:
        return 0
    line = b" ".join(words)
    if n <= shingle:
        return xxhash.xxh64_intdigest(line, 42)
    ends = list(accumulate(map(len, words), lambda at, size: at + size + 1))
    starts = [0, *[e + 1 for e in ends[: n - shingle]]]
    digest = xxhash.xxh64_intdigest
    hashes = np.fromiter([digest(line[a:b], 42) for a, b in zip(starts, ends[shingle - 1 :], strict=True)], np.uint64, n - shingle + 1)
    ones = np.zeros(64, np.int64)
    for part in np.split(hashes, range(1 << 16, len(hashes), 1 << 16)):
        ones += np.unpackbits(part.view(np.uint8).reshape(-1, 8), axis=1, bitorder="little").sum(0, dtype=np.int64)
    bits = np.packbits((2 * ones > len(hashes)).astype(np.uint8), bitorder="little")
    return int(bits.view("<u8")[0])


def fingerprints(docs: DataFrame, shingle: int = SHINGLE) -> DataFrame:
    """doc_id, fp (the fingerprint's bits as a signed long)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in slices(batches, "text"):
            found = np.fromiter((simhash(x, shingle) for x in raw_bytes(batch.column(1))), np.uint64, batch.num_rows)
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(found.view(np.int64))], names=["doc_id", "fp"])

    return only(docs, "doc_id", "text").select(F.col("doc_id").cast("long"), "text").mapInArrow(run, "doc_id long, fp long")


class BinaryTrie:
    """Trie over sorted keys from bit `top` down to bit `bottom`; nodes hold ranges, leaves LEAF keys or no bits left.

    With `labels` a node whose keys all have one label knows it; two such nodes of one label need no walk."""

    def __init__(self, keys: np.ndarray, top: int, bottom: int = 64, labels: np.ndarray | None = None):
        self.keys = keys
        lo, hi, child = [np.array([0])], [np.array([len(keys)])], []
        at = 1
        for depth in range(top, bottom):
            a, b = lo[-1], hi[-1]
            bit = np.uint64(1 << (63 - depth))
            # Keys of a node agree above this bit, so those with the bit set are its upper part.
            ones = np.r_[0, np.cumsum((keys & bit) != 0)]
            middle = b - (ones[b] - ones[a])
            inner = b - a > LEAF
            left, right = inner & (middle > a), inner & (middle < b)
            number = np.full((2, len(a)), -1)
            both = np.stack([left, right], 1).ravel()
            ids = np.where(both, at + np.cumsum(both) - 1, -1).reshape(-1, 2)
            number[0], number[1] = ids[:, 0], ids[:, 1]
            child.append(number)
            if not both.any():
                break
            at += int(both.sum())
            lo.append(np.stack([a, middle], 1).ravel()[both])
            hi.append(np.stack([middle, b], 1).ravel()[both])
        else:
            child.append(np.full((2, len(lo[-1])), -1))
        self.lo, self.hi, self.child = np.concatenate(lo), np.concatenate(hi), np.concatenate(child[: len(lo)], axis=1)
        self.depth = top + np.repeat(np.arange(len(lo)), [len(x) for x in lo])
        if labels is not None and len(keys):
            changes = np.r_[0, np.cumsum(labels[1:] != labels[:-1])]
            self.label = np.where(changes[self.lo] == changes[self.hi - 1], labels[self.lo], -1)


class Forest:
    """Union-find over positions with vectorised rounds; keeps the smallest position as root."""

    def __init__(self, n: int):
        self.parent = np.arange(n)

    def roots(self, x: np.ndarray) -> np.ndarray:
        root = self.parent[x]
        while True:
            up = self.parent[root]
            if np.array_equal(up, root):
                return root
            root = up

    def link(self, x: np.ndarray, y: np.ndarray) -> None:
        while len(x):
            a, b = self.roots(x), self.roots(y)
            open_ = a != b
            x, y, a, b = x[open_], y[open_], a[open_], b[open_]
            np.minimum.at(self.parent, np.maximum(a, b), np.minimum(a, b))
        self.parent = self.roots(np.arange(len(self.parent)))


def walk_pairs(one: BinaryTrie, other: BinaryTrie, same: bool, error: int, budget: int, forest: Forest | None, shift: int, check: Callable | None = None, exact: int = 0) -> None:
    """Walk the node pairs of two tries (or of one with itself) and link in `forest` what differs in `budget` bits at most.

    `error` counts the differing bits above the tries; bits above depth `exact` must agree, where nodes are large enough to be
    walked there; `shift` is added to places in `other`; `check` (places of both sides to a mask) is a further condition on a pair."""
    stack = [(np.array([0]), np.array([0]), np.array([error]))] if len(one.keys) and len(other.keys) else []
    labelled = hasattr(one, "label") and hasattr(other, "label")
    while stack:
        a, b, e = stack.pop()
        if len(a) > CHUNK:
            stack += [(a[i : i + CHUNK], b[i : i + CHUNK], e[i : i + CHUNK]) for i in range(0, len(a), CHUNK)]
            continue
        if labelled:
            apart = (one.label[a] < 0) | (one.label[a] != other.label[b])
            a, b, e = a[apart], b[apart], e[apart]
        ca, cb = one.child[:, a], other.child[:, b]
        leaf = ((ca < 0).all(0)) | ((cb < 0).all(0))
        if leaf.any():
            _compare(one, other, a[leaf], b[leaf], shift, same, budget, forest, check)
        go = ~leaf
        if go.any():
            ca, cb, e, twin = ca[:, go], cb[:, go], e[go], (a[go] == b[go]) & same
            wrong = e + 1 + np.where(one.depth[a[go]] < exact, budget, 0)
            steps = [(ca[0], cb[0], e), (ca[1], cb[1], e), (ca[0], cb[1], wrong), (np.where(twin, -1, ca[1]), cb[0], wrong)]
            a, b, e = (np.concatenate([s[k] for s in steps]) for k in range(3))
            fit = (a >= 0) & (b >= 0) & (e <= budget)
            if fit.any():
                stack.append((a[fit], b[fit], e[fit]))


def near_forest(left: np.ndarray, right: np.ndarray | None, top: int, error: int, budget: int = BUDGET, exact: int = 0) -> tuple[np.ndarray, np.ndarray]:
    """Spanning forest of the links within `budget` bits between two blocks of distinct keys, or inside one (right None).

    `error` counts the bits in which the blocks' prefixes of `top` bits differ already; with `exact` leading bits only what agrees in them
    is surely linked. Returns (key, smaller linked key)."""
    one = BinaryTrie(np.sort(left), top)
    other = one if right is None else BinaryTrie(np.sort(right), top)
    keys = one.keys if right is None else np.concatenate([one.keys, other.keys])
    forest = Forest(len(keys))
    walk_pairs(one, other, right is None, error, budget, forest, 0 if right is None else len(left), exact=exact)
    moved = np.flatnonzero(forest.parent != np.arange(len(keys)))
    return keys[moved], keys[forest.parent[moved]]


def _compare(one: BinaryTrie, other: BinaryTrie, a: np.ndarray, b: np.ndarray, shift: int, same: bool, budget: int, forest: Forest | None, check: Callable | None) -> None:
    """All keys below the node pairs, a bounded number of comparisons at a time."""
    na, nb = one.hi[a] - one.lo[a], other.hi[b] - other.lo[b]
    if same:
        crowd = (a == b) & (na > CROWD)
        for node in a[crowd]:
            _crowd(np.arange(one.lo[node], one.hi[node]), one.keys, budget, forest, check)
        a, b, na, nb = a[~crowd], b[~crowd], na[~crowd], nb[~crowd]
    work = np.cumsum(na * nb)
    cuts = np.r_[0, np.flatnonzero(np.diff(work // (4 * CHUNK))) + 1, len(a)]
    for i, j in zip(cuts[:-1], cuts[1:], strict=True):
        # A pair of a leaf and a large node can exceed the bound alone: rows of the product are cut again.
        rows = np.repeat(np.arange(i, j), na[i:j])
        x = one.lo[a][rows] + np.arange(len(rows)) - np.repeat(np.cumsum(na[i:j]) - na[i:j], na[i:j])
        size = nb[rows]
        held = np.cumsum(size)
        parts = np.r_[0, np.flatnonzero(np.diff(held // (4 * CHUNK))) + 1, len(rows)]
        for u, v in zip(parts[:-1], parts[1:], strict=True):
            n = size[u:v]
            xs = np.repeat(x[u:v], n)
            ys = np.repeat(other.lo[b][rows[u:v]] - (np.cumsum(n) - n), n) + np.arange(int(n.sum()))
            near = np.bitwise_count(one.keys[xs] ^ other.keys[ys]) <= budget
            if same:
                near &= xs < ys
            _link(xs[near], ys[near], shift, forest, check)


def _link(xs: np.ndarray, ys: np.ndarray, shift: int, forest: Forest | None, check: Callable | None) -> None:
    if check is not None and len(xs):
        near = check(xs, ys)
        xs, ys = xs[near], ys[near]
    if len(xs) and forest is not None:
        forest.link(xs, ys + shift)


def _crowd(members: np.ndarray, keys: np.ndarray, budget: int, forest: Forest | None, check: Callable | None) -> None:
    """One large leaf: link all that are near a pivot, compare those with the rest, and go on with the rest.

    Members near the same pivot are connected already, so their pairs need no look."""

    def near(x: np.ndarray, y: np.ndarray) -> np.ndarray:
        out = np.bitwise_count(keys[x] ^ keys[y]) <= budget
        if check is not None:
            out[out] = check(x[out], y[out])
        return out

    while len(members) > 1:
        pivot, rest = members[0], members[1:]
        close = near(np.full(len(rest), pivot), rest)
        group, rest = rest[close], rest[~close]
        if len(group):
            if forest is not None:
                forest.link(np.full(len(group), pivot), group)
            step = max(1, 4 * CHUNK // len(group))
            for part in np.split(rest, range(step, len(rest), step)):
                x, y = np.repeat(part, len(group)), np.tile(group, len(part))
                hit = near(x, y)
                if hit.any() and forest is not None:
                    forest.link(x[hit], y[hit])
        members = rest


def _turned(rows: DataFrame, done: int) -> DataFrame:
    """Four copies of each row whose `key` has each quarter of the bits behind the first `done` in front of the others once; `path` tells them apart."""
    open_, step = 64 - done, (64 - done) // 4
    rest = F.shiftleft("key", done) if done else F.col("key")
    keys = []
    for k in range(4):
        turned = F.shiftleft(rest, k * step).bitwiseOR(F.shiftleft(F.shiftrightunsigned(rest, 64 - k * step), done)) if k else rest
        keys.append(F.shiftleft(F.shiftrightunsigned("key", open_), open_).bitwiseOR(F.shiftrightunsigned(turned, done)) if done else turned)
    rows = rows.select("fp", F.col("path").alias("before"), F.posexplode(F.array(*keys)).alias("turn", "key"))
    return rows.select("fp", (F.col("before") * 4 + F.col("turn")).alias("path"), "key")


def near_links(fps: DataFrame, budget: int = BUDGET, block: int = BLOCK) -> DataFrame:
    """a, b: links that connect what is within `budget` bits (three at most); `fps` has distinct fingerprints `fp`."""

    def walk(exact: int) -> Callable[[pd.DataFrame], pd.DataFrame]:
        def one(rows: pd.DataFrame) -> pd.DataFrame:
            keys = rows["key"].to_numpy(np.int64).view(np.uint64)
            order = np.argsort(keys)
            fp = rows["fp"].to_numpy(np.int64)[order]
            a, b = (fp[np.searchsorted(keys[order], x)] for x in near_forest(keys, None, 0, 0, budget, exact))
            return pd.DataFrame({"a": np.maximum(a, b), "b": np.minimum(a, b)})

        return one

    rows, done, largest, out = fps.select("fp", F.lit(0).alias("path"), F.col("fp").alias("key")), 0, fps.count(), None
    for level, exact in enumerate(LEVELS):
        rows = _turned(rows, done)
        bits = done + min(exact - done, max(0, math.ceil(math.log2(max(1, largest / block)))))
        rows = rows.withColumn("part", F.shiftrightunsigned("key", 64 - bits) if bits else F.lit(0).cast("long"))
        hot, now = None, rows
        if level + 1 < len(LEVELS):
            # The groups that are too large to walk: four times all rows, divided by the bound, at most.
            hot = rows.groupBy("path", "part").count().where(F.col("count") > HOT * block)
            hot = materialise(hot, "hot-groups")
            largest = hot.agg(F.max("count")).first()[0]
        if hot is not None and largest:
            marked = rows.join(F.broadcast(hot) if hot.count() <= BROADCAST_IDS else hot, ["path", "part"], "left")
            marked = materialise(marked, "turned-fingerprints")
            now, rows = marked.where("count is null"), marked.where("count is not null").select("fp", "path", "key")
        links = now.select("path", "part", "fp", "key").groupBy("path", "part").applyInPandas(walk(exact), "a long, b long")
        out = links if out is None else out.union(links)
        if hot is None or not largest:
            break
        done = exact
    return out


def near_duplicates(docs: DataFrame, shingle: int = SHINGLE, budget: int = BUDGET) -> DataFrame:
    """doc_id, fingerprint (16 hex digits), component_id (smallest doc_id reachable) of every row."""
    found = materialise(fingerprints(docs, shingle), "fingerprints")
    distinct = materialise(found.groupBy("fp").agg(F.min("doc_id").alias("first")), "distinct-fingerprints")
    rooted = components(near_links(distinct.select("fp"), budget))
    members = distinct.join(rooted.withColumnRenamed("node", "fp"), "fp")
    heads = members.groupBy("root").agg(F.min("first").alias("component_id"))
    linked = members.select("fp", "root").join(heads, "root").select("fp", "component_id")
    names = distinct.join(linked, "fp", "left").select("fp", F.coalesce("component_id", "first").alias("component_id"))
    names = materialise(names, "component-names")  # so that both sides of the join are shuffled, and a hot fingerprint can be split
    return found.join(names, "fp").select("doc_id", F.lower(F.lpad(F.hex("fp"), 16, "0")).alias("fingerprint"), "component_id")


# -- similarity of shingle sets ---------------------------------------------------------------------------------------

#: Words of a wide fingerprint (64 bits each). They travel with a row and are compared before a pair becomes a candidate.
WIDE = 8
#: Standard deviations that the differing bits may exceed what is expected: of sets under FEW shingles, which stray further, and of others.
FEW, STRAY = 128, (6, 5)
#: A table's key has four bytes of the wide fingerprint. Its first bits must agree, so many that about CELL sets share them; behind them TABLE_BUDGET bits may differ.
KEY_BYTES, TABLE_BUDGET, CELL = 4, 5, 1_024
#: Tables at least, and the share of pairs of just the similarity sought that may be in no table's candidates.
LEAST_TABLES, MISSED = 16, 1e-3
#: Distinct sets in one task on average, and at most; larger blocks are dealt to several tasks.
TASK_SETS, PART = 32_768, 65_536
#: Pairs that one copy of a set serves.
SERVED = 64
_ODD = np.uint64(0x9E3779B97F4A7C15)


def bit_apart(similarity: float) -> float:
    """Probability that a fingerprint bit differs between two large sets of this Jaccard similarity."""
    return math.acos(2 * similarity / (1 + similarity)) / math.pi


def wide_budgets(similarity: float) -> np.ndarray:
    """Bits in which wide fingerprints of sets with this Jaccard similarity may differ, small and other sets. What is let in too much is refused later."""
    p, n = bit_apart(similarity), 64 * WIDE
    return np.array([round(n * p + k * math.sqrt(n * p * (1 - p))) for k in STRAY])


def table_shape(n_sets: int, similarity: float) -> tuple[int, int]:
    """Equal leading bits of a table's keys, and the number of tables, for so many distinct sets."""
    exact = min(8 * KEY_BYTES - 2 * TABLE_BUDGET, max(0, math.ceil(math.log2(max(1, n_sets / CELL)))))
    p, rest = bit_apart(similarity), 8 * KEY_BYTES - exact
    found = (1 - p) ** exact * sum(math.comb(rest, k) * p**k * (1 - p) ** (rest - k) for k in range(TABLE_BUDGET + 1))
    return exact, max(LEAST_TABLES, math.ceil(math.log(MISSED) / math.log(1 - found)))


def table_bytes(tables: int) -> np.ndarray:
    """The bytes of the wide fingerprint that make each table's key: every sixteen tables use all bytes once."""
    each = 8 * WIDE // KEY_BYTES
    return np.concatenate([np.random.default_rng(k).permutation(8 * WIDE).reshape(-1, KEY_BYTES) for k in range(-(-tables // each))])[:tables]


def shingle_sets(texts: pa.Array, shingle: int) -> list[np.ndarray]:
    """Sorted distinct hashes of each lower-cased (A-Z) text's shingles; of the whole word sequence if it is shorter than one."""
    words, bounds = word_hashes(texts, lower=True)
    run = np.zeros(max(0, len(words) - shingle + 1), np.uint64)
    for k in range(shingle):
        run = (run ^ (run >> np.uint64(29))) * _ODD + words[k : k + len(run)]
    run = (run ^ (run >> np.uint64(32))) * _ODD
    out = []
    for lo, hi in zip(bounds[:-1], bounds[1:], strict=True):
        if hi - lo >= shingle:
            out.append(np.unique(run[lo : hi - shingle + 1]))
        else:
            out.append(np.array([xxhash.xxh64_intdigest(words[lo:hi].tobytes(), 42)][: hi - lo], np.uint64))
    return out


def wide_simhash(hashes: np.ndarray) -> bytes:
    """SimHash of a set of shingles in 64 x WIDE bits: each word mixes the shingles' hashes anew."""
    ones = np.zeros(64 * WIDE, np.int64)
    for lo in range(0, len(hashes), 2040):
        x = (hashes[lo : lo + 2040, None] + np.arange(1, WIDE + 1, dtype=np.uint64)) * _ODD
        x = (x ^ (x >> np.uint64(31))) * np.uint64(0xBF58476D1CE4E5B9)
        x ^= x >> np.uint64(29)
        bits = np.unpackbits(x.view(np.uint8), axis=1)
        for at in range(0, len(bits), 255):  # sums of so many bits fit a byte
            ones += bits[at : at + 255].sum(0, dtype=np.uint8)
    return np.packbits(2 * ones > len(hashes)).tobytes()


def set_digest(hashes: np.ndarray) -> bytes:
    return xxhash.xxh3_128_digest(hashes.tobytes())


def _walk(rows: pd.DataFrame, exact: int, similarity: float, visit: Callable) -> None:
    """Walk one block, across its two sides if it has two; `visit` gets the rows of candidate pairs (larger node first) and their differing bits.

    Rows of one component are no pair."""
    node, comp, sizes = (rows[c].to_numpy(np.int64) for c in ("node", "comp", "n"))
    key = (rows["key"].to_numpy(np.int64).astype(np.uint64) & np.uint64(0xFFFFFFFF)) << np.uint64(32)
    words = np.stack([rows[f"w{k}"].to_numpy(np.int64) for k in range(WIDE)], 1).view(np.uint64)  # bits of signed numbers are counted without sign
    upper = rows["upper"].to_numpy(bool)
    sides = [np.flatnonzero(x) for x in ((~upper, upper) if upper.any() and not upper.all() else (np.ones(len(rows), bool),))]
    # Equal keys by component, so that a component's share of them is one stretch.
    sides = [x[np.lexsort((node[x], comp[x], key[x]))] for x in sides]
    budgets = wide_budgets(similarity)

    def check(x: np.ndarray, y: np.ndarray) -> np.ndarray:
        x, y = left[x], right[y]
        same = comp[x] == comp[y]
        less = np.minimum(sizes[x], sizes[y])
        go = np.flatnonzero(~same & (less >= similarity * np.maximum(sizes[x], sizes[y]) - 1e-6))
        far = np.bitwise_count(words[x[go]] ^ words[y[go]]).sum(1, dtype=np.int64)
        near = far <= budgets[(less[go] >= FEW).astype(np.int64)]
        go, far = go[near], far[near]
        a, b = x[go], y[go]
        if len(a):
            visit(np.where(node[a] > node[b], a, b), np.where(node[a] > node[b], b, a), far)
        return same  # nodes that are connected stand for each other in no other pair

    left, right = sides[0], sides[-1]
    one = BinaryTrie(key[left], 0, 8 * KEY_BYTES, comp[left])
    if len(sides) == 1:
        walk_pairs(one, one, True, 0, TABLE_BUDGET, None, 0, check, exact)
    else:
        walk_pairs(one, BinaryTrie(key[right], 0, 8 * KEY_BYTES, comp[right]), False, 0, TABLE_BUDGET, None, 0, check, exact)


def _promising(rows: pd.DataFrame, exact: int, similarity: float) -> pd.DataFrame:
    """a, b, a_comp, b_comp, far: each node of a block with its nearest candidate and with its smallest one."""
    node, comp = (rows[c].to_numpy(np.int64) for c in ("node", "comp"))
    none = np.full(len(rows), -1)
    near, near_row, least_far, least_row = np.full(len(rows), 64 * WIDE + 1), none, none.copy(), none.copy()

    def visit(a: np.ndarray, b: np.ndarray, far: np.ndarray) -> None:
        for order, nearest in ((np.lexsort((node[b], far, a)), True), (np.lexsort((node[b], a)), False)):
            u, v, w = a[order], b[order], far[order]
            head = np.r_[True, u[1:] != u[:-1]]
            u, v, w = u[head], v[head], w[head]
            if nearest:
                better = w < near[u]
                near[u[better]], near_row[u[better]] = w[better], v[better]
            else:
                better = (least_row[u] < 0) | (node[v] < node[least_row[u]])
                least_far[u[better]], least_row[u[better]] = w[better], v[better]

    _walk(rows, exact, similarity, visit)
    has = np.flatnonzero(near_row >= 0)
    a, b, far = np.r_[has, has], np.r_[near_row[has], least_row[has]], np.r_[near[has], least_far[has]]
    return pd.DataFrame({"a": node[a], "b": node[b], "a_comp": comp[a], "b_comp": comp[b], "far": far})


def _involved(rows: pd.DataFrame, exact: int, similarity: float) -> pd.DataFrame:
    """The rows of a block that are in a candidate pair."""
    hit = np.zeros(len(rows), bool)

    def visit(a: np.ndarray, b: np.ndarray, far: np.ndarray) -> None:
        hit[a] = hit[b] = True

    _walk(rows, exact, similarity, visit)
    return rows[hit]


def _joined(rows: pd.DataFrame, exact: int, similarity: float, tables: int) -> pd.DataFrame:
    """a, b: links between components, from all candidate pairs of a block whose sets (`hashes`) are similar enough.

    A pair that an earlier table finds as well is left to it, and one whose components are linked by now needs no look."""
    least = Fraction(str(similarity))
    sets = [np.frombuffer(x, np.uint64) for x in rows["hashes"]]
    comps, place = np.unique(rows["comp"].to_numpy(np.int64), return_inverse=True)
    parent = list(range(len(comps)))
    piece = int(rows["piece"].iloc[0])
    wide = np.ascontiguousarray(np.stack([rows[f"w{k}"].to_numpy(np.int64) for k in range(WIDE)], 1)).view(np.uint8)
    earlier = np.ascontiguousarray(wide[:, table_bytes(tables)[:piece]]).view(">u4")[:, :, 0].astype(np.uint32)

    def top(i: int) -> int:
        while parent[i] != i:
            parent[i] = i = parent[parent[i]]
        return i

    def visit(a: np.ndarray, b: np.ndarray, far: np.ndarray) -> None:
        if piece:
            apart = earlier[a] ^ earlier[b]
            new = ~((apart >> np.uint32(32 - exact) == 0 if exact else apart >= 0) & (np.bitwise_count(apart) <= TABLE_BUDGET)).any(1)
            a, b, far = a[new], b[new], far[new]
        order = np.argsort(far, kind="stable")
        for x, y in zip(a[order].tolist(), b[order].tolist(), strict=True):
            u, v = top(place[x]), top(place[y])
            if u != v:
                one, other = (sets[x], sets[y]) if len(sets[x]) >= len(sets[y]) else (sets[y], sets[x])
                at = np.minimum(np.searchsorted(one, other), len(one) - 1)
                shared = int((one[at] == other).sum())
                if shared * least.denominator >= least.numerator * (len(one) + len(other) - shared):
                    parent[max(u, v)] = min(u, v)

    _walk(rows, exact, similarity, visit)
    linked = [(i, top(i)) for i in range(len(comps)) if parent[i] != i]
    return pd.DataFrame({"a": comps[[i for i, _ in linked]], "b": comps[[j for _, j in linked]]}, dtype=np.int64)


def _tables(distinct: DataFrame, exact: int, tables: int) -> DataFrame:
    """node, n, w0.., piece, key, block of each distinct set in every table; written once."""
    which = table_bytes(tables)
    names = ["node", "n", *[f"w{k}" for k in range(WIDE)], "keys"]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            wide = np.frombuffer(b"".join(batch.column(2).to_pylist()), np.uint8).reshape(-1, 8 * WIDE)
            keys = np.ascontiguousarray(wide[:, which]).view(">u4").astype(np.uint32).view(np.int32)
            words = wide.view(np.int64)
            lists = pa.FixedSizeListArray.from_arrays(pa.array(keys.ravel()), tables).cast(pa.list_(pa.int32()))
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), *[pa.array(np.ascontiguousarray(words[:, k])) for k in range(WIDE)], lists], names=names)

    schema = f"node long, n long, {', '.join(f'w{k} long' for k in range(WIDE))}, keys array<int>"
    keyed = distinct.select("node", "n", "wide").mapInArrow(run, schema)
    bits = min(exact, max(0, math.ceil(math.log2(max(1, distinct.count() / TASK_SETS)))))
    keyed = keyed.select(*names[:-1], F.posexplode("keys").alias("piece", "key"))
    return keyed.withColumn("block", F.shiftrightunsigned("key", 32 - bits) if bits else F.lit(0))


def _dealt(nodes: DataFrame) -> DataFrame:
    """`nodes` (piece, block, node, comp, ..) with low, high and upper: the task of a block, and the row's side there.

    A block of more than PART sets is dealt to pairs of parts. Sets of its largest component, whose own pairs need no look, are the upper side
    of tasks of their own (low -1), which meet the other sets of the block."""
    spark_blocks = nodes.groupBy("piece", "block").count().where(F.col("count") > PART)
    big = materialise(spark_blocks, "large-blocks")
    one = [F.lit(0).alias("low"), F.lit(0).alias("high"), F.lit(False).alias("upper")]
    n_big = big.count()
    if not n_big:
        return nodes.select("*", *one)
    small_list = n_big <= BROADCAST_IDS
    inside = nodes.join(F.broadcast(big) if small_list else big, ["piece", "block"], "left_semi")
    largest = inside.groupBy("piece", "block", "comp").agg(F.count(F.lit(1)).alias("members")).groupBy("piece", "block").agg(F.max(F.struct("members", "comp")).alias("top"))
    shape = big.join(largest, ["piece", "block"]).select(
        "piece", "block", F.col("top.comp").alias("crowd"), F.ceil(F.col("top.members") / PART).cast("int").alias("crowd_parts"),
        F.greatest(F.lit(1), F.ceil((F.col("count") - F.col("top.members")) / PART).cast("int")).alias("parts"),
    )
    shape = materialise(shape, "block-shapes")
    marked = nodes.join(F.broadcast(shape) if small_list else shape, ["piece", "block"], "left")
    in_crowd = F.col("comp") == F.col("crowd")
    mine = F.pmod(F.xxhash64("node"), F.when(in_crowd, F.col("crowd_parts")).otherwise(F.coalesce("parts", F.lit(1)))).cast("int")
    task = lambda low, high, upper: F.struct(low.cast("int").alias("low"), high.cast("int").alias("high"), upper.alias("upper"))
    rest = F.transform(F.sequence(F.lit(0), F.coalesce("parts", F.lit(1)) - 1), lambda w: task(F.least(F.col("mine"), w), F.greatest(F.col("mine"), w), F.col("mine") > w))
    against = F.transform(F.sequence(F.lit(0), F.col("crowd_parts") - 1), lambda w: task(F.lit(-1), w, F.lit(False)))
    tasks = F.when(F.col("crowd").isNull(), rest).when(in_crowd, F.array(task(F.lit(-1), F.col("mine"), F.lit(True)))).otherwise(F.concat(rest, against))
    return marked.withColumn("mine", mine).select(*nodes.columns, F.explode(tasks).alias("task")).select(*nodes.columns, "task.*")


def _verified(pairs: DataFrame, sets: DataFrame, similarity: float) -> DataFrame:
    """a_comp, b_comp of the pairs (a, b) whose shingle sets have this Jaccard similarity or more, by whole numbers.

    A pair travels with the set of its a to a copy of the set of its b, which serves SERVED pairs; the sets stream by."""
    least = Fraction(str(similarity))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held, own = None, np.zeros(0, np.uint64)
        for batch in batches:
            keep = []
            for a, b, part, hashes in zip(*[batch.column(k).to_pylist() for k in range(3)], batch.column(5), strict=True):
                other = np.frombuffer(hashes.as_buffer(), np.uint64) if hashes.is_valid else np.zeros(0, np.uint64)
                if a is None:
                    held, own = (b, part), other.copy()
                elif held != (b, part):
                    raise ValueError(f"no set of {b}")
                at = np.minimum(np.searchsorted(own, other), max(0, len(own) - 1))
                shared = int((own[at] == other).sum()) if len(own) else 0
                keep.append(a is not None and shared * least.denominator >= least.numerator * (len(own) + len(other) - shared))
            yield pa.RecordBatch.from_arrays([batch.column(3), batch.column(4)], names=["a", "b"]).filter(pa.array(keep, pa.bool_()))

    heads = materialise(pairs.groupBy("b").agg(F.ceil(F.count(F.lit(1)) / SERVED).cast("int").alias("parts")), "heads")
    hot = heads.where("parts > 1")
    with_parts = pairs.join(F.broadcast(hot) if hot.count() <= BROADCAST_IDS else hot, "b", "left").withColumn("parts", F.coalesce("parts", F.lit(1)))
    with_parts = with_parts.select("a", "b", F.pmod(F.xxhash64("a"), F.col("parts")).cast("int").alias("part"), "a_comp", "b_comp")
    ours = with_parts.join(sets.withColumnRenamed("node", "a"), "a").select("a", "b", "part", "a_comp", "b_comp", "hashes")
    none = F.lit(None).cast("long")
    theirs = heads.join(sets.withColumnRenamed("node", "b"), "b")
    theirs = theirs.select(none.alias("a"), "b", F.explode(F.sequence(F.lit(0), F.col("parts") - 1)).alias("part"), none.alias("a_comp"), none.alias("b_comp"), "hashes")
    together = ours.unionByName(theirs).repartition("b", "part").sortWithinPartitions("b", "part", F.col("a").asc_nulls_first())
    return together.mapInArrow(run, "a long, b long")


def similar_documents(docs: DataFrame, shingle: int = 5, similarity: float = 0.8) -> DataFrame:
    """doc_id, text_hash, component_id of every row with a doc_id: texts whose shingle sets have this Jaccard similarity or more are linked.

    64 bits are too few to tell such sets from others within a small error budget, so fingerprints are wide, and tables of 32 of their bits
    are tries: a pair is a candidate if in some table the first bits agree and the walk ends within its budget, the sizes allow the similarity,
    and the wide fingerprints differ in `wide_budgets(similarity)` bits at most. The number of equal bits grows with the table, so that
    a set is compared with about as many others at every size, and the number of tables follows from `MISSED`. Candidates are linked only
    if their shingle sets, made again from the texts, are similar enough.

    Sets of one component need no more comparison, so crowds are connected first: by equal keys in some tables, each set with the
    smallest such set; then by a walk of all tables, each set with its nearest and its smallest candidate. A second walk finds
    the sets that are in a candidate pair not connected by then, and their tasks compare all such pairs, set by set, and return links of
    components only: no table of pairs is made.

    A task holds the sets of the `PART` rows it has at most, which is its bound of memory."""
    spark = docs.sparkSession
    texts = only(docs, "doc_id", "text").select(F.col("doc_id").cast("long"), "text").where("doc_id is not null")
    texts = texts.withColumn("text_hash", F.xxhash64("text"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in slices(batches, "text"):
            sets = shingle_sets(batch.column(1), shingle)
            columns = [pa.array([set_digest(x) for x in sets], pa.binary()), pa.array(map(len, sets), pa.int64()), pa.array([wide_simhash(x) for x in sets], pa.binary())]
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(2), *columns], names=["doc_id", "text_hash", "digest", "n", "wide"])

    def sets_of(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in slices(batches, "text"):
            sets = shingle_sets(batch.column(0), shingle)
            yield pa.RecordBatch.from_arrays([pa.array([set_digest(x) for x in sets], pa.binary()), pa.array([x.tobytes() for x in sets], pa.binary())], names=["digest", "hashes"])

    found = materialise(texts.mapInArrow(run, "doc_id long, text_hash long, digest binary, n long, wide binary"), "wide-fingerprints")
    distinct = found.groupBy("digest").agg(F.min("doc_id").alias("first"), F.first("n").alias("n"), F.first("wide").alias("wide"))
    distinct = materialise(distinct.withColumn("node", F.monotonically_increasing_id()), "distinct-sets")
    exact, tables = table_shape(distinct.count(), similarity)
    tabled = materialise(_tables(distinct, exact, tables), "tables")
    rooted, sets = spark.createDataFrame([], "node long, root long"), None

    def with_sets(nodes: DataFrame) -> DataFrame:
        """node, hashes of the given nodes and those before."""
        nonlocal sets
        wanted = nodes.distinct() if sets is None else nodes.distinct().join(sets.select("node"), "node", "left_anti")
        wanted = materialise(distinct.join(wanted, "node").select("node", "digest", "first"), "candidate-nodes")
        ids = wanted.select(F.col("first").alias("doc_id")).distinct()
        made = texts.join(F.broadcast(ids) if wanted.count() <= BROADCAST_IDS else ids, "doc_id", "left_semi").select("text").mapInArrow(sets_of, "digest binary, hashes binary")
        # Rows of one doc_id may hold several texts, and texts of equal sets may repeat.
        made = materialise(made.join(wanted, "digest").groupBy("node").agg(F.first("hashes").alias("hashes")), "candidate-sets")
        sets = made if sets is None else sets.unionByName(made)
        return sets

    def grown(links: DataFrame) -> DataFrame:
        """node, root of all links so far. What links is components, so that a crowd's many links to one more set are one."""
        joined = components(materialise(links.distinct(), "similar-pairs"))
        joined = materialise(joined.select(F.col("node").alias("comp"), F.col("root").alias("to")), "joined-components")
        old = rooted.join(joined, rooted["root"] == joined["comp"], "left").select("node", F.coalesce("to", "root").alias("root"))
        new = joined.join(rooted, rooted["node"] == joined["comp"], "left_anti").select(F.col("comp").alias("node"), F.col("to").alias("root"))
        return materialise(old.union(new), "similar-components")

    def verified(pairs: DataFrame) -> DataFrame:
        return grown(_verified(pairs, with_sets(pairs.select(F.col("a").alias("node")).union(pairs.select("b"))), similarity))

    def dealt() -> DataFrame:
        nodes = tabled.join(rooted, "node", "left").withColumn("comp", F.coalesce("root", "node")).drop("root")
        return _dealt(nodes)

    task = ["piece", "block", "low", "high"]
    promising = lambda rows: _promising(rows, exact, similarity)
    involved = lambda rows: _involved(rows, exact, similarity)
    joined = lambda rows: _joined(rows, exact, similarity, tables)

    # Crowds: each set with the smallest one that has an equal key.
    keyed = tabled.where(F.col("piece") < LEAST_TABLES).select("piece", "key", "node")
    least = materialise(keyed.groupBy("piece", "key").agg(F.min("node").alias("b"), F.count(F.lit(1)).alias("n")).where("n > 1").drop("n"), "equal-keys")
    equal = keyed.join(least, ["piece", "key"]).where("b < node").groupBy(F.col("node").alias("a")).agg(F.min("b").alias("b"))
    rooted = verified(materialise(equal.select("a", "b", F.col("a").alias("a_comp"), F.col("b").alias("b_comp")), "equal-candidates"))
    # Each set with the nearest and the smallest of its candidates in all tables.
    pairs = dealt().groupBy(*task).applyInPandas(promising, "a long, b long, a_comp long, b_comp long, far long")
    chosen = pairs.groupBy("a").agg(F.min_by(F.struct("b", "a_comp", "b_comp"), F.struct("far", "b")).alias("x"), F.min_by(F.struct("b", "a_comp", "b_comp"), "b").alias("y"))
    chosen = chosen.select("a", F.explode(F.array_distinct(F.array("x", "y"))).alias("z")).select("a", "z.*")
    rooted = verified(materialise(chosen, "candidate-pairs"))
    # All pairs that are not connected by now: the sets of such pairs go to the tasks that find them.
    left = dealt()
    left = materialise(left.groupBy(*task).applyInPandas(involved, left.schema), "involved")
    last = left.join(with_sets(left.select("node")), "node").groupBy(*task).applyInPandas(joined, "a long, b long")
    rooted = grown(last)
    nodes = distinct.join(rooted, "node", "left").withColumn("comp", F.coalesce("root", "node"))
    heads = nodes.groupBy("comp").agg(F.min("first").alias("component_id"))
    names = materialise(nodes.join(heads, "comp").select("digest", "component_id"), "similar-names")
    return found.join(names, "digest").select("doc_id", "text_hash", "component_id")


def one_of_each(docs: DataFrame, shingle: int = 5, similarity: float = 0.8) -> DataFrame:
    """The rows of `docs` whose doc_id is its component's id, with their own columns; rows without an id stay.

    Where a doc_id occurs with several texts, each row goes or stays by its own text."""
    gone = similar_documents(docs, shingle, similarity).where("doc_id <> component_id").select("doc_id", "text_hash").distinct()
    gone = materialise(gone, "near-copies")
    name, text = fresh(docs, "_near_id"), fresh(docs, "_near_text")
    gone = gone.withColumnRenamed("doc_id", name).withColumnRenamed("text_hash", text)
    few = gone.count() <= BROADCAST_IDS
    return docs.join(F.broadcast(gone) if few else gone, (F.col("doc_id").cast("long") == F.col(name)) & (F.xxhash64("text") == F.col(text)), "left_anti")
