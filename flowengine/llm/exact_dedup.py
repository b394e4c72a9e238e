"""Exact duplicates with counting quotient filters.

Each task builds counting quotient filters of its texts' 64-bit fingerprints: a fingerprint is split
into a quotient, which names a slot, and a remainder, which is kept sorted in the run of that slot, with
a counter beside it. Filters of one block of quotients merge losslessly, because merging is a merge of
sorted remainders in which counters add up. Only fingerprints whose merged counter exceeds one go on to
verification over all bytes of the text (SHA-256 and byte length), which separates colliding fingerprints.

Defined results: a null text counts as empty; empty texts equal each other; equal rows (same doc_id and
text) form a group of which one row stays; an empty table gives an empty result; other columns are ignored
and passed on unchanged by `drop_exact_copies`.
"""

from __future__ import annotations

import hashlib
import math
import struct
from collections.abc import Iterable, Iterator
from dataclasses import dataclass
from itertools import groupby
from operator import itemgetter

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from flowengine.llm.common import fresh, materialise, only, raw_bytes, slices

#: Quotient slots of one block at large sizes, as a power of two; a merged block is some 8 MB then.
BLOCK_SLOT_BITS = 20
#: Blocks at small sizes, as a power of two.
LEAST_BLOCK_BITS = 6
#: Keys of the filters that a task holds at once.
BUILD_KEYS = 2_000_000
#: Broadcast the table of copied texts up to so many groups (about 60 bytes each); beyond it, shuffle.
BROADCAST_GROUPS = 500_000
#: Quotient bits, remainder bits, bytes of a step, keys, counters above one.
_HEAD = struct.Struct("<BBBxII")


@dataclass
class CountingQuotientFilter:
    """Immutable filter: occupied slots, run ends, sorted remainders, counters."""

    quotient_bits: int
    remainder_bits: int
    quotients: np.ndarray
    remainders: np.ndarray
    counts: np.ndarray

    @classmethod
    def of(cls, keys: np.ndarray, quotient_bits: int, remainder_bits: int, counts: np.ndarray | None = None) -> CountingQuotientFilter:
        """From keys of quotient_bits + remainder_bits bits, in any order, repeats included."""
        order = np.argsort(keys, kind="stable")
        keys = keys[order]
        weights = np.ones(len(keys), np.int64) if counts is None else counts[order]
        first = np.flatnonzero(np.r_[True, keys[1:] != keys[:-1]]) if len(keys) else np.zeros(0, np.int64)
        total = np.add.reduceat(weights, first) if len(keys) else weights
        keys = keys[first]
        low = np.uint64((1 << remainder_bits) - 1)
        return cls(quotient_bits, remainder_bits, keys >> np.uint64(remainder_bits), keys & low, total)

    def keys(self) -> np.ndarray:
        return (self.quotients << np.uint64(self.remainder_bits)) | self.remainders

    def dump(self) -> bytes:
        """Occupied slots, run ends, packed remainders, then counters above one as (place, count).

        The slots are a bitmap where that is shorter, and steps from one occupied slot to the next otherwise, so that a filter's size
        follows its keys and not its slots."""
        slots = self.quotients[np.r_[True, self.quotients[1:] != self.quotients[:-1]]] if len(self.quotients) else self.quotients
        steps = np.diff(slots, prepend=np.uint64(0))
        step = next(k for k in (1, 2, 4, 8) if not len(steps) or int(steps.max()) < 1 << (8 * k))
        if step * len(steps) <= (1 << self.quotient_bits) + 7 >> 3:
            occupied = steps.astype(f"<u{step}").tobytes()
        else:
            step, bits = 0, np.zeros(1 << self.quotient_bits, np.uint8)
            bits[slots.astype(np.int64)] = 1
            occupied = np.packbits(bits).tobytes()
        ends = np.r_[self.quotients[1:] != self.quotients[:-1], True].astype(np.uint8) if len(self.quotients) else np.zeros(0, np.uint8)
        width = (self.remainder_bits + 7) // 8
        packed = self.remainders.astype("<u8").view(np.uint8).reshape(-1, 8)[:, :width]
        many = np.flatnonzero(self.counts > 1)
        head = _HEAD.pack(self.quotient_bits, self.remainder_bits, step, len(self.remainders), len(many))
        extra = np.stack([many, self.counts[many]]).astype("<i8")
        return b"".join([head, occupied, np.packbits(ends).tobytes(), np.ascontiguousarray(packed).tobytes(), extra.tobytes()])

    @classmethod
    def load(cls, raw: bytes) -> CountingQuotientFilter:
        q, r, step, n, many = _HEAD.unpack_from(raw)
        width, tail = (r + 7) // 8, len(raw) - 16 * many - n * ((r + 7) // 8)
        extra = np.frombuffer(raw, "<i8", 2 * many, len(raw) - 16 * many).reshape(2, many)
        ends = np.unpackbits(np.frombuffer(raw, np.uint8, n + 7 >> 3, tail - (n + 7 >> 3)), count=n)
        if step:
            slots = np.cumsum(np.frombuffer(raw, f"<u{step}", int(ends.sum()), _HEAD.size).astype(np.uint64))
        else:
            slots = np.flatnonzero(np.unpackbits(np.frombuffer(raw, np.uint8, (1 << q) + 7 >> 3, _HEAD.size), count=1 << q))
        wide = np.zeros((n, 8), np.uint8)
        wide[:, :width] = np.frombuffer(raw, np.uint8, n * width, tail).reshape(n, width)
        counts = np.ones(n, np.int64)
        counts[extra[0]] = extra[1]
        run = np.cumsum(ends) - ends
        return cls(q, r, slots[run].astype(np.uint64), wide.view("<u8").reshape(n).astype(np.uint64), counts)

    def merged(self, other: CountingQuotientFilter) -> CountingQuotientFilter:
        """Lossless: the other filter's sorted remainders are dealt into this one's runs, and counters of equal keys add up."""
        keys, more = self.keys(), other.keys()
        at = np.searchsorted(keys, more)
        known = at < len(keys)
        known[known] = keys[at[known]] == more[known]
        counts = self.counts.copy()
        counts[at[known]] += other.counts[known]
        keys, counts = np.insert(keys, at[~known], more[~known]), np.insert(counts, at[~known], other.counts[~known])
        low = np.uint64((1 << self.remainder_bits) - 1)
        return CountingQuotientFilter(self.quotient_bits, self.remainder_bits, keys >> np.uint64(self.remainder_bits), keys & low, counts)

    @classmethod
    def merge(cls, filters: Iterable[CountingQuotientFilter]) -> CountingQuotientFilter:
        """Merge filters as they come: like sizes first, so that each key is moved a logarithmic number of times."""
        held: list[CountingQuotientFilter] = []
        for one in filters:
            held.append(one)
            while len(held) > 1 and len(held[-2].counts) <= 2 * len(held[-1].counts):
                last = held.pop()
                held[-1] = held[-1].merged(last)
        while len(held) > 1:
            last = held.pop()
            held[-1] = held[-1].merged(last)
        return held[0]


def _digests(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in slices(batches, "text"):
        texts = [x.lower() for x in raw_bytes(batch.column(1))]
        yield pa.RecordBatch.from_arrays(
            [
                batch.column(0),
                pa.array(np.fromiter((xxhash.xxh3_64_intdigest(x) for x in texts), np.uint64, len(texts)).view(np.int64)),
                pa.array([hashlib.sha256(x).digest() for x in texts], pa.binary()),
                pa.array([len(x) for x in texts], pa.int64()),
            ],
            names=["doc_id", "fp", "sha", "n_bytes"],
        )


def digest_table(docs: DataFrame) -> DataFrame:
    """doc_id, fp, sha, n_bytes of each lower-cased (A-Z) text, written once; `row` tells equal rows apart."""
    found = only(docs, "doc_id", "text").select(F.col("doc_id").cast("long"), "text")
    found = found.mapInArrow(_digests, "doc_id long, fp long, sha binary, n_bytes long")
    return materialise(found.withColumn("row", F.monotonically_increasing_id()), "digests")


def repeated_fingerprints(digests: DataFrame, n_rows: int) -> DataFrame:
    """fp and copies of the fingerprints whose merged counter exceeds one."""
    slots = max(1, math.ceil(math.log2(max(2, n_rows) / 0.75)))
    block_bits = max(LEAST_BLOCK_BITS, slots - BLOCK_SLOT_BITS)
    q = max(4, slots - block_bits)
    r = 64 - block_bits - q

    def build(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[np.ndarray] = []

        def flush() -> pa.RecordBatch:
            keys = np.sort(np.concatenate(held))
            block = (keys >> np.uint64(64 - block_bits)).astype(np.int64)
            cuts = np.flatnonzero(np.r_[True, block[1:] != block[:-1]])
            inner = keys & np.uint64((1 << (64 - block_bits)) - 1)
            parts = [CountingQuotientFilter.of(x, q, r).dump() for x in np.split(inner, cuts[1:])]
            held.clear()
            return pa.RecordBatch.from_arrays([pa.array(block[cuts], pa.int64()), pa.array(parts, pa.binary())], names=["block", "filter"])

        for batch in batches:
            held.append(batch.column(0).to_numpy(zero_copy_only=False).view(np.uint64))
            if sum(map(len, held)) >= BUILD_KEYS:
                yield flush()
        if any(map(len, held)):
            yield flush()

    def merge(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        rows = ((b, f) for batch in batches for b, f in zip(batch.column(0).to_pylist(), batch.column(1), strict=True))
        for block, mine in groupby(rows, key=itemgetter(0)):
            whole = CountingQuotientFilter.merge(CountingQuotientFilter.load(f.as_buffer()) for _, f in mine)
            many = whole.counts > 1
            keys = whole.keys()[many] | (np.uint64(block) << np.uint64(64 - block_bits))
            yield pa.RecordBatch.from_arrays([pa.array(keys.view(np.int64)), pa.array(whole.counts[many])], names=["fp", "copies"])

    filters = digests.select("fp").mapInArrow(build, "block long, filter binary")
    # The filters of a block stream by in one task, whatever the number of tasks that built them.
    return filters.repartition("block").sortWithinPartitions("block").mapInArrow(merge, "fp long, copies long")


def copy_groups(digests: DataFrame) -> DataFrame:
    """fp, sha, n_bytes, keep_id, keep_row, group_size of texts that occur more than once."""
    repeated = repeated_fingerprints(digests, digests.count()).select("fp")
    routed = digests.join(repeated, "fp", "left_semi")
    grouped = routed.groupBy("fp", "sha", "n_bytes").agg(F.max(F.struct("doc_id", "row")).alias("keep"), F.count(F.lit(1)).alias("group_size"))
    return grouped.where("group_size > 1").select("fp", "sha", "n_bytes", F.col("keep.doc_id").alias("keep_id"), F.col("keep.row").alias("keep_row"), "group_size")


def exact_copies(docs: DataFrame) -> DataFrame:
    """doc_id, keep_id, group_size, kept, text_sha256 of every row; of equal texts the largest doc_id stays."""
    digests = digest_table(docs)
    groups = materialise(copy_groups(digests), "copy-groups")
    return digests.join(groups, ["fp", "sha", "n_bytes"], "left").select(
        "doc_id",
        F.when(F.col("group_size").isNull(), F.col("doc_id")).otherwise(F.col("keep_id")).alias("keep_id"),
        F.coalesce("group_size", F.lit(1)).cast("long").alias("group_size"),
        (F.col("keep_row").isNull() | (F.col("keep_row") == F.col("row"))).alias("kept"),
        F.lower(F.hex("sha")).alias("text_sha256"),
    )


def drop_exact_copies(docs: DataFrame) -> DataFrame:
    """The rows of `docs` that stay, with their own columns.

    Texts of rows are not shuffled while the table of copied texts fits a checked broadcast; beyond that the
    rows are joined by a shuffle.
    """
    digests = digest_table(docs)
    groups = materialise(copy_groups(digests), "copy-groups")
    fp, sha, size = (fresh(docs, f"_copy_{x}") for x in ("fp", "sha", "size"))
    at = docs.columns.index("text")

    def mark(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in slices(batches, "text"):
            texts = [x.lower() for x in raw_bytes(batch.column(at))]
            yield pa.RecordBatch.from_arrays(
                [
                    *batch.columns,
                    pa.array(np.fromiter((xxhash.xxh3_64_intdigest(x) for x in texts), np.uint64, len(texts)).view(np.int64)),
                    pa.array([hashlib.sha256(x).digest() for x in texts], pa.binary()),
                    pa.array([len(x) for x in texts], pa.int64()),
                ],
                names=[*batch.schema.names, fp, sha, size],
            )

    marked = docs.mapInArrow(mark, T.StructType([*docs.schema.fields, T.StructField(fp, T.LongType()), T.StructField(sha, T.BinaryType()), T.StructField(size, T.LongType())]))
    keep, equal = fresh(marked, "_copy_keep"), fresh(marked, "_copy_equal")
    # Rows equal in id and text cannot be told apart by a join; they are counted first.
    equals = digests.join(groups.select("fp", "sha", "n_bytes", F.col("keep_id").alias("doc_id")), ["fp", "sha", "n_bytes", "doc_id"], "left_semi")
    equals = equals.groupBy("fp", "sha", "n_bytes").agg(F.count(F.lit(1)).alias("equal"))
    found = materialise(groups.join(equals, ["fp", "sha", "n_bytes"], "left"), "copy-keepers").select(
        F.col("fp").alias(fp), F.col("sha").alias(sha), F.col("n_bytes").alias(size), F.col("keep_id").alias(keep), F.col("equal").alias(equal), F.lit(True).alias(f"{keep}_in")
    )
    n_groups = found.count()
    joined = marked.join(F.broadcast(found) if n_groups <= BROADCAST_GROUPS else found, [fp, sha, size], "left")
    names = [F.col(f"`{c}`") for c in docs.columns]
    single = F.col(f"{keep}_in").isNull() | ((F.col("doc_id").cast("long") == F.col(keep)) & (F.col(equal) == 1))
    stay = joined.where(single).select(*names)
    if found.where(F.coalesce(F.col(equal), F.lit(0)) != 1).limit(1).count():
        ties = joined.where(F.col(f"{keep}_in") & (F.coalesce(F.col(equal), F.lit(0)) != 1) & F.col("doc_id").cast("long").eqNullSafe(F.col(keep)))
        stay = stay.unionByName(ties.dropDuplicates([fp, sha, size]).select(*names))
    return stay
