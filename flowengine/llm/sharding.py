"""Balanced, ordered shards by histogram sort, in DataFrame operators only.

Rows are ordered by doc_id (then by a row number, so that equal ids can be parted). Splitters are sought by
counting: each round counts the exact bytes below candidate boundaries, which are the starts of bins of key
prefixes; only bins that hold a splitter are cut finer in the next round, until every splitter meets the
tolerance or stands next to a single row. Then the rows are exchanged once, by part, and numbered inside.

A histogram round returns at most 1,026 bins, later ones 64 for each splitter (1,023 at most); both the driver's
part and the broadcast tables are bounded whatever the table's size. At large sizes a shard is numbered in up to 64
parts, so that no task holds a shard.

Defined results: a null text counts as empty (size 1, crc 0); a null doc_id sorts first; equal rows are told apart by
their row number; an empty table gives an empty result; shards may be empty when there are fewer rows than shards;
extra columns are ignored unless named as payload.
"""

from __future__ import annotations

import math

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from flowengine.llm.common import fresh, materialise

SHARDS = 16
#: Bytes that a boundary may be off its target, as a share of a part.
TOLERANCE = 0.001
#: Rows that one task numbers, until there are 64 parts a shard.
PART_ROWS = 250_000
MOST_PARTS = 64
_TOP_BITS, _STEP_BITS = 10, 6
_FIRST = -(1 << 63)


def _table(spark, rows: list[str], names: str) -> DataFrame:
    return spark.sql(f"SELECT * FROM VALUES {', '.join(rows)} AS t({names})")


def _long(x: int) -> str:
    return "(-9223372036854775807L - 1L)" if x == _FIRST else f"{x}L"


class HistogramSplitters:
    """Boundaries (key, row) that cut a table of columns `key`, `row`, `weight` into parts of equal weight."""

    def __init__(self, table: DataFrame, parts: int, tolerance: float = TOLERANCE):
        self.table, self.parts, self.rounds = table, parts, 0
        low, high, top, total = table.agg(F.min("key"), F.max("key"), F.max("row"), F.sum("weight")).first()
        self.total = total or 0
        self.shift = max(0, (high - low).bit_length() - _TOP_BITS) if low is not None else 0
        self.top: list[tuple[int, int]] = []
        self.splitters: list[tuple[int, int]] = []
        if not self.total:
            return
        row_bits = int(top).bit_length()
        slack = tolerance * self.total / parts
        open_ = {j: self.total * j / parts for j in range(1, parts)}
        found: dict[int, tuple[int, int]] = {}
        # A bin is (key prefix, None) while keys are cut, then (key, row prefix); weights below each bin are exact.
        below: dict[tuple, float] = {}
        key_shift, row_shift, active = self.shift, None, None
        while open_:
            self.rounds += 1
            bins = self._count(active, key_shift, row_shift)
            if active is None:
                self.top = [(b[0], w) for b, w in bins]
            groups: dict[tuple | None, list] = {}
            for b, w in bins:
                parent = None if active is None else self._parent(b, key_shift, row_shift)
                groups.setdefault(parent, []).append((b, w))
            starts = {None: 0.0} | below
            below, chosen = {}, {}
            for parent, targets in self._by_parent(open_, active).items():
                at, edges = starts[parent], []
                for b, w in groups[parent]:
                    edges.append((b, at, at + w))
                    at += w
                k = 0
                for j in targets:
                    while k + 1 < len(edges) and edges[k][2] < open_[j]:
                        k += 1
                    b, lo, hi = edges[k]
                    done = row_shift == 0
                    if open_[j] - lo <= slack or done and open_[j] - lo <= hi - open_[j]:
                        found[j] = self._edge(b, key_shift, row_shift, 0)
                    elif hi - open_[j] <= slack or done:
                        found[j] = self._edge(b, key_shift, row_shift, 1)
                    else:
                        chosen[j], below[b] = b, lo
            open_ = {j: open_[j] for j in chosen}
            active = chosen
            self._last = (key_shift, row_shift)
            if row_shift is not None:
                row_shift = max(0, row_shift - _STEP_BITS)
            elif key_shift:
                key_shift = max(0, key_shift - _STEP_BITS)
            else:
                row_shift = max(0, row_bits - _STEP_BITS)
        self.splitters = [found[j] for j in range(1, parts)]

    @staticmethod
    def _by_parent(open_: dict, active: dict | None) -> dict:
        out: dict = {}
        for j in sorted(open_):
            out.setdefault(None if active is None else active[j], []).append(j)
        return out

    def _parent(self, b: tuple, key_shift: int, row_shift: int | None) -> tuple:
        was_key, was_row = self._last
        if row_shift is None:
            return (b[0] << key_shift >> was_key, None)
        return (b[0], None if was_row is None else b[1] << row_shift >> was_row)

    @staticmethod
    def _edge(b: tuple, key_shift: int, row_shift: int | None, up: int) -> tuple[int, int]:
        if row_shift is None:
            return ((b[0] + up) << key_shift, 0)
        return (b[0], (b[1] + up) << row_shift)

    def _count(self, active: dict | None, key_shift: int, row_shift: int | None) -> list[tuple[tuple, int]]:
        table = self.table
        if active is not None:
            was_key, was_row = self._last
            bins = sorted(set(active.values()), key=lambda b: (b[0], b[1] or 0))
            rows = [f"({_long(b[0])}, {_long(b[1] or 0)})" for b in bins]
            wanted = F.broadcast(_table(table.sparkSession, rows, "_k, _r"))
            on = F.shiftright("key", was_key) == F.col("_k")
            if was_row is not None:
                on &= F.shiftright("row", was_row) == F.col("_r")
            table = table.join(wanted, on, "left_semi")
        k = F.shiftright("key", key_shift).alias("k")
        r = (F.lit(0).cast("long") if row_shift is None else F.shiftright("row", row_shift)).alias("r")
        got = table.groupBy(k, r).agg(F.sum("weight").alias("w")).collect()
        return sorted(((x.k, None if row_shift is None else x.r), x.w) for x in got)

    def assign(self, table: DataFrame, name: str) -> DataFrame:
        """`table` with the number of its part, by a broadcast of the top bins and their splitters."""
        if not self.splitters:
            return table.withColumn(name, F.lit(0))
        inside: dict[int, list[tuple[int, int]]] = {}
        for s in self.splitters:
            inside.setdefault(s[0] >> self.shift, []).append(s)
        rows = []
        for b, _ in self.top:
            base = sum(1 for s in self.splitters if s[0] >> self.shift < b)
            own = ", ".join(f"struct({_long(k)} AS k, {_long(r)} AS r)" for k, r in inside.get(b, []))
            own = f"array({own})" if own else "CAST(array() AS array<struct<k: bigint, r: bigint>>)"
            rows.append(f"({_long(b)}, {base}, {own})")
        bins = F.broadcast(_table(table.sparkSession, rows, "_b, _base, _inside"))
        part = F.expr("_base + size(filter(_inside, s -> s.k < key OR (s.k = key AND s.r <= row)))")
        return table.join(bins, F.shiftright("key", self.shift) == F.col("_b")).withColumn(name, part).drop("_b", "_base", "_inside")


def shard_by_bytes(docs: DataFrame, shards: int = SHARDS, tolerance: float = TOLERANCE, payload: tuple[str, ...] = ()) -> DataFrame:
    """doc_id, size, text_crc32, law, shard, slot, grown_shard of every row, and the payload columns."""
    text = F.coalesce(F.col("text"), F.lit(""))
    table = docs.select(
        F.col("doc_id"), (F.octet_length(text) + 1).cast("long").alias("size"), F.crc32(text.cast("binary")).alias("text_crc32"), *[F.col(f"`{c}`") for c in payload]
    )
    key = F.coalesce(F.col("doc_id").cast("long"), F.lit(_FIRST)).alias("key")
    table = materialise(table.select("*", key, F.monotonically_increasing_id().alias("row"), F.col("size").alias("weight")), "shard-keys")
    parts = min(MOST_PARTS, max(1, math.ceil(table.count() / (shards * PART_ROWS))))
    splitters = HistogramSplitters(table, shards * parts, tolerance)
    part, at = fresh(table, "_part"), fresh(table, "_at")
    placed = splitters.assign(table, part)
    before, rows = [0] * shards, []
    counts = dict(placed.groupBy(part).count().collect())
    for p in range(shards * parts):
        rows.append(f"({p}, {before[p // parts]}L)")
        before[p // parts] += counts.get(p, 0)
    offsets = F.broadcast(_table(docs.sparkSession, rows, f"{part}, {at}"))
    inside = F.row_number().over(Window.partitionBy(part).orderBy("key", "row")) - 1
    numbered = placed.withColumn("slot", inside).join(offsets, part)
    return numbered.select(
        "doc_id", "size", "text_crc32", F.lit("bytes").alias("law"), F.floor(F.col(part) / parts).cast("int").alias("shard"),
        (F.col("slot") + F.col(at)).cast("long").alias("slot"), F.lit(None).cast("int").alias("grown_shard"), *[F.col(f"`{c}`") for c in payload],
    )
