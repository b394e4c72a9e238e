"""Mixing sources to target weights by proportionate-fair (Pfair) scheduling.

Rows of a source are cut into blocks. Block j (from 1) of a source with share w of the weight may start at slot
floor((j-1)/w) and must be placed before slot ceil(j/w); the earliest deadline among the released blocks goes
first. With shares that sum to one this keeps every source within less than one block of its share at every
slot. When a source has no blocks left, its weight goes to the others in proportion and a new phase starts, so
every row is placed and none is repeated. Ties of deadlines go to the smaller source name.

Blocks have `BLOCK_ROWS` rows at every size. Within a phase the schedule repeats once every source has had as many
blocks as its weight (in lowest terms), so the driver makes one period of each phase and a block's slot follows by
arithmetic. With square-root weights a period has sqrt(sources x rows) slots at most. A row's place within its source follows the hash of its id and text, which no partitioning affects; the rank
is a histogram of hash prefixes plus a rank inside a prefix, so that a source with a third of all rows is
still ranked by many tasks.

Defined results: a null source is a source of its own; a source without a weight in a given table gets weight
zero there and follows after all others; equal rows take neighbouring places; null and empty texts are rows
like others; an empty table gives an empty result; extra columns pass through unchanged.
"""

from __future__ import annotations

import heapq
import math
from collections.abc import Mapping
from dataclasses import dataclass

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from flowengine.llm.common import fresh, materialise

BLOCK_ROWS = 16
#: Broadcast the slots of all periods, and the starts of prefixes, up to so many; beyond it, shuffle.
BROADCAST_SLOTS = 1_000_000
#: Rows in one prefix of the hash, on average at most; a prefix is ranked by one task.
PREFIX_ROWS = 1_024
#: Rows of a written file at least, as long as there are shuffle partitions.
FILE_ROWS = 1_024


def square_root_weights(counts: Mapping[str | None, int]) -> dict[str | None, int]:
    """Target weights between equal shares and shares of rows: the rounded square roots of the row counts."""
    return {k: max(1, math.isqrt(n)) for k, n in counts.items()}


def _first_slots(active: list[str | None], share: Mapping[str | None, int], n: int) -> list[tuple[int, int, int, int]]:
    """(place in `active`, block from 0, release, deadline) of a phase's first `n` slots."""
    whole = sum(share.values())
    waiting = [(0, i, 1) for i in range(len(active))]
    heapq.heapify(waiting)
    ready: list[tuple[int, int, int, int]] = []
    out = []
    for slot in range(n):
        while waiting and waiting[0][0] <= slot:
            release, i, j = heapq.heappop(waiting)
            heapq.heappush(ready, (-(-j * whole // share[active[i]]), i, j, release))
        deadline, i, j, release = heapq.heappop(ready)
        out.append((i, j - 1, release, deadline))
        heapq.heappush(waiting, (j * whole // share[active[i]], i, j + 1))
    return out


@dataclass
class Phase:
    """Slots `begin` to `begin + length - 1`: `period` (as _first_slots) repeats every `whole` slots, the last block ends its source.

    `first` and `placed`: the number of a source's first block here, and how many it has here."""

    begin: int
    length: int
    whole: int
    active: list[str | None]
    share: dict[str | None, int]
    period: list[tuple[int, int, int, int]]
    first: dict[str | None, int]
    placed: dict[str | None, int]
    last: str | None


def pfair_phases(blocks: Mapping[str | None, int], weights: Mapping[str | None, int]) -> list[Phase]:
    """The whole schedule, one period a phase; weights are whole numbers."""
    order = sorted(blocks, key=lambda k: (k is None, k or ""))
    left = {k: blocks[k] for k in order if blocks[k] > 0}
    begin, out = 0, []
    while left:
        share = {k: weights[k] for k in left if weights.get(k, 0) > 0} or dict.fromkeys(left, 1)
        common = math.gcd(*share.values())
        share = {k: w // common for k, w in share.items()}
        active, whole = list(share), sum(share.values())
        # The phase is over at the latest when some source's last block is due.
        period = _first_slots(active, share, min(whole, min(-(-left[k] * whole // w) for k, w in share.items())))
        ends = {}
        for slot, (i, j, _, _) in enumerate(period):
            k = active[i]
            if (left[k] - 1) % share[k] == j:
                ends[k] = (left[k] - 1) // share[k] * whole + slot
        last = min(ends, key=ends.__getitem__)
        length = ends[last] + 1
        rounds, rest = divmod(length, whole)
        placed = {k: rounds * w for k, w in share.items()}
        for i, _, _, _ in period[:rest]:
            placed[active[i]] += 1
        placed = {k: n for k, n in placed.items() if n}
        out.append(Phase(begin, length, whole, active, share, period, {k: blocks[k] - left[k] for k in placed}, placed, last))
        begin += length
        for k, n in placed.items():
            left[k] -= n
        del left[last]
    return out


def pfair_schedule(blocks: Mapping[str | None, int], weights: Mapping[str | None, int]) -> list[tuple[str | None, int, int, int]]:
    """(source, block from 0, release, deadline) for each slot in turn; weights are whole numbers."""
    out: list[tuple[str | None, int, int, int]] = []
    for p in pfair_phases(blocks, weights):
        for slot in range(p.length):
            turn, at = divmod(slot, p.whole)
            i, j, release, deadline = p.period[at]
            k, since = p.active[i], p.begin + turn * p.whole
            out.append((k, p.first[k] + turn * p.share[k] + j, since + release, since + deadline))
    return out


def mix(docs: DataFrame, weights: Mapping[str | None, int] | None = None, block_rows: int = BLOCK_ROWS, prefix: str = "mix") -> DataFrame:
    """`docs` with <prefix>_position (gapless from 0), _slot, _block, _release, _deadline and _block_rows."""
    spark = docs.sparkSession
    h, cell, slot_in = fresh(docs, "_mix_hash"), fresh(docs, "_mix_cell"), fresh(docs, "_mix_rank")
    source = fresh(docs, "_mix_source")
    # The text as well, so that rows without an id are spread.
    hashed = docs.withColumn(h, F.xxhash64("doc_id", "text")).withColumn(source, F.col("source").cast("string"))

    # One pass over ids and sources: counts by source and the first bits of the hash.
    bits = max(1, math.ceil(math.log2(max(2, docs.count() / PREFIX_ROWS))))
    upper = F.shiftrightunsigned(F.col(h), 64 - bits)
    cells = materialise(hashed.groupBy(F.col(source).alias("s"), upper.alias("c")).agg(F.count(F.lit(1)).alias("n")), "mix-cells")
    counts = {r.s: r.n for r in cells.groupBy("s").agg(F.sum("n").alias("n")).collect()}  # one row for each source
    weights = square_root_weights(counts) if weights is None else dict(weights)
    # Rank of a prefix's first row within its source.
    before = F.sum("n").over(Window.partitionBy("s").orderBy("c").rowsBetween(Window.unboundedPreceding, -1))
    cell_starts = cells.select("s", "c", F.coalesce(before, F.lit(0)).alias("at"))
    if cells.count() <= BROADCAST_SLOTS:
        cell_starts = F.broadcast(cell_starts)
    position, phases, slots = 0, [], []
    for number, p in enumerate(pfair_phases({s: -(-n // block_rows) for s, n in counts.items()}, weights)):
        phases += [(s, number, p.first[s], p.first[s] + n, p.begin, position, p.whole, p.share[s]) for s, n in p.placed.items()]
        slots += [(p.active[i], number, j, slot, release, deadline) for slot, (i, j, release, deadline) in enumerate(p.period[: p.length])]
        # All blocks of a phase are full but the last one, which ends its source.
        position += (p.length - 1) * block_rows + counts[p.last] - (-(-counts[p.last] // block_rows) - 1) * block_rows
    few, few_phases = len(slots) <= BROADCAST_SLOTS, len(phases) <= BROADCAST_SLOTS
    phases = spark.createDataFrame(phases, "s string, phase int, j long, until long, begin long, at long, whole long, share long")
    slots = spark.createDataFrame(slots, "s string, phase int, j long, slot long, release long, deadline long")
    phases = phases.alias("_mix_b")
    ranked = hashed.withColumn(cell, upper)
    window = Window.partitionBy(source, cell).orderBy(F.expr(f"`{h}` >= 0").desc(), h, "doc_id", F.xxhash64(F.lit(1), "text"))
    ranked = ranked.withColumn(slot_in, F.row_number().over(window) - 1)
    d, a, b, c = (lambda x, t=t: F.col(f"{t}.`{x}`") for t in ("_mix_d", "_mix_a", "_mix_b", "_mix_c"))
    joined = ranked.alias("_mix_d").join(cell_starts.alias("_mix_a"), d(source).eqNullSafe(a("s")) & (d(cell) == a("c")))
    rank = a("at") + d(slot_in)
    block = F.floor(rank / block_rows).cast("long")
    joined = joined.join(F.broadcast(phases) if few_phases else phases, d(source).eqNullSafe(b("s")) & (block >= b("j")) & (block < b("until")))
    since = block - b("j")
    turn = F.floor(since / b("share")).cast("long")
    slots = slots.alias("_mix_c")
    placed = joined.join(F.broadcast(slots) if few else slots, d(source).eqNullSafe(c("s")) & (b("phase") == c("phase")) & (since % b("share") == c("j")))
    first = turn * b("whole")
    return placed.select(
        *[d(x).alias(x) for x in docs.columns],
        (b("at") + (first + c("slot")) * block_rows + rank % block_rows).alias(f"{prefix}_position"),
        (b("begin") + first + c("slot")).alias(f"{prefix}_slot"),
        block.alias(f"{prefix}_block"),
        (b("begin") + first + c("release")).alias(f"{prefix}_release"),
        (b("begin") + first + c("deadline")).alias(f"{prefix}_deadline"),
        F.lit(block_rows).cast("long").alias(f"{prefix}_block_rows"),
    )


def in_mixed_order(docs: DataFrame, weights: Mapping[str | None, int] | None = None) -> DataFrame:
    """The rows of `docs`, all of them and their own columns only, in mixed order: written files in the order of their
    names, and rows in a file, follow the schedule."""
    spark = docs.sparkSession
    name = fresh(docs, "_mixed")
    placed = mix(docs, weights, prefix=name)
    total = max(1, docs.count())
    files = max(1, min(int(spark.conf.get("spark.sql.shuffle.partitions")), math.ceil(total / FILE_ROWS)))
    # Positions have no gaps, so a file's rows are known without sampling: file k gets the k-th stretch of the mixture.
    file = F.floor(F.col(f"{name}_position") * files / total).cast("int")
    ordered = placed.repartitionById(files, file).sortWithinPartitions(f"{name}_position")
    return ordered.select(*[F.col(f"`{c}`") for c in docs.columns])


def with_positions(docs: DataFrame, name: str) -> DataFrame:
    """`docs`, read from files that `in_mixed_order` wrote, with each row's position in the mixture."""
    at, row, file = fresh(docs, "_mix_at"), fresh(docs, "_mix_row"), fresh(docs, "_mix_file")
    counts = docs.groupBy(F.col("_metadata.file_path").alias(file)).count().collect()  # as many as files were written
    starts, position = [], 0
    for path, n in sorted(counts, key=lambda r: r[0].rsplit("/", 1)[-1]):
        starts.append((path, position))
        position += n
    starts = docs.sparkSession.createDataFrame(starts, f"`{file}` string, `{at}` long")
    placed = docs.select("*", F.col("_metadata.file_path").alias(file), F.col("_metadata.row_index").alias(row)).join(F.broadcast(starts), file)
    return placed.withColumn(name, F.col(at) + F.col(row)).drop(file, at, row)
