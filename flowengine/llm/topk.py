"""Exact top-k by inner product with columnar branch-and-bound.

Vectors are whole numbers, floor(256 x). A task keeps its candidates in vertical layout, one array for each dimension,
and a query adds up the dimensions block by block, the query's heaviest dimensions first. After each block a
candidate's score is at most its partial score plus the product of the two remaining norms (Cauchy-Schwarz, the
remaining mass); candidates whose bound falls below the k-th best score so far are dropped and the survivors are
compacted. A tie of bound and threshold survives, so ties are decided by vec_id alone.

Candidates are dealt to blocks of at most `BLOCK_ROWS` by a hash of their row; a block is one task, through which all queries stream. A
first pass over a few thousand candidates gives each query a lower bound of its k-th best score, so that later blocks start with a
threshold and return few rows. Work is quadratic by the operator's meaning; a task's memory is bounded by its block.

Defined results: vectors that are null or hold null or non-finite components take no part, as query or as candidate;
shorter vectors are filled with zeros; repeated vec_ids are rows of their own, but a query never meets a row of its own
vec_id, and is asked once, with the smallest of its sound vectors; fewer than k candidates give fewer rows; an empty table gives an
empty result; other columns are ignored; scores beyond 64 bits are cut to the ends of that range.
"""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from flowengine.llm.common import only

K = 5
SCALE = 256.0
#: Candidates of a task at most, and at least where the table is small; candidates of the first pass, on average.
BLOCK_ROWS, LEAST_ROWS, FIRST_ROWS = 65_536, 2_048, 8_192
DIMENSION_BLOCK = 8
#: Candidates that one vertical block holds.
CANDIDATES = 16_384
#: Sums of whole numbers below this are exact in doubles.
EXACT = 2.0**52
_LONG = (1 << 63) - 1


def quantise(vectors: list, scale: float = SCALE) -> tuple[np.ndarray, np.ndarray]:
    """Whole numbers of the sound vectors (zero-filled to equal length), and which vectors are sound."""
    rows = [None if v is None else np.array([np.nan if x is None else x for x in v], np.float64) for v in vectors]
    sound = np.array([v is not None and bool(np.isfinite(v).all()) for v in rows], bool)
    kept = [v for v, s in zip(rows, sound, strict=True) if s]
    out = np.zeros((len(kept), max(map(len, kept), default=0)))
    for i, v in enumerate(kept):
        out[i, : len(v)] = np.floor(scale * v)
    return out, sound


def _batch_vectors(column: pa.Array, scale: float) -> tuple[np.ndarray, np.ndarray]:
    """As quantise, with one numpy step where all lists are whole and of one length."""
    flat = column.flatten()
    if not column.null_count and not flat.null_count and len(column):
        sizes = np.diff(column.offsets.to_numpy())
        if (sizes == sizes[0]).all() and sizes[0]:
            x = flat.to_numpy(zero_copy_only=False).astype(np.float64).reshape(len(column), -1)
            sound = np.isfinite(x).all(1)
            return np.floor(scale * x[sound]), sound
    return quantise(column.to_pylist(), scale)


class VerticalBlock:
    """Candidates column by column, with their ids in rising order."""

    def __init__(self, ids: np.ndarray, vectors: np.ndarray):
        order = np.argsort(ids, kind="stable")
        self.ids, self.columns = ids[order], np.ascontiguousarray(vectors[order].T)
        self.norms = (self.columns**2).sum(0)

    def search(self, own: int, query: np.ndarray, k: int, best: list[tuple[int, int]], floor: float = -np.inf) -> list[tuple[int, int]]:
        """The k best (score, -id) among `best` and this block; `own` is left out, and so may be scores below `floor`."""
        order = np.argsort(-np.abs(query), kind="stable")
        order = order[order < len(self.columns)]
        rest_query = np.r_[np.cumsum((query[order] ** 2)[::-1])[::-1], 0.0]
        alive = np.flatnonzero(self.ids != own)
        part, rest = np.zeros(len(alive)), self.norms[alive].copy()
        floor_ = max(floor, best[-1][0]) if len(best) == k else floor
        for at in range(0, len(order), DIMENSION_BLOCK):
            block = order[at : at + DIMENSION_BLOCK]
            values = self.columns[block][:, alive]
            part += query[block] @ values
            rest -= (values**2).sum(0)
            mass = rest_query[min(at + DIMENSION_BLOCK, len(order))]
            # Rounding of the sums so far is far below the small shares of the norms added here.
            slack = np.sqrt(mass * np.maximum(rest, 0)) + 1e-6 * (1 + mass) + 1e-9 * np.sqrt(rest_query[0] * self.norms[alive])
            if len(alive) > k:
                # A lower bound of the k-th best is a threshold as well.
                floor_ = max(floor_, float(np.partition(part - slack, len(alive) - k)[len(alive) - k]))
            keep = part + slack >= floor_
            if not keep.all():
                alive, part, rest = alive[keep], part[keep], rest[keep]
            if not len(alive):
                return best
        if rest_query[0] * self.norms.max() < EXACT**2:
            near = np.lexsort((self.ids[alive], -part))[:k]
            found = [(int(part[i]), -int(self.ids[alive[i]])) for i in near]
        else:  # doubles do not hold such sums: whole numbers of any length for the survivors
            wide = [int(x) for x in query]
            found = [(sum(a * int(b) for a, b in zip(wide, self.columns[:, i], strict=False)), -int(self.ids[i])) for i in alive]
        return sorted([*best, *found], reverse=True)[:k]


def _blocks(pieces: list[pa.Array], ids: list[np.ndarray], scale: float) -> list[VerticalBlock]:
    out = []
    for column, own in zip(pieces, ids, strict=True):
        for at in range(0, len(column), CANDIDATES):
            found, sound = _batch_vectors(column.slice(at, CANDIDATES), scale)
            if len(found):
                out.append(VerticalBlock(own[at : at + CANDIDATES][sound], found))
    return out


def _sound(vectors: DataFrame) -> DataFrame:
    """vec_id and embedding of the rows that take part."""
    good = "vec_id is not null and embedding is not null and not exists(embedding, x -> x is null or isnan(x) or abs(x) = double('Infinity'))"
    return only(vectors, "vec_id", "embedding").where(good).select(F.col("vec_id").cast("long"), F.col("embedding").cast("array<double>").alias("embedding"))


def top_k(queries: DataFrame, candidates: DataFrame, k: int = K, scale: float = SCALE) -> DataFrame:
    """query_id, rank, vec_id, score; both inputs have vec_id and embedding."""
    spark = candidates.sparkSession
    there = _sound(candidates)
    n = there.count()
    wide = min(int(spark.conf.get("spark.sql.shuffle.partitions")), -(-n // LEAST_ROWS))
    blocks = max(1, -(-n // BLOCK_ROWS), wide)
    there = there.withColumn("place", F.xxhash64(F.monotonically_increasing_id()))
    asked = _sound(queries).groupBy("vec_id").agg(F.min("embedding").alias("embedding"))

    few = there.where(F.pmod("place", F.lit(-(-n // FIRST_ROWS) or 1)) == 0).select("vec_id", "embedding").limit(4 * FIRST_ROWS).collect()
    first = spark.sparkContext.broadcast(([r.vec_id for r in few], [r.embedding for r in few]))

    def bound(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        block = _blocks([pa.array(first.value[1], pa.list_(pa.float64()))], [np.array(first.value[0], np.int64)], scale)
        for batch in batches:
            vectors, _ = _batch_vectors(batch.column(1), scale)
            floors = []
            for own, q in zip(batch.column(0).to_pylist(), vectors, strict=True):
                best: list[tuple[int, int]] = []
                for b in block:
                    best = b.search(own, q, k, best)
                floors.append(float(best[-1][0]) if len(best) == k else -math.inf)
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(floors, pa.float64())], names=["vec_id", "embedding", "floor"])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held, pieces, ids, block = None, [], [], []
        for batch in batches:
            numbers, floors = batch.column(0).to_numpy(), batch.column(3)
            asking = np.asarray(floors.is_valid())
            cuts = np.flatnonzero(np.r_[True, (numbers[1:] != numbers[:-1]) | (asking[1:] != asking[:-1])])
            for lo, hi in zip(cuts, np.r_[cuts[1:], len(numbers)], strict=True):
                if numbers[lo] != held:
                    held, pieces, ids, block = numbers[lo], [], [], []
                own, vectors = batch.column(1).slice(lo, hi - lo).to_numpy(), batch.column(2).slice(lo, hi - lo)
                if not asking[lo]:
                    pieces.append(vectors)
                    ids.append(own)
                    continue
                if pieces:
                    block += _blocks(pieces, ids, scale)
                    pieces, ids = [], []
                flat: list[tuple[int, int, int]] = []
                asked, _ = _batch_vectors(vectors, scale)
                for i, q, least in zip(own.tolist(), asked, floors.slice(lo, hi - lo).to_pylist(), strict=True):
                    best: list[tuple[int, int]] = []
                    for b in block:
                        best = b.search(i, q, k, best, least)
                    flat += [(i, -v, max(-_LONG - 1, min(_LONG, s))) for s, v in best]
                a, b, c = zip(*flat, strict=True) if flat else ((), (), ())
                yield pa.RecordBatch.from_arrays([pa.array(x, pa.int64()) for x in (a, b, c)], names=["query_id", "vec_id", "score"])

    bounded = asked.mapInArrow(bound, "vec_id long, embedding array<double>, floor double")
    streams = bounded.select(F.explode(F.sequence(F.lit(0), F.lit(blocks - 1))).alias("block"), "vec_id", "embedding", "floor")
    dealt = there.select(F.pmod("place", F.lit(blocks)).cast("int").alias("block"), "vec_id", "embedding", F.lit(None).cast("double").alias("floor"))
    # Candidates have no floor and so come before the queries of their block.
    tiles = dealt.unionByName(streams).repartitionById(blocks, F.col("block")).sortWithinPartitions("block", F.col("floor").asc_nulls_first())
    found = tiles.mapInArrow(run, "query_id long, vec_id long, score long")
    rank = F.row_number().over(Window.partitionBy("query_id").orderBy(F.desc("score"), "vec_id"))
    return found.withColumn("rank", rank).where(F.col("rank") <= k).select("query_id", F.col("rank").cast("int"), "vec_id", "score")
