"""Helpers that every corpus operator uses: shared scratch tables, column names, Arrow slicing."""

from __future__ import annotations

import re
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
import xxhash
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from flowengine.scratch import new_path as scratch_path


def materialise(df: DataFrame, name: str) -> DataFrame:
    """Write `df` once to the shared folder and read it back: cuts lineage and survives lost executors."""
    spark = df.sparkSession
    path = scratch_path(spark, name)
    df.write.parquet(path)
    return spark.read.schema(df.schema).parquet(path)


def fresh(df: DataFrame, base: str) -> str:
    """A column name that `df` does not have yet (Spark compares names without case)."""
    taken = {c.lower() for c in df.columns}
    while base.lower() in taken:
        base += "_"
    return base


def only(df: DataFrame, *names: str) -> DataFrame:
    """The named columns and no others, so that clashing extra columns cannot interfere."""
    return df.select(*[F.col(f"`{n}`") for n in names])


def raw_bytes(column: pa.Array | pa.ChunkedArray) -> list[bytes]:
    """UTF-8 bytes of each text; null counts as empty."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    kind = pa.large_binary() if pa.types.is_large_string(column.type) else pa.binary()
    return [b"" if x is None else x for x in column.cast(kind).to_pylist()]


def slices(batches: Iterator[pa.RecordBatch], text: str, most: int = 4 << 20) -> Iterator[pa.RecordBatch]:
    """Cut record batches so that each holds about `most` bytes of text, and one row at least."""
    for batch in batches:
        column = batch.column(batch.schema.names.index(text))
        if batch.num_rows == 0:
            continue
        sizes = np.asarray([0 if x is None else x for x in pc.binary_length(column).to_pylist()], dtype=np.int64)
        group = np.cumsum(sizes) // most
        starts = np.flatnonzero(np.r_[True, group[1:] != group[:-1]])
        for lo, hi in zip(starts, np.r_[starts[1:], batch.num_rows], strict=True):
            yield batch.slice(int(lo), int(hi - lo))


#: Bytes of one text that are split into words at a time.
PIECE = 1 << 20
_SPACE = re.compile(rb"[\x20\x09-\x0D]")


def cut_at_space(raw: bytes, most: int = PIECE) -> Iterator[bytes]:
    """Pieces of about `most` bytes that together are the text; no word (of anything but \\x20, \\x09-\\x0D) is cut."""
    at = 0
    while len(raw) - at > most and (space := _SPACE.search(raw, at + most)):
        yield raw[at : space.start()]
        at = space.start()
    yield raw[at:] if at else raw


def word_hashes(texts: pa.Array, lower: bool = False) -> tuple[np.ndarray, np.ndarray]:
    """64-bit hashes of the words of all texts, one text behind the other, and the place of each text's first word (and the end)."""
    out, sizes = [], np.zeros(len(texts), np.int64)
    lengths = np.asarray(pc.fill_null(pc.binary_length(texts), 0))
    long_ = np.flatnonzero(lengths > PIECE)
    edges = np.unique(np.r_[0, long_, long_ + 1, len(texts)])
    for lo, hi in zip(edges[:-1], edges[1:], strict=True):
        part = texts.slice(lo, hi - lo)
        parts = [part] if hi - lo > 1 or lengths[lo] <= PIECE else (pa.array([x], pa.large_binary()).cast(pa.large_string()) for x in cut_at_space(raw_bytes(part)[0]))
        for x in parts:
            x = pc.fill_null(x, "")
            split = pc.ascii_split_whitespace(pc.ascii_lower(x) if lower else x)
            offsets = split.offsets.to_numpy()
            coded = split.flatten().dictionary_encode()
            known = raw_bytes(coded.dictionary)
            digests = np.fromiter(map(xxhash.xxh3_64_intdigest, known), np.uint64, len(known))
            real = np.array([bool(w) for w in known], bool)
            codes = coded.indices.to_numpy(zero_copy_only=False)
            keep = real[codes] if len(codes) else np.zeros(0, bool)
            out.append(digests[codes[keep]])
            sizes[lo:hi] += np.diff(np.r_[0, np.cumsum(keep)][offsets - offsets[0]])
    return np.concatenate(out) if out else np.zeros(0, np.uint64), np.r_[0, np.cumsum(sizes)]


def documents(spark: SparkSession, sf_dir: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/documents.parquet")
