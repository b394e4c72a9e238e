"""Scalar helpers on flow columns: flag letters, time parts, volume."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

# TCP flag letters by bit, lowest first.
FLAGS = ("F", "S", "R", "P", "A", "U", "E", "C")


def flag_text(flags: Column | str) -> Column:
    flags = F.col(flags) if isinstance(flags, str) else flags
    return F.concat(*[F.when(flags.bitwiseAND(1 << i) != 0, c).otherwise("") for i, c in enumerate(FLAGS)])


def start_time(ms: Column | str = "start_ms") -> Column:
    return F.timestamp_millis(F.col(ms) if isinstance(ms, str) else ms)


def hour_of(ms: Column | str = "start_ms") -> Column:
    """Hours since 1970; the hour that a flow is filed under is the one it starts in."""
    return F.floor((F.col(ms) if isinstance(ms, str) else ms) / 3_600_000).cast("long")


def hour_path(ms: Column | str = "start_ms") -> Column:
    return F.date_format(start_time(ms), "yyyy/MM/dd/HH")


def end_ms() -> Column:
    return F.col("start_ms") + F.col("dur_ms")


def bytes_per_packet() -> Column:
    return F.when(F.col("packets") > 0, F.col("bytes") / F.col("packets"))
