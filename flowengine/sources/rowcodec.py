"""Fixed-width binary records of 52 bytes (IPv4) and 88 bytes (IPv6), and trimmed forms.

Big-endian, fields in the order of the record description, two unused bytes after the application. Encoding and decoding
are hex expressions, so they stay in generated code; a header is not written.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

# Field and width in bytes, in record order; None is padding.
FIELDS: tuple[tuple[str | None, int], ...] = (
    ("start_ms", 8), ("dur_ms", 4), ("src_port", 2), ("dst_port", 2), ("proto", 1), ("type_code", 1), ("sensor", 2), ("flags_all", 1), ("flags_first", 1),
    ("flags_rest", 1), ("attrs", 1), ("app", 2), (None, 2), ("in_if", 2), ("out_if", 2), ("packets", 4), ("bytes", 4), ("src_ip", 4), ("dst_ip", 4), ("next_hop", 4),
)
ADDRESSES = ("src_ip", "dst_ip", "next_hop")


def layout(version: int = 4, drop: tuple[str, ...] = ()) -> list[tuple[str | None, int]]:
    return [(name, 16 if version == 6 and name in ADDRESSES else width) for name, width in FIELDS if name not in drop]


def width(version: int = 4, drop: tuple[str, ...] = ()) -> int:
    return sum(w for _, w in layout(version, drop))


def _put(column: Column, size: int) -> Column:
    return F.lpad(F.hex(column), 2 * size, "0")


def encode(df: DataFrame, version: int = 4, drop: tuple[str, ...] = (), name: str = "record") -> DataFrame:
    """A column of records; missing fields are zero. Values must fit their width (larger ones would shift the record, so the
    upper digits are cut off). Version 6 takes BINARY(16) addresses."""
    parts = []
    for field, size in layout(version, drop):
        if field is None or field not in df.columns:
            parts.append(F.lit("00" * size))
        elif version == 6 and field in ADDRESSES:
            parts.append(F.lpad(F.hex(field), 32, "0"))
        else:
            parts.append(F.substring(_put(F.col(field).cast("long"), 16), 33 - 2 * size, 2 * size))
    return df.withColumn(name, F.unhex(F.concat(*parts)))


def decode(df: DataFrame, version: int = 4, drop: tuple[str, ...] = (), column: str = "record") -> DataFrame:
    h, at, out = F.hex(column), 1, []
    for field, size in layout(version, drop):
        digits = F.substring(h, at, 2 * size)
        at += 2 * size
        if field is None:
            continue
        out.append((F.unhex(digits) if version == 6 and field in ADDRESSES else F.conv(digits, 16, 10).cast("long")).alias(field))
    return df.select(*[c for c in df.columns if c != column], *out)
