"""Filter criteria: each family gives a Boolean Column, to be combined with & | ~."""

from __future__ import annotations

from collections.abc import Iterable

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from flowengine.functions.addresses import in_cidr
from flowengine.functions.addresses import ip_version as _version


def started_in(a: int, b: int) -> Column:
    return F.col("start_ms").between(a, b - 1)


def ended_in(a: int, b: int) -> Column:
    return (F.col("start_ms") + F.col("dur_ms")).between(a, b - 1)


def active_during(a: int, b: int) -> Column:
    """The flow's interval and [a, b) overlap; the test on start_ms alone reaches the scan."""
    return (F.col("start_ms") < b) & (F.col("start_ms") + F.col("dur_ms") >= a)


def duration_between(a: int, b: int) -> Column:
    return F.col("dur_ms").between(a, b)


def _sides(field: str) -> list[str]:
    return {"any": ["src_ip", "dst_ip"], "src": ["src_ip"], "dst": ["dst_ip"]}.get(field, [field])


def _any(tests: Iterable[Column]) -> Column:
    out = None
    for t in tests:
        out = t if out is None else out | t
    return F.lit(False) if out is None else out


def ip_in(field: str, *spec: str | int) -> Column:
    """Addresses (numbers) and blocks (CIDR text) of one field: src, dst, any or a column's name."""
    return _any(in_cidr(c, s) if isinstance(s, str) else F.col(c) == s for c in _sides(field) for s in spec)


def port_in(field: str, *spec: int | tuple[int, int]) -> Column:
    columns = {"any": ["src_port", "dst_port"], "src": ["src_port"], "dst": ["dst_port"]}[field]
    return _any(F.col(c).between(*s) if isinstance(s, tuple) else F.col(c) == s for c in columns for s in spec)


def proto_in(*protos: int) -> Column:
    return F.col("proto").isin(*protos)


def flags_match(column: str, high: int, mask: int) -> Column:
    """Bits of `mask` are as in `high`."""
    return F.col(column).bitwiseAND(mask) == high


def volume_between(column: str, a: float, b: float) -> Column:
    """packets, bytes, or bytes_per_packet (flows without packets never match)."""
    x = F.when(F.col("packets") > 0, F.col("bytes") / F.col("packets")) if column == "bytes_per_packet" else F.col(column)
    return F.coalesce(x.between(a, b), F.lit(False))


def sensor_in(*sensors: int) -> Column:
    return F.col("sensor").isin(*sensors)


def type_in(*types: str) -> Column:
    return F.col("flow_type").isin(*types)


def iface_in(*interfaces: int) -> Column:
    return F.col("in_if").isin(*interfaces) | F.col("out_if").isin(*interfaces)


def next_hop_in(*spec: str | int) -> Column:
    return ip_in("next_hop", *spec)


def app_in(*apps: int) -> Column:
    return F.col("app").isin(*apps)


def attrs_have(bits: int) -> Column:
    return F.col("attrs").bitwiseAND(bits) == bits


def ip_version(version: int, column: str = "src_ip", kind: str = "long") -> Column:
    return _version(column, kind) == version


def tuple_in(flows: DataFrame, tuples: DataFrame, negate: bool = False) -> DataFrame:
    """Flows whose five-tuple is (or is not) in a list; a join, as lists have any length."""
    keys = ["proto", "src_ip", "dst_ip", "src_port", "dst_port"]
    return flows.join(tuples.select(*keys).distinct(), keys, "left_anti" if negate else "left_semi")
