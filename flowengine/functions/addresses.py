"""Address arithmetic as Column expressions: IPv4 as BIGINT in [0, 2^32), IPv6 as BINARY(16)."""

from __future__ import annotations

import ipaddress

from pyspark.sql import Column, SparkSession
from pyspark.sql import functions as F

SPACE = 1 << 32
#: Multiplier and moduli of the mixing hash that the fixtures share with SQL.
MIX_MULTIPLIER, MIX_INPUT, MIX_OUTPUT = 2654435761, 1 << 31, SPACE


def _c(x: Column | str) -> Column:
    return F.col(x) if isinstance(x, str) else x


def mix32(x: Column | str) -> Column:
    """Spreads an integer over 32 bits; injective below 2^31, and free of overflow in 64 bits."""
    return ((_c(x).cast("long") % MIX_INPUT) * F.lit(MIX_MULTIPLIER)) % F.lit(MIX_OUTPUT)


def ip_text(ip: Column | str) -> Column:
    ip = _c(ip)
    return F.concat_ws(".", *[F.shiftright(ip, s).bitwiseAND(255).cast("string") for s in (24, 16, 8, 0)])


def ip_number(text: Column | str) -> Column:
    """Dotted text to a number; NULL for anything but four octets of 0 to 255."""
    text = _c(text)
    octets = F.transform(F.split(text, r"\."), lambda o: o.cast("long"))
    number = F.aggregate(octets, F.lit(0).cast("long"), lambda n, o: n * 256 + o)
    sound = text.rlike(r"^(25[0-5]|2[0-4]\d|1?\d?\d)(\.(25[0-5]|2[0-4]\d|1?\d?\d)){3}$")
    return F.when(sound, number)


def cidr_bounds(cidr: str) -> tuple[int, int]:
    """First and last address of an IPv4 block, as driver-side constants that Catalyst can push down."""
    net = ipaddress.IPv4Network(cidr, strict=False)
    return int(net.network_address), int(net.broadcast_address)


def cidr6_bounds(cidr: str) -> tuple[bytes, bytes]:
    """First and last address of an IPv6 block as 16 bytes, whose order is that of the addresses."""
    net = ipaddress.IPv6Network(cidr, strict=False)
    return net.network_address.packed, net.broadcast_address.packed


def block_size(length: Column | str) -> Column:
    return F.shiftleft(F.lit(1).cast("long"), (32 - _c(length)).cast("int"))


def block_base(ip: Column | str, length: int) -> Column:
    return _c(ip).bitwiseAND(F.lit((SPACE - 1) ^ ((1 << (32 - length)) - 1)))


def block_last(ip: Column | str, length: int) -> Column:
    return block_base(ip, length) + F.lit((1 << (32 - length)) - 1)


def in_cidr(ip: Column | str, cidr: str) -> Column:
    """`between` on constants, not a bit mask, so that it reaches the Parquet filters. IPv6 blocks are for BINARY columns."""
    if ":" in cidr:
        lo, hi = (F.lit(bytearray(x)) for x in cidr6_bounds(cidr))
        return _c(ip).between(lo, hi)
    return _c(ip).between(*cidr_bounds(cidr))


def head_bits(ip: Column | str, length: int) -> Column:
    """The first `length` bits of a BINARY address as bytes, the last byte filled up with zeros."""
    whole, rest = divmod(length, 8)
    head = F.substring(_c(ip), 1, whole)
    if not rest:
        return head
    byte = F.conv(F.hex(F.substring(_c(ip), whole + 1, 1)), 16, 10).cast("long").bitwiseAND(256 - (1 << (8 - rest)))
    return F.concat(head, F.unhex(F.lpad(F.hex(byte), 2, "0")))


def octet(ip: Column | str, number: int) -> Column:
    """Octet 1 (leading) to 4."""
    return F.shiftright(_c(ip), 8 * (4 - number)).bitwiseAND(255)


#: Blocks of private use.
PRIVATE = ("10.0.0.0/8", "172.16.0.0/12", "192.168.0.0/16")


def is_private(ip: Column | str) -> Column:
    out = F.lit(False)
    for cidr in PRIVATE:
        out = out | in_cidr(ip, cidr)
    return out


def to_v6(ip: Column | str, prefix_hex: str = "20010db80000000000000000") -> Column:
    """A documentation-block IPv6 address that ends in the given 32 bits."""
    return F.unhex(F.concat(F.lit(prefix_hex), F.lpad(F.hex(_c(ip)), 8, "0")))


def v6_text(ip: Column | str) -> Column:
    """Eight groups of four hex digits, uncompressed."""
    h = F.lower(F.hex(_c(ip)))
    return F.concat_ws(":", *[F.substring(h, 1 + 4 * i, 4) for i in range(8)])


def ip_version(ip: Column | str, kind: str) -> Column:
    """4 for BIGINT columns; for BINARY columns 6 where there are 16 bytes, 4 where there are 4."""
    if kind == "binary":
        return F.when(F.octet_length(_c(ip)) == 16, 6).when(F.octet_length(_c(ip)) == 4, 4)
    return F.when(_c(ip).between(0, SPACE - 1), 4)


#: SQL functions for analysts, defined in SQL so that they inline into the plan.
SQL_FUNCTIONS = {
    "ip_text(ip BIGINT) RETURNS STRING": "concat_ws('.', (ip >> 24) & 255, (ip >> 16) & 255, (ip >> 8) & 255, ip & 255)",
    "ip_num(t STRING) RETURNS BIGINT": "aggregate(transform(split(t, '[.]'), o -> cast(o AS BIGINT)), 0L, (n, o) -> n * 256 + o)",
    "cidr_lo(ip BIGINT, len INT) RETURNS BIGINT": "ip - ip % shiftleft(1L, 32 - len)",
    "cidr_hi(ip BIGINT, len INT) RETURNS BIGINT": "ip - ip % shiftleft(1L, 32 - len) + shiftleft(1L, 32 - len) - 1",
}


def register_sql(spark: SparkSession) -> None:
    for head, body in SQL_FUNCTIONS.items():
        spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {head} RETURN {body}")
