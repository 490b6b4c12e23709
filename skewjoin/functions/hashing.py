"""Hashes and addresses as column expressions.

`portable` hashes give the same value in any engine with MD5; `xx` and `murmur3` are Spark's own.
"""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

U_BITS = 52


def digits(salt: str, x: Column) -> Column:
    """The first 13 hex digits of the MD5 of "salt:x"."""
    return F.substring(F.md5(F.concat(F.lit(f"{salt}:"), x.cast("string"))), 1, 13)


def u(salt: str, x: Column) -> Column:
    """Uniform in 0 .. 2**52 - 1: digits() as a number."""
    return F.conv(digits(salt, x), 16, 10).cast("long")


def hex_bytes(hexed: Column) -> Column:
    """digits() as seven bytes, highest first: the order of u(), where only the order matters."""
    return F.unhex(F.concat(F.lit("0"), hexed))


def uniform(salt: str, x: Column) -> Column:
    """Uniform in (0, 1)."""
    return (u(salt, x) + F.lit(0.5)) / F.lit(float(1 << U_BITS))


def u_sql(salt: str, x: str) -> str:
    return f"CAST('0x' || substr(md5('{salt}:' || ({x})), 1, 13) AS BIGINT)"


def uniform_sql(salt: str, x: str) -> str:
    return f"(({u_sql(salt, x)} + 0.5) / 4503599627370496.0)"


def key_hash(k: Column, table: int, family: str = "portable") -> Column:
    """One of two independent hashes of a key (any type that casts to text, for the portable family)."""
    if family == "portable":
        return u(f"h{table}", k)
    if family == "xx":
        return F.xxhash64(k, F.lit(table))
    if family == "murmur3":
        return F.hash(k, F.lit(table)).cast("long")
    raise ValueError(f"unknown hash family {family!r}")


def bucket_of(k: Column, buckets: int, how: str = "modulo", family: str = "portable") -> Column:
    """Chain bucket: modulo keeps the order of keys as the order of buckets, hash does not."""
    if how == "modulo":
        return F.pmod(k, F.lit(buckets).cast("long"))
    return F.pmod(key_hash(k, 0, family), F.lit(buckets).cast("long"))


def power_of_two(n: int) -> bool:
    return n > 0 and n & (n - 1) == 0


def first_table(k: Column, rule: str = "lsb", integer: bool = True, family: str = "portable") -> Column:
    """Table of the first try: low bit of the key (of its hash for other types), or always the first table."""
    if rule == "zero":
        return F.lit(0)
    return (k.cast("long") if integer else key_hash(k, 0, family)).bitwiseAND(F.lit(1)).cast("int")


def duo_locate(k: Column, buckets: int, ways: int = 4, family: str = "portable", rule: str = "lsb", integer: bool = True) -> Column:
    """A key's two addresses: struct(tbl, b0, s0, b1, s1).

    Bucket from the low bits (a power of two of buckets, so AND stands for modulo), slot from bits of the same
    hash that the bucket does not use.
    """
    if not power_of_two(buckets) or not power_of_two(ways):
        raise ValueError("bucket and slot counts are powers of two")
    out = [first_table(k, rule, integer, family).alias("tbl")]
    for t in (0, 1):
        h = key_hash(k, t, family)
        out += [h.bitwiseAND(F.lit(buckets - 1)).cast("long").alias(f"b{t}"), F.shiftrightunsigned(h, 40).bitwiseAND(F.lit(ways - 1)).cast("int").alias(f"s{t}")]
    return F.struct(*out)


def duo_locate_sql(k: str, buckets: int, ways: int = 4) -> str:
    """The same five columns for DuckDB, portable family."""
    parts = [f"CAST({k} & 1 AS INTEGER) AS tbl"]
    for t in (0, 1):
        parts += [f"{u_sql(f'h{t}', k)} & {buckets - 1} AS b{t}", f"CAST(({u_sql(f'h{t}', k)} >> 40) & {ways - 1} AS INTEGER) AS s{t}"]
    return ", ".join(parts)


def duo_buckets(keys: int) -> int:
    """Smallest power of two with eight addresses a bucket pair at a load of at most a quarter."""
    b = 1
    while 8 * b < 4 * keys:
        b *= 2
    return b
