"""Hashes that Spark and DuckDB compute alike, and faster ones that only Spark has.

A key gives two base values below PRIME. A seed turns them into nodes by an affine map modulo PRIME (the identity for seed 0),
so a task can try other seeds without the key, and all products stay below 2**62.
"""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

PRIME = (1 << 31) - 1
SALT = 7


def h60(text: Column) -> Column:
    """The first 15 hex digits of md5 as a number."""
    return F.conv(F.substring(F.md5(text.cast("binary")), 1, 15), 16, 10).cast("long")


def sql_h60(text: str) -> str:
    return f"CAST('0x' || md5({text})[1:15] AS BIGINT)"


def base(key: Column, which: str, portable: bool = True) -> Column:
    if portable:
        return F.pmod(h60(F.concat(key, F.lit(f"|{which}|{SALT}"))), F.lit(PRIME))
    return F.pmod(F.xxhash64(key, F.lit(which), F.lit(SALT)), F.lit(PRIME))


def sql_base(key: str, which: str) -> str:
    return f"({sql_h60(f'{key} || {chr(39)}|{which}|{SALT}{chr(39)}')} % {PRIME})"


def affine(seed: int) -> tuple[int, int, int, int]:
    """Multipliers and offsets of a seed for both base values."""
    if seed == 0:
        return 1, 0, 1, 0
    out, x = [], (seed * 0x9E3779B97F4A7C15) & ((1 << 64) - 1)
    for k in range(4):
        x = ((x ^ (x >> 31)) * 0xBF58476D1CE4E5B9 + k) & ((1 << 64) - 1)
        out.append(1 + (x >> 20) % (PRIME - 1))
    return tuple(out)


def nodes(b1: Column, b2: Column, n: Column, seed: int = 0) -> tuple[Column, Column]:
    """The two nodes below n, which never are the same one."""
    a1, c1, a2, c2 = affine(seed)
    one = ((b1 * a1 + c1) % PRIME) % n
    return one, (one + 1 + ((b2 * a2 + c2) % PRIME) % (n - 1)) % n


def bucket(key: Column, salt: str, buckets: int) -> Column:
    """A portable pseudo-random label below `buckets`."""
    return F.pmod(h60(F.concat(key, F.lit(f"|{salt}"))), F.lit(buckets))


def sql_bucket(key: str, salt: str, buckets: int) -> str:
    return f"({sql_h60(f'{key} || {chr(39)}|{salt}{chr(39)}')} % {buckets})"
