"""Column functions that other engines repeat bit for bit, and their SQL text."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

#: Fixed values of the arithmetic hash (all steps fit 64-bit integers).
M = 2147483647


def hash_number(x: Column, seed: int) -> Column:
    """A whole number below M from a non-negative whole number."""
    x = F.pmod(x.cast("long"), F.lit(M))
    h = F.pmod(x * 1103515245 + (69621 * seed + 12345), F.lit(M))
    h = F.pmod(h * h + h * 16807 + seed, F.lit(M))
    h = F.pmod(h * h + h * 40692 + 1, F.lit(M))
    return F.pmod(h * 48271, F.lit(M))


def hash_bucket(x: Column, seed: int, buckets: int) -> Column:
    """One of `buckets` values, from the hash's upper part."""
    return F.floor(hash_number(x, seed) * buckets / F.lit(M)).cast("long")


def hash_unit(x: Column, seed: int) -> Column:
    return hash_number(x, seed) / F.lit(float(M))


def hash_number_sql(x: str, seed: int) -> str:
    h = f"((({x}) % {M}) * 1103515245 + {69621 * seed + 12345}) % {M}"
    h = f"(({h}) * ({h}) + ({h}) * 16807 + {seed}) % {M}"
    h = f"(SELECT (g * g + g * 40692 + 1) % {M} FROM (SELECT CAST(({h}) AS BIGINT) AS g))"
    return f"(({h}) * 48271 % {M})"


def hash_bucket_sql(x: str, seed: int, buckets: int) -> str:
    return f"CAST(floor(({hash_number_sql(x, seed)}) * {buckets} / {float(M)}) AS BIGINT)"


def hash_unit_sql(x: str, seed: int) -> str:
    return f"(({hash_number_sql(x, seed)}) / {float(M)})"


def string_number(value: Column) -> Column:
    """A whole number from a string (its md5's first eight digits)."""
    return F.conv(F.substring(F.md5(value.cast("binary")), 1, 8), 16, 10).cast("long")


def string_number_sql(value: str) -> str:
    return f"CAST('0x' || substr(md5({value}), 1, 8) AS BIGINT)"


def signed_root(x: Column, p: int) -> Column:
    """The root of odd order p, with x's sign."""
    return F.signum(x) * F.pow(F.abs(x), F.lit(1.0 / p))


def int_power(x: Column, p: int) -> Column:
    out = x
    for _ in range(p - 1):
        out = out * x
    return out
