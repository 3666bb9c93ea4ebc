"""Hashes as expressions. The portable form is equal in Spark and DuckDB; the fast form is xxhash64.

Row hashes are linear modulo the prime 2**31 - 1, sign hashes cubic (four-wise independent).
"""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

PRIME = (1 << 31) - 1


def coefficients(row: int, n: int, seed: int = 42) -> list[int]:
    """n residues for a row, from a fixed multiplicative sequence; the first is never zero."""
    state, out = (seed * 7919 + row * 104729 + 12345) % PRIME, []
    for _ in range(n):
        state = state * 48271 % PRIME or 1
        out.append(state)
    return out


def hex_part(text: Column, part: int) -> Column:
    """Eight hexadecimal digits of the MD5 of a string as a number below 2**32."""
    return F.conv(F.substring(F.md5(text), 8 * part + 1, 8), 16, 10).cast("long")


def fingerprint(x: Column, kind: str = "portable", part: int = 0) -> Column:
    text = x.cast("string")
    if kind == "portable":
        return hex_part(text, part)
    return F.shiftrightunsigned(F.xxhash64(text, F.lit(part)), 32)


def row_hash(x: Column, row: int, width: int, seed: int = 42) -> Column:
    """Cell of fingerprint x in a row of `width` cells."""
    a, b = coefficients(row, 2, seed)
    return ((F.lit(a).cast("long") * (x % PRIME) + b) % PRIME % width).cast("int")


def sign_hash(x: Column, row: int, seed: int = 42) -> Column:
    """+1 or -1."""
    a, b, c, d = coefficients(row + 1000, 4, seed)
    y = x % PRIME
    h = (F.lit(a).cast("long") * y + b) % PRIME
    h = (h * y + c) % PRIME
    h = (h * y + d) % PRIME
    return (1 - 2 * (h % 2)).cast("long")


def sql_fingerprint(x: str, part: int = 0) -> str:
    """The portable fingerprint in DuckDB."""
    return f"('0x' || substr(md5(({x})::varchar), {8 * part + 1}, 8))::bigint"


def sql_row_hash(x: str, row: int, width: int, seed: int = 42) -> str:
    a, b = coefficients(row, 2, seed)
    return f"((({a}::bigint * (({x}) % {PRIME}) + {b}) % {PRIME}) % {width})::int"


def sql_sign_hash(x: str, row: int, seed: int = 42) -> str:
    a, b, c, d = coefficients(row + 1000, 4, seed)
    y = f"(({x}) % {PRIME})"
    return f"(1 - 2 * ((((({a}::bigint * {y} + {b}) % {PRIME} * {y} + {c}) % {PRIME}) * {y} + {d}) % {PRIME} % 2))::bigint"
