"""A hash of integers that Spark and other SQL engines compute alike: a quadratic polynomial over a prime field."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

#: The field's size and, by salt, the polynomial's coefficients.
PRIME = 2147483647
SALTS = {
    0: (1103515245, 999999937, 1013904223),
    1: (1020353825, 597334677, 483483),
    2: (715225739, 334214459, 87178291),
    3: (1664525, 1220703125, 362437069),
    4: (69069013, 521288629, 88675123),
}
BITS = 16384


def jk_sql(x: str, salt: int, m: int | str) -> str:
    """SQL text of jk; negative numbers are folded into the field, null stays null."""
    a, b, c = SALTS[salt]
    v = f"((cast({x} as bigint) % {PRIME} + {PRIME}) % {PRIME})"
    return f"((((({a} * {v}) % {PRIME} + {b}) % {PRIME}) * {v} % {PRIME} + {c}) % {PRIME}) % {m}"


def jk(x: Column | str, salt: int, m: int) -> Column:
    """A number below ``m`` from an integer column; products stay below 2^62."""
    a, b, c = (F.lit(k).cast("bigint") for k in SALTS[salt])
    x = F.col(x) if isinstance(x, str) else x
    v = F.pmod(x.cast("bigint"), F.lit(PRIME))
    return (((a * v % PRIME + b) % PRIME) * v % PRIME + c) % PRIME % m


def key_number(*cols: Column | str) -> Column:
    """One integer for a key of any type: integers as they are, all else through xxhash64; null if any part is null."""
    cols = [F.col(c) if isinstance(c, str) else c for c in cols]
    missing = F.lit(False)
    for c in cols:
        missing = missing | c.isNull()
    return F.when(~missing, F.xxhash64(*cols))
