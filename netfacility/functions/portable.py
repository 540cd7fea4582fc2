"""Integer formulas with the same text in Spark SQL and DuckDB."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

# Fixed values of the mixing formula: a Mersenne prime and two multipliers.
PRIME, FIRST, SECOND, SALT = 2147483647, 48271, 16807, 7919


def mix(key: Column, salt: int) -> Column:
    """A repeatable pseudo-random integer in 0 .. PRIME + salt - 1, without overflow for keys below 1e14."""
    a = ((key.cast("long") + F.lit(1 + salt * SALT)) * F.lit(FIRST)) % F.lit(PRIME)
    return ((a * a % F.lit(PRIME)) * F.lit(SECOND) + F.lit(salt)) % F.lit(PRIME)


def mix_sql(key: str, salt: int) -> str:
    """The same formula as SQL text."""
    a = f"(((CAST({key} AS BIGINT)+{1 + salt * SALT})*{FIRST}) % {PRIME})"
    return f"((({a}*{a} % {PRIME})*{SECOND}+{salt}) % {PRIME})"


def mix_py(key: int, salt: int) -> int:
    a = ((key + 1 + salt * SALT) * FIRST) % PRIME
    return ((a * a % PRIME) * SECOND + salt) % PRIME
