"""Owner colors: which of rho owners a vertex belongs to."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

#: Fixed values of the portable color: a prime below 2^31 and a multiplier, so that no step leaves 63 bits.
PRIME, FACTOR, SHIFT = 2147483647, 48271, 12345


def color_xx(v: Column, rho: int) -> Column:
    return F.pmod(F.xxhash64(v), F.lit(rho)).cast("int")


def color_portable(v: Column, rho: int) -> Column:
    """Plain integer arithmetic, which other SQL engines can repeat."""
    return F.pmod(F.pmod(F.pmod(v, F.lit(PRIME)) * F.lit(FACTOR) + F.lit(SHIFT), F.lit(PRIME)), F.lit(rho)).cast("int")


def color_portable_sql(v: str, rho: int) -> str:
    """The same as DuckDB text, for ids that aren't negative."""
    return f"(((({v}) % {PRIME}) * {FACTOR} + {SHIFT}) % {PRIME}) % {rho}"


def color(kind: str, v: Column, rho: int) -> Column:
    return color_xx(v, rho) if kind == "xx" else color_portable(v, rho)
