"""A deterministic integer mixer that Spark and ANSI SQL compute alike.

Randomised steps draw from it, so that retries and other partitionings see the
same draws.  All products stay below 2**63.  The constants are fixed values.
"""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

P = 2147483647
A, B, C, D, E = 48271, 69621, 11, 16807, 12345


def mix(x: Column, seed: int | Column = 0) -> Column:
    """A value of [0, P) for a non-negative long and a seed."""
    s = F.pmod(seed * F.lit(B).cast("long"), F.lit(P).cast("long")) if isinstance(seed, Column) else F.lit(seed * B % P).cast("long")
    y = F.pmod(F.pmod(x.cast("long"), F.lit(P).cast("long")) * A + s + C, F.lit(P).cast("long"))
    y2 = F.pmod(y * y, F.lit(P).cast("long"))
    y4 = F.pmod(y2 * y2, F.lit(P).cast("long"))
    z = F.pmod(y4 * y, F.lit(P).cast("long"))
    return F.pmod(z * D + E, F.lit(P).cast("long"))


def mix_int(x: int, seed: int = 0) -> int:
    """The same in Python."""
    y = ((x % P) * A + seed * B % P + C) % P
    return (pow(y, 5, P) * D + E) % P


def mix_sql(x: str, seed: str = "0") -> str:
    """The same as an SQL expression."""
    p = f"{P}::BIGINT"
    y = f"(((({x})::BIGINT % {p}) * {A} + (({seed})::BIGINT * {B}) % {p} + {C}) % {p})"
    return f"((list_transform([{y}], lambda y: ((((((y * y) % {p}) * ((y * y) % {p})) % {p}) * y) % {p}) * {D}::BIGINT + {E})[1]) % {p})"
