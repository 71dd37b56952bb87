"""Seeded hash order and capacities, the same in Spark and in ANSI SQL.

``mix`` multiplies, folds and multiplies again modulo a prime, by factors that depend on the seed, so that any engine with
64-bit integers gives the same order and orders of different seeds are unrelated; it draws seeds, cancels assignments
and breaks ties. It is an order, not a cryptographic hash.
"""

from __future__ import annotations

from pyspark.sql import Column, SparkSession
from pyspark.sql import functions as F

PRIME = 2147483647
FOLD = 15
PPM = 1_000_000
#: Factor and offset by which each of the three numbers of a seed is drawn from it.
DRAWS = ((48271, 1226874159), (16807, 805459861), (69621, 1566083941))


def _factors(seed):
    """(first factor, offset, second factor) of a seed: a number, a column or an array."""
    return [(seed * step + add) % (PRIME - 1) + 1 for step, add in DRAWS]


def mix(x: Column | str, seed: int | Column = 42) -> Column:
    x = F.col(x) if isinstance(x, str) else x
    a, b, c = (F.lit(n).cast("long") if isinstance(n, int) else n for n in _factors(seed))
    t = ((x.cast("long") % PRIME) * a + b) % PRIME
    return (t.bitwiseXOR(F.shiftright(t, FOLD)) * c) % PRIME


def edge_mix(u: Column | str = "u", v: Column | str = "v", seed: int = 42) -> Column:
    v = F.col(v) if isinstance(v, str) else v
    return mix(mix(u, seed) + v, seed)


def mix_sql(x: str, seed: int | str = 42, xor: str = "xor({0}, {1})") -> str:
    """The same as SQL text. ``xor``: how the dialect writes an exclusive or."""
    if isinstance(seed, int):
        a, b, c = map(str, _factors(seed))
    else:
        a, b, c = (f"(({seed}) * {step} + {add}) % {PRIME - 1} + 1" for step, add in DRAWS)
    t = f"((CAST({x} AS BIGINT) % {PRIME}) * ({a}) + {b}) % {PRIME}"
    folded = xor.format(f"({t})", f"(({t}) >> {FOLD})")
    return f"(({folded} * ({c})) % {PRIME})"


def edge_mix_sql(u: str = "u", v: str = "v", seed: int = 42) -> str:
    return mix_sql(f"({mix_sql(u, seed)} + {v})", seed)


def mix_int(x, seed: int = 42):
    """The same of a whole number, or of an array of them."""
    a, b, c = _factors(seed)
    t = (x % PRIME * a + b) % PRIME
    return (t ^ (t >> FOLD)) * c % PRIME


def eps_ppm(eps: float) -> int:
    return round(eps * PPM)


def capacity(n: int, k: int, ppm: int) -> int:
    """The most elements a part may hold: the ceiling of (1 + eps) n / k, in whole numbers."""
    return (n * (PPM + ppm) + k * PPM - 1) // (k * PPM)


def capacity_sql(n: str, k: int, ppm: int) -> str:
    return f"(({n}) * {PPM + ppm} + {k * PPM - 1}) // {k * PPM}"


def register(spark: SparkSession) -> None:
    """``mix(id, seed)``, ``canon_low(a, b)``, ``canon_high(a, b)`` and ``part_cap(n, k, ppm)`` as SQL functions that Catalyst inlines."""
    spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION mix(id BIGINT, seed BIGINT) RETURNS BIGINT RETURN {mix_sql('id', 'seed', '({0} ^ {1})')}")
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION canon_low(a BIGINT, b BIGINT) RETURNS BIGINT RETURN least(a, b)")
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION canon_high(a BIGINT, b BIGINT) RETURNS BIGINT RETURN greatest(a, b)")
    spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION part_cap(n BIGINT, k BIGINT, ppm BIGINT) RETURNS BIGINT RETURN (n * ({PPM} + ppm) + k * {PPM} - 1) div (k * {PPM})")
