"""Column expressions: integer mixing, vectors, grids."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

#: A prime modulus, multipliers of the first step, and coefficients of the two squared steps.
PRIME = 2147483647
FIRST = (48271, 69621)
SQUARED = ((12345, 6789), (54321, 9876))


def mix(u: Column, v: Column, seed: int) -> Column:
    """An integer below PRIME from two ids and a seed; exact in any engine with 64-bit integers, as squares stay below 2**62."""
    h = (u.cast("long") * FIRST[0] + v.cast("long") * FIRST[1] + F.lit(seed).cast("long")) % PRIME
    for a, b in SQUARED:
        h = (h * h + h * a + b) % PRIME
    return h


def mix_sql(u: str, v: str, seed: int) -> str:
    """The same as SQL text."""
    h = f"(({u}) * {FIRST[0]} + ({v}) * {FIRST[1]} + {seed}) % {PRIME}"
    for a, b in SQUARED:
        h = f"list_transform([({h})], lambda h: (h * h + h * {a} + {b}) % {PRIME})[1]"
    return f"({h})"


def weight(u: Column, v: Column) -> Column:
    return mix(u, v, 42)


def dot(a: Column, b: Column) -> Column:
    return F.aggregate(F.zip_with(a, b, lambda x, y: x.cast("double") * y.cast("double")), F.lit(0.0), lambda s, x: s + x)


def l2(a: Column, b: Column) -> Column:
    return F.sqrt(F.aggregate(F.zip_with(a, b, lambda x, y: (x.cast("double") - y.cast("double")) * (x.cast("double") - y.cast("double"))), F.lit(0.0), lambda s, x: s + x))


def cosine(a: Column, b: Column) -> Column:
    return dot(a, b) / F.sqrt(dot(a, a) * dot(b, b))
