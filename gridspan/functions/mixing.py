"""Portable randomness: a mixing function that Spark and ANSI SQL compute bit for bit alike.

All operands stay below 2**31 before a multiplication, so that signed 64-bit numbers never
overflow. Results are below 2**31.
"""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

LIMIT = 2**31 - 1
#: Odd multipliers below 2**31 and shifts of the two rounds.
ROUNDS = ((1103515245, 15), (1597334677, 13))


def mix(i: Column, seed: int = 0) -> Column:
    h = i.bitwiseXOR(F.shiftright(i, 31)).bitwiseAND(F.lit(LIMIT)).bitwiseXOR(F.lit((seed * 40503 + 977) & LIMIT).cast("long"))
    for factor, shift in ROUNDS:
        h = (h * F.lit(factor).cast("long") + F.lit(12345).cast("long")).bitwiseAND(F.lit(LIMIT).cast("long"))
        h = h.bitwiseXOR(F.shiftright(h, shift))
    return h


def mix_sql(i: str, seed: int = 0) -> str:
    h = f"xor(xor({i}, ({i}) >> 31) & {LIMIT}, {(seed * 40503 + 977) & LIMIT})"
    for factor, shift in ROUNDS:
        h = f"(({h} * {factor} + 12345) & {LIMIT})"
        h = f"xor({h}, {h} >> {shift})"
    return h


def bin_of(h: Column, p: int) -> Column:
    """One of p equal bins of a mixed number."""
    return F.shiftright(h * F.lit(p).cast("long"), 31).cast("int")


def mix_pair(i: Column, j: Column, seed: int = 0) -> Column:
    return mix(mix(i, seed) + mix(j, seed + 1), seed)


def mix_pair_sql(i: str, j: str, seed: int = 0) -> str:
    return mix_sql(f"({mix_sql(i, seed)} + {mix_sql(j, seed + 1)})", seed)
