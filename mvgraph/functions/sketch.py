"""Probabilistic bit strings of node sets, as column expressions."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

#: Correction of the estimate: expected 2**(lowest unset bit) over the set's size.
PHI = 0.77351
#: Fixed values of the portable assignment: modulus and multipliers, such that any engine with 64-bit integers gives the same bits.
P, M1, A1, M2, M3, M4 = 2147483647, 1103515245, 12345, 69069, 40692, 7919


def portable_bit(node: Column, k: int) -> Column:
    """Bit of string k that a node sets: bit i with probability 2**-(i+1), by integer arithmetic alone."""
    x = F.pmod(node, F.lit(P))
    y = F.pmod(x * M1 + (A1 * (k + 1) + 7), F.lit(P))
    y = F.pmod(y * y + (M2 * (k + 1)) + x, F.lit(P))
    y = F.pmod(y * y + M3 * (k + 3), F.lit(P))
    return F.when(y == 0, F.lit(1 << 30).cast("long")).otherwise(y.bitwiseAND(-y))


def portable_bit_sql(node: str, k: int) -> str:
    """The same in SQL."""
    x = f"(({node}) % {P})"
    y = f"(({x} * {M1} + {A1 * (k + 1) + 7}) % {P})"
    y = f"(({y} * {y} + {M2 * (k + 1)} + {x}) % {P})"
    y = f"(({y} * {y} + {M3 * (k + 3)}) % {P})"
    return f"(CASE WHEN {y} = 0 THEN {1 << 30} ELSE {y} & (-{y}) END)"


def fast_bit(node: Column, k: int) -> Column:
    """The same for billions of nodes: 63-bit strings out of a 64-bit digest."""
    y = F.xxhash64(F.lit(k), node).bitwiseAND(F.lit(2**63 - 1))
    return F.when(y == 0, F.lit(1 << 62)).otherwise(y.bitwiseAND(-y))


def lowest_unset(s: Column) -> Column:
    return F.bit_count(F.shiftright(s.bitwiseXOR(s + 1), 1))


def estimate(strings: list[Column], correct: bool = True) -> Column:
    """Size of the set: 2**r / PHI of the mean lowest unset bit r; the correction matters for small sets."""
    r = sum((lowest_unset(s).cast("double") for s in strings), F.lit(0.0)) / len(strings)
    size = F.pow(F.lit(2.0), r)
    return (size - F.pow(F.lit(2.0), -1.75 * r) if correct else size) / PHI
