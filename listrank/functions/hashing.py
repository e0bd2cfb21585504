"""A hash family that Spark and any SQL engine with 64-bit integers compute alike.

y = a * (x mod P) + a' * (x div P mod P) + c modulo P = 2^31 - 1, then y^5 modulo P, which permutes the
residues and breaks up the regular gaps that sequential ids would keep under a linear form.
"""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

PRIME = (1 << 31) - 1
#: Multipliers and offsets of the family, one for each hash function.
FACTORS = (48271, 69621, 630360016, 742938285, 950706376, 1226874159, 62089911, 1343714438, 16807, 39373)
OFFSETS = (11, 104729, 1299709, 15485863, 32452843, 49979687, 67867967, 86028121, 104395301, 122949823)
SECOND = 1_043_618_065


def family_value(x: Column, i: int, linear: bool = False) -> Column:
    """``x`` under the i-th hash, below P."""
    low, high = F.pmod(x, F.lit(PRIME)), F.pmod(F.floor(x / F.lit(PRIME)), F.lit(PRIME)).cast("bigint")
    y = (low * F.lit(FACTORS[i]).cast("bigint") + high * F.lit(SECOND).cast("bigint") + F.lit(OFFSETS[i])) % PRIME
    if not linear:
        y2 = y * y % PRIME
        y = y2 * y2 % PRIME * y % PRIME
    return y


def family_hash(x: Column, i: int, size: Column | int, linear: bool = False) -> Column:
    """Position of ``x`` under the i-th hash among ``size`` positions."""
    return family_value(x, i, linear) % size


def family_hash_sql(x: str, i: int, size: str) -> str:
    """The same position as SQL text (non-negative ``x``)."""
    y = f"(((({x}) % {PRIME}) * {FACTORS[i]}::BIGINT + ((({x}) // {PRIME}) % {PRIME}) * {SECOND}::BIGINT + {OFFSETS[i]}) % {PRIME})"
    y2 = f"(({y} * {y}) % {PRIME})"
    return f"((((({y2} * {y2}) % {PRIME}) * {y}) % {PRIME}) % ({size}))"
