"""Sizes and probabilities of Bloom filters and one-hash bitmaps."""

from __future__ import annotations

import math

from pyspark.sql import Column
from pyspark.sql import functions as F

#: Bits kept in one BIGINT word (below 63, so that no word is negative in any engine).
WORD = 60


def best_hashes(fpp: float) -> int:
    """Number of hash functions that needs the fewest bits for a false-positive rate."""
    return max(1, round(math.log2(1 / fpp)))


def bloom_bits(items: float, fpp: float, hashes: int) -> int:
    return max(1, math.ceil(-hashes * items / math.log(1 - fpp ** (1 / hashes))))


def bloom_bits_column(items: Column, fpp: float, hashes: int) -> Column:
    return F.greatest(F.lit(1), F.ceil(items * F.lit(-hashes / math.log(1 - fpp ** (1 / hashes))))).cast("bigint")


def bloom_fpp(items: float, bits: float, hashes: int) -> float:
    return (1 - math.exp(-hashes * items / bits)) ** hashes


def load_factor(fpp: float) -> float:
    """Positions per item of a one-hash bitmap with that false-positive rate."""
    return -1 / math.log(1 - fpp)
