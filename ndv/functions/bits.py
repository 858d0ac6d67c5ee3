"""Index and rank of a hash, as expressions that stay inside generated code."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F


def prefix(h: Column, p: int, bits: int = 64) -> Column:
    """The first p of the hash's bits."""
    return F.shiftrightunsigned(h, bits - p)


def low_bits(x: Column, n: int) -> Column:
    return x.bitwiseAND(F.lit((1 << n) - 1).cast("bigint"))


def rank_in(w: Column, width: int) -> Column:
    """Leading zeros of w within its width, plus one; width + 1 for zero.

    The comparisons start with the longest words, where half of all hashes end, so two are made on average.
    """
    if not width:
        return F.lit(1)
    out = F.when(w >= (1 << (width - 1)), 1)
    for rank in range(2, width + 1):
        out = out.when(w >= (1 << (width - rank)), rank)
    return out.otherwise(width + 1)


def rho(h: Column, p: int, bits: int = 64) -> Column:
    """Rank of what follows the first p bits."""
    return rank_in(low_bits(h, bits - p), bits - p)
