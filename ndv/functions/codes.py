"""Integers of the sparse list: plain pairs of index and rank, and flagged codes that mostly leave the rank out."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

from ndv.functions import bits


def pair(h: Column, p: int) -> Column:
    """Index at p, then six bits of rank."""
    return F.shiftleft(bits.prefix(h, p), 6).bitwiseOR(bits.rho(h, p).cast("bigint"))


def pair_parts(x: Column) -> tuple[Column, Column]:
    return F.shiftrightunsigned(x, 6), bits.low_bits(x, 6).cast("int")


def encode(h: Column, p: int, p_sparse: int) -> Column:
    """Index at p_sparse; the rank follows, flagged by the last bit, only if the index does not imply the rank at p."""
    index = bits.prefix(h, p_sparse)
    with_rank = F.shiftleft(index, 7).bitwiseOR(F.shiftleft(bits.rho(h, p_sparse).cast("bigint"), 1)).bitwiseOR(F.lit(1).cast("bigint"))
    return F.when(bits.low_bits(index, p_sparse - p) == 0, with_rank).otherwise(F.shiftleft(index, 1))


def flagged(code: Column) -> Column:
    return code.bitwiseAND(F.lit(1).cast("bigint")) == 1


def sparse_index(code: Column) -> Column:
    """Index at p_sparse of a code."""
    return F.when(flagged(code), F.shiftrightunsigned(code, 7)).otherwise(F.shiftrightunsigned(code, 1))


def decode(code: Column, p: int, p_sparse: int) -> tuple[Column, Column]:
    """(index, rank) at p: the top p bits of the index; the rank stored, or that of the index's other bits."""
    index, more = sparse_index(code), p_sparse - p
    stored = bits.low_bits(F.shiftrightunsigned(code, 1), 6).cast("int") + F.lit(more)
    implied = bits.rank_in(bits.low_bits(index, more), more) if more else stored
    return F.shiftrightunsigned(index, more), F.when(flagged(code), stored).otherwise(implied)


def fold(index: Column, rank: Column, p_high: int, p_low: int) -> tuple[Column, Column]:
    """(index, rank) at a lower precision; an empty register stays empty."""
    more = p_high - p_low
    if not more:
        return index, rank
    low = bits.low_bits(index, more)
    folded = F.when(low == 0, rank + F.lit(more)).otherwise(bits.rank_in(low, more))
    return F.shiftrightunsigned(index, more), F.when(rank == 0, F.lit(0)).otherwise(folded)


def sized(code: Column) -> Column:
    """A code with rank zero: what the size of a list is measured on, so that it only grows by insertion."""
    index = sparse_index(code)
    return F.when(flagged(code), F.shiftleft(index, 7).bitwiseOR(F.lit(1).cast("bigint"))).otherwise(F.shiftleft(index, 1))


def varint_bytes(x: Column) -> Column:
    """Bytes of a number in groups of seven bits."""
    out = F.when(x < (1 << 7), 1)
    for n in range(2, 9):
        out = out.when(x < (1 << (7 * n)), n)
    return out.otherwise(9)
