"""Accuracy and memory measures."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ndv.functions import codes
from ndv.functions.constants import code_domain, register_bits

__all__ = ["accuracy", "capacity", "code_domain", "dictionary_saving", "item_bits", "register_bits", "small_share", "theory"]


def accuracy(df: DataFrame, by: list[str], estimate: str = "estimate", n: str = "n", eps: float = 0.02) -> DataFrame:
    """Bias, errors and their quantiles of repeated estimates, by cardinality or any other grouping.

    ``bias`` and ``median_bias`` are signed, ``mean_error`` and ``median_error`` relative, ``q01`` .. ``q99`` are of
    the estimate, ``e05`` and ``e95`` of the signed relative error, ``within`` is the share of runs within eps.
    """
    e, t = F.col(estimate), F.col(n)
    relative = (e - t) / t
    return df.groupBy(*by).agg(
        F.count(F.lit(1)).alias("runs"),
        F.avg(e - t).alias("bias"),
        F.expr(f"percentile({estimate} - {n}, 0.5)").alias("median_bias"),
        F.avg(F.abs(relative)).alias("mean_error"),
        F.expr(f"percentile(abs({estimate} - {n}) / {n}, 0.5)").alias("median_error"),
        F.expr(f"percentile({estimate}, 0.01)").alias("q01"),
        F.expr(f"percentile({estimate}, 0.99)").alias("q99"),
        F.expr(f"percentile(({estimate} - {n}) / {n}, 0.05)").alias("e05"),
        F.expr(f"percentile(({estimate} - {n}) / {n}, 0.95)").alias("e95"),
        F.stddev(e / t).alias("standard_error"),
        F.avg((F.abs(e - t) <= eps * t).cast("int")).alias("within"),
    )


def theory(m: int, kind: str = "registers") -> float:
    """Relative standard error that theory gives m registers, or m smallest values."""
    return {"registers": 1.04, "min_values": 1.0}[kind] / m**0.5


def small_share(counts: DataFrame, estimate: str = "estimate", small: float = 100.0, heavy: float = 1e9) -> DataFrame:
    """Share of groups with a small answer, and the number with a heavy one."""
    return counts.agg(
        F.avg((F.col(estimate) <= small).cast("int")).alias("small_share"),
        F.coalesce(F.sum((F.col(estimate) > heavy).cast("int")), F.lit(0)).alias("heavy"),
    )


def item_bits(kind: str, item: Column, previous: Column) -> Column:
    """Bits of one item of a sorted list: plain 32, varint, varint of differences."""
    if kind == "plain":
        return F.lit(32)
    return codes.varint_bytes(item if kind == "varint" else item - F.coalesce(previous, F.lit(0).cast("bigint"))) * 8


def capacity(sizes: DataFrame, by: list[str], budget_bits: int, n: str = "n", bits: str = "bits") -> DataFrame:
    """``by..., capacity``: the most items whose list stays within the budget."""
    return sizes.where(F.col(bits) <= budget_bits).groupBy(*by).agg(F.max(n).alias("capacity"))


def dictionary_saving(p: int, p_sparse: int, bound: float = 10e6, exact: bool = True) -> float:
    """Share of a dictionary of ``bound`` entries that codes save at least."""
    return 1 - code_domain(p, p_sparse, exact) / bound
