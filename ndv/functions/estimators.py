"""Estimates from what the registers or the sparse list of a group sum up to."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ndv.functions import constants as C

TINY = 1e-9


def raw(sum_pow: Column, occupied: Column, p: int) -> Column:
    """Normalized harmonic mean; registers that are absent hold zero and so add one each."""
    m = 1 << p
    return F.lit(C.alpha(m) * m * m) / (sum_pow + (F.lit(m) - occupied))


def linear(m: int, zeros: Column) -> Column:
    """Linear counting; null without zeros."""
    return F.when(zeros > 0, F.lit(float(m)) * F.log(F.lit(float(m)) / zeros))


def small_range(estimate: Column, zeros: Column, p: int) -> Column:
    """Linear counting up to 5m/2 while there are zeros."""
    m = 1 << p
    return F.when((estimate <= 2.5 * m) & (zeros > 0), linear(m, zeros)).otherwise(estimate)


def large_range(estimate: Column, bits: int = 32) -> Column:
    """What an estimate near the end of a hash's range has lost to collisions."""
    end = float(1 << bits)
    return F.when(estimate > end / 30, -F.lit(end) * F.log(1 - estimate / end)).otherwise(estimate)


def bias(estimate: Column, p: int, k: int = 6, weights: str = "distance") -> Column:
    """Bias at an estimate, from the k calibrated points with the nearest raw estimates.

    ``weights``: distance (nearer points count more), uniform, or linear (the line between the two points around).
    """
    # one literal: the optimizer folds it
    table = F.expr("array(" + ", ".join(f"named_struct('raw', {float(r)!r}D, 'bias', {float(b)!r}D)" for _, r, b in C.points(p)) + ")")
    if weights == "linear":
        below = F.array_max(F.filter(table, lambda x: x["raw"] <= estimate))
        above = F.array_min(F.filter(table, lambda x: x["raw"] > estimate))
        between = below["bias"] + (above["bias"] - below["bias"]) * (estimate - below["raw"]) / (above["raw"] - below["raw"])
        return F.coalesce(between, above["bias"], below["bias"])
    far = F.transform(table, lambda x: F.struct(F.abs(x["raw"] - estimate).alias("far"), x["bias"].alias("bias")))
    near = F.slice(F.array_sort(far), 1, k)
    weight = (lambda x: F.lit(1.0)) if weights == "uniform" else (lambda x: 1.0 / (x["far"] + TINY))
    start = F.struct(F.lit(0.0).alias("top"), F.lit(0.0).alias("all"))
    step = lambda acc, x: F.struct((acc["top"] + weight(x) * x["bias"]).alias("top"), (acc["all"] + weight(x)).alias("all"))
    return F.aggregate(near, start, step, lambda acc: acc["top"] / acc["all"])


def debias(estimate: Column, p: int, k: int = 6, weights: str = "distance") -> Column:
    """The raw estimate without its calibrated bias, up to 5m."""
    return F.when(estimate <= 5.0 * (1 << p), estimate - bias(estimate, p, k, weights)).otherwise(estimate)


def select(debiased: Column, zeros: Column, p: int, limit: float | None = None) -> Column:
    """Linear counting while it is at most the threshold, else the debiased estimate."""
    at = F.coalesce(linear(1 << p, zeros), debiased)
    return F.when(at <= F.lit(C.threshold(p) if limit is None else float(limit)), at).otherwise(debiased)


def sparse(n_codes: Column, p_sparse: int) -> Column:
    """Linear counting over the indices of the sparse list."""
    return linear(1 << p_sparse, F.lit(1 << p_sparse) - n_codes)


def prepared(rows: DataFrame, spec) -> DataFrame:
    """``rows`` (with ``sum_pow, occupied``) with ``_raw`` and, where the method needs it, ``_debiased``, each made once."""
    rows = rows.withColumn("_raw", raw(F.col("sum_pow"), F.col("occupied"), spec.p))
    if spec.small_range in ("debiased_only", "threshold"):
        rows = rows.withColumn("_debiased", debias(F.col("_raw"), spec.p, spec.neighbours, spec.weights))
    return rows


def dense(spec) -> Column:
    """The estimate that a specification makes of dense registers, from the columns of ``prepared`` rows."""
    p, m = spec.p, 1 << spec.p
    zeros, first, debiased = F.lit(m) - F.col("occupied"), F.col("_raw"), F.col("_debiased")
    kind = spec.small_range
    if kind == "ideal":
        return F.when(zeros > 0, F.lit(0.0)).otherwise(first)
    if kind == "raw":
        out = first
    elif kind == "linear":
        out = small_range(first, zeros, p)
    elif kind == "linear_only":
        out = linear(m, zeros)
    elif kind == "debiased_only":
        out = debiased
    else:
        out = select(debiased, zeros, p)
    return large_range(out, spec.hash_bits) if spec.large_range else out
