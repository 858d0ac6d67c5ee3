"""Registers in long form: a row for every register that is not zero."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ndv.functions import bits, codes


def build(df: DataFrame, by: list[str], hash_col: str, p: int, hash_bits: int = 64) -> DataFrame:
    """``by..., idx, r``: the highest rank of each register; a null hash is no element.

    The partial aggregate keeps at most m rows a group and task, and the exchange deals a hot group over m keys.
    """
    h = F.col(hash_col)
    rows = df.where(h.isNotNull()).select(*by, bits.prefix(h, p, hash_bits).alias("idx"), bits.rho(h, p, hash_bits).alias("r"))
    return merge(rows, by)


def merge(rows: DataFrame, by: list[str]) -> DataFrame:
    """Union of register sets: the maximum by register."""
    return rows.groupBy(*by, "idx").agg(F.max("r").alias("r"))


def fold(registers: DataFrame, by: list[str], p_high: int, p_low: int) -> DataFrame:
    """Registers of a lower precision."""
    index, rank = codes.fold(F.col("idx"), F.col("r"), p_high, p_low)
    return merge(registers.select(*by, index.alias("idx"), rank.alias("r")), by)


def summarize(registers: DataFrame, by: list[str]) -> DataFrame:
    """``by..., sum_pow, occupied``: all that an estimate needs; without ``by`` one row, of zeros for no elements."""
    out = registers.groupBy(*by).agg(F.sum(F.pow(F.lit(2.0), -F.col("r"))).alias("sum_pow"), F.count(F.lit(1)).alias("occupied"))
    return out.withColumn("sum_pow", F.coalesce("sum_pow", F.lit(0.0)))


def rollup(registers: DataFrame, by: list[str], kind: str = "rollup", sets: list[list[str]] | None = None) -> DataFrame:
    """Registers of all coarser groupings from the finest ones, without the rows: rollup, cube or grouping sets."""
    finest = merge(registers, by)
    if kind == "rollup":
        sets = [by[:k] for k in range(len(by), -1, -1)]
    elif kind == "cube":
        sets = [[c for j, c in enumerate(by) if not k >> j & 1] for k in range(1 << len(by))]
    elif sets is None:
        raise ValueError("grouping sets are needed")
    # idx belongs to every set, so each set is a plain max aggregate of the shared finest rows
    chosen = F.explode(F.array(*[F.struct(*[(F.col(c) if c in s else F.lit(None)).cast(finest.schema[c].dataType).alias(c) for c in by], F.lit(sum((c not in s) << (len(by) - 1 - j) for j, c in enumerate(by))).alias("level")) for s in sets])).alias("g")
    rows = finest.select(chosen, "idx", "r").select("g.*", "idx", "r")
    return merge(rows, [*by, "level"])


def running(registers: DataFrame, by: list[str], order: str) -> DataFrame:
    """Registers of the union of all periods up to each one: a period's row for every register known by then.

    Each register's running maximum changes a few times only, so the steps are kept and not a row for every period.
    """
    earlier = Window.partitionBy(*by, "idx").orderBy(order).rowsBetween(Window.unboundedPreceding, -1)
    before = F.max("r").over(earlier)
    rows = registers.groupBy(*by, order, "idx").agg(F.max("r").alias("r")).withColumn("before", before)
    return rows.where(F.col("before").isNull() | (F.col("r") > F.col("before")))


def running_summary(registers: DataFrame, by: list[str], order: str) -> DataFrame:
    """``by..., order, sum_pow, occupied`` of the union of all periods up to each one."""
    steps = running(registers, by, order)
    change = steps.groupBy(*by, order).agg(
        F.sum(F.pow(F.lit(2.0), -F.col("r")) - F.when(F.col("before").isNull(), 0.0).otherwise(F.pow(F.lit(2.0), -F.col("before")))).alias("d"),
        F.sum(F.when(F.col("before").isNull(), 1).otherwise(0)).alias("more"),
    )
    periods = registers.select(*by, order).distinct().join(change, [*by, order], "left").fillna(0.0, ["d"]).fillna(0, ["more"])
    so_far = Window.partitionBy(*by).orderBy(order).rowsBetween(Window.unboundedPreceding, 0)
    return periods.select(*by, order, F.sum("d").over(so_far).alias("sum_pow"), F.sum("more").over(so_far).alias("occupied"))


def trailing(registers: DataFrame, by: list[str], order: str, periods: int) -> DataFrame:
    """Registers of the union of the last ``periods`` whole-numbered periods, for each period."""
    rows = merge(registers, [*by, order])
    known = registers.select(*by, order).distinct()
    spread = rows.withColumn("_at", F.explode(F.sequence(F.col(order), F.col(order) + (periods - 1)))).drop(order).withColumnRenamed("_at", order)
    return merge(spread, [*by, order]).join(known, [*by, order], "left_semi")
