"""Sizes of unions, intersections and differences from registers alone."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ndv.operators import distinct, registers
from ndv.spec import SketchSpec


def estimate_registers(regs: DataFrame, by: list[str], spec: SketchSpec) -> DataFrame:
    return distinct.from_registers(regs, by, spec).select(*by, "estimate")


def set_sizes(a: DataFrame, b: DataFrame, spec: SketchSpec) -> DataFrame:
    """One row ``size_a, size_b, size_union, size_intersection, size_difference`` of two register sets.

    The union merges registers; the others follow by inclusion and exclusion and carry the errors of all three terms.
    """
    both = F.explode(F.array(F.col("side"), F.lit("u"))).alias("side")
    rows = a.select(F.lit("a").alias("side"), "idx", "r").unionByName(b.select(F.lit("b").alias("side"), "idx", "r"))
    found = estimate_registers(registers.merge(rows.select(both, "idx", "r"), ["side"]), ["side"], spec)
    size = lambda s: F.coalesce(F.max(F.when(F.col("side") == s, F.col("estimate"))), F.lit(0.0))
    return found.agg(size("a").alias("size_a"), size("b").alias("size_b"), size("u").alias("size_union")).select(
        "size_a",
        "size_b",
        "size_union",
        (F.col("size_a") + F.col("size_b") - F.col("size_union")).alias("size_intersection"),
        (F.col("size_union") - F.col("size_b")).alias("size_difference"),
    )
