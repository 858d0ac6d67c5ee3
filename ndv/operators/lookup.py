"""Looking up calibrated points by joins: for estimates that are rows of a table already, or tables of other points.

The point table of a precision has 200 rows, so it is broadcast; the same lookup as an expression is in
``ndv.functions.estimators``.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ndv.functions import constants as C
from ndv.functions.estimators import TINY


def point_table(spark: SparkSession, p: int) -> DataFrame:
    """``point_n, point_raw, point_bias`` of a precision."""
    rows = [(float(n), float(r), float(b)) for n, r, b in C.points(p)]
    return spark.createDataFrame(rows, "point_n double, point_raw double, point_bias double")


def bias_by_join(rows: DataFrame, key: str, raw: str, points: DataFrame, k: int = 6) -> DataFrame:
    """``rows`` with ``bias``: the k nearest points by rank, weighted by distance. ``key`` tells rows apart."""
    far = F.abs(F.col("point_raw") - F.col(raw))
    near = rows.select(key, raw).crossJoin(F.broadcast(points)).withColumn("far", far)
    order = Window.partitionBy(key).orderBy("far", "point_bias")
    near = near.withColumn("place", F.row_number().over(order)).where(F.col("place") <= k)
    weight = 1.0 / (F.col("far") + TINY)
    found = near.groupBy(key).agg((F.sum(weight * F.col("point_bias")) / F.sum(weight)).alias("bias"))
    return rows.join(found, key, "left")


def bias_as_of(rows: DataFrame, raw: str, points: DataFrame) -> DataFrame:
    """``rows`` with ``bias``: that of the last point at or below each estimate, the first point's below all.

    The points are one row that holds them in order, so each estimate finds its point without being sorted.
    """
    names = rows.columns
    edges = points.agg(F.sort_array(F.collect_list(F.struct("point_raw", "point_bias"))).alias("edges"))
    below = F.filter("edges", lambda e: e["point_raw"] <= F.col(raw))
    both = rows.crossJoin(F.broadcast(edges))
    bias = F.coalesce(F.try_element_at(below, F.lit(-1))["point_bias"], F.col("edges")[0]["point_bias"])
    return both.select(*names, bias.alias("bias"))


def in_ranges(rows: DataFrame, value: str, ranges: DataFrame) -> DataFrame:
    """``rows`` with the columns of the range ``low <= value < high`` they fall in; the few ranges are broadcast."""
    return rows.join(F.broadcast(ranges), (F.col(value) >= F.col("low")) & (F.col(value) < F.col("high"))).drop("low", "high")


def regimes(spark: SparkSession, p: int) -> DataFrame:
    """``low, high, regime`` of a precision: linear, debiased, raw."""
    m, t = 1 << p, C.threshold(p)
    return spark.createDataFrame([(0.0, t, "linear"), (t, 5.0 * m, "debiased"), (5.0 * m, float("inf"), "raw")], "low double, high double, regime string")
