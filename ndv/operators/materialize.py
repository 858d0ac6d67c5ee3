"""Encoded hashes as a column of their own, computed once and counted many times."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ndv.functions import codes
from ndv.functions.hashing import hash64
from ndv.operators import distinct
from ndv.spec import SketchSpec


def add_code(df: DataFrame, cols: list[str], p: int = 14, p_sparse: int = 20, hash_: str = "xxhash64", name: str = "code") -> DataFrame:
    """``df`` with the flagged code of an element, null for none; it has few enough values for a dictionary."""
    return df.withColumn(name, codes.encode(hash64(df, cols, hash_), p, p_sparse))


def write_codes(df: DataFrame, path: str, keys: list[str], cols: list[str], **options) -> None:
    """Keys and code only, as Parquet with room for the dictionary pages."""
    coded = add_code(df, cols, **options).select(*keys, "code")
    coded.write.option("parquet.dictionary.page.size", str(8 << 20)).mode("overwrite").parquet(path)


def count_codes(df: DataFrame, by: list[str], p: int = 14, p_sparse: int = 20, name: str = "code", detail: bool = False, **options) -> DataFrame:
    """``by..., estimate`` from a code column, without any hashing."""
    spec = SketchSpec.of("full", p=p, p_sparse=p_sparse, **options)
    out = distinct.from_codes(df.where(F.col(name).isNotNull()).select(*by, F.col(name).alias("code")), by, spec)
    return out if detail else out.select(*by, "estimate")


def dictionary(df: DataFrame, name: str = "code") -> DataFrame:
    """``code, id``: dense ids of the distinct codes, in their order.

    The codes are ranked within ranges of their high bits, and ranges are added up, so no task sorts all of them.
    """
    values = df.where(F.col(name).isNotNull()).select(F.col(name).alias("code")).distinct().withColumn("part", F.shiftrightunsigned("code", 12))
    own = F.row_number().over(Window.partitionBy("part").orderBy("code")) - 1
    sizes = values.groupBy("part").agg(F.count(F.lit(1)).alias("n"))
    coarse = sizes.withColumn("block", F.shiftrightunsigned("part", 10))
    totals = coarse.groupBy("block").agg(F.sum("n").alias("total"))
    before_block = F.coalesce(F.sum("total").over(Window.orderBy("block").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    before_part = F.coalesce(F.sum("n").over(Window.partitionBy("block").orderBy("part").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    starts = coarse.withColumn("in_block", before_part).join(totals.select("block", before_block.alias("at")), "block")
    starts = starts.select("part", (F.col("at") + F.col("in_block")).alias("start"))
    return values.withColumn("own", own).join(starts, "part").select("code", (F.col("start") + F.col("own")).alias("id"))
