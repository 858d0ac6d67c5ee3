"""Approximate distinct counts as one plan for all groups."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ndv.functions import bits, codes, estimators
from ndv.functions.hashing import hash_of
from ndv.operators import lists, registers, sketch
from ndv.spec import SketchSpec, engine_for

HASH = "_h"
#: Names of the long forms and of results, which groups must not have.
RESERVED = {HASH, "_i", "idx", "r", "code", "sum_pow", "occupied", "dense", "estimate", "format", "raw", "zeros", "n_codes", "bits", "payload"}


def hashed(df: DataFrame, by: list[str], cols: list[str], spec: SketchSpec) -> DataFrame:
    """Only the groups and the hash, of rows that hold an element."""
    if clash := RESERVED.intersection(by):
        raise ValueError(f"rename the grouping columns {sorted(clash)}")
    h = hash_of(df, cols, spec.hash, spec.hash_bits)
    return df.select(*by, h.alias(HASH)).where(F.col(HASH).isNotNull())


def count_distinct(
    df: DataFrame, by: list[str], cols: list[str], *, method: str = "full", engine: str | None = None, detail: bool = False, spec: SketchSpec | None = None, **options
) -> DataFrame:
    """``by..., estimate`` for each group; without groups one row, 0 for no elements.

    ``detail`` adds ``format, raw, zeros, n_codes, bits``. ``engine``: sql (expressions only), task (methods with lists:
    every task reduces its lists, so that a hot group sends its registers once for each task), arrow (packed partial
    sketches, for few groups with many rows) or auto, which counts rows and groups first. By default a global count
    with flagged codes is packed, other lists are reduced by task, and registers alone are expressions.
    """
    spec = spec or SketchSpec.of(method, **options)
    engine = engine or ("sql" if spec.sparse == "none" else "task" if by or spec.sparse != "code" else "arrow")
    rows = hashed(df, by, cols, spec)
    if engine == "auto":
        seen = df.agg(F.count(F.lit(1)), F.approx_count_distinct(F.struct(*by), 0.05) if by else F.lit(1)).head()
        engine = engine_for(seen[1], seen[0], spec.m)
    if engine == "arrow":
        out = sketch.estimate(sketch.merge(sketch.partial(rows, by, HASH, spec), by, spec), by, spec)
    elif spec.sparse == "none":
        out = from_registers(registers.build(rows, by, HASH, spec.p, spec.hash_bits), by, spec)
    else:
        items = rows.select(*by, list_item(F.col(HASH), spec).alias("code"))
        out = from_codes(items, by, spec, engine)
    return out if detail else out.select(*by, "estimate")


def from_registers(regs: DataFrame, by: list[str], spec: SketchSpec) -> DataFrame:
    """Estimates of all groups from registers in long form."""
    return from_sums(registers.summarize(regs, by), by, spec)


def from_sums(s: DataFrame, by: list[str], spec: SketchSpec) -> DataFrame:
    """Estimates from ``sum_pow, occupied`` of dense registers."""
    return estimators.prepared(s, spec).select(
        *by,
        estimators.dense(spec).alias("estimate"),
        F.lit("dense").alias("format"),
        F.col("_raw").alias("raw"),
        (F.lit(spec.m) - F.col("occupied")).alias("zeros"),
        F.lit(None).cast("long").alias("n_codes"),
        F.lit(dense_bits(spec)).cast("long").alias("bits"),
    )


def dense_bits(spec: SketchSpec) -> int:
    from ndv.functions.constants import register_bits

    return register_bits(spec.hash_bits, spec.p)


def list_item(h: Column, spec: SketchSpec) -> Column:
    """The integer that the sparse list keeps for a hash."""
    return codes.encode(h, spec.p, spec.p_sparse) if spec.sparse == "code" else codes.pair(h, spec.list_p)


def item_index(item: Column, spec: SketchSpec) -> Column:
    return codes.sparse_index(item) if spec.sparse == "code" else F.shiftrightunsigned(item, 6)


def item_register(item: Column, spec: SketchSpec) -> tuple[Column, Column]:
    if spec.sparse == "code":
        return codes.decode(item, spec.p, spec.p_sparse)
    return codes.fold(*codes.pair_parts(item), spec.list_p, spec.p)


def keyed(items: DataFrame, spec: SketchSpec) -> DataFrame:
    """``_i`` beside the items: their index. Rows with a negative one, -1 - idx, hold the rank of a register instead."""
    return items.withColumn("_i", item_index(F.col("code"), spec).cast("long"))


def merged_items(rows: DataFrame, by: list[str]) -> DataFrame:
    """One item for each index, that of the highest rank: the largest, since all items of an index have one form."""
    return rows.groupBy(*by, "_i").agg(F.max("code").alias("code"))


def merge_items(rows: DataFrame, by: list[str], spec: SketchSpec) -> DataFrame:
    """``by..., code`` of merged items."""
    return merged_items(keyed(rows.select(*by, "code"), spec), by).drop("_i")


def item_bits(spec: SketchSpec) -> int:
    """Bits that an item takes at least."""
    return 32 if spec.sparse == "fixed" else spec.p + 6 if spec.sparse == "same_p" else 8


def list_bits(by: list[str], spec: SketchSpec) -> Column:
    """Bits of each item of a list: sizes are taken at rank zero, so they only grow."""
    if spec.sparse in ("same_p", "fixed"):
        return F.lit(item_bits(spec)).cast("bigint")
    code = F.col("code")
    size = codes.sized(code) if spec.sparse == "code" else F.shiftleft(F.shiftrightunsigned(code, 6), 6)
    if spec.sparse != "varint":
        size = size - F.coalesce(F.lag(size).over(Window.partitionBy(*by).orderBy(size)), F.lit(0).cast("bigint"))
    return codes.varint_bytes(size) * 8


def same(a: DataFrame, b: DataFrame, by: list[str]) -> Column:
    """Null-safe equality of the groups of two frames."""
    return reduce(lambda x, y: x & y, [a[c].eqNullSafe(b[f"_of_{c}"]) for c in by])


def from_codes(items: DataFrame, by: list[str], spec: SketchSpec, engine: str = "task") -> DataFrame:
    """Estimates of all groups from sparse items in a column ``code``."""
    return from_merged(merged_items(lists.reduce(items, by, spec) if engine == "task" else keyed(items, spec), by), by, spec)


def from_merged(merged: DataFrame, by: list[str], spec: SketchSpec) -> DataFrame:
    """Estimates of all groups from ``by..., _i, code``: merged items, and registers of lists that became too large.

    Density comes first, from counts: a group with registers, or with so many items that they cannot fit, goes on as
    registers, dealt by index. Only what remains is sorted by group: at most ``budget_bits / 8`` items each.
    """
    keys = by or ["_all"]
    if not by:
        merged = merged.withColumn("_all", F.lit(0))
    # counting codes keeps the column, so that all branches share one exchange
    told = merged.groupBy(*keys).agg(F.max(F.col("_i") < 0).alias("_had"), F.count(F.when(F.col("_i") >= 0, F.col("code"))).alias("_n"))
    sure = told.select(*[F.col(c).alias(f"_of_{c}") for c in keys], (F.col("_had") | (F.col("_n") * item_bits(spec) > spec.budget_bits)).alias("_sure"))
    # inner joins, as semi and anti joins would move below the merging and take the shared exchange apart
    flagged = merged.join(sure, same(merged, sure, keys))
    large, small = flagged.where("_sure").select(*keys, "_i", "code"), flagged.where("NOT _sure").select(*keys, "_i", "code")
    sized = small.select(*keys, "code", list_bits(keys, spec).alias("_size"))
    sizes = sized.groupBy(*keys).agg(F.sum("_size").alias("_bits"), F.count(F.lit(1)).alias("n_codes"))
    over = sizes.where(F.col("_bits") > spec.budget_bits).select(*[F.col(c).alias(f"_of_{c}") for c in keys])
    index, rank = item_register(F.col("code"), spec)
    register = [F.when(F.col("_i") < 0, -1 - F.col("_i")).otherwise(index).alias("idx"), F.when(F.col("_i") < 0, F.col("code")).otherwise(rank).cast("int").alias("r")]
    dense = large.select(*keys, *register)
    if spec.sparse == "same_p":  # items are registers, whatever the format
        dense = merged.select(*keys, *register)
        formats = told.join(sizes.select(*[F.col(c).alias(f"_of_{c}") for c in keys], "_bits"), reduce(lambda x, y: x & y, [F.col(c).eqNullSafe(F.col(f"_of_{c}")) for c in keys]), "left")
        formats = formats.select(*[F.col(c).alias(f"_for_{c}") for c in keys], F.coalesce(F.col("_bits") > spec.budget_bits, F.lit(True)).alias("dense"), F.coalesce("_bits", F.lit(0)).alias("_bits"), F.col("_n").alias("n_codes"))
        s = registers.summarize(registers.merge(dense, keys), keys)
        s = s.join(formats, reduce(lambda x, y: x & y, [F.col(c).eqNullSafe(F.col(f"_for_{c}")) for c in keys])).drop(*[f"_for_{c}" for c in keys])
    else:
        dense = dense.unionByName(small.join(over, same(small, over, keys)).select(*keys, *register))
        s = registers.summarize(registers.merge(dense, keys), keys).withColumns({"dense": F.lit(True), "_bits": F.lit(0).cast("long"), "n_codes": F.lit(0).cast("long")})
        thin = sizes.where(F.col("_bits") <= spec.budget_bits).withColumns({"dense": F.lit(False), "sum_pow": F.lit(0.0), "occupied": F.lit(0).cast("long")})
        s = s.unionByName(thin)
    if not by:  # a global count of nothing is zero
        s = s.agg(*[F.coalesce(F.first(c), F.lit(d)).alias(c) for c, d in (("dense", False), ("n_codes", 0), ("_bits", 0), ("sum_pow", 0.0), ("occupied", 0))])
    return finish(s, by, spec)


def finish(s: DataFrame, by: list[str], spec: SketchSpec) -> DataFrame:
    """Estimates from ``dense, _bits, sum_pow, occupied, n_codes``."""
    s = estimators.prepared(s, spec)
    full = estimators.dense(spec)
    # pairs at p carry the registers themselves; finer lists are counted linearly over their own indices
    thin = full if spec.sparse == "same_p" else estimators.sparse(F.col("n_codes"), spec.p_sparse)
    return s.select(
        *by,
        F.when(F.col("dense"), full).otherwise(thin).alias("estimate"),
        F.when(F.col("dense"), F.lit("dense")).otherwise(F.lit("sparse")).alias("format"),
        F.when(F.col("dense"), F.col("_raw")).alias("raw"),
        F.when(F.col("dense"), F.lit(spec.m) - F.col("occupied")).alias("zeros"),
        F.when(~F.col("dense"), F.col("n_codes")).alias("n_codes"),
        F.when(F.col("dense"), F.lit(dense_bits(spec)).cast("long")).otherwise(F.col("_bits").cast("long")).alias("bits"),
    )


def ranks_by_index(df: DataFrame, cols: list[str], keep: list[str], spec: SketchSpec) -> DataFrame:
    """``keep..., idx, r`` of every row: what a single hash contributes."""
    rows = df.select(*keep, hash_of(df, cols, spec.hash, spec.hash_bits).alias(HASH)).where(F.col(HASH).isNotNull())
    h = F.col(HASH)
    return rows.select(*keep, bits.prefix(h, spec.p, spec.hash_bits).alias("idx"), bits.rho(h, spec.p, spec.hash_bits).alias("r"))
