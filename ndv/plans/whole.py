"""Experiments over whole columns: sparse precision, gain of the sparse list, and steps that end at the whole table.

The steps are shares of the table's keys, so the last is always all of them. A row is hashed once: registers and packed
sketches are built by step and merged along the steps.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ndv.operators import distinct, registers, sketch
from ndv.plans import twins as T
from ndv.plans.queries import orders, query
from ndv.sources.tables import table
from ndv.spec import SketchSpec

P = 14
FULL = SketchSpec.of("full", p=P, hash="md5")
DEBIASED = SketchSpec.of("debiased", p=P, hash="md5")


def columns(spark, d, names: list[tuple[str, str]]) -> DataFrame:
    """``name, x``: all values of the given columns of tables."""
    out = None
    for t, c in names:
        part = table(spark, d, t).select(F.lit(c).alias("name"), F.col(c).cast("long").alias("x"))
        out = part if out is None else out.unionByName(part)
    return out


def columns_sql(names: list[tuple[str, str]]) -> str:
    return "(" + " UNION ALL ".join(f"SELECT '{c}' AS name, {c}::BIGINT AS x FROM {t}" for t, c in names) + ")"


# ---- precision of the sparse list

PRECISIONS = (14, 16, 20, 25, 30)
W15 = [("orders", "o_custkey"), ("lineitem", "l_orderkey")]
W15_HASHES = T.hashes(columns_sql(W15), ["name"], "x::VARCHAR")


@query("w15_whole_columns", " UNION ALL ".join(f"SELECT {q} AS p_sparse, name, round(estimate, 4) AS estimate, format FROM ({T.sparse(W15_HASHES, ['name'], SketchSpec.of('full', p=P, p_sparse=q, hash='md5'))})" for q in PRECISIONS))
def w15_whole_columns(spark, d):
    rows, out = columns(spark, d, W15), None
    for q in PRECISIONS:
        e = distinct.count_distinct(rows, ["name"], ["x"], p=P, p_sparse=q, hash="md5", engine="arrow", detail=True)
        part = e.select(F.lit(q).alias("p_sparse"), "name", F.round("estimate", 4).alias("estimate"), "format")
        out = part if out is None else out.unionByName(part)
    return out


# ---- gain of the sparse list

W4 = [("orders", "o_custkey"), ("lineitem", "l_partkey")]
W4_HASHES = T.hashes(columns_sql(W4), ["name"], "x::VARCHAR")


@query("w4_whole_columns", f"SELECT name, n, round(d.estimate / n - 1, 6) AS debiased_error, round(f.estimate / n - 1, 6) AS full_error FROM (SELECT name, count(DISTINCT x)::BIGINT AS n FROM {columns_sql(W4)} GROUP BY 1) JOIN ({T.dense(T.sums(T.registers(W4_HASHES, ['name'], P), ['name']), ['name'], DEBIASED)}) d USING (name) JOIN ({T.sparse(W4_HASHES, ['name'], FULL)}) f USING (name)")
def w4_whole_columns(spark, d):
    rows = columns(spark, d, W4)
    n = rows.groupBy("name").agg(F.countDistinct("x").alias("n"))
    e = distinct.count_distinct(rows, ["name"], ["x"], spec=DEBIASED).withColumnRenamed("estimate", "e")
    f = distinct.count_distinct(rows, ["name"], ["x"], spec=FULL, engine="arrow").withColumnRenamed("estimate", "f")
    error = lambda x, name: F.round(F.col(x) / F.col("n") - 1, 6).alias(name)
    return n.join(e, "name").join(f, "name").select("name", "n", error("e", "debiased_error"), error("f", "full_error"))


# ---- steps up to the whole table

#: Shares of the table's keys, in 1024ths.
SHARES = [1, 2, 4, 8, 16, 32, 64, 128, 256, 384, 512, 640, 768, 896, 1024]
STEPS = f"(SELECT share, o_orderkey FROM orders, (SELECT max(o_orderkey) + 1 AS top FROM orders), (VALUES {', '.join(f'({k})' for k in SHARES)}) s(share) WHERE o_orderkey < top * share // 1024)"


def _steps_sql() -> str:
    def of(name: str) -> str:
        spec = SketchSpec.of(name, p=P, hash="md5")
        hashed = T.hashes(STEPS, ["share"], "o_orderkey::VARCHAR", "md5", spec.hash_bits)
        return T.dense(T.sums(T.registers(hashed, ["share"], P, spec.hash_bits), ["share"]), ["share"], spec)

    dense = {"raw": "raw_only", "linear": "linear_only", "debiased": "debiased", "classic": "classic32"}
    parts = {k: of(v) for k, v in dense.items()} | {"complete": T.sparse(T.hashes(STEPS, ["share"], "o_orderkey::VARCHAR"), ["share"], FULL)}
    names = {k: "full" if k == "complete" else k for k in parts}
    joins = " ".join(f"JOIN ({sql}) {k} USING (share)" for k, sql in parts.items())
    errors = ", ".join(f"round({k}.estimate / n - 1, 6) AS {name}_error" for k, name in names.items())
    return f"SELECT share, n, {errors} FROM (SELECT share, count(DISTINCT o_orderkey)::BIGINT AS n FROM {STEPS} GROUP BY 1) {joins}"


@query("steps_to_whole_table", _steps_sql())
def steps_to_whole_table(spark, d):
    """Errors of five methods for sets that grow up to all keys of ``orders``."""
    rows = orders(spark, d).select("o_orderkey")
    top = rows.agg(F.max("o_orderkey")).head()[0]
    step = F.when(F.lit(False), 0)
    for k in SHARES:
        step = step.when(F.col("o_orderkey") < ((-1 if top is None else top) + 1) * k // 1024, k)
    rows = rows.select("o_orderkey", step.alias("share")).where(F.col("share").isNotNull())

    # the keys of different steps differ, so their numbers add up
    n = rows.groupBy("share").agg(F.countDistinct("o_orderkey").alias("n"))
    shares = spark.createDataFrame([(k,) for k in SHARES], "share int")
    along = Window.orderBy("share").rowsBetween(Window.unboundedPreceding, 0)  # a row for each step
    out = shares.join(n, "share", "left").select("share", F.sum("n").over(along).alias("n")).where("n > 0")

    def sums(name: str) -> DataFrame:
        spec = SketchSpec.of(name, p=P, hash="md5")
        regs = registers.build(distinct.hashed(rows, ["share"], ["o_orderkey"], spec), ["share"], distinct.HASH, P, spec.hash_bits)
        some = shares.join(registers.running_summary(regs, [], "share"), "share", "left")
        # a step without keys of its own has the sums of the one before
        filled = [F.last(c, ignorenulls=True).over(along).alias(c) for c in ("sum_pow", "occupied")]
        return some.select("share", *filled).where("occupied is not null")

    wide = sums("raw_only")
    for column, name in (("raw", "raw_only"), ("linear", "linear_only"), ("debiased", "debiased"), ("classic", "classic32")):
        spec = SketchSpec.of(name, p=P, hash="md5")
        e = distinct.from_sums(sums(name) if name == "classic32" else wide, ["share"], spec)
        out = out.join(e.select("share", F.col("estimate").alias(column)), "share", "left")
    packed = sketch.merge(sketch.partial(distinct.hashed(rows, ["share"], ["o_orderkey"], FULL), ["share"], distinct.HASH, FULL), ["share"], FULL)
    later = F.explode(F.filter(F.array(*[F.lit(k) for k in SHARES]), lambda k: k >= F.col("share")))
    packed = packed.select(later.alias("later"), *[c for c in packed.columns if c != "share"]).withColumnRenamed("later", "share")
    e = sketch.estimate(sketch.merge(packed, ["share"], FULL), ["share"], FULL)
    out = out.join(e.select("share", F.col("estimate").alias("full")), "share", "left")
    return out.select("share", "n", *[F.round(F.col(c) / F.col("n") - 1, 6).alias(f"{c}_error") for c in ("raw", "linear", "debiased", "classic", "full")])
