"""Further queries: ablations, lookups by join, pivots and the SQL functions."""

from __future__ import annotations

from pyspark.sql import functions as F

from ndv.functions import constants as C
from ndv.functions.sql import register
from ndv.operators import distinct, lookup
from ndv.plans import twins as T
from ndv.plans.queries import BY, LOOK, SETS, look_rows, look_sql, orders, query, rounded
from ndv.plans.workloads import method, method_sql
from ndv.spec import SketchSpec

P = 10
M = 1 << P
#: Each refinement alone, and none.
ALONE = {
    "none": SketchSpec(p=P, hash="md5", hash_bits=32, small_range="linear", large_range=True, sparse="none"),
    "long_hash": SketchSpec(p=P, hash="md5", hash_bits=64, small_range="linear", sparse="none"),
    "debiasing": SketchSpec(p=P, hash="md5", hash_bits=32, small_range="threshold", large_range=True, sparse="none"),
    "sparse": SketchSpec(p=P, hash="md5", hash_bits=64, small_range="linear", sparse="code"),
}


def _alone_sql(spec: SketchSpec) -> str:
    return T.estimates(T.hashes("orders", BY, "o_custkey::VARCHAR", "md5", spec.hash_bits), BY, spec)


@query("ablations", " UNION ALL ".join(f"SELECT '{k}' AS refinement, o_orderpriority, estimate FROM ({_alone_sql(s)})" for k, s in ALONE.items()))
def ablations(spark, d):
    out = None
    for name, spec in ALONE.items():
        part = distinct.count_distinct(orders(spark, d), BY, ["o_custkey"], spec=spec).select(F.lit(name).alias("refinement"), *BY, "estimate")
        out = part if out is None else out.unionByName(part)
    return rounded(out)


@query("bias_lookup_join", look_sql(6, "1.0 / (far + 1e-9)"))
def bias_lookup_join(spark, d):
    # a set's number stands for it, as two sets may have one raw estimate
    e = look_rows(spark, d).withColumn("set", F.struct(*SETS))
    found = lookup.bias_by_join(e, "set", "raw", lookup.point_table(spark, P))
    return rounded(found.select(*SETS, "raw", "bias"), "raw", "bias")


AS_OF = f"SELECT e.*, coalesce(pt.bias, {C.points(P)[0][2]!r}::DOUBLE) AS bias FROM ({LOOK}) e ASOF LEFT JOIN ({T.points_sql(P)}) pt(raw, bias) ON e.raw >= pt.raw"


@query("bias_lookup_as_of", f"SELECT round, size, round(raw, 4) AS raw, round(bias, 4) AS bias FROM ({AS_OF})")
def bias_lookup_as_of(spark, d):
    return rounded(lookup.bias_as_of(look_rows(spark, d), "raw", lookup.point_table(spark, P)), "raw", "bias")


@query("range_join_regimes", f"SELECT n, CASE WHEN e < {C.threshold(P)!r} THEN 'linear' WHEN e < {5.0 * M!r} THEN 'debiased' ELSE 'raw' END AS regime FROM ({method_sql('debiased', 'e')})")
def range_join_regimes(spark, d):
    return lookup.in_ranges(method(spark, d, "debiased", "e"), "e", lookup.regimes(spark, P)).select("n", "regime")


PIVOT = ("raw_only", "debiased")


@query("pivot_errors", f"SELECT n, round(max(e) FILTER (m = 'raw_only') / n - 1, 6) AS raw_only, round(max(e) FILTER (m = 'debiased') / n - 1, 6) AS debiased FROM (SELECT 'raw_only' AS m, n, e FROM ({method_sql('raw_only', 'e')}) UNION ALL SELECT 'debiased', n, e FROM ({method_sql('debiased', 'e')})) GROUP BY n")
def pivot_errors(spark, d):
    both = None
    for name in PIVOT:
        part = method(spark, d, name, "e").select(F.lit(name).alias("m"), "n", F.round(F.col("e") / F.col("n") - 1, 6).alias("error"))
        both = part if both is None else both.unionByName(part)
    return both.groupBy("n").pivot("m", list(PIVOT)).agg(F.first("error"))


@query("sql_functions", "SELECT o_orderpriority, TRUE AS same, TRUE AS merged FROM orders GROUP BY 1")
def sql_functions(spark, d):
    """Sketches, merging and estimates by name, from SQL text."""
    spec = SketchSpec.of("full", p=P)
    register(spark, spec)
    view = f"ndv_orders_{abs(hash(d))}"
    orders(spark, d).createOrReplaceTempView(view)
    h = "CASE WHEN o_custkey IS NOT NULL THEN xxhash64(o_custkey) END"  # xxhash64 has a hash for null, too
    found = spark.sql(
        f"""SELECT a.o_orderpriority, ndv_estimate(m) AS of_merged, ndv_estimate(w) AS of_whole FROM
            (SELECT o_orderpriority, ndv_merge(s) AS m FROM (SELECT o_orderpriority, pmod(o_orderkey, 3) AS k, ndv_sketch({h}) AS s FROM {view} GROUP BY 1, 2) GROUP BY 1) a
            JOIN (SELECT o_orderpriority, ndv_sketch({h}) AS w FROM {view} GROUP BY 1) b ON a.o_orderpriority <=> b.o_orderpriority"""
    )
    want = distinct.count_distinct(orders(spark, d), BY, ["o_custkey"], spec=spec, engine="sql").withColumnRenamed(BY[0], "_by")
    close = lambda c: F.abs(F.col(c) - F.coalesce("estimate", F.lit(0.0))) < 1e-6
    both = found.join(want, F.col(BY[0]).eqNullSafe(F.col("_by")), "left")  # a group without elements is not in want
    return both.select(*BY, close("of_whole").alias("same"), close("of_merged").alias("merged"))
