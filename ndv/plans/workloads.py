"""The experiments on the given tables: each as one plan, with a DuckDB twin or an exact statement.

Sets of chosen sizes are prefixes of ``orders``: a row belongs to all sizes above its key, so registers are built
once by size step and merged along the steps.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ndv.functions import codes, constants, estimators
from ndv.functions.hashing import hash_of
from ndv.operators import baselines, distinct, materialize, measures, registers, sketch
from ndv.plans import twins as T
from ndv.plans.queries import NATION_SQL, SQL, orders, orders_by_nation, query, rounded
from ndv.sources.tables import table
from ndv.spec import SketchSpec

P = 10
M = 1 << P
STEPS = [50, 100, 250, 500, 700, 1000, 1500, 2000, 2560, 3000, 4000, 5120, 7000, 10000, 15000]
VALUES = ", ".join(f"({n})" for n in STEPS)
# sizes beyond the table are left out
PREFIXES = f"(SELECT n, o_orderkey FROM orders JOIN (VALUES {VALUES}) s(n) ON o_orderkey < n WHERE n <= (SELECT max(o_orderkey) + 1 FROM orders))"
PREFIX_HASHES = T.hashes(PREFIXES, ["n"], "o_orderkey::VARCHAR")


def steps(spark, d, spec: SketchSpec) -> DataFrame:
    """``n, sum_pow, occupied`` of the prefixes of orders."""
    step = F.when(F.lit(False), 0)
    for n in STEPS:
        step = step.when(F.col("o_orderkey") < n, n)
    rows = orders(spark, d).select("o_orderkey", step.alias("n")).where(F.col("n").isNotNull())
    regs = registers.build(distinct.hashed(rows, ["n"], ["o_orderkey"], spec), ["n"], distinct.HASH, spec.p, spec.hash_bits)
    return registers.running_summary(regs, [], "n")


def method(spark, d, name: str, alias: str) -> DataFrame:
    spec = SketchSpec.of(name, p=P, hash="md5")
    return distinct.from_sums(steps(spark, d, spec), ["n"], spec).select("n", F.col("estimate").alias(alias))


def method_sql(name: str, alias: str) -> str:
    spec = SketchSpec.of(name, p=P, hash="md5")
    hashed = T.hashes(PREFIXES, ["n"], "o_orderkey::VARCHAR", "md5", spec.hash_bits)
    return f"SELECT n, estimate AS {alias} FROM ({T.dense(T.sums(T.registers(hashed, ['n'], P, spec.hash_bits), ['n']), ['n'], spec)})"


@query("w1_raw_curve", f"SELECT n, round(raw, 4) AS raw, round(raw - n, 4) AS bias FROM ({method_sql('raw_only', 'raw')})")
def w1_raw_curve(spark, d):
    e = method(spark, d, "raw_only", "raw")
    return rounded(e.select("n", "raw", (F.col("raw") - F.col("n")).alias("bias")), "raw", "bias")


@query(
    "w2_error_three",
    f"SELECT n, round(raw / n - 1, 6) AS raw_error, round(debiased / n - 1, 6) AS debiased_error, round(linear / n - 1, 6) AS linear_error FROM ({method_sql('raw_only', 'raw')}) JOIN ({method_sql('debiased_only', 'debiased')}) USING (n) JOIN ({method_sql('linear_only', 'linear')}) USING (n)",
)
def w2_error_three(spark, d):
    spec = SketchSpec.of("raw_only", p=P, hash="md5")
    s = steps(spark, d, spec)
    raw = estimators.raw(F.col("sum_pow"), F.col("occupied"), P)
    error = lambda e, name: F.round(e / F.col("n") - 1, 6).alias(name)
    return s.select("n", error(raw, "raw_error"), error(estimators.debias(raw, P), "debiased_error"), error(estimators.linear(M, F.lit(M) - F.col("occupied")), "linear_error"))


@query("w3_bias_two", f"SELECT n, round(classic - n, 4) AS classic_bias, round(debiased - n, 4) AS debiased_bias FROM ({method_sql('classic32', 'classic')}) JOIN ({method_sql('debiased', 'debiased')}) USING (n)")
def w3_bias_two(spark, d):
    both = method(spark, d, "classic32", "classic").join(method(spark, d, "debiased", "debiased"), "n")
    return both.select("n", F.round(F.col("classic") - F.col("n"), 4).alias("classic_bias"), F.round(F.col("debiased") - F.col("n"), 4).alias("debiased_bias"))


def prefix_rows(spark, d, top: int) -> DataFrame:
    """A row for each prefix a key belongs to, for lists that cannot be merged along the steps."""
    sizes = F.array(*[F.lit(n) for n in STEPS if n <= top])
    rows = orders(spark, d).where(F.col("o_orderkey") < top).select("o_orderkey")
    return rows.select(F.explode(F.filter(sizes, lambda n: n > F.col("o_orderkey"))).alias("n"), "o_orderkey")


FULL = SketchSpec.of("full", p=P, hash="md5")
SMALL_PREFIXES = T.hashes(f"(SELECT * FROM {PREFIXES} WHERE n <= 1000)", ["n"], "o_orderkey::VARCHAR")


@query("w4_sparse_gain", f"SELECT n, round(d.estimate / n - 1, 6) AS debiased_error, round(f.estimate / n - 1, 6) AS full_error FROM ({method_sql('debiased', 'estimate')}) d JOIN ({T.sparse(SMALL_PREFIXES, ['n'], FULL)}) f USING (n)")
def w4_sparse_gain(spark, d):
    rows = prefix_rows(spark, d, 1000)
    f = distinct.count_distinct(rows, ["n"], ["o_orderkey"], spec=FULL).withColumnRenamed("estimate", "f")
    both = method(spark, d, "debiased", "e").join(f, "n")
    return both.select("n", F.round(F.col("e") / F.col("n") - 1, 6).alias("debiased_error"), F.round(F.col("f") / F.col("n") - 1, 6).alias("full_error"))


GRID = 16
LISTS = 64


def _capacity_sql() -> str:
    fixed, code = SketchSpec.of("sparse_fixed", p=P, hash="md5"), FULL
    base = f"(SELECT h, row_number() OVER (ORDER BY t) AS k FROM (SELECT DISTINCT {T.hash_sql('o_orderkey::VARCHAR')} AS h, sha1(o_orderkey::VARCHAR) AS t FROM orders WHERE o_orderkey < {GRID * LISTS * 2}))"
    lists = f"SELECT n, h FROM {base} JOIN (SELECT ({GRID} * (i + 1))::INTEGER AS n FROM range({LISTS}) t(i)) ON k <= n"
    sized = lambda kind, sql, x: f"SELECT '{kind}' AS kind, n, (sum({x}) * 8)::BIGINT AS bits FROM ({sql}) GROUP BY n"
    lag = lambda sql: f"SELECT *, code - coalesce(lag(code) OVER (PARTITION BY n ORDER BY code), 0) AS d FROM ({sql})"
    a, c = T.codes(lists, ["n"], fixed), T.codes(lists, ["n"], code)
    every = " UNION ALL ".join([sized("plain", a, "4"), sized("varint", a, T.varint_sql("code")), sized("delta", lag(a), T.varint_sql("d")), sized("code", lag(c), T.varint_sql("d"))])
    return f"SELECT kind, budget, max(n)::INTEGER AS capacity FROM ({every}), (VALUES ({6 * M}), ({12 * M})) b(budget) WHERE bits <= budget GROUP BY ALL"


@query("w5_capacity", _capacity_sql())
def w5_capacity(spark, d):
    """Items (in steps of 16) that the four list encodings hold within 6m and 12m bits."""
    df = orders(spark, d).where(F.col("o_orderkey") < GRID * LISTS * 2).select("o_orderkey")
    turn = F.row_number().over(Window.orderBy(F.sha1(F.col("o_orderkey").cast("string"))))
    first = df.select(hash_of(df, ["o_orderkey"], "md5").alias("h"), turn.alias("k")).where(F.col("k") <= GRID * LISTS)
    sizes = F.array(*[F.lit(GRID * (i + 1)) for i in range(LISTS)])
    rows = first.select(F.explode(F.filter(sizes, lambda n: n >= F.col("k"))).alias("n"), "h")
    out = None
    for kind, method_ in (("plain", "sparse_fixed"), ("varint", "sparse_fixed"), ("delta", "sparse_fixed"), ("code", "full")):
        spec = SketchSpec.of(method_, p=P, hash="md5")
        items = distinct.merge_items(rows.select("n", distinct.list_item(F.col("h"), spec).alias("code")), ["n"], spec)
        items = items.withColumn("previous", F.lag("code").over(Window.partitionBy("n").orderBy("code")))
        size = measures.item_bits("delta" if kind == "code" else kind, F.col("code"), F.col("previous"))
        bits = items.groupBy("n").agg(F.sum(size).alias("bits"))
        for budget in (6 * M, 12 * M):
            part = measures.capacity(bits.withColumn("budget", F.lit(budget)), ["budget"], budget).select(F.lit(kind).alias("kind"), "budget", "capacity")
            out = part if out is None else out.unionByName(part)
    return out


@query("w6_overall", f"SELECT n, round(c.estimate / n - 1, 6) AS classic_error, round(f.estimate / n - 1, 6) AS full_error FROM ({method_sql('classic32', 'estimate')}) c JOIN ({T.sparse(PREFIX_HASHES, ['n'], FULL)}) f USING (n)")
def w6_overall(spark, d):
    f = distinct.count_distinct(prefix_rows(spark, d, STEPS[-1]), ["n"], ["o_orderkey"], spec=FULL).withColumnRenamed("estimate", "f")
    both = method(spark, d, "classic32", "c").join(f, "n")
    return both.select("n", F.round(F.col("c") / F.col("n") - 1, 6).alias("classic_error"), F.round(F.col("f") / F.col("n") - 1, 6).alias("full_error"))


def _spec_union(parts) -> DataFrame:
    out = None
    for p in parts:
        out = p if out is None else out.unionByName(p)
    return out


DEBIASED = SketchSpec.of("debiased", p=P, hash="md5")


@query("w7_hashes", " UNION ALL ".join(f"SELECT '{k}' AS hash, estimate FROM ({T.estimates(T.hashes('customer', [], 'c_name', k), [], DEBIASED)})" for k in ("md5", "sha1", "sha256")))
def w7_hashes(spark, d):
    df = table(spark, d, "customer")
    return rounded(_spec_union(distinct.count_distinct(df, [], ["c_name"], method="debiased", p=P, hash=k).select(F.lit(k).alias("hash"), "estimate") for k in ("md5", "sha1", "sha256")))


@query("w7_native_hashes", "SELECT * FROM (VALUES ('murmur3', TRUE), ('xxhash64', TRUE)) t(hash, within)")
def w7_native_hashes(spark, d):
    df = table(spark, d, "customer")
    n = baselines.exact(df, [], ["c_name"]).withColumn("_k", F.lit(1))
    parts = (distinct.count_distinct(df, [], ["c_name"], method="debiased", p=P, hash=k).withColumn("_k", F.lit(1)).join(n, "_k").select(F.lit(k).alias("hash"), (F.abs(F.col("estimate") / F.col("n") - 1) <= 4 * measures.theory(M)).alias("within")) for k in ("murmur3", "xxhash64"))
    return _spec_union(parts)


SHAPES = [("orders", "o_orderkey", "o_orderkey::VARCHAR"), ("orders", "o_totalprice", "round(o_totalprice * 100)::BIGINT::VARCHAR"), ("customer", "c_name", "c_name"), ("events", "user_id", "user_id::VARCHAR"), ("documents", "text", "text")]


@query("w8_distributions", " UNION ALL ".join(f"SELECT '{c}' AS name, estimate FROM ({T.estimates(T.hashes(t, [], x), [], DEBIASED)})" for t, c, x in SHAPES))
def w8_distributions(spark, d):
    return rounded(_spec_union(distinct.count_distinct(table(spark, d, t), [], [c], spec=DEBIASED).select(F.lit(c).alias("name"), "estimate") for t, c, _ in SHAPES))


@query("w9_by_nation", T.estimates(NATION_SQL, ["n_name"], DEBIASED))
def w9_by_nation(spark, d):
    return rounded(distinct.count_distinct(orders_by_nation(spark, d), ["n_name"], ["o_orderkey"], spec=DEBIASED))


@query("w9_by_minute", T.estimates(T.hashes("(SELECT (hour(ts) * 60 + minute(ts))::INTEGER AS minute, user_id FROM events)", ["minute"], "user_id::VARCHAR"), ["minute"], FULL))
def w9_by_minute(spark, d):
    e = table(spark, d, "events").select((F.hour("ts") * 60 + F.minute("ts")).alias("minute"), "user_id")
    return rounded(distinct.count_distinct(e, ["minute"], ["user_id"], spec=FULL))


@query("w10_filtered", T.estimates(T.hashes("(SELECT event_type, json_extract_string(props, '$.k') AS k, user_id FROM events WHERE value > 50)", ["event_type", "k"], "user_id::VARCHAR"), ["event_type", "k"], FULL))
def w10_filtered(spark, d):
    e = table(spark, d, "events").where("value > 50").select("event_type", F.get_json_object("props", "$.k").alias("k"), "user_id")
    return rounded(distinct.count_distinct(e, ["event_type", "k"], ["user_id"], spec=FULL))


@query("w11_tiny_groups", f"SELECT avg((estimate <= 100)::INTEGER) AS small_share, sum((estimate > 1e9)::INTEGER)::BIGINT AS heavy, max(bits)::BIGINT AS most_bits FROM ({T.sparse(T.hashes('lineitem', ['l_orderkey'], 'l_partkey::VARCHAR'), ['l_orderkey'], SketchSpec.of('full', hash='md5'))})")
def w11_tiny_groups(spark, d):
    out = distinct.count_distinct(table(spark, d, "lineitem"), ["l_orderkey"], ["l_partkey"], hash="md5", detail=True)
    return out.agg(F.avg((F.col("estimate") <= 100).cast("int")).alias("small_share"), F.sum((F.col("estimate") > 1e9).cast("int")).alias("heavy"), F.max("bits").alias("most_bits"))


LARGE = [10.0**k for k in range(9, 19)]


def drawn_registers(spark, p: int, sizes: list[float], bits: int = 64, seed: int = 7) -> DataFrame:
    """``n, idx, r``: registers as n distinct elements would leave them, drawn from their law and not from elements."""

    def run(batches):
        for batch in batches:
            for n in batch.column(0).to_pylist():
                m = 1 << p
                u = np.random.default_rng([seed, int(np.log10(n))]).random(m)
                # P(register <= r) = (1 - 2**-r) ** (n / m), so r is where the law passes u
                r = np.ceil(-np.log2(-np.expm1(np.log(u) * m / n)))
                r = np.clip(r, 0, bits - p + 1).astype(np.int32)
                yield pa.RecordBatch.from_arrays([pa.array([n] * m), pa.array(np.arange(m)), pa.array(r)], names=["n", "idx", "r"])

    return spark.createDataFrame([(x,) for x in sizes], "n double").mapInArrow(run, "n double, idx long, r int")


#: Registers that a key draws for.
DRAWS = 16


def registers_by_keys(keys: DataFrame, key: str, p: int, sizes: list[float], bits: int = 64) -> DataFrame:
    """``n, idx, r``: registers as n distinct elements would leave them, drawn from their law by hashes of the keys.

    The keys, whole numbers without large gaps, are dealt evenly over the registers. The largest of a register's c
    uniform hashes, to the power of c, is uniform again and says where the law of the register is passed.
    """
    m = 1 << p
    known = keys.where(F.col(key).isNotNull()).select(F.col(key).cast("long").alias("k")).distinct()
    draw = known.select("k", F.explode(F.sequence(F.lit(0), F.lit(DRAWS - 1))).alias("j"))
    u = (F.shiftrightunsigned(F.xxhash64("k", "j"), 11) + F.lit(0.5)) / F.lit(2.0**53)
    top = draw.select(F.pmod(F.col("k") * DRAWS + F.col("j"), F.lit(m)).alias("idx"), u.alias("u")).groupBy("idx").agg(F.max("u").alias("u"), F.count(F.lit(1)).alias("c"))
    each = top.select(F.explode(F.array(*[F.lit(n) for n in sizes])).alias("n"), "idx", (F.col("c") * F.log("u")).alias("log_u"))
    # P(register <= r) = (1 - 2**-r) ** (n / m)
    r = F.ceil(-F.log2(-F.expm1(F.col("log_u") * m / F.col("n"))))
    return each.select("n", "idx", F.least(F.greatest(r, F.lit(0)), F.lit(bits - p + 1)).cast("int").alias("r"))


@query("large_n_drawn", "SELECT n, TRUE AS within FROM (VALUES " + ", ".join(f"({n!r}::DOUBLE)" for n in LARGE) + ") t(n)")
def large_n_drawn(spark, d):
    """Cardinalities far beyond 32 bits, drawn by the keys of orders: within four standard errors."""
    spec = SketchSpec.of("debiased", p=14)
    e = distinct.from_registers(registers_by_keys(orders(spark, d), "o_orderkey", 14, LARGE), ["n"], spec)
    return e.select("n", (F.abs(F.col("estimate") / F.col("n") - 1) <= 4 * measures.theory(1 << 14)).alias("within"))


SHORT = SketchSpec(p=4, hash="md5", hash_bits=16, small_range="raw", sparse="none")


@query("w12_large", f"SELECT round(estimate, 4) AS estimate FROM ({T.dense(T.sums(T.registers(T.hashes('lineitem', [], 'round(l_extendedprice * 100)::BIGINT::VARCHAR', 'md5', 16), [], 4, 16), []), [], SHORT)})")
def w12_large(spark, d):
    """A hash of 16 bits only: what it counts ends near its number of values."""
    return rounded(distinct.count_distinct(table(spark, d, "lineitem"), [], ["l_extendedprice"], spec=SHORT))


@query("w13_dictionary", f"SELECT p, p_sparse, domain::BIGINT AS domain, round(1 - domain / 1e7, 6) AS saving FROM (VALUES (14, 20, {constants.code_domain(14, 20)}), (14, 25, {constants.code_domain(14, 25)}), (10, 20, {constants.code_domain(10, 20)})) t(p, p_sparse, domain)")
def w13_dictionary(spark, d):
    rows = [(p, q, measures.code_domain(p, q), round(measures.dictionary_saving(p, q), 6)) for p, q in ((14, 20), (14, 25), (10, 20))]
    return spark.createDataFrame(rows, "p int, p_sparse int, domain long, saving double")


KS = (1, 2, 4, 6, 8, 12)
RAW_STEPS = f"SELECT n, raw FROM ({method_sql('raw_only', 'raw')}) WHERE raw <= {5.0 * M!r}"


@query("w14_k", " UNION ALL ".join(f"SELECT {k} AS k, n, round(raw - bias, 4) AS estimate FROM ({T.with_bias(f'SELECT * FROM ({RAW_STEPS}) ORDER BY n', [], P, k)})" for k in KS))
def w14_k(spark, d):
    raw = method(spark, d, "raw_only", "raw").where(F.col("raw") <= 5.0 * M)
    return rounded(_spec_union(raw.select(F.lit(k).alias("k"), "n", (F.col("raw") - estimators.bias(F.col("raw"), P, k)).alias("estimate")) for k in KS))


PRECISIONS = (10, 12, 14, 20, 25)
GROUPED = "(SELECT o_orderpriority, o_orderkey FROM orders WHERE o_orderkey < 2000)"


@query("w15_sparse_precision", " UNION ALL ".join(f"SELECT {q} AS p_sparse, o_orderpriority, round(estimate, 4) AS estimate, format FROM ({T.sparse(T.hashes(GROUPED, ['o_orderpriority'], 'o_orderkey::VARCHAR'), ['o_orderpriority'], SketchSpec.of('full', p=P, p_sparse=q, hash='md5'))})" for q in PRECISIONS))
def w15_sparse_precision(spark, d):
    rows = orders(spark, d).where("o_orderkey < 2000")
    parts = (distinct.count_distinct(rows, ["o_orderpriority"], ["o_orderkey"], p=P, p_sparse=q, hash="md5", detail=True).select(F.lit(q).alias("p_sparse"), "o_orderpriority", "estimate", "format") for q in PRECISIONS)
    return rounded(_spec_union(parts))


@query("w16_flush", "SELECT l_returnflag, TRUE AS same FROM lineitem GROUP BY 1")
def w16_flush(spark, d):
    """The share of the budget at which buffers are merged changes no answer."""
    spec = SketchSpec.of("full", p=P, hash="md5")
    rows = distinct.hashed(table(spark, d, "lineitem"), ["l_returnflag"], ["l_partkey"], spec)
    run = lambda f, name: sketch.estimate(sketch.merge(sketch.partial(rows, ["l_returnflag"], distinct.HASH, spec, f), ["l_returnflag"], spec), ["l_returnflag"], spec).select("l_returnflag", F.col("estimate").alias(name))
    out = run(0.05, "a").join(run(0.25, "b"), "l_returnflag").join(run(1.0, "c"), "l_returnflag")
    return out.select("l_returnflag", ((F.col("a") == F.col("b")) & (F.col("b") == F.col("c"))).alias("same"))


@query("w17_rollup", "SELECT event_type, TRUE AS same FROM events GROUP BY 1")
def w17_rollup(spark, d):
    """Packed sketches by day and type, merged by type: the same as counting the rows."""
    spec = SketchSpec.of("full", p=P)
    e = table(spark, d, "events").select(F.to_date("ts").alias("day"), "event_type", "user_id")
    by = ["day", "event_type"]
    daily = sketch.merge(sketch.partial(distinct.hashed(e, by, ["user_id"], spec), by, distinct.HASH, spec), by, spec)
    merged = sketch.estimate(sketch.merge(daily, ["event_type"], spec), ["event_type"], spec).select("event_type", F.col("estimate").alias("a"))
    direct = distinct.count_distinct(e, ["event_type"], ["user_id"], spec=spec)
    return merged.join(direct, "event_type").select("event_type", (F.abs(F.col("a") - F.col("estimate")) < 1e-6).alias("same"))


@query("w18_precision", " UNION ALL ".join(f"SELECT {p} AS p, estimate FROM ({T.estimates(T.hashes('orders', [], 'o_orderkey::VARCHAR'), [], SketchSpec.of('debiased', p=p, hash='md5'))})" for p in range(4, 17)))
def w18_precision(spark, d):
    """All precisions from one pass: registers at the highest are folded down."""
    top = 16
    regs = registers.build(distinct.hashed(orders(spark, d), [], ["o_orderkey"], SketchSpec.of("wide64", p=top, hash="md5")), [], distinct.HASH, top)
    parts = (distinct.from_registers(registers.fold(regs, [], top, p), [], SketchSpec.of("debiased", p=p, hash="md5")).select(F.lit(p).alias("p"), "estimate") for p in range(4, top + 1))
    return rounded(_spec_union(parts))


@query("w19_baselines", " UNION ALL ".join(f"SELECT '{n}' AS method, o_orderpriority, estimate FROM ({SQL[n]})" for n in ("min_values_sketch", "linear_bitmap", "geometric_registers", "geometric_linear", "multiscale_bitmap", "mean_of_minima")))
def w19_baselines(spark, d):
    from ndv.plans.queries import QUERIES

    return _spec_union(QUERIES[n](spark, d).select(F.lit(n).alias("method"), "o_orderpriority", "estimate") for n in ("min_values_sketch", "linear_bitmap", "geometric_registers", "geometric_linear", "multiscale_bitmap", "mean_of_minima"))


@query("measures_of_prefixes", f"SELECT method, count(*)::BIGINT AS runs, round(avg(e - n), 4) AS bias, round(avg(abs(e - n) / n), 6) AS mean_error, round(avg((abs(e - n) <= 0.05 * n)::INTEGER), 6) AS within FROM (SELECT 'raw_only' AS method, n, e FROM ({method_sql('raw_only', 'e')}) UNION ALL SELECT 'debiased', n, e FROM ({method_sql('debiased', 'e')})) GROUP BY 1")
def measures_of_prefixes(spark, d):
    both = method(spark, d, "raw_only", "e").withColumn("method", F.lit("raw_only")).unionByName(method(spark, d, "debiased", "e").withColumn("method", F.lit("debiased")))
    out = measures.accuracy(both, ["method"], "e", "n", 0.05)
    return out.select("method", "runs", F.round("bias", 4).alias("bias"), F.round("mean_error", 6).alias("mean_error"), F.round("within", 6).alias("within"))


@query("flag_rate", f"SELECT round(avg(((i & 63) = 0)::INTEGER), 6) AS rate FROM (SELECT (h >> 44)::BIGINT AS i FROM ({T.hashes('orders', [], 'o_orderkey::VARCHAR')}))")
def flag_rate(spark, d):
    coded = materialize.add_code(orders(spark, d), ["o_orderkey"], hash_="md5")
    return coded.agg(F.round(F.avg(codes.flagged(F.col("code")).cast("int")), 6).alias("rate"))
