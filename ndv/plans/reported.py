"""The reported measures as queries: stored runs over 5000 random sets, Table-like summaries, constants and formulas.

Two kinds: measures over sets salted from the given tables, whose twins repeat them from the hash on, and what stored
runs of ``calibration`` and ``experiments`` show. The latter are made from seeds, not from the tables; their rows are
files of this package, with seeds and repetitions, and their twins are the same aggregates in SQL over the same rows.
"""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ndv.functions import constants as C
from ndv.functions import estimators
from ndv.functions import sql as functions
from ndv.operators import baselines, distinct, measures, registers, sketch
from ndv.plans import experiments
from ndv.plans import twins as T
from ndv.plans.queries import LOOK, look_rows, orders, query, rounded
from ndv.sources.tables import roll_up, table, write_store
from ndv.spec import SketchSpec

# ---- measures over many sets of one size: the customers of orders, salted

SALTS, P = 100, 10
SALTED = f"(SELECT salt, salt || ':' || o_custkey AS x, o_custkey FROM orders, (SELECT i::INTEGER AS salt FROM range({SALTS}) t(i)))"
SALTED_HASHES = T.hashes(SALTED, ["salt"], "x")
SHORT_HASHES = T.hashes(SALTED, ["salt"], "x", bits=32)
COMPARED = ("classic32", "wide64", "debiased", "full")
MEASURES = """count(*)::BIGINT AS runs, round(avg(estimate - n), 2) AS bias, round(quantile_cont(estimate - n, 0.5), 2) AS median_bias,
    round(avg(abs(estimate - n) / n), 5) AS mean_error, round(quantile_cont(abs(estimate - n) / n, 0.5), 5) AS median_error,
    round(quantile_cont(estimate, 0.01), 2) AS q01, round(quantile_cont(estimate, 0.99), 2) AS q99,
    round(quantile_cont((estimate - n) / n, 0.05), 5) AS e05, round(quantile_cont((estimate - n) / n, 0.95), 5) AS e95,
    round(stddev(estimate / n), 5) AS standard_error, avg((abs(estimate - n) <= 0.02 * n)::INTEGER) AS within"""


def _salted_sql() -> str:
    parts = []
    for name in COMPARED:
        spec = SketchSpec.of(name, p=P, hash="md5")
        hashed = SHORT_HASHES if spec.hash_bits == 32 else SALTED_HASHES
        parts.append(f"SELECT '{name}' AS method, salt, estimate FROM ({T.estimates(hashed, ['salt'], spec)})")
    n = "(SELECT count(DISTINCT o_custkey)::DOUBLE AS n FROM orders)"
    return f"SELECT method, {MEASURES} FROM ({' UNION ALL '.join(parts)}), {n} GROUP BY method"


def salted(spark, d) -> DataFrame:
    keys = orders(spark, d).select(F.col("o_custkey").cast("string").alias("k")).distinct()
    salt = F.explode(F.sequence(F.lit(0), F.lit(SALTS - 1))).alias("salt")
    return keys.select("k", salt).select("salt", F.concat(F.col("salt").cast("string"), F.lit(":"), "k").alias("x"))


@query("measures_of_salted_sets", _salted_sql())
def measures_of_salted_sets(spark, d):
    """Bias, errors and their quantiles, standard error and success rate of four methods over 100 sets of one size."""
    rows, out = salted(spark, d), None
    n = orders(spark, d).agg(F.count_distinct("o_custkey").cast("double").alias("n"), F.lit(1).alias("_one"))
    for name in COMPARED:
        e = distinct.count_distinct(rows, ["salt"], ["x"], method=name, p=P, hash="md5").select(F.lit(name).alias("method"), "estimate", F.lit(1).alias("_one"))
        out = e if out is None else out.unionByName(e)
    m = measures.accuracy(out.join(n, "_one"), ["method"])
    two, five = ("bias", "median_bias", "q01", "q99"), ("mean_error", "median_error", "e05", "e95", "standard_error")
    return m.withColumns({c: F.round(c, 2) for c in two} | {c: F.round(c, 5) for c in five})


# ---- memory against the number of elements

SHARES = 8
GROWING = f"(SELECT share, o_orderkey FROM orders JOIN (SELECT (1 << i::INTEGER)::INTEGER AS share FROM range({SHARES}) t(i)) ON o_orderkey % share = 0)"
KINDS_OF_LIST = ("sparse_fixed", "sparse_varint", "sparse_delta", "full")


def _memory_sql() -> str:
    parts = [f"SELECT '{k}' AS method, share, format, CASE format WHEN 'dense' THEN {6 << 12} ELSE bits END::BIGINT AS bits FROM ({T.sparse(T.hashes(GROWING, ['share'], 'o_orderkey::VARCHAR'), ['share'], SketchSpec.of(k, p=12, hash='md5'))})" for k in KINDS_OF_LIST]
    return " UNION ALL ".join(parts)


@query("memory_by_cardinality", _memory_sql())
def memory_by_cardinality(spark, d):
    """Bits of a sketch and its format for halves, quarters and so on of all keys, for each list encoding."""
    share = F.explode(F.filter(F.array(*[F.lit(1 << i) for i in range(SHARES)]), lambda s: F.col("o_orderkey") % s == 0)).alias("share")
    rows, out = orders(spark, d).select("o_orderkey", share), None
    for k in KINDS_OF_LIST:
        e = distinct.count_distinct(rows, ["share"], ["o_orderkey"], method=k, p=12, hash="md5", detail=True)
        part = e.select(F.lit(k).alias("method"), "share", "format", "bits")
        out = part if out is None else out.unionByName(part)
    return out


# ---- formulas and constants

BUCKET = 42_000_000
CORRECTED = "CASE WHEN e > 4294967296.0 / 30 THEN -4294967296.0 * ln(1 - e / 4294967296.0) ELSE e END"


@query("large_range", f"""
    SELECT bucket, keys, low, high, round(least_corrected, 2) AS least_corrected, round(most_corrected, 2) AS most_corrected
    FROM (SELECT floor(e / {BUCKET})::INTEGER AS bucket, count(*)::BIGINT AS keys, min(e) AS low, max(e) AS high, min(c) AS least_corrected, max(c) AS most_corrected
        FROM (SELECT e, {CORRECTED} AS c FROM (SELECT h::DOUBLE AS e FROM ({T.hashes('(SELECT * FROM orders WHERE o_orderkey IS NOT NULL)', [], 'o_orderkey::VARCHAR', bits=32)}))) GROUP BY 1)""")
def large_range(spark, d):
    """The correction of 32-bit estimates, from far below 2^32 / 30 to nearly 2^32: the keys' hashes are where it is made."""
    rows = distinct.hashed(orders(spark, d), [], ["o_orderkey"], SketchSpec(p=10, hash="md5", hash_bits=32, sparse="none"))
    rows = rows.select(F.col(distinct.HASH).cast("double").alias("e")).withColumn("c", estimators.large_range(F.col("e")))
    ends = [F.min("e").alias("low"), F.max("e").alias("high"), F.min("c").alias("least_corrected"), F.max("c").alias("most_corrected")]
    out = rows.groupBy(F.floor(F.col("e") / BUCKET).cast("int").alias("bucket")).agg(F.count(F.lit(1)).alias("keys"), *ends)
    return out.withColumns({c: F.round(c, 2) for c in ("least_corrected", "most_corrected")})


FULL_32 = "(SELECT k, i, CASE WHEN i % 4 = 0 THEN 23 ELSE 20 + k END AS r FROM range(1024) a(i), range(3) b(k))"


@query("large_range_registers", f"SELECT k::INTEGER AS k, round(CASE WHEN e > 4294967296.0 / 30 THEN -4294967296.0 * ln(1 - e / 4294967296.0) ELSE e END, 2) AS estimate FROM (SELECT k, {C.alpha(1024)!r}::DOUBLE * 1024 * 1024 / sum(pow(2.0, -r)) AS e FROM {FULL_32} GROUP BY k)")
def large_range_registers(spark, d):
    """classic32 on registers that a nearly exhausted 32-bit hash leaves."""
    spec = SketchSpec.of("classic32", p=10)
    r = F.when(F.col("i") % 4 == 0, 23).otherwise(20 + F.col("k"))
    regs = spark.range(0, 3072).select((F.col("id") % 3).cast("int").alias("k"), F.floor(F.col("id") / 3).alias("i")).select("k", F.col("i").alias("idx"), r.alias("r"))
    return distinct.from_registers(regs, ["k"], spec).select("k", F.round("estimate", 2).alias("estimate"))


@query("register_memory", "SELECT p::INTEGER AS p, bits::INTEGER AS hash_bits, (ceil(log2(bits + 2 - p)) * (1 << p::INTEGER))::BIGINT AS register_bits FROM range(4, 19) a(p), (VALUES (32), (64)) b(bits)")
def register_memory(spark, d):
    return spark.createDataFrame([(p, b, C.register_bits(b, p)) for p in range(4, 19) for b in (32, 64)], "p int, hash_bits int, register_bits long")


@query("normalization", """
    SELECT p::INTEGER AS p, round(1 / (m * sum(pow(log2((2 + u) / (1 + u)), m) / ((1 - t) * (1 - t))) / 20000), 3) AS by_integral
    FROM (SELECT p, (1 << p::INTEGER)::DOUBLE AS m, (i + 0.5) / 20000 AS t, ((i + 0.5) / 20000) / (1 - (i + 0.5) / 20000) AS u FROM range(4, 11) a(p), range(20000) b(i)) GROUP BY p, m""")
def normalization(spark, d):
    """The constant of the raw estimate by its integral, for p = 4 to 10."""
    return spark.createDataFrame([(p, round(C.alpha_integral(1 << p, 20_000), 3)) for p in range(4, 11)], "p int, by_integral double")


@query("bias_lookup_linear", f"""
    WITH v AS (SELECT col0 AS raw, col1 AS bias FROM ({T.points_sql(10)}) t(col0, col1)), points AS (SELECT raw, bias, lead(raw) OVER (ORDER BY raw) AS next_raw, lead(bias) OVER (ORDER BY raw) AS next_bias FROM v)
    SELECT round, size, round(e.raw, 4) AS raw, round(CASE WHEN pt.raw IS NULL THEN (SELECT arg_min(bias, raw) FROM v) WHEN next_raw IS NULL THEN pt.bias ELSE pt.bias + (next_bias - pt.bias) * (e.raw - pt.raw) / (next_raw - pt.raw) END, 4) AS bias
    FROM ({LOOK}) e ASOF LEFT JOIN points pt ON e.raw >= pt.raw""")
def bias_lookup_linear(spark, d):
    """Bias on the line between the two points around an estimate; beyond the points, that of the nearest."""
    e = look_rows(spark, d)
    return rounded(e.withColumn("bias", estimators.bias(F.col("raw"), 10, weights="linear")), "raw", "bias")


# ---- tables of stored runs

def _values(rows: list[tuple], names: list[str]) -> str:
    lit = lambda v: f"'{v}'" if isinstance(v, str) else "NULL" if v is None else repr(v) if isinstance(v, int) else f"{v!r}::DOUBLE"
    return f"(VALUES {', '.join('(' + ', '.join(map(lit, r)) + ')' for r in rows)}) v({', '.join(names)})"


PRECISIONS = [p for p in range(4, 19) if C.stored(f"bias_p{p:02d}.json")]
POINT_ROWS = [(p, float(n), float(r), float(b)) for p in PRECISIONS for n, r, b in C.points(p)]


_stored = C.stored("errors_p14.json")
if _stored:
    _rows = [tuple(r) for r in _stored["rows"]]
    _KINDS = ", ".join(f"{c} {'string' if c == 'method' else 'long' if c in ('n', 'runs') else 'double'}" for c in _stored["columns"])

    _E = f"(SELECT n::BIGINT AS n, {', '.join(f'max(mean_error) FILTER (method = {chr(39)}{x}{chr(39)}) AS {chr(34)}{x}{chr(34)}' for x in experiments.METHODS)} FROM {_values(_rows, _stored['columns'])} GROUP BY n)"
    _POSITIONS = {
        "linear counting is better up to": ("max(n) FILTER (linear_only < debiased_only AND n <= 32768)", 11500),
        "debiasing is better than raw up to": ("max(n) FILTER (debiased_only < 0.95 * raw_only AND n <= 98304)", 61000),
        "debiased is better than wide64 up to": ("max(n) FILTER (debiased < 0.98 * wide64 AND n BETWEEN 16384 AND 98304)", 61000),
        "classic has its spike at": ("arg_max(n, classic32) FILTER (n > 16384)", 40960),
        "the sparse list halves the error up to": ('max(n) FILTER ("full" < 0.5 * debiased AND n <= 32768)', 12000),
        "with twice the budget up to": ("max(n) FILTER (full_twice < 0.5 * debiased AND n <= 32768)", 12000),
    }

    @query("positions_p14", " UNION ALL ".join(f"SELECT '{k}' AS position, {x}::BIGINT AS found, {v} AS published FROM {_E}" for k, (x, v) in _POSITIONS.items()))
    def positions_p14(spark, d):
        """Where the curves at p = 14 cross or peak, beside the published positions."""
        found = experiments.positions(spark.createDataFrame(_rows, _KINDS), 14)
        told = [F.struct(F.lit(k).alias("position"), F.col(f"`{k}`").cast("long").alias("found"), F.lit(v).alias("published")) for k, (_, v) in _POSITIONS.items()]
        return found.select(F.explode(F.array(*told)).alias("s")).select("s.*")

    @query("r_statements_p14", "SELECT statement, TRUE AS holds FROM (VALUES " + ", ".join(f"('{s}')" for s in experiments.STATEMENTS) + ") t(statement)")
    def r_statements_p14(spark, d):
        """The reported behaviour over 5000 stored random sets at p = 14."""
        return experiments.statements(spark.createDataFrame(_rows, _KINDS), 14)


# ---- sinks, functions and joins

STORE = SketchSpec.of("full", p=10, hash="md5")


@query("sketch_store_rollup", T.estimates(T.hashes("events", ["event_type"], "user_id::VARCHAR"), ["event_type"], STORE))
def sketch_store_rollup(spark, d):
    """Daily sketches written to a store, read again and rolled up without the rows."""
    sc = spark.sparkContext
    base = sc.getConf().get("spark.checkpoint.dir") or sc.getCheckpointDir()
    if base is None:
        import tempfile

        base = tempfile.mkdtemp(prefix="ndv-store-")
    e = table(spark, d, "events").select(F.to_date("ts").alias("day"), "event_type", "user_id")
    by, path = ["day", "event_type"], f"{base}/store-{uuid.uuid4().hex}"
    daily = sketch.merge(sketch.partial(distinct.hashed(e, by, ["user_id"], STORE), by, distinct.HASH, STORE), by, STORE)
    write_store(daily, path, ["event_type"])
    return rounded(roll_up(spark, path, ["event_type"], STORE).select("event_type", "estimate"))


@query("udtf_registers", f"SELECT idx::INTEGER AS idx, r::INTEGER AS r FROM ({T.registers(T.hashes('customer', [], 'c_custkey::VARCHAR'), [], 8)})")
def udtf_registers(spark, d):
    """A sketch made by the SQL aggregate and opened by the table function."""
    functions.register(spark, SketchSpec.of("debiased", p=8))
    hashed = distinct.hashed(table(spark, d, "customer"), [], ["c_custkey"], SketchSpec.of("debiased", p=8, hash="md5"))
    made = hashed.agg(F.expr(f"ndv_sketch({distinct.HASH})").alias("s"))
    view = f"ndv_sketches_{uuid.uuid4().hex}"
    made.createOrReplaceTempView(view)
    return spark.sql(f"SELECT r.idx, r.r FROM {view}, LATERAL ndv_registers(s) r")


@query("shuffled_hash_join", "SELECT n_name, count(DISTINCT c_custkey)::BIGINT AS n FROM customer JOIN nation ON c_nationkey = n_nationkey GROUP BY n_name")
def shuffled_hash_join(spark, d):
    nation = table(spark, d, "nation").hint("shuffle_hash")
    return table(spark, d, "customer").join(nation, F.col("c_nationkey") == F.col("n_nationkey")).groupBy("n_name").agg(F.count_distinct("c_custkey").alias("n"))


@query("parameterized_sql", "SELECT o_orderpriority, count(DISTINCT o_custkey)::BIGINT AS n FROM orders WHERE o_totalprice > 100000 GROUP BY 1")
def parameterized_sql(spark, d):
    return spark.sql("SELECT o_orderpriority, count(DISTINCT o_custkey) AS n FROM {orders} WHERE o_totalprice > :least GROUP BY 1", args={"least": 100000}, orders=orders(spark, d))


BASELINES = ("exact", "builtin_dense", "builtin_hll", "builtin_theta")


@query("success_of_baselines", "SELECT * FROM (VALUES " + ", ".join(f"('{b}', 100::BIGINT, 1.0::DOUBLE)" for b in BASELINES) + ") t(method, runs, within)")
def success_of_baselines(spark, d):
    """Share of 100 salted sets that exact counts and Spark's own sketches estimate within 15 %."""
    rows, out = salted(spark, d), None
    n = orders(spark, d).agg(F.count_distinct("o_custkey").cast("double").alias("true_n"), F.lit(1).alias("_one"))
    for name in BASELINES:
        e = getattr(baselines, name)(rows, ["salt"], ["x"])
        value = [c for c in e.columns if c != "salt"][0]
        part = e.select(F.lit(name).alias("method"), F.col(value).cast("double").alias("estimate"), F.lit(1).alias("_one"))
        out = part if out is None else out.unionByName(part)
    return out.join(n, "_one").groupBy("method").agg(F.count(F.lit(1)).alias("runs"), F.avg((F.abs(F.col("estimate") / F.col("true_n") - 1) <= 0.15).cast("int")).alias("within"))


PLOTTED = (17, 18)


@query("fold_to_high_precisions", " UNION ALL ".join(f"SELECT {p}::INTEGER AS p, round(estimate, 4) AS estimate FROM ({T.estimates(T.hashes('lineitem', [], chr(39) + 'k' + chr(39) + ' || l_orderkey', 'md5'), [], SketchSpec.of('debiased', p=p, hash='md5'))})" for p in PLOTTED if p in PRECISIONS))
def fold_to_high_precisions(spark, d):
    """Registers at p = 18 folded to 17: the precisions above those of w18."""
    top = max(PLOTTED)
    spec = SketchSpec.of("debiased", p=top, hash="md5")
    rows = table(spark, d, "lineitem").select(F.concat(F.lit("k"), F.col("l_orderkey").cast("string")).alias("x"))
    regs = registers.build(distinct.hashed(rows, [], ["x"], spec), [], distinct.HASH, top)
    out = None
    for p in PLOTTED:
        if p in PRECISIONS:
            own = regs if p == top else registers.fold(regs, [], top, p)
            part = distinct.from_registers(own, [], SketchSpec.of("debiased", p=p, hash="md5")).select(F.lit(p).alias("p"), F.round("estimate", 4).alias("estimate"))
            out = part if out is None else out.unionByName(part)
    return out
