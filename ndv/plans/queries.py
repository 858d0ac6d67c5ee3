"""Named queries over the given tables, with their DuckDB twins."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ndv.functions import bits, codes, constants, estimators
from ndv.functions.hashing import hash64
from ndv.operators import baselines, distinct, materialize, measures, registers, sets, sketch
from ndv.plans import twins as T
from ndv.sources.tables import table
from ndv.spec import METHODS, SketchSpec

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
SQL: dict[str, str] = {}


def query(name: str, sql: str | None = None):
    def add(f: Query) -> Query:
        QUERIES[name] = f
        if sql is not None:
            SQL[name] = sql
        return f

    return add


def rounded(df: DataFrame, *names: str) -> DataFrame:
    return df.withColumns({n: F.round(n, 4) for n in names or ("estimate",)})


def orders(spark: SparkSession, d: str) -> DataFrame:
    return table(spark, d, "orders")


# ---- building blocks -------------------------------------------------------------------------------------------

P = 10
BY = ["o_orderpriority"]
CUST = T.hashes("orders", BY, "o_custkey::VARCHAR")


@query("hash_md5_prefix_rho", f"SELECT o_orderkey, (h >> {64 - P})::BIGINT AS idx, {T.rho_sql('h', P)}::INTEGER AS r FROM ({T.hashes('orders', ['o_orderkey'], 'o_custkey::VARCHAR')})")
def hash_md5_prefix_rho(spark, d):
    return distinct.ranks_by_index(orders(spark, d), ["o_custkey"], ["o_orderkey"], SketchSpec.of("wide64", p=P, hash="md5"))


def _registers_query(kind: str) -> Query:
    def run(spark, d):
        rows = distinct.hashed(orders(spark, d), BY, ["o_custkey"], SketchSpec.of("wide64", p=P, hash=kind))
        return registers.build(rows, BY, distinct.HASH, P)

    return run


for _name, _kind in (("dense_registers_by_priority", "md5"), ("hash_sha1_registers", "sha1"), ("hash_sha256_registers", "sha256")):
    query(_name, T.registers(T.hashes("orders", BY, "o_custkey::VARCHAR", _kind), BY, P))(_registers_query(_kind))


def _method_query(method: str, p: int, options: dict) -> Query:
    def run(spark, d):
        return rounded(distinct.count_distinct(orders(spark, d), BY, ["o_custkey"], method=method, p=p, hash="md5", **options))

    return run


for _method in METHODS:
    if _method == "ideal":
        continue
    for _p in (10, 14):
        _options = {"p_sparse": 25} if METHODS[_method][3] != "none" else {}
        _spec = SketchSpec.of(_method, p=_p, hash="md5", **_options)
        _sql = T.estimates(T.hashes("orders", BY, "o_custkey::VARCHAR", "md5", _spec.hash_bits), BY, _spec)
        query(f"{_method}_by_priority" + ("" if _p == 10 else f"_p{_p}"), _sql)(_method_query(_method, _p, _options))

IDEAL = SketchSpec.of("ideal", p=4, hash="md5")


@query("ideal_global", T.estimates(T.hashes("lineitem", [], "l_orderkey::VARCHAR"), [], IDEAL))
def ideal_global(spark, d):
    return rounded(distinct.count_distinct(table(spark, d, "lineitem"), [], ["l_orderkey"], spec=IDEAL))


#: Sets of 100, 200 and so on up to 5000 keys: all keys of orders in turn, and round after round, each in one set.
UNIT, SIZES = 100, 50
ROUND = UNIT * SIZES * (SIZES + 1) // 2
SETS = ["round", "size"]
LOOK_SETS = f"""(SELECT round, ({UNIT} + {UNIT} * floor((sqrt(8 * floor((o_orderkey - round * {ROUND}) / {UNIT}) + 1) - 1) / 2))::INTEGER AS size, o_orderkey
    FROM (SELECT o_orderkey, floor(o_orderkey / {ROUND})::BIGINT AS round FROM orders WHERE o_orderkey IS NOT NULL))"""
#: ``round, size, raw``: the raw estimates of the sets, which the lookups of a bias start from.
LOOK = f"SELECT round, size, {T.raw_sql(P)} AS raw FROM ({T.sums(T.registers(T.hashes(LOOK_SETS, SETS, 'o_orderkey::VARCHAR'), SETS, P), SETS)})"


def look_rows(spark, d) -> DataFrame:
    """``round, size, raw``: raw estimates of sets of 100 to 5000 keys into which all of ``orders`` is dealt."""
    key = F.col("o_orderkey")
    turn = F.floor(key / F.lit(ROUND))
    unit = F.floor((key - turn * ROUND) / F.lit(UNIT))
    size = (UNIT + UNIT * F.floor((F.sqrt(8 * unit + 1) - 1) / 2)).cast("int")
    rows = orders(spark, d).select(turn.alias("round"), size.alias("size"), "o_orderkey")
    regs = registers.build(distinct.hashed(rows, SETS, ["o_orderkey"], SketchSpec.of("raw_only", p=P, hash="md5")), SETS, distinct.HASH, P)
    return registers.summarize(regs, SETS).select(*SETS, estimators.raw(F.col("sum_pow"), F.col("occupied"), P).alias("raw"))


def look_sql(k: int, weight: str, bias: str = "round(sum(w * bias) / sum(w), 4) AS bias") -> str:
    """``round, size, raw`` and what the k nearest points tell of each raw estimate."""
    near = f"SELECT round, size, e.raw, pt.bias, abs(pt.raw - e.raw) AS far, row_number() OVER (PARTITION BY round, size ORDER BY abs(pt.raw - e.raw), pt.bias) AS place FROM e, ({T.points_sql(P)}) pt(raw, bias)"
    return f"WITH e AS MATERIALIZED ({LOOK}) SELECT round, size, round(raw, 4) AS raw, {bias} FROM (SELECT *, {weight} AS w FROM ({near}) WHERE place <= {k}) GROUP BY round, size, raw"


@query("bias_lookup_knn", look_sql(6, "1.0 / (far + 1e-9)"))
def bias_lookup_knn(spark, d):
    e = look_rows(spark, d)
    return rounded(e.withColumn("bias", estimators.bias(F.col("raw"), P, 6, "distance")), "raw", "bias")


@query("bias_lookup_uniform", look_sql(6, "1.0", "round(sum(bias), 4) AS bias_of_six"))
def bias_lookup_uniform(spark, d):
    e = look_rows(spark, d)
    return rounded(e.withColumn("bias_of_six", estimators.bias(F.col("raw"), P, 6, "uniform") * 6), "raw", "bias_of_six")


NATION_SQL = T.hashes("(SELECT n_name, o_orderkey FROM orders JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey)", ["n_name"], "o_orderkey::VARCHAR")


def orders_by_nation(spark, d):
    """Orders with their customer's nation; the nation table has a fixed 25 rows."""
    who = table(spark, d, "customer").select("c_custkey", "c_nationkey").join(F.broadcast(table(spark, d, "nation").select("n_nationkey", "n_name")), F.col("c_nationkey") == F.col("n_nationkey"))
    return orders(spark, d).select("o_custkey", "o_orderkey", "o_orderdate").join(who, F.col("o_custkey") == F.col("c_custkey"))


@query("full_by_nation", T.estimates(NATION_SQL, ["n_name"], SketchSpec.of("full", p=P, hash="md5")))
def full_by_nation(spark, d):
    return rounded(distinct.count_distinct(orders_by_nation(spark, d), ["n_name"], ["o_orderkey"], p=P, hash="md5"))


@query("full_tiny_groups", T.estimates(T.hashes("lineitem", ["l_orderkey"], "l_partkey::VARCHAR"), ["l_orderkey"], SketchSpec.of("full", hash="md5")))
def full_tiny_groups(spark, d):
    return rounded(distinct.count_distinct(table(spark, d, "lineitem"), ["l_orderkey"], ["l_partkey"], hash="md5"))


@query("full_detail_by_priority", f"SELECT o_orderpriority, round(estimate, 4) AS estimate, format, n_codes FROM ({T.sparse(CUST, BY, SketchSpec.of('full', p=P, hash='md5'))})")
def full_detail_by_priority(spark, d):
    out = distinct.count_distinct(orders(spark, d), BY, ["o_custkey"], p=P, hash="md5", detail=True)
    return rounded(out.select(*BY, "estimate", "format", "n_codes"))


@query("code_roundtrip", "SELECT count(*)::BIGINT AS n, 0::BIGINT AS wrong FROM orders")
def code_roundtrip(spark, d):
    df = orders(spark, d)
    rows = df.select(hash64(df, ["o_orderkey"], "md5").alias("h"))
    wrong = F.lit(0)
    for p, p2 in ((10, 25), (14, 20), (14, 14), (4, 56)):
        index, rank = codes.decode(F.col(f"c{p}_{p2}"), p, p2)
        rows = rows.withColumn(f"c{p}_{p2}", codes.encode(F.col("h"), p, p2))
        wrong = wrong + F.when((index == bits.prefix(F.col("h"), p)) & (rank == bits.rho(F.col("h"), p)), 0).otherwise(1)
    return rows.agg(F.count(F.lit(1)).alias("n"), F.sum(wrong).alias("wrong"))


#: A quarter of the codes carries their rank, and those of the first indices lie among the bare codes of others.
MIXED = SketchSpec.of("full", p=P, p_sparse=12, hash="md5")
MIXED_CODES = f"SELECT DISTINCT i, CASE WHEN (i & 3) = 0 THEN i * 128 + r * 2 + 1 ELSE i * 2 END AS code FROM (SELECT (h >> 52)::BIGINT AS i, {T.rho_sql('h', 12)}::BIGINT AS r FROM ({T.hashes('(SELECT * FROM orders WHERE o_orderkey IS NOT NULL)', [], 'o_orderkey::VARCHAR')}))"


@query("code_merge_interleaved", f"SELECT i AS idx_sparse, max(code) AS code, count(*)::BIGINT AS codes, sum(starts) > 1 AS interleaved FROM (SELECT *, (i <> coalesce(lag(i) OVER (ORDER BY code), -1))::INTEGER AS starts FROM ({MIXED_CODES})) GROUP BY i")
def code_merge_interleaved(spark, d):
    """Codes of one index need not be neighbours: another index's code sorts between them. All keys of orders are merged."""
    items = distinct.hashed(orders(spark, d), [], ["o_orderkey"], MIXED).select(distinct.list_item(F.col(distinct.HASH), MIXED).alias("code"))
    merged = distinct.merge_items(items, [], MIXED).select(codes.sparse_index(F.col("code")).alias("idx_sparse"), "code")
    # the codes are at most 4096 indices by 53 ranks, however many rows there are
    known = items.distinct().withColumn("idx_sparse", codes.sparse_index(F.col("code")))
    starts = (F.col("idx_sparse") != F.lag("idx_sparse", 1, -1).over(Window.orderBy("code"))).cast("int").alias("starts")
    runs = known.select("idx_sparse", starts).groupBy("idx_sparse").agg(F.count(F.lit(1)).alias("codes"), (F.sum("starts") > 1).alias("interleaved"))
    return merged.join(runs, "idx_sparse")


def _sizes_sql() -> str:
    spec = SketchSpec.of("full", p=P, hash="md5")
    fixed = SketchSpec.of("sparse_fixed", p=P, hash="md5")
    part = lambda sql, name, x: f"SELECT o_orderpriority, '{name}' AS kind, (sum({x}) * 8)::BIGINT AS bits FROM ({sql}) GROUP BY 1"
    a = T.codes(CUST, BY, fixed)
    lag = lambda sql: f"SELECT *, code - coalesce(lag(code) OVER (PARTITION BY o_orderpriority ORDER BY code), 0) AS d FROM ({sql})"
    return " UNION ALL ".join([part(a, "plain", "4"), part(a, "varint", T.varint_sql("code")), part(lag(a), "delta", T.varint_sql("d")), part(lag(T.codes(CUST, BY, spec)), "code", T.varint_sql("d"))])


@query("varint_delta_sizes", _sizes_sql())
def varint_delta_sizes(spark, d):
    out = None
    for name, method in (("plain", "sparse_fixed"), ("varint", "sparse_fixed"), ("delta", "sparse_fixed"), ("code", "full")):
        spec = SketchSpec.of(method, p=P, hash="md5")
        rows = distinct.hashed(orders(spark, d), BY, ["o_custkey"], spec)
        items = distinct.merge_items(rows.select(*BY, distinct.list_item(F.col(distinct.HASH), spec).alias("code")), BY, spec)
        previous = F.lag("code").over(Window.partitionBy(*BY).orderBy("code"))
        size = measures.item_bits("delta" if name == "code" else name, F.col("code"), F.col("previous"))
        part = items.withColumn("previous", previous).groupBy(*BY).agg(F.sum(size).cast("bigint").alias("bits")).select(*BY, F.lit(name).alias("kind"), "bits")
        out = part if out is None else out.unionByName(part)
    return out


@query("fold_precision", T.registers(CUST, BY, P))
def fold_precision(spark, d):
    """Registers at 14 folded to 10: the same as built at 10."""
    rows = distinct.hashed(orders(spark, d), BY, ["o_custkey"], SketchSpec.of("wide64", p=14, hash="md5"))
    return registers.fold(registers.build(rows, BY, distinct.HASH, 14), BY, 14, P)


@query("fold_pairs", T.registers(CUST, BY, P))
def fold_pairs(spark, d):
    """Pairs at 25 folded to registers at 10."""
    spec = SketchSpec.of("sparse_fixed", p=P, hash="md5")
    rows = distinct.hashed(orders(spark, d), BY, ["o_custkey"], spec)
    index, rank = distinct.item_register(distinct.list_item(F.col(distinct.HASH), spec), spec)
    return registers.merge(rows.select(*BY, index.alias("idx"), rank.alias("r")), BY)


# ---- merging, rolling up, windows and sets --------------------------------------------------------------------

SPEC = SketchSpec.of("debiased", p=P, hash="md5")
EVENT_DAY = "(SELECT date_diff('day', DATE '2024-01-01', ts::DATE)::INTEGER AS day, event_type, user_id FROM events)"


def event_rows(spark, d):
    return table(spark, d, "events").select(F.datediff(F.col("ts").cast("date"), F.lit("2024-01-01").cast("date")).alias("day"), "event_type", "user_id", "ts")


def event_registers(spark, d, by):
    return registers.build(distinct.hashed(event_rows(spark, d), by, ["user_id"], SPEC), by, distinct.HASH, P)


@query("merge_rollup_month", T.estimates(T.hashes("(SELECT date_trunc('month', o_orderdate)::DATE::VARCHAR AS month, o_custkey FROM orders)", ["month"], "o_custkey::VARCHAR"), ["month"], SPEC))
def merge_rollup_month(spark, d):
    """Daily registers, merged into months without reading a row again."""
    by = ["day"]
    rows = orders(spark, d).select(F.col("o_orderdate").cast("date").alias("day"), "o_custkey")
    daily = registers.build(distinct.hashed(rows, by, ["o_custkey"], SPEC), by, distinct.HASH, P)
    monthly = registers.merge(daily.select(F.trunc("day", "month").cast("string").alias("month"), "idx", "r"), ["month"])
    return rounded(sets.estimate_registers(monthly, ["month"], SPEC))


def _rollup_sql(groups: list[list[str]]) -> str:
    by = ["l_returnflag", "l_linestatus"]
    parts = []
    for s in groups:
        level = sum((c not in s) << (1 - j) for j, c in enumerate(by))
        names = ", ".join(c if c in s else f"NULL::VARCHAR AS {c}" for c in by)
        parts.append(f"SELECT {names}, {level} AS level, estimate FROM ({T.estimates(T.hashes('lineitem', s, 'l_partkey::VARCHAR'), s, SPEC)})")
    return " UNION ALL ".join(parts)


def _rollup_query(kind: str, groups=None) -> Query:
    def run(spark, d):
        by = ["l_returnflag", "l_linestatus"]
        finest = registers.build(distinct.hashed(table(spark, d, "lineitem"), by, ["l_partkey"], SPEC), by, distinct.HASH, P)
        return rounded(sets.estimate_registers(registers.rollup(finest, by, kind, groups), [*by, "level"], SPEC))

    return run


_both, _flag, _status = ["l_returnflag", "l_linestatus"], ["l_returnflag"], ["l_linestatus"]
query("rollup_registers", _rollup_sql([_both, _flag, []]))(_rollup_query("rollup"))
query("cube_registers", _rollup_sql([_both, _flag, _status, []]))(_rollup_query("cube"))
query("grouping_sets_registers", _rollup_sql([_flag, _status]))(_rollup_query("sets", [_flag, _status]))


@query("running_distinct_by_day", T.estimates(T.hashes(f"(SELECT o.day, e.user_id FROM (SELECT DISTINCT day FROM {EVENT_DAY}) o JOIN {EVENT_DAY} e ON e.day <= o.day)", ["day"], "user_id::VARCHAR"), ["day"], SPEC))
def running_distinct_by_day(spark, d):
    s = registers.running_summary(event_registers(spark, d, ["day"]), [], "day")
    return rounded(distinct.from_sums(s, ["day"], SPEC).select("day", "estimate"))


@query("trailing7_distinct", T.estimates(T.hashes(f"(SELECT o.day, e.user_id FROM (SELECT DISTINCT day FROM {EVENT_DAY}) o JOIN {EVENT_DAY} e ON e.day BETWEEN o.day - 6 AND o.day)", ["day"], "user_id::VARCHAR"), ["day"], SPEC))
def trailing7_distinct(spark, d):
    return rounded(sets.estimate_registers(registers.trailing(event_registers(spark, d, ["day"]), [], "day", 7), ["day"], SPEC))


def _sets(spark, d):
    e = event_rows(spark, d)
    build = lambda kind: registers.build(distinct.hashed(e.where(F.col("event_type") == kind), [], ["user_id"], SPEC), [], distinct.HASH, P)
    return rounded(sets.set_sizes(build("click"), build("purchase"), SPEC), "size_a", "size_b", "size_union", "size_intersection", "size_difference")


def _size_sql(where: str) -> str:
    return f"(SELECT estimate FROM ({T.dense(T.sums(T.registers(T.hashes(f'events WHERE event_type IN ({where})', [], 'user_id::VARCHAR'), [], P), []), [], SPEC)}))"


SETS_SQL = f"WITH s AS (SELECT {_size_sql(chr(39) + 'click' + chr(39))} AS a, {_size_sql(chr(39) + 'purchase' + chr(39))} AS b, {_size_sql(chr(39) + 'click' + chr(39) + ',' + chr(39) + 'purchase' + chr(39))} AS u)"


@query("set_union", f"{SETS_SQL} SELECT round(a, 4) AS size_a, round(b, 4) AS size_b, round(u, 4) AS size_union FROM s")
def set_union(spark, d):
    return _sets(spark, d).select("size_a", "size_b", "size_union")


@query("set_intersection", f"{SETS_SQL} SELECT round(a + b - u, 4) AS size_intersection FROM s")
def set_intersection(spark, d):
    return _sets(spark, d).select("size_intersection")


@query("set_difference", f"{SETS_SQL} SELECT round(u - b, 4) AS size_difference FROM s")
def set_difference(spark, d):
    return _sets(spark, d).select("size_difference")


@query("set_exact", """
    WITH a AS (SELECT DISTINCT user_id FROM events WHERE event_type = 'click'), b AS (SELECT DISTINCT user_id FROM events WHERE event_type = 'purchase')
    SELECT (SELECT count(*) FROM (SELECT * FROM a UNION SELECT * FROM b))::BIGINT AS n_union, (SELECT count(*) FROM (SELECT * FROM a INTERSECT SELECT * FROM b))::BIGINT AS n_intersection,
        (SELECT count(*) FROM (SELECT * FROM a EXCEPT SELECT * FROM b))::BIGINT AS n_difference""")
def set_exact(spark, d):
    e = table(spark, d, "events")
    a, b = (e.where(F.col("event_type") == k).select("user_id") for k in ("click", "purchase"))
    count = lambda df, name: df.agg(F.count(F.lit(1)).alias(name)).withColumn("_k", F.lit(1))
    out = count(a.union(b).distinct(), "n_union").join(count(a.intersect(b), "n_intersection"), "_k").join(count(a.distinct().exceptAll(b.distinct()), "n_difference"), "_k")
    return out.drop("_k")


# ---- code column -----------------------------------------------------------------------------------------------

PAIR_TEXT = "l_orderkey::VARCHAR || chr(31) || l_linenumber::VARCHAR"
DICT = SketchSpec.of("full", p=14, p_sparse=20, hash="md5")


@query("code_column_dictionary", f"SELECT count(*)::BIGINT AS codes, {constants.code_domain(14, 20)}::BIGINT AS domain, {constants.code_domain(14, 20, False)}::BIGINT AS domain_published FROM ({T.codes(T.hashes('lineitem', [], PAIR_TEXT), [], DICT)})")
def code_column_dictionary(spark, d):
    coded = materialize.add_code(table(spark, d, "lineitem"), ["l_orderkey", "l_linenumber"], hash_="md5")
    # one code for each index, as the ranks of one index differ rarely
    items = distinct.merge_items(coded.select("code"), [], DICT)
    return items.agg(F.count(F.lit(1)).alias("codes")).select("codes", F.lit(constants.code_domain(14, 20)).cast("bigint").alias("domain"), F.lit(constants.code_domain(14, 20, False)).cast("bigint").alias("domain_published"))


@query("code_column_counts", T.estimates(T.hashes("lineitem", ["l_returnflag"], "l_partkey::VARCHAR"), ["l_returnflag"], DICT))
def code_column_counts(spark, d):
    coded = materialize.add_code(table(spark, d, "lineitem"), ["l_partkey"], hash_="md5").select("l_returnflag", "code")
    return rounded(materialize.count_codes(coded, ["l_returnflag"]))


@query("code_dictionary_ids", f"SELECT code, (row_number() OVER (ORDER BY code) - 1)::BIGINT AS id FROM (SELECT DISTINCT CASE WHEN (i & 63) = 0 THEN i * 128 + r * 2 + 1 ELSE i * 2 END AS code FROM (SELECT (h >> 44)::BIGINT AS i, {T.rho_sql('h', 20)}::BIGINT AS r FROM ({T.hashes('orders', [], 'o_custkey::VARCHAR')})))")
def code_dictionary_ids(spark, d):
    return materialize.dictionary(materialize.add_code(orders(spark, d), ["o_custkey"], hash_="md5"))


# ---- baselines -------------------------------------------------------------------------------------------------

REG = T.registers(CUST, BY, P)


@query("exact_distinct", "SELECT o_orderpriority, count(DISTINCT o_custkey)::BIGINT AS n FROM orders GROUP BY 1")
def exact_distinct(spark, d):
    return baselines.exact(orders(spark, d), BY, ["o_custkey"])


@query("exact_multi_distinct", "SELECT l_returnflag, count(DISTINCT l_partkey)::BIGINT AS parts, count(DISTINCT l_suppkey)::BIGINT AS suppliers FROM lineitem GROUP BY 1")
def exact_multi_distinct(spark, d):
    return table(spark, d, "lineitem").groupBy("l_returnflag").agg(F.countDistinct("l_partkey").alias("parts"), F.countDistinct("l_suppkey").alias("suppliers"))


@query("exact_tuple_distinct", "SELECT count(*)::BIGINT AS n FROM (SELECT DISTINCT l_orderkey, l_linenumber FROM lineitem)")
def exact_tuple_distinct(spark, d):
    return baselines.exact(table(spark, d, "lineitem"), [], ["l_orderkey", "l_linenumber"])


def _baseline(f, *args, **options) -> Query:
    def run(spark, d):
        return rounded(f(orders(spark, d), BY, ["o_custkey"], *args, hash_="md5", **options))

    return run


M = 1 << P
query("min_values_sketch", f"""
    WITH v AS (SELECT DISTINCT o_orderpriority, h FROM ({CUST})), k AS (SELECT *, row_number() OVER (PARTITION BY o_orderpriority ORDER BY h) AS n FROM v)
    SELECT o_orderpriority, round(CASE WHEN count(*) < 512 THEN count(*)::DOUBLE ELSE 511 / (((max(h)::HUGEINT - 9223372036854775808::HUGEINT)::BIGINT::DOUBLE + 9223372036854775808.0) / 18446744073709551616.0) END, 4) AS estimate FROM k WHERE n <= 512 GROUP BY 1""")(_baseline(baselines.min_values, 512))
query("linear_bitmap", f"SELECT o_orderpriority, round({T.linear_sql(8192, '(8192 - count(DISTINCT h >> 51))')}, 4) AS estimate FROM ({CUST}) GROUP BY 1")(_baseline(baselines.linear_bitmap, 8192))
_geo = f"SELECT o_orderpriority, {constants.GEOMETRIC * M!r}::DOUBLE * pow(2.0, sum(r) / {float(M)!r}) AS e, {T.linear_sql(M, f'({M} - count(*))')} AS low FROM ({REG}) GROUP BY 1"
query("geometric_registers", f"SELECT o_orderpriority, round(e, 4) AS estimate FROM ({_geo})")(_baseline(baselines.geometric, P))
query("geometric_linear", f"SELECT o_orderpriority, round(CASE WHEN low <= {2.5 * M!r} THEN low ELSE e END, 4) AS estimate FROM ({_geo})")(_baseline(baselines.geometric_linear, P))
query("multiscale_bitmap", f"""
    WITH u AS (SELECT o_orderpriority, least({T.rank_sql('(h & 4294967295)', 32)}, 32) AS level, count(DISTINCT h >> 54)::BIGINT AS used FROM ({CUST}) GROUP BY ALL),
    b AS (SELECT o_orderpriority, coalesce(max(CASE WHEN used > 716.8 THEN level END), 0) AS base FROM u GROUP BY 1)
    SELECT o_orderpriority, round(pow(2.0, any_value(base)) * coalesce(sum(CASE WHEN level > base THEN 1024.0 * ln(1024.0 / greatest(1024 - used, 1)) END), 0), 4) AS estimate FROM u JOIN b USING (o_orderpriority) GROUP BY 1""")(_baseline(baselines.multiscale_bitmap, 1024))
query("mean_of_minima", f"""
    WITH v AS (SELECT o_orderpriority, h >> 54 AS idx, min((h & 18014398509481983)::DOUBLE / 18014398509481984.0) AS v FROM ({CUST}) GROUP BY ALL)
    SELECT o_orderpriority, round(coalesce({T.linear_sql(M, f'({M} - count(*))')}, {float(M * (M - 1))!r} / sum(v)), 4) AS estimate FROM v GROUP BY 1""")(_baseline(baselines.mean_of_minima, P))


def _within(name: str, f, tolerance: float) -> None:
    @query(name, "SELECT o_orderpriority, TRUE AS within FROM orders GROUP BY 1")
    def run(spark, d):
        n = baselines.exact(orders(spark, d), BY, ["o_custkey"])
        out = f(orders(spark, d), BY, ["o_custkey"]).join(n, BY)
        return out.select(*BY, (F.abs(F.col("estimate") - F.col("n")) <= tolerance * F.col("n")).alias("within"))


_within("builtin_dense", baselines.builtin_dense, 0.05)
_within("builtin_hll", baselines.builtin_hll, 0.08)
_within("builtin_theta", baselines.builtin_theta, 0.08)

COLUMNS = [
    ("customer", "c_custkey"), ("customer", "c_name"), ("customer", "c_acctbal"), ("supplier", "s_suppkey"), ("part", "p_name"),
    ("orders", "o_custkey"), ("orders", "o_orderdate"), ("lineitem", "l_orderkey"), ("events", "user_id"), ("pages", "url"),
]
ACCURATE = ("classic32", "wide64", "debiased", "sparse_same_p", "sparse_fixed", "full")


@query("accuracy_table", " UNION ALL ".join(f"SELECT '{c}' AS name, '{m}' AS method, count(DISTINCT {c})::BIGINT AS n, TRUE AS within FROM {t}" for t, c in COLUMNS for m in ACCURATE))
def accuracy_table(spark, d):
    """Every method within four standard errors on ten columns, whose texts are groups of one table."""
    df = None
    for t, c in COLUMNS:
        part = table(spark, d, t).select(F.lit(c).alias("name"), F.col(c).cast("string").alias("element"))
        df = part if df is None else df.unionByName(part)
    n = baselines.exact(df, ["name"], ["element"])
    near = F.abs(F.col("estimate") - F.col("n")) <= 4 * measures.theory(1 << 14) * F.col("n") + 0.5
    out = None
    for m in ACCURATE:
        e = distinct.count_distinct(df, ["name"], ["element"], method=m, hash="murmur3" if m == "classic32" else "xxhash64")
        part = e.join(n, "name").select("name", F.lit(m).alias("method"), "n", near.alias("within"))
        out = part if out is None else out.unionByName(part)
    return out


@query("arrow_engine_equals_sql_engine", "SELECT o_orderpriority, p, TRUE AS same FROM orders, (VALUES (8), (10), (14)) v(p) GROUP BY ALL")
def arrow_engine_equals_sql_engine(spark, d):
    out = None
    for p in (8, 10, 14):
        a, b = (distinct.count_distinct(orders(spark, d), BY, ["o_custkey"], p=p, engine=e).withColumnRenamed("estimate", e) for e in ("sql", "arrow"))
        part = a.join(b, BY).select(*BY, F.lit(p).alias("p"), (F.abs(F.col("sql") - F.col("arrow")) < 1e-6).alias("same"))
        out = part if out is None else out.unionByName(part)
    return out


@query("partition_invariance", "SELECT n, TRUE AS same FROM (VALUES (1), (3), (16)) v(n)")
def partition_invariance(spark, d):
    """The packed sketch is the same for any partitioning and order of the rows."""
    spec = SketchSpec.of("full", p=P, hash="md5")
    base = distinct.hashed(orders(spark, d), [], ["o_custkey"], spec)
    one = distinct.count_distinct(orders(spark, d), [], ["o_custkey"], spec=spec).select(F.col("estimate").alias("sql"), F.lit(1).alias("_k"))
    out = None
    for n in (1, 3, 16):
        rows = base.repartition(n, distinct.HASH)
        e = sketch.estimate(sketch.merge(sketch.partial(rows, [], distinct.HASH, spec), [], spec), [], spec).select("estimate", F.lit(1).alias("_k"))
        part = e.join(one, "_k").select(F.lit(n).alias("n"), (F.abs(F.col("estimate") - F.col("sql")) < 1e-6).alias("same"))
        out = part if out is None else out.unionByName(part)
    return out


# ---- queries around the counts ---------------------------------------------------------------------------------

FULL = SketchSpec.of("full", p=P, hash="md5")


def full(df, by, cols):
    return rounded(distinct.count_distinct(df, by, cols, spec=FULL))


@query("filtered_group_by", T.estimates(T.hashes("(SELECT * FROM lineitem WHERE l_shipdate < TIMESTAMP '1998-01-01')", _both, "l_partkey::VARCHAR"), _both, FULL))
def filtered_group_by(spark, d):
    return full(table(spark, d, "lineitem").where(F.col("l_shipdate") < F.lit("1998-01-01").cast("timestamp_ntz")), _both, ["l_partkey"])


@query("json_elements_by_type", T.estimates(T.hashes("(SELECT event_type, json_extract_string(props, '$.k') AS k FROM events)", ["event_type"], "k"), ["event_type"], FULL))
def json_elements_by_type(spark, d):
    return full(table(spark, d, "events").select("event_type", F.get_json_object("props", "$.k").alias("k")), ["event_type"], ["k"])


@query("words_by_lang", T.estimates(T.hashes("(SELECT lang, unnest(string_split(text, ' ')) AS word FROM documents)", ["lang"], "word"), ["lang"], FULL))
def words_by_lang(spark, d):
    return full(table(spark, d, "documents").select("lang", F.explode(F.split("text", " ")).alias("word")), ["lang"], ["word"])


@query("hosts_of_pages", T.estimates(T.hashes("(SELECT regexp_extract(url, '^https?://([^/?#]+)', 1) AS host FROM pages)", [], "host"), [], FULL))
def hosts_of_pages(spark, d):
    return full(table(spark, d, "pages").select(F.regexp_extract("url", "^https?://([^/?#]+)", 1).alias("host")), [], ["host"])


@query("embedding_distinct", "SELECT label, TRUE AS within FROM embeddings GROUP BY 1")
def embedding_distinct(spark, d):
    """Within 1 % for every label: at p = 18 that is 4.9 standard errors, where it was 1.2 at p = 14."""
    df = table(spark, d, "embeddings")
    e = distinct.count_distinct(df, ["label"], ["embedding"], p=18).withColumnRenamed("label", "_label")
    n = baselines.exact(df, ["label"], ["embedding"])
    near = F.abs(F.coalesce("estimate", F.lit(0.0)) - F.col("n")) <= 0.01 * F.col("n") + 0.5
    # labels may be null, or have no embedding to count
    return n.join(e, F.col("label").eqNullSafe(F.col("_label")), "left").select("label", near.alias("within"))


@query("top_groups", f"SELECT l_suppkey, estimate FROM ({T.estimates(T.hashes('lineitem', ['l_suppkey'], 'l_partkey::VARCHAR'), ['l_suppkey'], FULL)}) ORDER BY estimate DESC, l_suppkey LIMIT 10")
def top_groups(spark, d):
    return full(table(spark, d, "lineitem"), ["l_suppkey"], ["l_partkey"]).orderBy(F.desc("estimate"), "l_suppkey").limit(10)


def _customers(kind: str) -> Query:
    def run(spark, d):
        c = table(spark, d, "customer").select("c_custkey", "c_mktsegment")
        recent = orders(spark, d).where(F.col("o_orderdate") >= F.lit("2000-01-01").cast("timestamp_ntz")).select("o_custkey")
        return full(c.join(recent, F.col("c_custkey") == F.col("o_custkey"), kind), ["c_mktsegment"], ["c_custkey"])

    return run


for _name, _kind, _in in (("customers_with_orders_semi", "left_semi", "IN"), ("customers_without_orders_anti", "left_anti", "NOT IN")):
    query(_name, T.estimates(T.hashes(f"(SELECT * FROM customer WHERE c_custkey {_in} (SELECT o_custkey FROM orders WHERE o_orderdate >= TIMESTAMP '2000-01-01'))", ["c_mktsegment"], "c_custkey::VARCHAR"), ["c_mktsegment"], FULL))(_customers(_kind))


@query("country_join_after_sketch", T.estimates(T.hashes("(SELECT n_name, l_partkey FROM lineitem JOIN supplier ON l_suppkey = s_suppkey JOIN nation ON s_nationkey = n_nationkey)", ["n_name"], "l_partkey::VARCHAR"), ["n_name"], SPEC))
def country_join_after_sketch(spark, d):
    """Registers by supplier first, the dimension joined afterwards: registers are shuffled, rows are not."""
    regs = registers.build(distinct.hashed(table(spark, d, "lineitem"), ["l_suppkey"], ["l_partkey"], SPEC), ["l_suppkey"], distinct.HASH, P)
    where = table(spark, d, "supplier").select("s_suppkey", "s_nationkey").join(F.broadcast(table(spark, d, "nation").select("n_nationkey", "n_name")), F.col("s_nationkey") == F.col("n_nationkey"))
    named = regs.join(where, F.col("l_suppkey") == F.col("s_suppkey")).select("n_name", "idx", "r")
    return rounded(sets.estimate_registers(registers.merge(named, ["n_name"]), ["n_name"], SPEC))


@query("j_orders_lineitem", T.estimates(T.hashes("(SELECT o_orderpriority, l_partkey FROM lineitem JOIN orders ON l_orderkey = o_orderkey)", BY, "l_partkey::VARCHAR"), BY, FULL))
def j_orders_lineitem(spark, d):
    o = orders(spark, d).select("o_orderkey", "o_orderpriority")
    return full(table(spark, d, "lineitem").select("l_orderkey", "l_partkey").join(o.hint("merge"), F.col("l_orderkey") == F.col("o_orderkey")), BY, ["l_partkey"])
