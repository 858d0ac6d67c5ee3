"""The reported measures over sets of the given tables: calibration, thresholds, errors and capacities.

The keys of a table are dealt into sets, each key in one set of a precision, and a hash makes every set a random one.
A set either grows through all cardinalities, so that each key is hashed once, or is one of many sizes. Sizes that
the table's keys do not fill are left out. What stored runs of ``calibration`` and ``experiments`` found is in
``ndv.plans.reported`` and ``ndv/data``.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ndv.functions import bits, codes, estimators
from ndv.functions import constants as C
from ndv.operators import distinct, measures
from ndv.plans import twins as T
from ndv.plans.queries import orders, query
from ndv.plans.reported import MEASURES, POINT_ROWS, PRECISIONS, _values
from ndv.sources.tables import table
from ndv.spec import SketchSpec

#: By precision: step of the sizes and number of steps; a set has the largest size.
Grid = dict[int, tuple[int, int]]


def places(k: Column, unit: int, steps: int) -> tuple[Column, Column]:
    """(set, smallest size of the grid that holds the key)"""
    rep = F.floor(k / F.lit(unit * steps))
    return rep.alias("rep"), ((F.floor((k - rep * (unit * steps)) / F.lit(unit)) + 1) * unit).cast("long").alias("n")


def places_sql(unit: int, steps: int) -> str:
    rep = f"floor(k / {unit * steps})::BIGINT"
    return f"{rep} AS rep, ((floor((k - {rep} * {unit * steps}) / {unit}) + 1) * {unit})::BIGINT AS n"


def keys(df: DataFrame, key: str, hash_bits: int = 64) -> DataFrame:
    """``k, h``: keys and their hashes, each once."""
    df = df.select(F.col(key).cast("long").alias("k")).where("k IS NOT NULL").distinct()
    return distinct.hashed(df, ["k"], ["k"], SketchSpec(p=4, hash="md5", hash_bits=hash_bits, sparse="none")).withColumnRenamed(distinct.HASH, "h")


def keys_sql(name: str, key: str, hash_bits: int = 64) -> str:
    return T.hashes(f"(SELECT DISTINCT {key}::BIGINT AS k FROM {name} WHERE {key} IS NOT NULL)", ["k"], "k::VARCHAR", bits=hash_bits)


def grown(rows: DataFrame, grid: Grid, hash_bits: int = 64) -> DataFrame:
    """``p, rep, n, sum_pow, occupied`` of sets that grow through the sizes of a grid."""
    h = F.col("h")
    each = [F.struct(F.lit(p).alias("p"), *places(F.col("k"), *g), bits.prefix(h, p, hash_bits).alias("idx"), bits.rho(h, p, hash_bits).alias("r")) for p, g in grid.items()]
    regs = rows.select(F.explode(F.array(*each)).alias("s")).select("s.*").groupBy("p", "rep", "n", "idx").agg(F.max("r").alias("r"), F.count(F.lit(1)).alias("c"))
    before = F.max("r").over(Window.partitionBy("p", "rep", "idx").orderBy("n").rowsBetween(Window.unboundedPreceding, -1))
    half = lambda r: F.pow(F.lit(2.0), -F.col(r))
    change = F.when(F.col("before").isNull(), half("r")).when(F.col("r") > F.col("before"), half("r") - half("before")).otherwise(0.0)
    steps = regs.withColumn("before", before).groupBy("p", "rep", "n").agg(F.sum(change).alias("d"), F.sum(F.col("before").isNull().cast("long")).alias("more"), F.sum("c").alias("c"))
    so_far = Window.partitionBy("p", "rep").orderBy("n").rowsBetween(Window.unboundedPreceding, 0)
    out = steps.select("p", "rep", "n", F.sum("d").over(so_far).alias("sum_pow"), F.sum("more").over(so_far).alias("occupied"), F.sum("c").over(so_far).alias("c"))
    return out.where(F.col("c") == F.col("n")).drop("c")


def grown_sql(hashed: str, grid: Grid, hash_bits: int = 64) -> str:
    parts = " UNION ALL ".join(f"SELECT {p} AS p, {places_sql(*g)}, (h >> {hash_bits - p})::BIGINT AS idx, ({T.rho_sql('h', p, hash_bits)})::INTEGER AS r FROM _k" for p, g in grid.items())
    return f"""
        WITH _k AS MATERIALIZED ({hashed}), regs AS (SELECT p, rep, n, idx, max(r) AS r, count(*) AS c FROM ({parts}) GROUP BY p, rep, n, idx),
        told AS (SELECT *, max(r) OVER (PARTITION BY p, rep, idx ORDER BY n ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING) AS before FROM regs),
        steps AS (SELECT p, rep, n, sum(CASE WHEN before IS NULL THEN pow(2.0, -r) WHEN r > before THEN pow(2.0, -r) - pow(2.0, -before) ELSE 0.0 END) AS d, sum((before IS NULL)::INTEGER) AS more, sum(c) AS c FROM told GROUP BY p, rep, n),
        sums AS (SELECT p, rep, n, sum(d) OVER w AS sum_pow, (sum(more) OVER w)::BIGINT AS occupied, sum(c) OVER w AS c FROM steps WINDOW w AS (PARTITION BY p, rep ORDER BY n ROWS UNBOUNDED PRECEDING))
        SELECT p, rep, n, sum_pow, occupied FROM sums WHERE c = n"""


def by_precision(precisions, f) -> Column:
    """``f`` of the row's precision; only that is evaluated."""
    out = F.when(F.lit(False), f(precisions[0]))
    for p in precisions:
        out = out.when(F.col("p") == p, f(p))
    return out


def raw_of(p: int) -> Column:
    return estimators.raw(F.col("sum_pow"), F.col("occupied"), p)


RAW_SQL = "CASE p " + " ".join(f"WHEN {p} THEN {T.raw_sql(p)}" for p in PRECISIONS) + " END"

# ---- bias points

#: 160 sizes up to 5m, 80 at p = 4.
POINT_GRID = {p: (max(1, (1 << p) // 32), 5 * (1 << p) // max(1, (1 << p) // 32)) for p in PRECISIONS}


@query("calibrated_points", f"SELECT p, n, count(*)::BIGINT AS sets, round(avg(raw), 4) AS raw, round(avg(raw) - n, 4) + 0.0 AS bias, round(avg(raw) - avg(raw - n) - n, 4) = 0 AS closes FROM (SELECT p, n, {RAW_SQL} AS raw FROM ({grown_sql(keys_sql('lineitem', 'l_partkey'), POINT_GRID)})) GROUP BY p, n")
def calibrated_points(spark, d):
    """Bias points of all precisions from sets of the parts of lineitem; raw estimate less bias is the cardinality."""
    rows = grown(keys(table(spark, d, "lineitem"), "l_partkey"), POINT_GRID).withColumn("raw", by_precision(PRECISIONS, raw_of))
    n, mean = F.col("n"), F.col("mean")
    out = rows.groupBy("p", "n").agg(F.count(F.lit(1)).alias("sets"), F.avg("raw").alias("mean"), F.avg(F.col("raw") - n).alias("off"))
    return out.select("p", "n", "sets", F.round(mean, 4).alias("raw"), F.round(mean - n, 4).alias("bias"), (F.round(mean - F.col("off") - n, 4) == 0).alias("closes"))


# ---- thresholds

#: 40 sizes up to 5m.
THRESHOLD_GRID = {p: ((1 << p) // 8, 40) for p in PRECISIONS}
_near = f"SELECT e.*, pt.bias, abs(pt.raw - e.raw) AS far, row_number() OVER (PARTITION BY e.p, rep, n ORDER BY abs(pt.raw - e.raw), pt.bias) AS place FROM e JOIN {_values(POINT_ROWS, ['p', 'n', 'raw', 'bias']).replace(') v(p, n,', ') pt(p, _n,')} ON e.p = pt.p"
_curves = f"""
    WITH e AS MATERIALIZED (SELECT p, rep, n, (1 << p)::DOUBLE AS m, occupied, {RAW_SQL} AS raw FROM ({grown_sql(keys_sql('lineitem', 'l_partkey'), THRESHOLD_GRID)}) WHERE n <= 3 * (1 << p)),
    debiased AS (SELECT p, rep, n, m, occupied, raw, raw - sum(bias / (far + 1e-9)) / sum(1 / (far + 1e-9)) AS debiased FROM ({_near}) WHERE place <= 6 GROUP BY p, rep, n, m, occupied, raw)
    SELECT p, n, m, count(*)::BIGINT AS sets, avg(abs(CASE WHEN raw <= 5 * m THEN debiased ELSE raw END - n)) AS debiased, avg(abs(m * ln(m / greatest(m - occupied, 0.5)) - n)) AS linear FROM debiased GROUP BY p, n, m"""


@query("calibrated_thresholds", f"SELECT p, max(sets)::BIGINT AS sets, count(*)::BIGINT AS points, max(n) FILTER (linear <= debiased AND n <= 1.5 * m)::BIGINT AS threshold, round(max(n) FILTER (linear <= debiased AND n <= 1.5 * m) / m, 4) AS share FROM ({_curves}) GROUP BY p, m")
def calibrated_thresholds(spark, d):
    """Switching thresholds of all precisions from sets of the parts of lineitem: the last size at which linear counting errs less."""
    rows = grown(keys(table(spark, d, "lineitem"), "l_partkey"), THRESHOLD_GRID)
    n, m = F.col("n"), F.expr("shiftleft(1, p)").cast("double")
    rows = rows.where(n <= 3 * m).withColumn("m", m).withColumn("raw", by_precision(PRECISIONS, raw_of))
    rows = rows.withColumn("debiased", by_precision(PRECISIONS, lambda p: estimators.debias(F.col("raw"), p)))
    linear = F.col("m") * F.log(F.col("m") / F.greatest(F.col("m") - F.col("occupied"), F.lit(0.5)))
    curves = rows.groupBy("p", "m", "n").agg(F.count(F.lit(1)).alias("sets"), F.avg(F.abs(F.col("debiased") - n)).alias("debiased"), F.avg(F.abs(linear - n)).alias("linear"))
    last = F.max(F.when((F.col("linear") <= F.col("debiased")) & (n <= 1.5 * F.col("m")), n))
    out = curves.groupBy("p", "m").agg(F.max("sets").alias("sets"), F.count(F.lit(1)).alias("points"), last.alias("threshold"))
    return out.select("p", "sets", "points", "threshold", F.round(F.col("threshold") / F.col("m"), 4).alias("share"))


# ---- errors at p = 14

P, M = 14, 1 << 14
#: 98 sizes up to 6.125m.
ERROR_GRID = {P: (M // 16, 98)}
#: Beyond 1.5m no list fits in 12m bits, as an item takes eight at least.
LISTED = 24
DENSE = ("raw_only", "linear_only", "debiased_only", "wide64", "debiased")
SPECS = {name: SketchSpec.of(name, p=P, hash="md5") for name in (*DENSE, "classic32")}
SHORT_BITS = 32
#: Measures that DuckDB may round to -0.0.
SIGNED = ("bias", "median_bias", "mean_error", "median_error", "q01", "q99", "e05", "e95", "standard_error")


def list_sizes(rows: DataFrame) -> DataFrame:
    """``rep, n, bits, n_codes`` of the flagged lists of growing sets, at p' = 25."""
    unit, steps = ERROR_GRID[P]
    index = bits.prefix(F.col("h"), 25)
    size = F.when(bits.low_bits(index, 25 - P) == 0, F.shiftleft(index, 7).bitwiseOR(F.lit(1).cast("bigint"))).otherwise(F.shiftleft(index, 1))
    first = rows.select(*places(F.col("k"), unit, steps), size.alias("s")).where(F.col("n") <= unit * LISTED)
    first = first.groupBy("rep", "s").agg(F.min("n").alias("n"))
    each = first.select("rep", "s", F.explode(F.sequence(F.col("n"), F.lit(unit * LISTED), F.lit(unit))).alias("n"))
    delta = F.col("s") - F.coalesce(F.lag("s").over(Window.partitionBy("rep", "n").orderBy("s")), F.lit(0).cast("bigint"))
    return each.withColumn("_size", codes.varint_bytes(delta) * 8).groupBy("rep", "n").agg(F.sum("_size").cast("long").alias("bits"), F.count(F.lit(1)).alias("n_codes"))


def _errors_sql() -> str:
    unit, steps = ERROR_GRID[P]
    hashed = keys_sql("orders", "o_orderkey")
    wide, short = grown_sql(hashed, ERROR_GRID), grown_sql(keys_sql("orders", "o_orderkey", SHORT_BITS), ERROR_GRID, SHORT_BITS)
    one = lambda name: f"SELECT '{name}' AS method, rep, n, estimate FROM ({T.dense('SELECT * FROM ' + ('_short' if name == 'classic32' else '_wide'), ['rep', 'n'], SPECS[name])})"
    first = f"SELECT rep, s, min(n) AS n FROM (SELECT {places_sql(unit, steps)}, CASE WHEN (h >> 39) & {(1 << (25 - P)) - 1} = 0 THEN (h >> 39)::BIGINT * 128 + 1 ELSE (h >> 39)::BIGINT * 2 END AS s FROM ({hashed})) WHERE n <= {unit * LISTED} GROUP BY rep, s"
    each = f"SELECT rep, s, g.n FROM ({first}) f JOIN (SELECT ({unit} * i)::BIGINT AS n FROM range(1, {LISTED + 1}) t(i)) g ON g.n >= f.n"
    lists = f"SELECT rep, n, (sum({T.varint_sql('x')}) * 8)::BIGINT AS bits, count(*) AS n_codes FROM (SELECT rep, n, s - coalesce(lag(s) OVER (PARTITION BY rep, n ORDER BY s), 0) AS x FROM ({each})) GROUP BY rep, n"
    listed = " UNION ALL ".join(f"SELECT '{name}', d.rep, d.n, CASE WHEN bits <= {budget * M} THEN {T.linear_sql(1 << 25, f'({1 << 25} - n_codes)')} ELSE d.estimate END FROM _dense d LEFT JOIN _lists USING (rep, n) WHERE d.method = 'debiased'" for name, budget in (("full", 6), ("full_twice", 12)))
    return f"""WITH _wide AS MATERIALIZED (SELECT rep, n, sum_pow, occupied FROM ({wide})), _short AS MATERIALIZED (SELECT rep, n, sum_pow, occupied FROM ({short})),
        _lists AS ({lists}), _dense AS MATERIALIZED ({' UNION ALL '.join(one(name) for name in SPECS)})
        SELECT method, n, runs, {', '.join(f'{c} + 0.0 AS {c}' for c in SIGNED)}, within, in_roots FROM (SELECT method, n, {MEASURES}, round(avg(abs(estimate - n) / n) * 128, 6) AS in_roots FROM (SELECT * FROM _dense UNION ALL {listed}) WHERE estimate IS NOT NULL GROUP BY method, n)"""


@query("errors_p14", _errors_sql())
def errors_p14(spark, d):
    """All measures of all methods by cardinality at p = 14, over sets of orders."""
    rows = keys(orders(spark, d), "o_orderkey")
    s = estimators.prepared(grown(rows, ERROR_GRID), SPECS["debiased"])
    s = s.select("rep", "n", *[estimators.dense(SPECS[name]).alias(name) for name in DENSE])
    short = estimators.prepared(grown(keys(orders(spark, d), "o_orderkey", SHORT_BITS), ERROR_GRID, SHORT_BITS), SPECS["classic32"])
    s = s.join(short.select("rep", "n", estimators.dense(SPECS["classic32"]).alias("classic32")), ["rep", "n"]).join(list_sizes(rows), ["rep", "n"], "left")
    thin = estimators.sparse(F.col("n_codes"), 25)
    s = s.withColumns({name: F.when(F.col("bits") <= budget * M, thin).otherwise(F.col("debiased")) for name, budget in (("full", 6), ("full_twice", 12))})
    each = F.explode(F.array(*[F.struct(F.lit(name).alias("method"), F.col(name).alias("estimate")) for name in (*SPECS, "full", "full_twice")])).alias("e")
    m = measures.accuracy(s.select("n", each).select("n", "e.*").where("estimate IS NOT NULL"), ["method", "n"])
    two, five = ("bias", "median_bias", "q01", "q99"), ("mean_error", "median_error", "e05", "e95", "standard_error")
    rounded = {c: F.round(c, 2) for c in two} | {c: F.round(c, 5) for c in five}
    return m.withColumn("in_roots", F.round(F.col("mean_error") * 128, 6)).withColumns(rounded)


# ---- capacities

CAPACITY_P = (10, 12, 14, 16)
#: 32 sizes in steps of m / 16: 2m items at most, which is more than 12m bits hold.
SIZES = 32
ENCODINGS = ("plain", "varint", "delta", "code")


def dealt(k: Column, unit: int) -> tuple[Column, Column]:
    """(set, its size): sets of one unit, two units and so on up to ``SIZES``, round after round, each key in one set."""
    top = SIZES * (SIZES + 1) // 2
    turn = F.floor(k / F.lit(unit * top))
    at = F.floor((k - turn * (unit * top)) / F.lit(unit))
    return turn.alias("rep"), (unit + unit * F.floor((F.sqrt(8 * at + 1) - 1) / 2)).cast("long").alias("n")


def dealt_sql(unit: int) -> str:
    top = SIZES * (SIZES + 1) // 2
    turn = f"floor(k / {unit * top})::BIGINT"
    return f"{turn} AS rep, ({unit} + {unit} * floor((sqrt(8 * floor((k - {turn} * {unit * top}) / {unit}) + 1) - 1) / 2))::BIGINT AS n"


def _capacities_sql() -> str:
    rank = T.rho_sql("h", 25)
    parts = " UNION ALL ".join(f"SELECT {p} AS p, {dealt_sql((1 << p) // 16)}, (h >> 39)::BIGINT AS i, ({rank})::BIGINT AS r FROM _k" for p in CAPACITY_P)
    code = "CASE WHEN i & ((1 << (25 - p)) - 1) = 0 THEN i * 128 + r * 2 + 1 ELSE i * 2 END"
    lag = lambda x: f"{x} - coalesce(lag({x}) OVER (PARTITION BY p, rep, n ORDER BY {x}), 0)"
    sizes = {"plain": "4", "varint": T.varint_sql("pair"), "delta": T.varint_sql("d"), "code": T.varint_sql("e")}
    told = " UNION ALL ".join(f"SELECT p, '{x}' AS encoding, n, {x} AS bits FROM sized WHERE keys = n" for x in ENCODINGS)
    return f"""
        WITH _k AS MATERIALIZED ({keys_sql('orders', 'o_orderkey')}), items AS (SELECT p, rep, n, i, max(r) AS r, count(*) AS c FROM ({parts}) GROUP BY p, rep, n, i),
        coded AS (SELECT p, rep, n, c, i * 64 + r AS pair, {code} AS code FROM items), lags AS (SELECT *, {lag('pair')} AS d, {lag('code')} AS e FROM coded),
        sized AS MATERIALIZED (SELECT p, rep, n, sum(c) AS keys, {', '.join(f'(sum({x}) * 8)::BIGINT AS {k}' for k, x in sizes.items())} FROM lags GROUP BY p, rep, n),
        means AS (SELECT p, encoding, n, count(*)::BIGINT AS sets, sum(bits)::BIGINT AS bits FROM ({told}) GROUP BY p, encoding, n),
        fits AS (SELECT p, encoding, budget_m, max(n) FILTER (bits <= sets * budget_m * (1 << p)) AS held, coalesce(bool_or(bits > sets * budget_m * (1 << p)), FALSE) AS passed FROM means, (VALUES (6), (12)) b(budget_m) GROUP BY p, encoding, budget_m)
        SELECT p, encoding, budget_m, sets, held, passed, round(budget_m * (1 << p) * (held * sets) / bits, 0) AS capacity, round(bits / (held * sets), 3) AS bits_per_item FROM fits JOIN means USING (p, encoding) WHERE means.n = held"""


@query("capacities", _capacities_sql())
def capacities(spark, d):
    """Items that each list encoding holds in 6m and 12m bits, for p = 10, 12, 14 and 16, over sets of orders.

    ``held`` is the largest size dealt whose lists fit on average, ``capacity`` goes on at its bits an item, ``passed``
    tells whether the table has keys for a size that does not fit.
    """
    each = F.explode(F.array(*[F.struct(F.lit(p).alias("p"), *dealt(F.col("k"), (1 << p) // 16)) for p in CAPACITY_P])).alias("s")
    h = F.col("h")
    rows = keys(orders(spark, d), "o_orderkey").select(each, bits.prefix(h, 25).alias("i"), bits.rho(h, 25).cast("long").alias("r"))
    items = rows.select("s.*", "i", "r").groupBy("p", "rep", "n", "i").agg(F.max("r").alias("r"), F.count(F.lit(1)).alias("c"))
    i, r = F.col("i"), F.col("r")
    bare = i.bitwiseAND(F.expr("shiftleft(1L, 25 - p) - 1")) == 0
    code = F.when(bare, i * 128 + r * 2 + 1).otherwise(i * 2)
    items = items.select("p", "rep", "n", "c", (i * 64 + r).alias("pair"), code.alias("code"))
    last = lambda x: F.lag(x).over(Window.partitionBy("p", "rep", "n").orderBy(x))
    items = items.withColumn("_pair", last("pair")).withColumn("_code", last("code"))
    size = {x: measures.item_bits(x, F.col("pair"), F.col("_pair")) for x in ENCODINGS[:3]} | {"code": measures.item_bits("delta", F.col("code"), F.col("_code"))}
    sized = items.groupBy("p", "rep", "n").agg(F.sum("c").alias("keys"), *[F.sum(v).cast("long").alias(f"_of_{x}") for x, v in size.items()]).where(F.col("keys") == F.col("n"))
    told = F.explode(F.array(*[F.struct(F.lit(x).alias("encoding"), F.col(f"_of_{x}").alias("bits")) for x in ENCODINGS])).alias("t")
    means = sized.select("p", "n", told).groupBy("p", "t.encoding", "n").agg(F.count(F.lit(1)).alias("sets"), F.sum("t.bits").alias("bits"))
    budget = F.col("budget_m") * F.expr("shiftleft(1L, p)")
    fit = means.withColumn("budget_m", F.explode(F.array(F.lit(6), F.lit(12)))).withColumn("fits", F.col("bits") <= F.col("sets") * budget)
    largest = F.max(F.when(F.col("fits"), F.struct("n", "sets", "bits")))
    out = fit.groupBy("p", "encoding", "budget_m").agg(largest.alias("l"), F.bool_or(~F.col("fits")).alias("passed")).where("l IS NOT NULL")
    items_held = F.col("l.n") * F.col("l.sets")
    capacity, each_item = F.round(budget * items_held / F.col("l.bits"), 0), F.round(F.col("l.bits") / items_held, 3)
    return out.select("p", "encoding", "budget_m", F.col("l.sets").alias("sets"), F.col("l.n").alias("held"), "passed", capacity.alias("capacity"), each_item.alias("bits_per_item"))
