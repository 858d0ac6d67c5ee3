"""Other ways to count distinct elements: exact, the older sketches, and Spark's own."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ndv.functions import bits, constants, estimators
from ndv.operators import registers
from ndv.operators.distinct import HASH, hashed
from ndv.spec import SketchSpec


def exact(df: DataFrame, by: list[str], cols: list[str]) -> DataFrame:
    """``by..., n``: the linear-space count; elements with a null part do not count."""
    return df.groupBy(*by).agg(F.countDistinct(*[F.col(f"`{c}`") for c in cols]).alias("n"))


def _hashes(df: DataFrame, by: list[str], cols: list[str], hash_: str) -> DataFrame:
    return hashed(df, by, cols, SketchSpec.of("wide64", p=4, hash=hash_))


def _registers(df: DataFrame, by: list[str], cols: list[str], p: int, hash_: str) -> DataFrame:
    return registers.build(_hashes(df, by, cols, hash_), by, HASH, p)


def min_values(df: DataFrame, by: list[str], cols: list[str], m: int, hash_: str = "xxhash64") -> DataFrame:
    """``by..., estimate`` from the m smallest hashes: their number while fewer than m, else by the m-th.

    Unsigned order on a signed type: the sign bit is flipped. Ranking is limited to m rows before the exchange.
    """
    flipped = F.col(HASH).bitwiseXOR(F.lit(-(1 << 63)).cast("bigint"))
    rows = _hashes(df, by, cols, hash_).select(*by, flipped.alias("v")).dropDuplicates()
    order = (Window.partitionBy(*by) if by else Window.partitionBy(F.lit(0))).orderBy("v")
    kept = rows.withColumn("_n", F.row_number().over(order)).where(F.col("_n") <= m)
    share = (F.col("top").cast("double") + float(1 << 63)) / float(1 << 64)
    s = kept.groupBy(*by).agg(F.count(F.lit(1)).alias("k"), F.max("v").alias("top"))
    return s.select(*by, F.when(F.col("k") < m, F.col("k").cast("double")).otherwise((m - 1) / share).alias("estimate"))


def linear_bitmap(df: DataFrame, by: list[str], cols: list[str], bits_: int, hash_: str = "xxhash64") -> DataFrame:
    """``by..., estimate`` by linear counting over a bitmap; null when the bitmap is full."""
    if bits_ & (bits_ - 1):
        raise ValueError("the number of bits is a power of two")
    spot = bits.prefix(F.col(HASH), bits_.bit_length() - 1)
    used = _hashes(df, by, cols, hash_).select(*by, spot.alias("spot")).groupBy(*by).agg(F.countDistinct("spot").alias("used"))
    return used.select(*by, estimators.linear(bits_, F.lit(bits_) - F.col("used")).alias("estimate"))


def geometric(df: DataFrame, by: list[str], cols: list[str], p: int, hash_: str = "xxhash64", with_linear: bool = False) -> DataFrame:
    """``by..., estimate`` by the geometric mean of the registers; ``with_linear`` counts linearly up to 5m/2."""
    m = 1 << p
    s = _registers(df, by, cols, p, hash_).groupBy(*by).agg(F.coalesce(F.sum("r"), F.lit(0)).alias("total"), F.count(F.lit(1)).alias("occupied"))
    first = F.lit(constants.GEOMETRIC * m) * F.pow(F.lit(2.0), F.col("total") / F.lit(float(m)))
    if with_linear:
        low = estimators.linear(m, F.lit(m) - F.col("occupied"))
        first = F.when(low <= 2.5 * m, low).otherwise(first)
    return s.select(*by, first.alias("estimate"))


def geometric_linear(df: DataFrame, by: list[str], cols: list[str], p: int, hash_: str = "xxhash64") -> DataFrame:
    return geometric(df, by, cols, p, hash_, with_linear=True)


def multiscale_bitmap(df: DataFrame, by: list[str], cols: list[str], bits_: int = 1024, hash_: str = "xxhash64", full: float = 0.7) -> DataFrame:
    """``by..., estimate`` by linear counting at geometric sampling levels.

    A hash belongs to the level of its rank; the lowest level that is not too full, and all above it, count the
    elements that reach it, a known share of all.
    """
    log = bits_.bit_length() - 1
    h = F.col(HASH)
    level = F.least(bits.rank_in(bits.low_bits(h, 32), 32), F.lit(32)).alias("level")
    rows = _hashes(df, by, cols, hash_).select(*by, level, bits.prefix(h, log).alias("spot"))
    used = rows.groupBy(*by, "level").agg(F.countDistinct("spot").alias("used"))
    count = estimators.linear(bits_, F.greatest(F.lit(bits_) - F.col("used"), F.lit(1)))
    used = used.select(*by, "level", "used", count.alias("count"))
    base = F.coalesce(F.max(F.when(F.col("used") > full * bits_, F.col("level"))), F.lit(0))
    levels = used.groupBy(*by).agg(base.alias("base"), F.array_agg(F.struct("level", "count")).alias("counts"))
    above = F.aggregate(F.filter("counts", lambda x: x["level"] > F.col("base")), F.lit(0.0), lambda a, x: a + x["count"])
    return levels.select(*by, (F.pow(F.lit(2.0), F.col("base")) * above).alias("estimate"))


def mean_of_minima(df: DataFrame, by: list[str], cols: list[str], p: int, hash_: str = "xxhash64") -> DataFrame:
    """``by..., estimate`` by the inverse of the arithmetic mean of the substreams' smallest values.

    An empty substream has the largest value; the estimate is near m when most are empty, so linear counting over
    the substreams takes over while some are.
    """
    m = 1 << p
    h = F.col(HASH)
    value = bits.low_bits(h, 64 - p).cast("double") / float(1 << (64 - p))
    mins = _hashes(df, by, cols, hash_).select(*by, bits.prefix(h, p).alias("idx"), value.alias("v")).groupBy(*by, "idx").agg(F.min("v").alias("v"))
    s = mins.groupBy(*by).agg(F.coalesce(F.sum("v"), F.lit(0.0)).alias("total"), F.count(F.lit(1)).alias("occupied"))
    estimate = F.lit(float(m) * (m - 1)) / F.col("total")
    return s.select(*by, F.coalesce(estimators.linear(m, F.lit(m) - F.col("occupied")), estimate).alias("estimate"))


def builtin_dense(df: DataFrame, by: list[str], cols: list[str], rsd: float = 0.00865) -> DataFrame:
    """Spark's dense register sketch; the default deviation makes 2**14 registers."""
    return df.groupBy(*by).agg(F.approx_count_distinct(_one(cols), rsd).cast("double").alias("estimate"))


def builtin_hll(df: DataFrame, by: list[str], cols: list[str], p: int = 12) -> DataFrame:
    """Spark's mergeable register sketch."""
    return df.groupBy(*by).agg(F.hll_sketch_estimate(F.hll_sketch_agg(_one(cols), F.lit(p))).cast("double").alias("estimate"))


def builtin_theta(df: DataFrame, by: list[str], cols: list[str], p: int = 12) -> DataFrame:
    """Spark's mergeable sketch of small hashes."""
    return df.groupBy(*by).agg(F.theta_sketch_estimate(F.theta_sketch_agg(_one(cols), F.lit(p))).cast("double").alias("estimate"))


def _one(cols: list[str]):
    return F.col(cols[0]) if len(cols) == 1 else F.xxhash64(*cols)
