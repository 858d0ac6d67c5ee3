"""The experiments on regenerated random sets: many sets for each cardinality, and what their errors show.

One row is one repetition; it grows a set of random hashes through all cardinalities and reports every method's
estimate at each of them, so that a grouped aggregate gives all error measures. The seed is neither that of the bias
points nor that of the thresholds. ``python -m ndv.plans.experiments 14 5000`` writes the table of a
precision below ``ndv/data`` and prints what it shows.
"""

from __future__ import annotations

import json
import sys
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ndv.functions import constants as C
from ndv.functions import varint
from ndv.operators import measures, sketch
from ndv.plans.calibration import SEED_EVALUATION, checkpoints, nearest_bias
from ndv.plans.queries import query
from ndv.spec import SketchSpec

METHODS = ("raw_only", "linear_only", "debiased_only", "classic32", "wide64", "debiased", "full", "full_twice")


def harmonic(registers: np.ndarray) -> float:
    m = len(registers)
    return C.alpha(m) * m * m / float(np.bincount(registers, minlength=66) @ np.exp2(-np.arange(66.0)))


def all_estimates(h: np.ndarray, stops: list[int], p: int, p_sparse: int = 25) -> Iterator[tuple[str, int, float]]:
    """(method, n, estimate) while a set of distinct random hashes grows through the stops."""
    m = 1 << p
    points = np.array(C.points(p))
    wide, short = np.zeros(m, np.uint8), np.zeros(m, np.uint8)
    # the published sparse capacities belong to twice the budget of the registers
    lists = {"full": sketch.PartialSketch(SketchSpec.of("full", p=p, p_sparse=p_sparse)), "full_twice": sketch.PartialSketch(SketchSpec.of("full", p=p, p_sparse=p_sparse, sparse_budget_bits=12 * m))}
    done = 0
    for n in stops:
        new = h[done:n].astype(np.uint64)
        done = n
        index = (new >> np.uint64(64 - p)).astype(np.int64)
        np.maximum.at(wide, index, sketch.ranks(new & np.uint64((1 << (64 - p)) - 1), 64 - p).astype(np.uint8))
        low = (new >> np.uint64(32)) & np.uint64((1 << (32 - p)) - 1)
        np.maximum.at(short, index, sketch.ranks(low, 32 - p).astype(np.uint8))
        raw, raw32 = harmonic(wide), harmonic(short)
        zeros = int((wide == 0).sum())
        linear = m * np.log(m / zeros) if zeros else None
        debiased = raw - float(nearest_bias(points, np.array([raw]))[0]) if raw <= 5 * m else raw
        zeros32 = int((short == 0).sum())
        older = m * np.log(m / zeros32) if raw32 <= 2.5 * m and zeros32 else raw32
        if older > 2**32 / 30:
            older = -(2**32) * np.log(1 - older / 2**32)
        chosen = linear if linear is not None and linear <= C.threshold(p) else debiased
        yield "raw_only", n, raw
        if linear is not None:
            yield "linear_only", n, linear
        yield "debiased_only", n, debiased
        yield "classic32", n, older
        yield "wide64", n, linear if raw <= 2.5 * m and zeros else raw
        yield "debiased", n, chosen
        for name, s in lists.items():
            if s.registers is None:
                s.add_hashes(new.view(np.int64))
                s.flush()
            if s.registers is None:
                top = float(1 << p_sparse)
                yield name, n, top * float(np.log(top / (top - len(s.codes))))
            else:
                yield name, n, chosen  # registers hold the same, however long the list was


def runs(spark: SparkSession, p: int, reps: int, stops: list[int], seed: int = SEED_EVALUATION, slices: int = 64) -> DataFrame:
    """``rep, method, n, estimate``"""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for rep in batch.column(0).to_pylist():
                h = np.random.default_rng([seed, p, rep]).integers(0, 1 << 64, stops[-1], dtype=np.uint64)
                method, n, e = zip(*all_estimates(h, stops, p), strict=True)
                yield pa.RecordBatch.from_arrays([pa.array([rep] * len(n)), pa.array(method), pa.array(n), pa.array(e, pa.float64())], names=["rep", "method", "n", "estimate"])

    return spark.range(0, reps, 1, slices).mapInArrow(run, "rep long, method string, n long, estimate double")


def error_table(spark: SparkSession, p: int, reps: int, stops: list[int] | None = None) -> DataFrame:
    """All error measures by method and cardinality."""
    at = stops or [n for n in checkpoints(p, 60, 6.0) if n]
    return measures.accuracy(runs(spark, p, reps, at), ["method", "n"])


def statements(table: DataFrame, p: int) -> DataFrame:
    """``statement, holds``: what the methods' errors show, from an error table."""
    m = 1 << p
    wide = table.groupBy("n").pivot("method", list(METHODS)).agg(F.first("mean_error").alias("e"), F.first("bias").alias("b"))
    n, e = F.col("n"), lambda x: F.col(f"{x}_e")
    mean = lambda x, a, b: F.avg(F.when((n > a * m) & (n <= b * m), e(x)))
    mean_bias = lambda x, a, b: F.avg(F.when((n > a * m) & (n <= b * m), F.abs(F.col(f"{x}_b")) / n))
    rows = wide.agg(
        (mean("debiased_only", 0.3, 3.0) < mean("raw_only", 0.3, 3.0)).alias("debiasing beats the raw estimate below 3m"),
        (F.abs(mean("debiased_only", 5.0, 6.1) / mean("raw_only", 5.0, 6.1) - 1) < 0.02).alias("debiasing changes nothing above 5m"),
        (mean("linear_only", 0.0, 0.5) < mean("debiased_only", 0.0, 0.5)).alias("linear counting beats debiasing at small n"),
        (mean("debiased_only", 1.5, 3.0) < mean("linear_only", 1.5, 3.0)).alias("debiasing beats linear counting at larger n"),
        (mean_bias("debiased", 0.0, 5.0) < 0.5 * measures.theory(m)).alias("debiased has no bias that matters"),
        (mean_bias("classic32", 2.4, 3.2) > 2 * mean_bias("debiased", 2.4, 3.2)).alias("classic is biased above 5m/2"),
        (mean("classic32", 2.3, 2.7) > 1.15 * mean("debiased", 2.3, 2.7)).alias("classic has a spike at 5m/2"),
        (mean("debiased", 1.1, 3.7) < mean("wide64", 1.1, 3.7)).alias("debiased beats wide64 from 1.1m to 3.7m"),
        (mean("full", 0.0, 0.25) < 0.5 * mean("debiased", 0.0, 0.25)).alias("the sparse list halves the error at least"),
        (mean("full_twice", 0.0, 0.45) < mean("full", 0.0, 0.45) + 1e-12).alias("a larger sparse budget keeps the gain longer"),
        (F.abs(mean("full", 0.8, 6.1) / mean("debiased", 0.8, 6.1) - 1) < 1e-9).alias("full and debiased are one where registers are dense"),
    )
    told = [F.struct(F.lit(c).alias("statement"), F.col(f"`{c}`").alias("holds")) for c in rows.columns]
    return rows.select(F.explode(F.array(*told)).alias("s")).select("s.*")


STATEMENTS = (
    "debiasing beats the raw estimate below 3m", "debiasing changes nothing above 5m", "linear counting beats debiasing at small n",
    "debiasing beats linear counting at larger n", "debiased has no bias that matters", "classic is biased above 5m/2", "classic has a spike at 5m/2",
    "debiased beats wide64 from 1.1m to 3.7m", "the sparse list halves the error at least", "a larger sparse budget keeps the gain longer",
    "full and debiased are one where registers are dense",
)


@query("r_statements", "SELECT statement, TRUE AS holds FROM (VALUES " + ", ".join(f"('{s}')" for s in STATEMENTS) + ") t(statement)")
def r_statements(spark, d):
    """The reported behaviour on 400 random sets at p = 10."""
    return statements(error_table(spark, 10, 400), 10)


def capacities(spark: SparkSession, p: int, reps: int, p_sparse: int = 25) -> DataFrame:
    """``encoding, budget, capacity``: mean number of items that each list holds within 6m and 12m bits."""
    m = 1 << p

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for rep in batch.column(0).to_pylist():
                h = np.random.default_rng([SEED_EVALUATION, p, rep]).integers(0, 1 << 64, 2 * m, dtype=np.uint64)
                index = h >> np.uint64(64 - p_sparse)
                pairs = index << np.uint64(6) | sketch.ranks(h & np.uint64((1 << (64 - p_sparse)) - 1), 64 - p_sparse).astype(np.uint64)
                coded = sketch.encode(h, p, p_sparse)
                size = {
                    "plain": lambda k: 32 * k,
                    "varint": lambda k: 8 * int(varint.sizes(pairs[:k]).sum()),
                    "delta": lambda k: 8 * int(varint.sizes(varint.deltas(np.sort(pairs[:k]))).sum()),
                    "code": lambda k: 8 * int(varint.sizes(varint.deltas(np.sort(coded[:k]))).sum()),
                }
                out = []
                for name, f in size.items():
                    for budget in (6 * m, 12 * m):
                        low, high = 0, len(h)
                        while low < high:  # sizes only grow
                            mid = (low + high + 1) // 2
                            low, high = (mid, high) if f(mid) <= budget else (low, mid - 1)
                        out.append((name, budget // m, low))
                a, b, c = zip(*out, strict=True)
                yield pa.RecordBatch.from_arrays([pa.array(a), pa.array(b), pa.array(c)], names=["encoding", "budget_m", "capacity"])

    rows = spark.range(0, reps, 1, 8).mapInArrow(run, "encoding string, budget_m long, capacity long")
    return rows.groupBy("encoding", "budget_m").agg(F.round(F.avg("capacity"), 2).alias("capacity"), (F.col("budget_m") * m / F.avg("capacity")).alias("bits_per_item"))


CAPACITY_SETS = 100
COLUMNS = ("method", "n", "runs", "bias", "median_bias", "mean_error", "median_error", "q01", "q99", "e05", "e95", "standard_error", "within")


def stored(p: int = 14) -> dict:
    """The error table of a precision as it was run and written: ``p, reps, seed, columns, rows``."""
    return C.stored(f"errors_p{p:02d}.json")


def positions(table: DataFrame, p: int) -> DataFrame:
    """``position, found``: where the curves of an error table cross or peak, in elements.

    A crossing is the last cardinality of the grid, in the range in which it is sought, at which the method is better
    by more than its share.
    """
    m = 1 << p
    wide = table.groupBy("n").pivot("method", list(METHODS)).agg(F.first("mean_error"))
    n = F.col("n")
    last = lambda better, low, high: F.max(F.when(better & n.between(int(low * m), int(high * m)), n))
    return wide.agg(
        last(F.col("linear_only") < F.col("debiased_only"), 0, 2).alias("linear counting is better up to"),
        last(F.col("debiased_only") < 0.95 * F.col("raw_only"), 0, 6).alias("debiasing is better than raw up to"),
        last(F.col("debiased") < 0.98 * F.col("wide64"), 1, 6).alias("debiased is better than wide64 up to"),
        F.max_by("n", F.when(n > m, F.col("classic32"))).alias("classic has its spike at"),
        last(F.col("full") < 0.5 * F.col("debiased"), 0, 2).alias("the sparse list halves the error up to"),
        last(F.col("full_twice") < 0.5 * F.col("debiased"), 0, 2).alias("with twice the budget up to"),
    )


def main(args: list[str]) -> None:
    p, reps = (int(args[0]), int(args[1])) if args else (14, 5000)
    spark = SparkSession.builder.master(args[2] if len(args) > 2 else "local[*]").config("spark.ui.enabled", "false").config("spark.sql.shuffle.partitions", "8").getOrCreate()
    spark.sparkContext.setLogLevel("ERROR")
    m = 1 << p
    stops = sorted({round(m * x) for x in [*np.arange(0.025, 1.0, 0.025), *np.arange(1.0, 6.2, 0.1)]})
    rows = error_table(spark, p, reps, stops).orderBy("n", "method").select(*[F.round(c, 6).alias(c) if c not in ("method", "n", "runs") else F.col(c) for c in COLUMNS]).collect()
    made = {"p": p, "reps": reps, "seed": SEED_EVALUATION, "columns": COLUMNS, "rows": [list(r) for r in rows]}
    (C.DATA / f"errors_p{p:02d}.json").write_text(json.dumps(made).replace("], [", "],\n[") + "\n")
    table = spark.createDataFrame([tuple(r) for r in rows], list(COLUMNS))
    statements(table, p).show(20, False)
    positions(table, p).show(20, False, True)
    held = [[q, r["encoding"], r["budget_m"], r["capacity"]] for q in (10, 12, 14, 16) for r in capacities(spark, q, CAPACITY_SETS).orderBy("budget_m", "encoding").collect()]
    made = {"reps": CAPACITY_SETS, "seed": SEED_EVALUATION, "columns": ["p", "encoding", "budget_m", "capacity"], "rows": held}
    (C.DATA / "capacities.json").write_text(json.dumps(made).replace("], [", "],\n[") + "\n")


if __name__ == "__main__":
    main(sys.argv[1:])
