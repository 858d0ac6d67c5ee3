"""Calibration of the bias tables and switching thresholds by simulation, one repetition a row.

A repetition walks one random set upwards: it draws hashes chunk by chunk, updates its registers and reports the
raw estimate and the zero registers at every checkpoint. So one pass gives all cardinalities, and the means over
repetitions are independent of each other across repetitions. Three seeds are kept apart: one for the points, one
for the threshold, one for evaluation.

Run as ``python -m ndv.plans.calibration`` to write the tables below ``ndv/data``.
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

SEED_POINTS, SEED_THRESHOLD, SEED_EVALUATION = 101, 202, 303
POINTS, REPETITIONS = 200, 5000


def checkpoints(p: int, points: int = POINTS, top: float = 5.0) -> list[int]:
    """Equally spaced cardinalities from 0 to top * m; as many as there are if m is small."""
    return sorted({round(x) for x in np.linspace(0, top * (1 << p), points)})


def grow(rng: np.random.Generator, p: int, stops: list[int], bits: int = 64) -> Iterator[tuple[int, float, int, np.ndarray]]:
    """(n, raw estimate, zero registers, registers) at each stop of one random set."""
    m = 1 << p
    registers = np.zeros(m, np.int8)
    half = np.exp2(-np.arange(66.0))
    top = C.alpha(m) * m * m
    n, total, zeros = 0, float(m), m
    for stop in stops:
        if stop > n:
            index = rng.integers(0, m, stop - n)
            word = rng.integers(0, 1 << 62, stop - n, dtype=np.int64)
            length = np.where(word > 0, np.frexp(word.astype(float))[1], 0)
            rank = np.minimum(63 - length, bits - p + 1).astype(np.int8)
            before = registers.copy()
            np.maximum.at(registers, index, rank)
            changed = np.flatnonzero(registers != before)
            total += float((half[registers[changed]] - half[before[changed]]).sum())
            zeros -= int((before[changed] == 0).sum())
            n = stop
        yield n, top / total, zeros, registers


def simulate(spark: SparkSession, p: int, reps: int, seed: int, stops: list[int] | None = None, slices: int = 64) -> DataFrame:
    """``rep, n, raw, zeros`` of all repetitions."""
    at = stops or checkpoints(p)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for rep in batch.column(0).to_pylist():
                rows = [(n, e, z) for n, e, z, _ in grow(np.random.default_rng([seed, p, rep]), p, at)]
                n, e, z = zip(*rows, strict=True)
                yield pa.RecordBatch.from_arrays(
                    [pa.array([rep] * len(n), pa.int64()), pa.array(n, pa.int64()), pa.array(e, pa.float64()), pa.array(z, pa.int64())],
                    names=["rep", "n", "raw", "zeros"],
                )

    return spark.range(0, reps, 1, slices).mapInArrow(run, "rep long, n long, raw double, zeros long")


def bias_points(spark: SparkSession, p: int, reps: int = 5000, points: int = POINTS, seed: int = SEED_POINTS) -> DataFrame:
    """``p, n, raw, bias, low, high``: mean raw estimate, its bias and its 1 % and 99 % quantiles by cardinality."""
    runs = simulate(spark, p, reps, seed, checkpoints(p, points))
    return (
        runs.groupBy("n")
        .agg(F.avg("raw").alias("raw"), F.expr("percentile(raw, array(0.01, 0.99))").alias("q"))
        .select(F.lit(p).alias("p"), "n", "raw", (F.col("raw") - F.col("n")).alias("bias"), F.col("q")[0].alias("low"), F.col("q")[1].alias("high"))
        .orderBy("n")
    )


def nearest_bias(points: np.ndarray, estimate: np.ndarray, k: int = 6, weights: str = "distance") -> np.ndarray:
    """The bias lookup in numpy; ``points`` has columns n, raw, bias."""
    far = np.abs(points[None, :, 1] - estimate[:, None])
    near = np.argsort(far, axis=1, kind="stable")[:, :k]
    w = 1 / (np.take_along_axis(far, near, 1) + 1e-9) if weights == "distance" else np.ones(near.shape)
    return (w * points[near, 2]).sum(1) / w.sum(1)


def crossing(n: np.ndarray, debiased: np.ndarray, linear: np.ndarray, m: int) -> float:
    """Cardinality at which linear counting's error passes the debiased estimate's, from a fitted curve.

    The difference of the errors is noise around a smooth curve; a polynomial over 0.15m to 1.5m stands for it, and
    its last change from below to above is the crossing.
    """
    near = (n >= 0.15 * m) & (n <= 1.5 * m)
    x, gap = n[near] / m, (linear - debiased)[near] / n[near]
    fit = np.polynomial.Polynomial.fit(x, gap, min(5, len(x) - 1))
    grid = np.linspace(x[0], x[-1], 5000)
    sign = fit(grid) > 0
    up = np.flatnonzero(sign[1:] & ~sign[:-1])
    return float(round(m * (grid[up[-1]] + grid[up[-1] + 1]) / 2, 1)) if len(up) else float(n[near][0])


def error_curves(spark: SparkSession, p: int, reps: int, seed: int, points: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(n, error of debiased, error of linear): mean absolute errors over the repetitions, by cardinality."""
    m = 1 << p

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            n, raw, zeros = (b.column(c).to_numpy().astype(float) for c in ("n", "raw", "zeros"))
            deb = np.where(raw <= 5 * m, raw - nearest_bias(points, raw), raw)
            lin = m * np.log(m / np.maximum(zeros, 0.5))
            yield pa.RecordBatch.from_arrays([b.column("n"), pa.array(np.abs(deb - n)), pa.array(np.abs(lin - n))], names=["n", "deb", "lin"])

    stops = [x for x in checkpoints(p, 2 * POINTS) if 0 < x <= 3 * m]
    rows = simulate(spark, p, reps, seed, stops).mapInArrow(run, "n long, deb double, lin double")
    out = rows.groupBy("n").agg(F.avg("deb").alias("deb"), F.avg("lin").alias("lin")).orderBy("n").toPandas()
    return out["n"].to_numpy(float), out["deb"].to_numpy(), out["lin"].to_numpy()


def calibrate(spark: SparkSession, p: int, reps: int) -> dict:
    """The content of a precision's table: at most ``POINTS`` rows reach the driver."""
    rows = bias_points(spark, p, reps).collect()
    points = [[r["n"], round(r["raw"], 4), round(r["bias"], 4)] for r in rows]
    n, deb, lin = error_curves(spark, p, reps, SEED_THRESHOLD, np.array(points, float))
    return {"p": p, "reps": reps, "seeds": [SEED_POINTS, SEED_THRESHOLD], "threshold": crossing(n, deb, lin, 1 << p), "points": points}


def main(args: list[str]) -> None:
    spark = SparkSession.builder.master(args[1] if len(args) > 1 else "local[*]").config("spark.ui.enabled", "false").config("spark.sql.shuffle.partitions", "8").getOrCreate()
    spark.sparkContext.setLogLevel("ERROR")
    C.DATA.mkdir(exist_ok=True)
    low, high = map(int, args[0].split("-")) if args else (4, 18)
    for p in range(low, high + 1):
        made = calibrate(spark, p, REPETITIONS)
        text = json.dumps(made)
        (C.DATA / f"bias_p{p:02d}.json").write_text(text.replace("], [", "],\n[") + "\n")
        print(p, made["reps"], made["threshold"], file=sys.stderr, flush=True)


if __name__ == "__main__":
    main(sys.argv[1:])
