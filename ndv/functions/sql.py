"""Functions for SQL text: ``ndv_code``, ``ndv_index``, ``ndv_rank``, ``ndv_sketch``, ``ndv_estimate``, ``ndv_registers``."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import SparkSession
from pyspark.sql import functions as F

from ndv.functions import constants as C
from ndv.operators import sketch
from ndv.plans.calibration import nearest_bias
from ndv.spec import SketchSpec


def estimate_sketch(s: sketch.PartialSketch) -> float:
    """The estimate of one sketch in plain numbers, as the expressions make it."""
    spec = s.spec
    if s.registers is None:
        s.flush()
    if s.registers is None:
        m = float(1 << spec.p_sparse)
        return m * float(np.log(m / (m - len(s.codes))))
    m, r = spec.m, s.registers.astype(float)
    zeros = int((s.registers == 0).sum())
    raw = C.alpha(m) * m * m / float(np.exp2(-r).sum())
    if raw <= 5 * m:
        raw -= float(nearest_bias(np.array(C.points(spec.p)), np.array([raw]), spec.neighbours, spec.weights)[0])
    linear = m * float(np.log(m / zeros)) if zeros else raw
    return linear if linear <= C.threshold(spec.p) else raw


def register(spark: SparkSession, spec: SketchSpec | None = None) -> None:
    """Register the functions for a session. Their argument is a 64-bit hash, as ``xxhash64(...)`` gives it; null is no element.

    Hashes come as Arrow arrays, as pandas makes doubles of longs beside a null.
    """
    spec = spec or SketchSpec.of("full")
    p, p2 = spec.p, spec.p_sparse

    @F.arrow_udf("long")
    def code(h: pa.Array) -> pa.Array:
        values = sketch.encode(h.fill_null(0).to_numpy(zero_copy_only=False), p, p2).astype(np.int64)
        return pa.array(values, pa.int64(), mask=h.is_null().to_numpy(zero_copy_only=False))

    @F.arrow_udf("binary")
    def make(h: pa.Array) -> bytes:
        s = sketch.PartialSketch(spec)
        s.add_hashes(h.drop_null().to_numpy(zero_copy_only=False))
        form, *_, payload = s.row()
        return (b"D" if form == "dense" else b"S") + payload

    @F.pandas_udf("binary")
    def merge(sketches: pd.Series) -> bytes:
        s = sketch.PartialSketch(spec)
        for x in sketches.dropna():
            s.add_row("dense" if x[:1] == b"D" else "sparse", p, x[1:])
        form, *_, payload = s.row()
        return (b"D" if form == "dense" else b"S") + payload

    def load(x: bytes) -> sketch.PartialSketch:
        s = sketch.PartialSketch(spec)
        s.add_row("dense" if x[:1] == b"D" else "sparse", p, x[1:])
        return s

    @F.pandas_udf("double")
    def estimate(sketches: pd.Series) -> pd.Series:
        return sketches.map(lambda x: None if x is None else estimate_sketch(load(x)))

    class Registers:
        def eval(self, x: bytes) -> Iterator[tuple[int, int]]:
            if x is not None:
                s = load(x)
                s.to_dense()
                for i in np.flatnonzero(s.registers):
                    yield int(i), int(s.registers[i])

    spark.udf.register("ndv_code", code)
    spark.udf.register("ndv_sketch", make)
    spark.udf.register("ndv_merge", merge)
    spark.udf.register("ndv_estimate", estimate)
    spark.udtf.register("ndv_registers", F.udtf(Registers, returnType="idx: int, r: int"))
