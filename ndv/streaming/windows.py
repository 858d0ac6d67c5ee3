"""Distinct counts over event-time windows of a stream.

State is the long form of registers, a row for each register, window and group, so it is bounded by m rows each;
windows close by the watermark. Late rows beyond it are dropped by Spark.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from ndv.functions import bits, estimators
from ndv.functions.hashing import hash_of
from ndv.operators import distinct, registers
from ndv.operators.sketch import PartialSketch
from ndv.spec import SketchSpec


def ranked(events: DataFrame, cols: list[str], window: Column, spec: SketchSpec, by: list[str], watermark: str | None, ts: str) -> DataFrame:
    """``by..., window, idx, r`` of a batch or a stream."""
    h = hash_of(events, cols, spec.hash, spec.hash_bits)
    rows = events.withWatermark(ts, watermark) if watermark else events
    rows = rows.select(*by, ts, h.alias("_h")).where(F.col("_h").isNotNull())
    return rows.select(*by, window.alias("window"), bits.prefix(F.col("_h"), spec.p, spec.hash_bits).alias("idx"), bits.rho(F.col("_h"), spec.p, spec.hash_bits).alias("r"))


def window_registers(events: DataFrame, cols: list[str], spec: SketchSpec, size: str, slide: str | None = None, by: list[str] | None = None, watermark: str | None = None, ts: str = "ts") -> DataFrame:
    """Registers of tumbling windows, or sliding ones if ``slide`` is given."""
    window = F.window(ts, size, slide) if slide else F.window(ts, size)
    by = by or []
    return ranked(events, cols, window, spec, by, watermark, ts).groupBy(*by, "window", "idx").agg(F.max("r").alias("r"))


def window_estimates(regs: DataFrame, spec: SketchSpec, by: list[str] | None = None) -> DataFrame:
    """``by..., start, estimate`` of closed windows; a second aggregate of the same stream where ``regs`` is one."""
    by = by or []
    s = regs.groupBy(*by, "window").agg(F.sum(F.pow(F.lit(2.0), -F.col("r"))).alias("sum_pow"), F.count(F.lit(1)).alias("occupied"))
    return estimators.prepared(s, spec).select(*by, F.col("window.start").alias("start"), estimators.dense(spec).alias("estimate"))


def sessions(events: DataFrame, key: str, gap: str, watermark: str | None = None, ts: str = "ts") -> DataFrame:
    """``key, start, end, n`` of sessions: rows of a key with smaller gaps between them."""
    rows = events.withWatermark(ts, watermark) if watermark else events
    s = rows.groupBy(key, F.session_window(ts, gap).alias("session")).agg(F.count(F.lit(1)).alias("n"))
    return s.select(key, F.col("session.start").alias("start"), F.col("session.end").alias("end"), "n")


def first_seen(events: DataFrame, cols: list[str], watermark: str, ts: str = "ts") -> DataFrame:
    """Rows without those whose elements the watermark's span has already seen: the stream's temporary set."""
    return events.withWatermark(ts, watermark).dropDuplicatesWithinWatermark(cols)


def upsert(spec: SketchSpec, by: list[str], path_of):
    """A function for ``foreachBatch`` that merges a batch's registers into a stored table.

    ``path_of(version)`` names the table's version; each batch writes the next one from the last, so a batch that is
    run again after a failure gives the same table. Versions before the last two are removed.
    """

    def run(batch: DataFrame, number: int) -> None:
        spark = batch.sparkSession
        rows = batch.select(*by, "idx", "r")
        if number > 0:
            rows = rows.unionByName(spark.read.parquet(path_of(number - 1)))
        registers.merge(rows, by).write.mode("overwrite").parquet(path_of(number))
        if number > 1:
            old = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path_of(number - 2))
            old.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(old, True)

    return run


def running_sketch(events: DataFrame, key: str, cols: list[str], spec: SketchSpec) -> DataFrame:
    """``key, estimate`` after each batch, with a packed sketch as a key's state (update mode)."""
    h = hash_of(events, cols, spec.hash)
    kind = events.schema[key].dataType.simpleString()

    def run(k: tuple, frames: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        s = PartialSketch(spec)
        if state.exists:
            form, payload = state.get
            s.add_row(form, spec.p, bytes(payload))
        for pdf in frames:
            s.add_hashes(pdf["_h"].to_numpy(np.int64))
        form, _, _, _, n, payload = s.row()
        state.update((form, payload))
        r = s.registers if s.registers is not None else np.zeros(0, np.uint8)
        yield pd.DataFrame({key: [k[0]], "dense": [form == "dense"], "n_codes": [n or 0], "sum_pow": [float(np.exp2(-r[r > 0].astype(float)).sum())], "occupied": [int((r > 0).sum())]})

    out = events.select(key, h.alias("_h")).where(F.col("_h").isNotNull()).groupBy(key).applyInPandasWithState(
        run, f"{key} {kind}, dense boolean, n_codes long, sum_pow double, occupied long", "form string, payload binary", "update", GroupStateTimeout.NoTimeout
    )
    out = out.withColumn("_bits", F.lit(0))
    return distinct.finish(out, [key], spec).select(key, "estimate")
