"""Packed sketches: partial ones per task, merged in a tree, kept as rows.

A partial sketch starts as a sorted list of flagged codes with a buffer beside it. A full buffer is merged into the
list; a list that passes the budget is decoded into registers, for good. The size is taken on codes with rank zero,
so whether a list has ever passed the budget does not depend on the order or the partitioning of the rows.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ndv.functions import varint
from ndv.spec import SketchSpec

FLUSH_FRACTION = 0.25
#: Groups, and bytes of their lists and registers, that a task holds before it hands on what it has.
MAX_GROUPS, MAX_BYTES = 50_000, 128 << 20
#: Branches of the first level of the merge tree.
FAN = 32
PAYLOAD = [
    T.StructField("format", T.StringType()), T.StructField("p", T.IntegerType()), T.StructField("p_sparse", T.IntegerType()),
    T.StructField("hash", T.StringType()), T.StructField("n_codes", T.LongType()), T.StructField("payload", T.BinaryType()),
]

U = np.uint64


def ranks(words: np.ndarray, width: int) -> np.ndarray:
    """Leading zeros within the width, plus one, of numbers below 2**width."""
    x = words.astype(U)
    for step in (1, 2, 4, 8, 16, 32):
        x = x | (x >> U(step))
    return (width + 1 - np.bitwise_count(x)).astype(np.int64)


def encode(h: np.ndarray, p: int, p_sparse: int) -> np.ndarray:
    """Flagged codes of 64-bit hashes."""
    h = h.view(U) if h.dtype != U else h
    index = h >> U(64 - p_sparse)
    rank = ranks(h & U((1 << (64 - p_sparse)) - 1), 64 - p_sparse).astype(U)
    bare = (index & U((1 << (p_sparse - p)) - 1)) == 0
    return np.where(bare, index << U(7) | rank << U(1) | U(1), index << U(1))


def sparse_index(codes: np.ndarray) -> np.ndarray:
    return np.where((codes & U(1)) == 1, codes >> U(7), codes >> U(1))


def decode(codes: np.ndarray, p: int, p_sparse: int) -> tuple[np.ndarray, np.ndarray]:
    """(index, rank) at p."""
    index, more = sparse_index(codes), p_sparse - p
    stored = ((codes >> U(1)) & U(63)).astype(np.int64) + more
    implied = ranks(index & U((1 << more) - 1), more) if more else stored
    return (index >> U(more)).astype(np.int64), np.where((codes & U(1)) == 1, stored, implied)


def merge_codes(codes: np.ndarray) -> np.ndarray:
    """Sorted codes, one for each index: that of the highest rank."""
    codes = np.unique(codes)
    index = sparse_index(codes)
    order = np.lexsort((codes, index))
    last = np.append(index[order][1:] != index[order][:-1], True) if len(codes) else np.zeros(0, bool)
    return np.sort(codes[order][last])


def list_bits(codes: np.ndarray) -> int:
    """Size of the difference-coded list of codes with rank zero."""
    bare = np.where((codes & U(1)) == 1, (codes >> U(7) << U(7)) | U(1), codes)
    return int(varint.sizes(varint.deltas(np.sort(bare))).sum()) * 8


def fold_registers(registers: np.ndarray, p_high: int, p_low: int) -> np.ndarray:
    """Registers of a lower precision."""
    more = p_high - p_low
    if not more:
        return registers
    low = np.arange(len(registers), dtype=np.int64) & ((1 << more) - 1)
    rank = np.where(low == 0, registers.astype(np.int64) + more, ranks(low.astype(U), more))
    rank = np.where(registers == 0, 0, rank)
    return rank.reshape(-1, 1 << more).max(1).astype(np.uint8)


class PartialSketch:
    """One group's sketch while rows come in."""

    __slots__ = ("spec", "flush_at", "codes", "buffer", "held", "registers")

    def __init__(self, spec: SketchSpec, flush_fraction: float = FLUSH_FRACTION):
        self.spec = spec
        self.flush_at = max(1, int(spec.budget_bits / 32 * flush_fraction))
        self.codes = np.zeros(0, U)
        self.buffer: list[np.ndarray] = []
        self.held = 0
        self.registers: np.ndarray | None = np.zeros(spec.m, np.uint8) if spec.sparse == "none" else None

    def add_hashes(self, h: np.ndarray) -> None:
        p = self.spec.p
        if self.registers is not None:
            h = h.view(U)
            np.maximum.at(self.registers, (h >> U(64 - p)).astype(np.int64), ranks(h & U((1 << (64 - p)) - 1), 64 - p).astype(np.uint8))
        else:
            self.add_codes(encode(h, p, self.spec.p_sparse))

    def add_codes(self, codes: np.ndarray) -> None:
        if self.registers is not None:
            index, rank = decode(codes, self.spec.p, self.spec.p_sparse)
            np.maximum.at(self.registers, index, rank.astype(np.uint8))
            return
        self.buffer.append(codes)
        self.held += len(codes)
        if self.held >= self.flush_at:
            self.flush()

    def add_registers(self, registers: np.ndarray) -> None:
        self.to_dense()
        self.registers = np.maximum(self.registers, registers)

    def flush(self) -> None:
        if self.buffer:
            self.codes = merge_codes(np.concatenate([self.codes, *self.buffer]))
            self.buffer, self.held = [], 0
        if self.registers is None and list_bits(self.codes) > self.spec.budget_bits:
            self.to_dense()

    def to_dense(self) -> None:
        if self.registers is None:
            codes = np.concatenate([self.codes, *self.buffer])
            self.registers, self.codes, self.buffer, self.held = np.zeros(self.spec.m, np.uint8), np.zeros(0, U), [], 0
            self.add_codes(codes)

    def size(self) -> int:
        """Bytes held, about."""
        return 300 + (len(self.registers) if self.registers is not None else 8 * (len(self.codes) + self.held))

    def row(self) -> tuple:
        """``format, p, p_sparse, hash, n_codes, payload``; a dense payload has six bits for each register."""
        self.flush() if self.registers is None else None
        s = self.spec
        if self.registers is not None:
            return "dense", s.p, s.p_sparse, s.hash, None, pack(self.registers)
        return "sparse", s.p, s.p_sparse, s.hash, len(self.codes), varint.delta_encode(self.codes)

    def add_row(self, form: str, p: int, payload: bytes) -> None:
        if form == "dense":
            self.add_registers(fold_registers(unpack(payload, 1 << p), p, self.spec.p))
        elif p == self.spec.p:
            self.add_codes(varint.delta_decode(payload))
        else:
            raise ValueError("a sparse list is merged at the precision it was made for")


def pack(registers: np.ndarray) -> bytes:
    """Four six-bit registers in three bytes."""
    a, b, c, d = registers.reshape(-1, 4).T.astype(np.uint32)
    word = a << 18 | b << 12 | c << 6 | d
    return np.stack([word >> 16, word >> 8 & 255, word & 255], 1).astype(np.uint8).tobytes()


def unpack(payload: bytes, m: int) -> np.ndarray:
    x = np.frombuffer(payload, np.uint8).reshape(-1, 3).astype(np.uint32)
    word = x[:, 0] << 16 | x[:, 1] << 8 | x[:, 2]
    return np.stack([word >> 18, word >> 12 & 63, word >> 6 & 63, word & 63], 1).reshape(-1).astype(np.uint8)[:m]


def sketch_schema(df: DataFrame, by: list[str]) -> T.StructType:
    return T.StructType([df.schema[c] for c in by] + PAYLOAD)


def check(spec: SketchSpec) -> None:
    if spec.sparse not in ("none", "code") or spec.hash_bits != 64:
        raise ValueError("packed sketches hold flagged codes or registers of 64-bit hashes; use engine='sql' for other lists")


def partial(rows: DataFrame, by: list[str], hash_col: str, spec: SketchSpec, flush_fraction: float = FLUSH_FRACTION, max_groups: int = MAX_GROUPS, max_bytes: int = MAX_BYTES) -> DataFrame:
    """A sketch for each group and task, in bounded memory: ``by..., format, p, p_sparse, hash, n_codes, payload``."""
    check(spec)
    schema = sketch_schema(rows, by)
    names = [f.name for f in schema]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: dict[tuple, PartialSketch] = {}

        def out() -> Iterator[pa.RecordBatch]:
            done = [(*k, *s.row()) for k, s in held.items()]
            held.clear()
            if done:
                yield from pa.Table.from_pydict(dict(zip(names, map(list, zip(*done, strict=True)), strict=True)), schema=arrow).to_batches(max_chunksize=2000)

        arrow = None
        for batch in batches:
            if arrow is None:
                kinds = [pa.string(), pa.int32(), pa.int32(), pa.string(), pa.int64(), pa.binary()]
                arrow = pa.schema([pa.field(c, batch.schema.field(c).type) for c in by] + [pa.field(f.name, k) for f, k in zip(PAYLOAD, kinds, strict=True)])
            h = batch.column(hash_col).to_numpy(zero_copy_only=False).astype(np.int64)
            if not by:
                groups = [((), np.arange(len(h)))]
            else:
                keys = [batch.column(c).dictionary_encode(null_encoding="encode") for c in by]
                number = np.zeros(len(h), np.int64)
                for k in keys:
                    number = number * max(1, len(k.dictionary)) + k.indices.to_numpy(zero_copy_only=False)
                order = np.argsort(number, kind="stable")
                cuts = np.flatnonzero(np.diff(number[order])) + 1
                groups = [(tuple(batch.column(c)[int(r[0])].as_py() for c in by), r) for r in np.split(order, cuts) if len(r)]
            for key, at in groups:
                if key not in held:
                    held[key] = PartialSketch(spec, flush_fraction)
                held[key].add_hashes(h[at])
            if len(held) > max_groups or sum(s.size() for s in held.values()) > max_bytes:
                yield from out()
        yield from out()

    return rows.select(*by, hash_col).mapInArrow(run, schema)


def merge(sketches: DataFrame, by: list[str], spec: SketchSpec, levels: int = 2, fan: int = FAN) -> DataFrame:
    """One sketch for each group. With two levels, the sketches of a group are first merged in up to ``fan`` tasks."""
    schema = sketch_schema(sketches, by)
    names = [f.name for f in schema]

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        s = PartialSketch(spec)
        for form, p, payload in zip(pdf["format"], pdf["p"], pdf["payload"], strict=True):
            s.add_row(form, p, payload)
        return pd.DataFrame([(*(pdf[c].iloc[0] for c in by), *s.row())], columns=names)

    if levels > 1:
        branch = F.pmod(F.xxhash64("payload"), F.lit(fan))
        sketches = sketches.withColumn("_branch", branch).groupBy(*by, "_branch").applyInPandas(run, schema)
    return sketches.groupBy(*by).applyInPandas(run, schema)


def estimate(sketches: DataFrame, by: list[str], spec: SketchSpec) -> DataFrame:
    """``by..., estimate, format, raw, zeros, n_codes, bits`` of one sketch for each group."""
    from ndv.operators.distinct import finish

    def sums(forms: pd.Series, payloads: pd.Series) -> pd.DataFrame:
        out = []
        for form, payload in zip(forms, payloads, strict=True):
            if form == "dense":
                r = unpack(payload, spec.m)
                out.append((float(np.exp2(-r[r > 0].astype(float)).sum()), int((r > 0).sum()), 0))
            else:
                out.append((0.0, 0, list_bits(varint.delta_decode(payload))))
        return pd.DataFrame(out, columns=["sum_pow", "occupied", "bits"])

    udf = F.pandas_udf(sums, "sum_pow double, occupied long, bits long")
    s = sketches.select(*by, (F.col("format") == "dense").alias("dense"), F.coalesce("n_codes", F.lit(0)).alias("n_codes"), udf("format", "payload").alias("s"))
    s = s.select(*by, "dense", "n_codes", F.col("s.bits").alias("_bits"), F.col("s.sum_pow").alias("sum_pow"), F.col("s.occupied").alias("occupied"))
    if not by:  # a global count of nothing is zero
        s = s.agg(*[F.coalesce(F.first(c), F.lit(d)).alias(c) for c, d in (("dense", False), ("n_codes", 0), ("_bits", 0), ("sum_pow", 0.0), ("occupied", 0))])
    return finish(s, by, spec)


def to_registers(sketches: DataFrame, by: list[str], spec: SketchSpec) -> DataFrame:
    """``by..., idx, r`` of packed sketches: register rows for inspection, set operations and roll-ups."""
    schema = T.StructType([sketches.schema[c] for c in by] + [T.StructField("idx", T.LongType()), T.StructField("r", T.IntegerType())])

    def run(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for pdf in frames:
            for row in pdf.itertuples(index=False):
                s = PartialSketch(spec)
                s.add_row(row.format, row.p, row.payload)
                s.to_dense()
                at = np.flatnonzero(s.registers)
                yield pd.DataFrame({**{c: [getattr(row, c)] * len(at) for c in by}, "idx": at, "r": s.registers[at].astype(np.int32)})

    return sketches.select(*by, "format", "p", "payload").mapInPandas(run, schema)

