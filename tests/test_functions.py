import hashlib
import random

import numpy as np
import pytest
import reference_model as ref
from hypothesis import given, settings
from hypothesis import strategies as st
from pyspark.sql import functions as F

from ndv.functions import bits, codes, constants, estimators, varint
from ndv.functions.hashing import hash64
from ndv.operators import sketch
from ndv.plans.calibration import nearest_bias
from ndv.spec import SketchSpec, engine_for

SIGNED = lambda h: h - (1 << 64) if h >= 1 << 63 else h
EDGES = [0, 1, (1 << 64) - 1, 1 << 63, 1 << 50, (1 << 50) - 1, 1 << 39, 262147 << 30]


@pytest.fixture(scope="module")
def hashes(spark):
    rng = random.Random(1)
    values = EDGES + [rng.getrandbits(64) for _ in range(400)] + [rng.getrandbits(64) >> 40 << 39 for _ in range(100)]
    return values, spark.createDataFrame([(i, SIGNED(h)) for i, h in enumerate(values)], "i long, h long").cache()


@pytest.mark.parametrize(("p", "q"), [(4, 4), (4, 56), (10, 25), (14, 14), (14, 20), (14, 25), (16, 30)])
def test_index_rank_and_codes(hashes, p, q):
    values, df = hashes
    code = codes.encode(F.col("h"), p, q)
    out = df.select("i", bits.prefix(F.col("h"), p).alias("idx"), bits.rho(F.col("h"), p).alias("r"), code.alias("code"))
    index, rank = codes.decode(F.col("code"), p, q)
    for row in out.select("*", index.alias("di"), rank.alias("dr")).collect():
        h = values[row.i]
        assert (row.idx, row.r) == ref.split(h, p) == (row.di, row.dr)
        assert row.code == ref.encode(h, p, q)
        assert ref.decode(row.code, p, q) == ref.split(h, p)
    array = np.array(values, np.uint64)
    made = sketch.encode(array, p, q)
    assert made.tolist() == [ref.encode(h, p, q) for h in values]
    i, r = sketch.decode(made, p, q)
    assert list(zip(i.tolist(), r.tolist(), strict=True)) == [ref.split(h, p) for h in values]


def test_interleaved_codes_merge_by_index():
    merged = sketch.merge_codes(np.array([262147, 262148, 262151], np.uint64))
    assert merged.tolist() == [262148, 262151]


@given(st.lists(st.integers(0, (1 << 62) - 1), max_size=60))
@settings(deadline=None, max_examples=60)
def test_varint_and_deltas(values):
    x = np.array(sorted(set(values)), np.uint64)
    assert varint.decode(varint.encode(x)).tolist() == x.tolist()
    assert varint.delta_decode(varint.delta_encode(x)).tolist() == x.tolist()
    assert varint.sizes(x).tolist() == [ref.varint_len(int(v)) for v in x]


@given(st.lists(st.integers(0, (1 << 64) - 1), min_size=1, max_size=80), st.integers(0, (1 << 64) - 1))
@settings(deadline=None, max_examples=60)
def test_list_size_only_grows(values, more):
    a = sketch.merge_codes(sketch.encode(np.array(values, np.uint64), 8, 12))
    b = sketch.merge_codes(np.concatenate([a, sketch.encode(np.array([more], np.uint64), 8, 12)]))
    assert sketch.list_bits(b) >= sketch.list_bits(a) == ref.list_bits(a.tolist())


def test_fold_equals_building_lower(hashes):
    values, df = hashes
    index, rank = codes.fold(bits.prefix(F.col("h"), 14), bits.rho(F.col("h"), 14), 14, 10)
    for row in df.select("i", index.alias("a"), rank.alias("b")).collect():
        assert (row.a, row.b) == ref.split(values[row.i], 10)
    registers = np.zeros(1 << 14, np.uint8)
    for h in values:
        i, r = ref.split(h, 14)
        registers[i] = max(registers[i], r)
    low = np.zeros(1 << 10, np.uint8)
    for h in values:
        i, r = ref.split(h, 10)
        low[i] = max(low[i], r)
    assert (sketch.fold_registers(registers, 14, 10) == low).all()
    assert (sketch.unpack(sketch.pack(registers), 1 << 14) == registers).all()


def test_digest_hash_has_the_digest_bits(spark):
    df = spark.createDataFrame([("a",), ("é",), (None,)], "s string")
    for kind, f in (("md5", hashlib.md5), ("sha1", hashlib.sha1), ("sha256", hashlib.sha256)):
        got = [r[0] for r in df.select(hash64(df, ["s"], kind)).collect()]
        want = [SIGNED(int(f(x.encode()).hexdigest()[:16], 16)) for x in ("a", "é")]
        assert got == [*want, None]


def test_whole_numbers_hash_alike_and_null_parts_are_no_element(spark):
    df = spark.createDataFrame([(5, 5, None), (7, 7, "x")], "a int, b long, c string")
    rows = df.select(hash64(df, ["a"]).alias("a"), hash64(df, ["b"]).alias("b"), hash64(df, ["b", "c"]).alias("c")).collect()
    assert all(r.a == r.b for r in rows)
    assert rows[0].c is None and rows[1].c is not None


def test_constants():
    for m in (16, 32, 64, 128, 1 << 14):
        assert constants.alpha(m) == pytest.approx(constants.alpha_integral(m), rel=2e-3)
    assert constants.register_bits(32, 14) == 5 << 14
    assert constants.register_bits(64, 14) == 6 << 14
    assert constants.code_domain(14, 20) == 1_769_472
    assert constants.code_domain(14, 20, exact=False) == 1_736_704
    assert 1 - constants.code_domain(14, 20) / 10e6 > 0.82
    assert constants.threshold(14) == 11500
    assert constants.threshold(14, published=False) == pytest.approx(11500, rel=0.15)
    with pytest.raises(ValueError, match="no calibration"):
        constants.points(23)


def test_raw_estimate_of_nothing_is_seven_tenths_of_m():
    assert constants.points(14)[0][1] == pytest.approx(0.7213 * (1 << 14), rel=1e-3)


@pytest.mark.parametrize("p", [4, 10, 14])
def test_bias_lookup_matches_plain_python(spark, p):
    m = 1 << p
    raw = [0.73 * m, 1.0 * m, 1.9 * m, 3.3 * m, 4.99 * m]
    rows = spark.createDataFrame([(x,) for x in raw], "e double").select("e", estimators.bias(F.col("e"), p).alias("b")).collect()
    pts = np.array(constants.points(p))
    for r in rows:
        assert r.b == pytest.approx(ref.bias(r.e, p), rel=1e-9)
        assert r.b == pytest.approx(float(nearest_bias(pts, np.array([r.e]))[0]), rel=1e-9)


def test_bias_fades_towards_five_m():
    for p in (10, 12, 14):
        pts = constants.points(p)
        assert abs(pts[-1][2]) < 0.01 * (5 << p)
        assert pts[0][2] > 0.7 * (1 << p)


def test_spec_rejects_what_cannot_be():
    with pytest.raises(ValueError):
        SketchSpec.of("full", p=14, p_sparse=57)
    with pytest.raises(ValueError):
        SketchSpec.of("classic32", p=17)
    with pytest.raises(ValueError):
        SketchSpec.of("sparse_fixed", p_sparse=26)
    with pytest.raises(ValueError):
        SketchSpec.of("nothing")
    assert engine_for(10, 10_000_000, 1 << 14) == "arrow"
    assert engine_for(1_000_000, 10_000_000, 1 << 14) == "sql"
