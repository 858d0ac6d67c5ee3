import random

import numpy as np
import pytest
import reference_model as ref
from pyspark.sql import functions as F

from ndv.functions.hashing import hash64
from ndv.operators import baselines, distinct, materialize, measures, registers, sets, sketch
from ndv.plans.workloads import drawn_registers
from ndv.spec import METHODS, SketchSpec


@pytest.fixture(scope="module")
def groups(spark):
    """Groups of 0 (only nulls), 1, 30, 400, 3000 and 12000 distinct elements, with repeated rows."""
    rows = [("none", None)]
    for name, n in (("a", 1), ("b", 30), ("c", 400), ("d", 3000), ("e", 12000)):
        rows += [(name, f"{name}{i}") for i in range(n)] + [(name, f"{name}{i}") for i in range(0, n, 3)]
    random.Random(2).shuffle(rows)
    return spark.createDataFrame(rows, "g string, v string").repartition(5).cache()


TRUE = {"a": 1, "b": 30, "c": 400, "d": 3000, "e": 12000}


def hashes_of(groups):
    out = {}
    for r in groups.select("g", hash64(groups, ["v"], "md5").alias("h")).where("h is not null").collect():
        out.setdefault(r.g, []).append(r.h & ((1 << 64) - 1))
    return out


@pytest.mark.parametrize(("p", "q"), [(8, 25), (10, 20), (10, 10), (12, 25)])
def test_full_equals_the_sequential_sketch(groups, p, q):
    out = distinct.count_distinct(groups, ["g"], ["v"], p=p, p_sparse=q, hash="md5", detail=True)
    got = {r.g: (r.format, r.estimate) for r in out.collect()}
    for g, h in hashes_of(groups).items():
        form, estimate = ref.run(h, p, q, 6 << p)
        assert got[g][0] == form
        assert got[g][1] == pytest.approx(estimate, rel=1e-9)
    assert "none" not in got


@pytest.mark.parametrize("p", [8, 10, 14])
def test_engines_agree(groups, p):
    a = {r.g: (r.format, round(r.estimate, 6), r.bits) for r in distinct.count_distinct(groups, ["g"], ["v"], p=p, engine="sql", detail=True).collect()}
    b = {r.g: (r.format, round(r.estimate, 6), r.bits) for r in distinct.count_distinct(groups, ["g"], ["v"], p=p, engine="arrow", detail=True).collect()}
    assert a == b
    assert distinct.count_distinct(groups, ["g"], ["v"], p=p, engine="auto").count() == 5


@pytest.mark.parametrize("method", [m for m in METHODS if m != "ideal"])
def test_methods_are_accurate(groups, method):
    p = 12
    limit = 4 * measures.theory(1 << p)
    for r in distinct.count_distinct(groups, ["g"], ["v"], method=method, p=p).collect():
        n = TRUE[r.g]
        if method in ("raw_only", "debiased_only") and n <= 3000:
            continue
        assert r.estimate == pytest.approx(n, rel=limit, abs=0.6)


def test_small_counts_are_nearly_exact(groups):
    for r in distinct.count_distinct(groups, ["g"], ["v"]).collect():
        if TRUE[r.g] <= 3000:
            assert round(r.estimate) in (TRUE[r.g], TRUE[r.g] - 1, TRUE[r.g] + 1)


def test_memory_adapts_and_stays_below_the_registers(groups):
    out = distinct.count_distinct(groups, ["g"], ["v"], p=12, detail=True).orderBy("estimate").collect()
    sizes = [r.bits for r in out]
    assert sizes[0] <= 64 and sizes == sorted(sizes) and max(sizes) <= 6 << 12


def test_empty_input_and_global_counts(spark, groups):
    none = groups.where("false")
    for engine in ("sql", "arrow"):
        assert distinct.count_distinct(none, ["g"], ["v"], engine=engine).count() == 0
        assert [r.estimate for r in distinct.count_distinct(none, [], ["v"], engine=engine).collect()] == [0.0]
    for method in METHODS:
        if method == "ideal":
            continue
        got = distinct.count_distinct(none, [], ["v"], method=method, p=10).collect()[0].estimate
        assert got == pytest.approx(0.0 if method not in ("raw_only",) else 0.7213 * 1024, abs=25)


def test_ideal_is_zero_while_a_register_is_empty(groups):
    got = {r.g: r.estimate for r in distinct.count_distinct(groups, ["g"], ["v"], method="ideal", p=4).collect()}
    assert got["a"] == 0.0
    assert got["e"] == pytest.approx(12000, rel=4 * measures.theory(16))


def test_saturated_registers_use_the_debiased_estimate(spark):
    rows = spark.createDataFrame([(i, 3) for i in range(16)], "idx long, r int")
    spec = SketchSpec.of("debiased", p=4)
    got = distinct.from_registers(rows, [], spec).collect()[0]
    assert got.zeros == 0
    assert got.estimate == pytest.approx(ref.dense_estimate([3] * 16, 4), rel=1e-9)


def test_clashing_names_are_refused(groups):
    with pytest.raises(ValueError, match="rename"):
        distinct.count_distinct(groups.withColumnRenamed("g", "idx"), ["idx"], ["v"])


def test_merging_is_commutative_associative_and_idempotent(groups):
    spec = SketchSpec.of("full", p=10)
    h = np.array([r[0] for r in groups.select(hash64(groups, ["v"])).where("v is not null").collect()], np.int64)
    parts = np.array_split(h, 5)

    def merged(order):
        s = sketch.PartialSketch(spec)
        for i in order:
            one = sketch.PartialSketch(spec)
            one.add_hashes(parts[i])
            form, p, *_, payload = one.row()
            s.add_row(form, p, payload)
        return s.row()

    assert merged([0, 1, 2, 3, 4]) == merged([4, 2, 0, 1, 3]) == merged([0, 0, 1, 2, 3, 4, 4])
    whole = sketch.PartialSketch(spec)
    whole.add_hashes(h)
    assert whole.row() == merged(range(5))


def test_flushing_groups_early_changes_nothing(groups):
    spec = SketchSpec.of("full", p=10)
    rows = distinct.hashed(groups, ["g"], ["v"], spec)
    a, b = (sketch.estimate(sketch.merge(sketch.partial(rows, ["g"], distinct.HASH, spec, max_groups=n), ["g"], spec), ["g"], spec) for n in (1, 1000))
    assert sorted(map(tuple, a.collect())) == sorted(map(tuple, b.collect()))


def test_lower_precision_sketches_merge_into_dense(spark):
    spec = SketchSpec.of("debiased", p=10)
    high = SketchSpec.of("debiased", p=12)
    h = np.random.default_rng(3).integers(-(1 << 63), 1 << 63, 5000, dtype=np.int64)
    a, b = sketch.PartialSketch(high), sketch.PartialSketch(spec)
    a.add_hashes(h)
    b.add_hashes(h)
    s = sketch.PartialSketch(spec)
    form, p, *_, payload = a.row()
    s.add_row(form, p, payload)
    assert s.row() == b.row()


def test_code_column_counts_like_the_rows(groups):
    coded = materialize.add_code(groups, ["v"], p=10, p_sparse=20)
    a = {r.g: r.estimate for r in materialize.count_codes(coded, ["g"], p=10, p_sparse=20).collect()}
    b = {r.g: r.estimate for r in distinct.count_distinct(groups, ["g"], ["v"], p=10, p_sparse=20).collect()}
    assert a == b
    ids = materialize.dictionary(coded).orderBy("code").collect()
    assert [r.id for r in ids] == list(range(len(ids)))


def test_baselines(groups):
    want = {r.g: r.n for r in baselines.exact(groups, ["g"], ["v"]).collect()}
    assert {k: v for k, v in want.items() if v} == TRUE
    for f, args, least in (
        (baselines.min_values, (1024,), 1), (baselines.linear_bitmap, (1 << 16,), 1), (baselines.geometric, (10,), 12000),
        (baselines.geometric_linear, (10,), 1), (baselines.multiscale_bitmap, (1024,), 1), (baselines.mean_of_minima, (10,), 1),
        (baselines.builtin_dense, (), 1), (baselines.builtin_hll, (), 1), (baselines.builtin_theta, (), 1),
    ):
        for r in f(groups, ["g"], ["v"], *args).collect():
            if r.g in TRUE and TRUE[r.g] >= least:
                assert r.estimate == pytest.approx(TRUE[r.g], rel=0.16, abs=1.0), f.__name__
    few = {r.g: r.estimate for r in baselines.min_values(groups, ["g"], ["v"], 1024).collect()}
    assert few["c"] == 400.0


def test_builtin_dense_agrees_beyond_five_m(spark):
    df = spark.range(150_000).select(F.col("id"))
    ours = distinct.count_distinct(df, [], ["id"], method="debiased", p=14).collect()[0][0]
    theirs = df.agg(F.approx_count_distinct("id", 0.00865)).collect()[0][0]
    assert round(ours) == theirs


def test_set_sizes(spark):
    spec = SketchSpec.of("debiased", p=12)
    build = lambda a, b: registers.build(distinct.hashed(spark.range(a, b), [], ["id"], spec), [], distinct.HASH, 12)
    r = sets.set_sizes(build(0, 6000), build(4000, 9000), spec).collect()[0]
    assert r.size_union == pytest.approx(9000, rel=0.05)
    assert r.size_intersection == pytest.approx(2000, rel=0.4)
    assert r.size_difference == pytest.approx(4000, rel=0.2)


def test_running_union_equals_recounting(spark):
    spec = SketchSpec.of("debiased", p=8)
    df = spark.range(3000).select((F.col("id") % 7).cast("int").alias("day"), (F.col("id") * 7 % 900).alias("v"))
    regs = registers.build(distinct.hashed(df, ["day"], ["v"], spec), ["day"], distinct.HASH, 8)
    got = {r.day: round(r.estimate, 6) for r in distinct.from_sums(registers.running_summary(regs, [], "day"), ["day"], spec).collect()}
    for d in range(7):
        want = distinct.count_distinct(df.where(F.col("day") <= d), [], ["v"], spec=spec).collect()[0][0]
        assert got[d] == round(want, 6)


def test_large_cardinalities(spark):
    sizes = [1e9, 1e12, 1e15, 1e18]
    out = distinct.from_registers(drawn_registers(spark, 12, sizes), ["n"], SketchSpec.of("debiased", p=12))
    for r in out.collect():
        assert r.estimate == pytest.approx(r.n, rel=4 * measures.theory(1 << 12))
    short = distinct.from_registers(drawn_registers(spark, 12, [1e12], bits=32), ["n"], SketchSpec.of("wide64", p=12)).collect()[0]
    assert short.estimate < 1e11  # a 32-bit hash cannot tell them apart


def test_measures(spark):
    df = spark.createDataFrame([("a", 90.0, 100), ("a", 110.0, 100), ("a", 101.0, 100)], "k string, estimate double, n int")
    r = measures.accuracy(df, ["k"], eps=0.02).collect()[0]
    assert (r.runs, round(r.bias, 6), r.median_bias) == (3, round(1 / 3, 6), 1.0)
    assert r.within == pytest.approx(1 / 3)
    s = measures.small_share(spark.createDataFrame([(5.0,), (1e10,)], "estimate double")).collect()[0]
    assert (s.small_share, s.heavy) == (0.5, 1)
