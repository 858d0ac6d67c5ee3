import pytest
from conftest import SF
from pyspark.sql import functions as F

from ndv.functions import constants
from ndv.operators import distinct
from ndv.plans import calibration
from ndv.sources.tables import read, roll_up, table, write_store
from ndv.spec import SketchSpec


def plan_of(df) -> str:
    return df._jdf.queryExecution().executedPlan().toString()


def test_expressions_only_and_two_exchanges(spark):
    df = table(spark, SF, "lineitem").where(F.col("l_shipdate") < F.lit("1998-01-01").cast("timestamp_ntz"))
    plan = plan_of(distinct.count_distinct(df, ["l_returnflag"], ["l_partkey"], method="debiased", p=10))
    assert "Python" not in plan and "Arrow" not in plan
    assert plan.count("Exchange hashpartitioning") == 2
    assert "PushedFilters: [IsNotNull(l_shipdate), LessThan(l_shipdate" in plan
    assert "l_comment" not in plan and "ReadSchema: struct<l_partkey:bigint,l_returnflag:string,l_shipdate:timestamp_ntz>" in plan


@pytest.mark.parametrize("by", [["l_orderkey"], ["l_returnflag"]])
def test_full_reduces_lists_by_task_and_scans_once(spark, by):
    """Lists are reduced before the first exchange, which all branches share; windows see groups that count as small."""
    out = distinct.count_distinct(table(spark, SF, "lineitem"), by, ["l_partkey"], p=6)
    logical = out._jdf.queryExecution().optimizedPlan().toString()
    for part in logical.split("MapInArrow")[:-1]:  # every branch merges what tasks have reduced, and nothing else
        assert part.rstrip(" :+-|\n").splitlines()[-1].lstrip(" :+-").startswith("Aggregate")
    out.collect()
    final = plan_of(out).split("== Initial Plan ==")[0]
    assert final.count("MapInArrow") <= 1


def test_store_rolls_up_without_rows(spark, tmp_path):
    from ndv.operators import sketch

    spec = SketchSpec.of("full", p=10)
    e = table(spark, SF, "events").select(F.to_date("ts").alias("day"), "event_type", "user_id")
    by = ["day", "event_type"]
    daily = sketch.merge(sketch.partial(distinct.hashed(e, by, ["user_id"], spec), by, distinct.HASH, spec), by, spec)
    path = str(tmp_path / "store")
    write_store(daily, path, ["event_type"])
    got = {r.event_type: round(r.estimate, 6) for r in roll_up(spark, path, ["event_type"], spec).collect()}
    want = {r.event_type: round(r.estimate, 6) for r in distinct.count_distinct(e, ["event_type"], ["user_id"], spec=spec).collect()}
    assert got == want


def test_reading_text_formats_needs_a_schema(spark, tmp_path):
    df = spark.createDataFrame([(1, "x")], "a int, b string")
    for kind in ("csv", "json", "orc", "parquet"):
        path = str(tmp_path / kind)
        df.write.format(kind).save(path)
        assert read(spark, path, kind, schema="a int, b string").collect() == df.collect()
    with pytest.raises(ValueError, match="schema"):
        read(spark, str(tmp_path / "csv"), "csv")


def test_calibration_reproduces_the_table(spark):
    rows = calibration.bias_points(spark, 6, reps=800, seed=909).collect()
    pts = {n: (r, b) for n, r, b in constants.points(6)}
    for r in rows:
        assert r.raw == pytest.approx(pts[r.n][0], rel=0.03)


def test_debiasing_removes_the_bias(spark):
    """A fresh seed: the debiased estimate is unbiased where the raw one is far off, and the linear one wins below."""
    import numpy as np

    p, m = 8, 256
    stops = [m // 4, m, 2 * m, 3 * m]
    runs = calibration.simulate(spark, p, 400, calibration.SEED_EVALUATION, stops).toPandas()
    pts = np.array(constants.points(p))
    for n in stops:
        raw = runs[runs.n == n].raw.to_numpy()
        deb = raw - calibration.nearest_bias(pts, raw)
        lin = m * np.log(m / np.maximum(runs[runs.n == n].zeros.to_numpy(), 0.5))
        assert abs(deb.mean() - n) < 0.02 * n + 1
        assert abs(deb.mean() - n) < abs(raw.mean() - n)
        if n == m // 4:
            assert np.abs(lin - n).mean() < np.abs(deb - n).mean()
        if n == 3 * m:
            assert np.abs(deb - n).mean() < np.abs(lin - n).mean()


def test_classic_has_a_spike_where_the_methods_change(spark):
    """At 5m/2 the older rule is worse than the calibrated one."""
    import numpy as np

    p, m = 8, 256
    n = 5 * m // 2
    runs = calibration.simulate(spark, p, 600, calibration.SEED_EVALUATION, [n]).toPandas()
    raw, zeros = runs.raw.to_numpy(), runs.zeros.to_numpy()
    linear = m * np.log(m / np.maximum(zeros, 0.5))
    older = np.where((raw <= 2.5 * m) & (zeros > 0), linear, raw)
    deb = raw - calibration.nearest_bias(np.array(constants.points(p)), raw)
    newer = np.where((zeros > 0) & (linear <= constants.threshold(p)), linear, deb)
    assert np.abs(newer - n).mean() < np.abs(older - n).mean()
