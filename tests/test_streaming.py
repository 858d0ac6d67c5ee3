import time
from datetime import datetime

from ndv.functions.sql import register
from ndv.operators import distinct
from ndv.plans import library
from ndv.spec import SketchSpec
from ndv.streaming import windows
from ndv.streaming.queries import finished

SPEC = SketchSpec.of("debiased", p=8)
KIND = "ts timestamp, user_id long"


def at(day, hour):
    return datetime(2024, 1, day, hour)


def test_late_rows_are_dropped_and_open_windows_wait(spark, tmp_path):
    path = str(tmp_path / "in")
    for i, rows in enumerate([[(at(1, 1), 1), (at(1, 2), 2)], [(at(3, 1), 3)], [(at(3, 2), 5)], [(at(1, 3), 9), (at(4, 1), 4)]]):
        spark.createDataFrame(rows, KIND).coalesce(1).write.mode("append").parquet(path)
        if i < 3:
            time.sleep(1.1)  # files are read in the order of their times
    events = spark.readStream.schema(KIND).option("maxFilesPerTrigger", 1).parquet(path)
    regs = windows.window_registers(events, ["user_id"], SPEC, "1 day", watermark="1 hour")
    got = {r.start.day: round(r.estimate) for r in finished(windows.window_estimates(regs, SPEC), "append").collect()}
    assert got[1] == 2  # the row of user 9 came after its day had closed
    assert 4 not in got  # still open


def test_batch_windows(spark):
    events = spark.createDataFrame([(at(1, h), h % 3) for h in range(12)], KIND)
    got = windows.window_estimates(windows.window_registers(events, ["user_id"], SPEC, "6 hours", "3 hours"), SPEC)
    assert {round(r.estimate) for r in got.collect()} == {3}


def test_sql_functions(spark):
    register(spark, SketchSpec.of("full", p=10))
    spark.range(5000).createOrReplaceTempView("numbers")
    both = spark.sql("SELECT ndv_estimate(ndv_sketch(xxhash64(id))) AS e FROM numbers").collect()[0].e
    want = distinct.count_distinct(spark.range(5000), [], ["id"], p=10).collect()[0].estimate
    assert abs(both - want) < 1e-6
    merged = spark.sql("SELECT ndv_estimate(ndv_merge(s)) AS e FROM (SELECT id % 4 AS k, ndv_sketch(xxhash64(id)) AS s FROM numbers GROUP BY 1)").collect()[0].e
    assert abs(merged - want) < 1e-6
    n = spark.sql("SELECT count(*) AS n FROM (SELECT ndv_sketch(xxhash64(id)) AS s FROM numbers), LATERAL ndv_registers(s)").collect()[0].n
    assert 900 < n <= 1024


def test_sql_functions_keep_hashes_beside_a_null(spark):
    """As a double, the first hash would have the next index."""
    register(spark, SketchSpec.of("full", p=10))
    spark.createDataFrame([((1 << 62) + (1 << 39) - 1,), (None,)], "h long").coalesce(1).createOrReplaceTempView("hashes")
    for of in ("SELECT ndv_code(h) AS x FROM hashes", "SELECT ndv_sketch(h) AS x FROM hashes"):
        alone = [r.x for r in spark.sql(f"{of} WHERE h IS NOT NULL").collect()]
        assert [r.x for r in spark.sql(of).collect() if r.x is not None] == alone


def test_sql_functions_query_on_nulls(spark, tmp_path):
    """Null customers are no element, the null priority is a group, and so is one without any customer."""
    rows = [(k, None if k % 7 == 0 or k % 3 == 2 else k % 500, ("HIGH", None, "LOW")[k % 3]) for k in range(3000)]
    spark.createDataFrame(rows, "o_orderkey long, o_custkey long, o_orderpriority string").write.parquet(str(tmp_path / "orders.parquet"))
    found = {tuple(r) for r in library.queries()["sql_functions"](spark, str(tmp_path)).collect()}
    assert found == {(p, True, True) for p in ("HIGH", None, "LOW")}
