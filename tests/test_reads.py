"""Queries that once made their data up read a given table, and all of it."""

import pyarrow.parquet as pq
import pytest
from conftest import SF

from ndv.plans import library
from ndv.plans.queries import ROUND, SETS, look_rows


def result(spark, name: str):
    return library.queries()[name](spark, SF)


def tables(df) -> set[str]:
    return {f.rsplit("/", 1)[-1] for f in df.inputFiles()}


def test_every_key_is_in_one_set_of_its_size(spark):
    """1500 keys: full sets of 100 to 500."""
    assert ROUND == 127_500
    rows = look_rows(spark, SF).collect()
    assert sorted((r["round"], r["size"]) for r in rows) == [(0, 100 * k) for k in range(1, 6)]
    assert sum(r["size"] for r in rows) == spark.read.parquet(f"{SF}/orders.parquet").count()


@pytest.mark.parametrize("name", ["bias_lookup_knn", "bias_lookup_uniform", "bias_lookup_join", "bias_lookup_as_of", "bias_lookup_linear"])
def test_lookups_start_from_orders(spark, name):
    df = result(spark, name)
    assert tables(df) == {"orders.parquet"} and set(SETS) < set(df.columns)
    assert df.count() == 5


def read_by_tasks(spark, name: str) -> tuple[int, int]:
    """(rows, bytes) that a query's tasks read. Column chunks are read one by one, as Spark counts no bytes of vectored reads."""
    sc = spark.sparkContext._jsc.sc()
    none = spark.sparkContext._gateway.new_array(spark.sparkContext._jvm.double, 0)

    def stages():
        sc.listenerBus().waitUntilEmpty()
        found = sc.statusStore().stageList(None, False, False, none, spark.sparkContext._jvm.java.util.ArrayList())
        return {s.stageId(): (s.inputRecords(), s.inputBytes()) for s in (found.apply(i) for i in range(found.size()))}

    before = stages()
    spark.conf.set("parquet.hadoop.vectored.io.enabled", "false")
    try:
        result(spark, name).collect()
    finally:
        spark.conf.unset("parquet.hadoop.vectored.io.enabled")
    read = [x for i, x in stages().items() if i not in before]
    return sum(r for r, _ in read), sum(b for _, b in read)


@pytest.mark.parametrize("name", ["bias_lookup_as_of", "bias_lookup_join", "bias_lookup_linear"])
def test_tasks_read_all_keys(spark, name):
    kept = pq.ParquetFile(f"{SF}/orders.parquet").metadata
    keys = sum(kept.row_group(i).column(0).total_compressed_size for i in range(kept.num_row_groups))
    rows, read = read_by_tasks(spark, name)
    assert rows >= kept.num_rows and read >= keys


def test_merged_codes_of_orders_interleave(spark):
    """On 15 000 keys every index is met, and some indices have another one's code between theirs."""
    df = library.queries()["code_merge_interleaved"](spark, "/root/testdata/sf0.01")
    assert tables(df) == {"orders.parquet"}
    rows = df.collect()
    mixed = [r for r in rows if r.interleaved]
    assert mixed and all(r.codes > 1 and r.idx_sparse % 4 == 0 for r in mixed)
    assert len({r.idx_sparse for r in rows}) == len(rows) > 3900


def test_large_cardinalities_are_drawn_by_keys(spark):
    df = result(spark, "large_n_drawn")
    assert tables(df) == {"orders.parquet"}
    assert df.count() == 10 and all(r.within for r in df.collect())


def test_keys_draw_for_every_register(spark):
    from pyspark.sql import functions as F

    from ndv.plans.workloads import registers_by_keys

    regs = registers_by_keys(spark.range(1024).select(F.col("id").alias("k")), "k", 10, [1e12, 1e15])
    assert regs.groupBy("n").agg(F.count_distinct("idx").alias("c")).where("c = 1024").count() == 2
    assert regs.agg(F.min("r")).head()[0] > 20  # 1e12 elements in 1024 registers: 2**30 each


def test_large_range_is_corrected_at_every_key(spark):
    df = result(spark, "large_range")
    assert tables(df) == {"orders.parquet"}
    rows = df.collect()
    assert sum(r.keys for r in rows) == spark.read.parquet(f"{SF}/orders.parquet").count()
    for r in rows:
        assert r.least_corrected == r.low if r.low < 2**32 / 30 else r.least_corrected > r.low


def test_points_are_measured_on_all_parts(spark):
    df = result(spark, "calibrated_points")
    assert tables(df) == {"lineitem.parquet"}
    rows = {(r.p, r.n): r for r in df.collect()}
    assert all(r.closes for r in rows.values())
    assert rows[4, 80].sets == 2 and rows[4, 1].sets == 3 and rows[6, 200].sets == 1 and (6, 202) not in rows
    assert abs(rows[4, 80].raw - 80) < 60


def test_thresholds_are_found_on_parts(spark):
    df = result(spark, "calibrated_thresholds")
    assert tables(df) == {"lineitem.parquet"}
    rows = {r.p: r for r in df.collect()}
    assert rows[4].sets == 3 and rows[4].points == 24 and 0 < rows[5].share <= 1.5


def test_errors_are_those_of_sets_of_orders(spark):
    df = library.queries()["errors_p14"](spark, "/root/testdata/sf0.01")
    assert tables(df) == {"orders.parquet"}
    rows = {(r.method, r.n): r for r in df.collect()}
    assert len(rows) == 8 * 14 and max(n for _, n in rows) == 14_336 and {r.runs for r in rows.values()} == {1}
    assert rows["full", 4096].mean_error < rows["debiased", 4096].mean_error < rows["raw_only", 4096].mean_error
    assert rows["full", 8192].mean_error == rows["debiased", 8192].mean_error > rows["full_twice", 8192].mean_error


def test_capacities_are_those_of_sets_of_orders(spark):
    df = library.queries()["capacities"](spark, "/root/testdata/sf0.01")
    assert tables(df) == {"orders.parquet"}
    rows = {(r.p, r.encoding, r.budget_m): r for r in df.collect()}
    assert rows[10, "plain", 6].held == rows[10, "plain", 6].capacity == 192 and rows[10, "plain", 12].held == 384
    assert rows[10, "code", 12].passed and rows[10, "code", 12].bits_per_item < rows[10, "delta", 12].bits_per_item < 32
    assert not rows[16, "plain", 12].passed  # 15 000 keys do not fill what 12 * 65536 bits hold
