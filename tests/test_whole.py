"""The experiments over whole columns leave no row out."""

from conftest import SF

from ndv.plans import library


def test_last_step_is_the_whole_table(spark):
    keys = spark.read.parquet(f"{SF}/orders.parquet").select("o_orderkey").distinct().count()
    rows = {r.share: r for r in library.queries()["steps_to_whole_table"](spark, SF).collect()}
    assert rows[1024].n == keys and abs(rows[1024].full_error) < 0.01


def test_whole_columns_are_counted(spark):
    count = lambda t, c: spark.read.parquet(f"{SF}/{t}.parquet").select(c).distinct().count()
    got = {r.name: r.n for r in library.queries()["w4_whole_columns"](spark, SF).collect()}
    assert got == {"o_custkey": count("orders", "o_custkey"), "l_partkey": count("lineitem", "l_partkey")}
    rows = library.queries()["w15_whole_columns"](spark, SF).collect()
    assert len(rows) == 10
    for r in rows:
        n = count("orders" if r.name == "o_custkey" else "lineitem", r.name)
        assert abs(r.estimate / n - 1) < (0.01 if r.p_sparse >= 20 else 0.04)


def test_large_labels_are_counted_within_one_percent(spark, tmp_path):
    """40 labels of 60 000 embeddings each, beside a null label and one without embeddings."""
    from pyspark.sql import functions as F

    i = F.col("id")
    vector = F.when(i % 42 != 41, F.array((i % 16777213).cast("float"), F.lit(1.0).cast("float")))
    rows = spark.range(0, 42 * 60_000).select(i.alias("vec_id"), vector.alias("embedding"), F.when(i % 42 != 40, (i % 42).cast("int")).alias("label"))
    rows.write.parquet(str(tmp_path / "embeddings.parquet"))
    got = library.queries()["embedding_distinct"](spark, str(tmp_path)).collect()
    assert len(got) == 42 and all(r.within for r in got)
