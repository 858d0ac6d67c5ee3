"""Lists reduced by task, and density decided from counts, against the sketch that takes one element at a time."""

import numpy as np
import pytest
from pyspark.sql import functions as F

from ndv.operators import distinct, lists
from ndv.spec import SketchSpec

KINDS = ["sparse_same_p", "sparse_fixed", "sparse_varint", "sparse_delta", "full"]


def made(spark):
    """Groups of 0 to 30000 distinct elements, repeated, one of them without a name."""
    rows = spark.range(0, 40_000, 1, 7).select(
        F.when(F.col("id") % 3 == 0, F.lit("big")).when(F.col("id") % 97 == 1, F.lit(None)).when(F.col("id") % 2 == 0, F.concat(F.lit("t"), F.col("id") % 400)).otherwise(F.lit("mid")).alias("g"),
        F.when(F.col("id") % 3 != 0, F.col("id") % 5000).otherwise(F.col("id")).alias("x"),
    )
    return rows.unionByName(rows)


@pytest.mark.parametrize("method", KINDS)
@pytest.mark.parametrize("p", [6, 10])
def test_engines_agree(spark, method, p, monkeypatch):
    rows = made(spark)
    spec = SketchSpec.of(method, p=p, hash="md5")
    monkeypatch.setattr(lists, "BUFFER_ROWS", 3000)
    for by in (["g"], []):
        want = {tuple(r) for r in distinct.count_distinct(rows, by, ["x"], spec=spec, engine="sql", detail=True).collect()}
        for options in ((3000, 2), (lists.BUFFER_ROWS, lists.HELD_GROUPS)):
            items = distinct.hashed(rows, by, ["x"], spec).select(*by, distinct.list_item(F.col(distinct.HASH), spec).alias("code"))
            out = distinct.from_merged(distinct.merged_items(lists.reduce(items, by, spec, *options), by), by, spec)
            got = {tuple(r) for r in out.collect()}
            strip = lambda rows_: {tuple(x if not isinstance(x, float) else round(x, 6) for x in r) for r in rows_}
            assert strip({r[: len(by) + 4] for r in got}) == strip({r[: len(by) + 4] for r in want})


def test_a_hot_group_sends_its_registers_only(spark):
    """Ten million elements of one group leave each task as at most m rows, and no window runs over them."""
    spec = SketchSpec.of("full", p=10)
    rows = spark.range(0, 10_000_000, 1, 4).select(F.lit("hot").alias("g"), F.xxhash64("id").alias(distinct.HASH))
    items = rows.select("g", distinct.list_item(F.col(distinct.HASH), spec).alias("code"))
    reduced = lists.reduce(items, ["g"], spec)
    assert reduced.count() <= 4 * spec.m
    got = distinct.from_merged(distinct.merged_items(reduced, ["g"]), ["g"], spec).head()
    assert got.format == "dense" and abs(got.estimate / 1e7 - 1) < 0.15


def test_large_groups_of_both_engines(spark):
    rows = spark.range(0, 300_000).select(F.lit(1).alias("g"), F.col("id").alias("x"))
    spec = SketchSpec.of("full", p=8, hash="xxhash64")
    got = [distinct.count_distinct(rows, ["g"], ["x"], spec=spec, engine=e).head().estimate for e in ("sql", "task", "arrow")]
    assert got[0] == pytest.approx(300_000, rel=0.3) and got[1:] == pytest.approx([got[0]] * 2)


def test_numpy_registers_equal_expressions(spark):
    rng = np.random.default_rng(2)
    h = rng.integers(-(1 << 63), 1 << 63, 3000, dtype=np.int64)
    h[:500] &= ~((1 << 45) - 1)
    df = spark.createDataFrame([(int(x),) for x in h], "h long")
    for method in KINDS:
        spec = SketchSpec.of(method, p=9, p_sparse=20)
        code = distinct.list_item(F.col("h"), spec)
        index, rank = distinct.item_register(code, spec)
        for r in df.select(code.alias("c"), distinct.item_index(code, spec).alias("i"), index.alias("at"), rank.alias("r")).collect()[::7]:
            c = np.array([r.c], np.int64)
            assert lists.index_of(c, spec)[0] == r.i and [int(x[0]) for x in lists.registers_of(c, spec)] == [r["at"], r.r]
