"""Helpers shared by the training-data operators."""

from __future__ import annotations

import tempfile
import uuid
from collections.abc import Callable

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F


BATCH, BATCH_SIZE = "spark.sql.execution.arrow.maxRecordsPerBatch", "spark.sql.execution.arrow.maxBytesPerBatch"
BATCH_ROWS, BATCH_BYTES = 1000, 16 << 20


def lean(spark: SparkSession, rows: int = BATCH_ROWS, size: int = BATCH_BYTES) -> None:
    """Hold Arrow batches to so many rows and bytes, as a row may be a long document. Runtime settings; smaller ones stay."""
    now = int(spark.conf.get(BATCH))
    if not 0 < now <= rows:
        spark.conf.set(BATCH, str(rows))
    held = int("".join(c for c in spark.conf.get(BATCH_SIZE, f"{size + 1}b") if c.isdigit()))
    if not 0 < held <= size:
        spark.conf.set(BATCH_SIZE, f"{size}b")


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """A table of the given folder, read in lean batches."""
    lean(spark)
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def shared_dir(spark: SparkSession) -> str:
    """The folder that driver and executors share, as the session names it; a local one only where none is set."""
    sc = spark.sparkContext
    named = sc.getConf().get("spark.checkpoint.dir") or spark.conf.get("spark.checkpoint.dir", None)
    if sc.getCheckpointDir() is None:
        sc.setCheckpointDir(named or tempfile.mkdtemp(prefix="ndv-shared-"))
    return (named or sc.getCheckpointDir()).rstrip("/")


def shared_path(spark: SparkSession, what: str) -> str:
    """A fresh path in the shared folder."""
    return f"{shared_dir(spark)}/{what}-{uuid.uuid4().hex}"


def cut(df: DataFrame) -> DataFrame:
    """Lineage cut by a checkpoint in the shared folder: survives the loss of executors."""
    shared_dir(df.sparkSession)
    return df.checkpoint(eager=True)


#: Rows of a few short columns that may be broadcast.
FEW_ROWS = 1_000_000


def few(rows: DataFrame, limit: int = FEW_ROWS) -> DataFrame:
    """Rows of a few short columns, with a broadcast hint only if they are counted and found to be few."""
    return F.broadcast(rows) if rows.count() <= limit else rows


def texts(df: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Two columns ``id, text``; a null text counts as the empty one, other columns are left behind."""
    return df.select(F.col(id_col).alias("id"), F.coalesce(F.col(text_col), F.lit("")).alias("text"))


def prefixes(items: Column, value: Callable[[Column], Column], zero: Column, join: Callable[[Column, Column], Column], kind: str) -> Column:
    """For each item what ``join`` makes of all values before it; ``join`` is associative. In blocks, as arrays are copied."""
    size = F.size(items)
    block = F.ceil(F.sqrt(size)).cast("int")
    parts = F.transform(F.sequence(F.lit(0), F.floor((size - 1) / block).cast("int")), lambda c: F.slice(items, c * block + 1, block))

    def running(values: Column, begin: Column, of: Callable[[Column], Column]) -> Column:
        start = F.struct(begin.alias("at"), F.array().cast(f"array<{kind}>").alias("out"))
        step = lambda acc, x: F.struct(join(acc["at"], of(x)).alias("at"), F.concat(acc["out"], F.array(acc["at"])).alias("out"))
        return F.aggregate(values, start, step, lambda acc: acc["out"])

    totals = F.transform(parts, lambda part: F.aggregate(part, zero, lambda acc, x: join(acc, value(x))))
    bases = running(totals, zero, lambda t: t)
    out = F.flatten(F.zip_with(parts, bases, lambda part, base: running(part, base, value)))
    return F.when(size > 0, out).otherwise(F.array().cast(f"array<{kind}>"))


#: Characters of a cell of a text.
CELL = 4096


def cells_of(text: Column) -> Column:
    """A text in cells of equal length, so that no piece is sought from the text's start. To be a column of its own."""
    return F.regexp_extract_all(text, F.lit(f"(?s).{{1,{CELL}}}"), F.lit(0))


def cut_out(cells: Column, begin: Column, end: Column) -> Column:
    """Code points from ``begin`` to before ``end`` of a text in cells."""
    first, last = F.floor(begin / CELL).cast("int"), F.floor(end / CELL).cast("int")
    cell = lambda i: F.coalesce(F.get(cells, i), F.lit(""))
    same = F.substring(cell(first), begin - first * CELL + 1, end - begin)
    head, tail = F.substring(cell(first), begin - first * CELL + 1, F.lit(CELL)), F.substring(cell(last), F.lit(1), end - last * CELL)
    inner = F.array_join(F.slice(cells, first + 2, F.greatest(last - first - 1, F.lit(0))), "")
    return F.when(first == last, same).otherwise(F.concat(head, inner, tail))
