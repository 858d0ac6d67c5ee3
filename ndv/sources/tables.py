"""Reading and writing tables, streams and sketch stores."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ndv.operators import sketch
from ndv.spec import SketchSpec

FORMATS = ("parquet", "orc", "csv", "json")


def table(spark: SparkSession, folder: str, name: str) -> DataFrame:
    """A Parquet table of a folder; columns and filters are pushed into the scan."""
    return spark.read.parquet(f"{folder}/{name}.parquet")


def read(spark: SparkSession, path: str, kind: str = "parquet", schema=None, **options) -> DataFrame:
    """Any of the file formats; text formats take a schema instead of a pass over the data to infer one."""
    if kind not in FORMATS:
        raise ValueError(f"kind must be one of {FORMATS}")
    if kind in ("csv", "json") and schema is None:
        raise ValueError("text formats need a schema")
    reader = spark.read.options(**options)
    return (reader.schema(schema) if schema is not None else reader).format(kind).load(path)


def read_stream(spark: SparkSession, path: str, schema, kind: str = "parquet", files_per_trigger: int | None = None) -> DataFrame:
    """A stream of the files that arrive in a folder."""
    reader = spark.readStream.schema(schema).format(kind)
    if files_per_trigger:
        reader = reader.option("maxFilesPerTrigger", files_per_trigger)
    return reader.load(path)


def read_rate(spark: SparkSession, rows_per_batch: int, partitions: int = 2) -> DataFrame:
    """A stream of ``timestamp, value`` that makes so many rows a batch, numbered from 0: a load of known size."""
    made = spark.readStream.format("rate-micro-batch").option("rowsPerBatch", rows_per_batch).option("numPartitions", partitions)
    return made.option("startTimestamp", 0).option("advanceMillisPerBatch", 1000).load()


def event_time(df: DataFrame, name: str = "ts") -> DataFrame:
    """Times without zone as instants, which watermarks need; the session's zone should be UTC."""
    return df.withColumn(name, F.col(name).cast("timestamp"))


def write_store(sketches: DataFrame, path: str, partition_by: list[str] | None = None, mode: str = "append") -> None:
    """Packed sketches as Parquet, so that later roll-ups read sketches and not rows."""
    writer = sketches.write.mode(mode)
    (writer.partitionBy(*partition_by) if partition_by else writer).parquet(path)


def roll_up(spark: SparkSession, path: str, by: list[str], spec: SketchSpec, where=None) -> DataFrame:
    """``by..., estimate`` of the union of all stored sketches of each coarser group."""
    stored = spark.read.parquet(path)
    stored = stored.where(where) if where is not None else stored
    return sketch.estimate(sketch.merge(stored, by, spec), by, spec).select(*by, "estimate")
