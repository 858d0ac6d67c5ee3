"""Streams over ``events``, run to their end, compared with what a batch gives."""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ndv.operators import distinct
from ndv.plans import twins as T
from ndv.plans.queries import query, rounded
from ndv.sources.tables import event_time, read_rate, read_stream, table
from ndv.spec import SketchSpec
from ndv.streaming import windows

P = 8
SPEC = SketchSpec.of("debiased", p=P, hash="md5")


def events(spark, d) -> DataFrame:
    path = f"{d}/events.parquet"
    return event_time(read_stream(spark, path, spark.read.parquet(path).schema) if _folder(spark, path) else read_stream(spark, f"{d}/events*.parquet", spark.read.parquet(path).schema))


def _folder(spark, path: str) -> bool:
    """Whether a path is a folder of files; streams watch folders."""
    p = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
    return bool(p.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).getFileStatus(p).isDirectory())


def shared_folder(spark, what: str) -> str:
    """A fresh path in the folder that driver and executors share; a local one only where none is named."""
    sc = spark.sparkContext
    base = sc.getConf().get("spark.checkpoint.dir") or spark.conf.get("spark.checkpoint.dir", None) or sc.getCheckpointDir()
    return f"{(base or tempfile.mkdtemp(prefix='ndv-stream-')).rstrip('/')}/{what}-{uuid.uuid4().hex}"


def finished(df: DataFrame, mode: str) -> DataFrame:
    """The rows that a stream puts out until it has read all there is, by way of files in the shared folder."""
    path = shared_folder(df.sparkSession, "stream")
    out = df.writeStream.option("checkpointLocation", f"{path}/log").trigger(availableNow=True)
    if mode == "append":
        stream = out.format("parquet").option("path", f"{path}/rows").outputMode(mode).start()
    else:  # files are only appended to, so every batch of updates is a folder of its own
        stream = out.foreachBatch(lambda batch, n: batch.write.mode("overwrite").parquet(f"{path}/rows/batch={n}")).outputMode(mode).start()
    try:
        stream.awaitTermination()
    finally:
        stream.stop()
    rows = df.sparkSession.read.schema(df.schema).parquet(f"{path}/rows")
    return rows.select(df.columns)


def start_text(df: DataFrame) -> DataFrame:
    return df.withColumn("start", F.date_format("start", "yyyy-MM-dd HH:mm:ss"))


# the last window stays open, as no later row moves the watermark past its end
TUMBLING = f"(SELECT strftime(date_trunc('day', ts), '%Y-%m-%d %H:%M:%S') AS start, user_id FROM events WHERE date_trunc('day', ts) + INTERVAL 1 DAY <= (SELECT max(ts) - INTERVAL 10 MINUTE FROM events))"


@query("stream_tumbling", T.estimates(T.hashes(TUMBLING, ["start"], "user_id::VARCHAR"), ["start"], SPEC))
def stream_tumbling(spark, d):
    regs = windows.window_registers(events(spark, d), ["user_id"], SPEC, "1 day", watermark="10 minutes")
    return rounded(start_text(finished(windows.window_estimates(regs, SPEC), "append")))


SLIDING = "(SELECT strftime(date_trunc('day', ts) - to_days(k), '%Y-%m-%d %H:%M:%S') AS start, user_id FROM events, (VALUES (0), (1)) v(k) WHERE date_trunc('day', ts) - to_days(k) + INTERVAL 2 DAY <= (SELECT max(ts) - INTERVAL 10 MINUTE FROM events))"


@query("stream_sliding", T.estimates(T.hashes(SLIDING, ["start"], "user_id::VARCHAR"), ["start"], SPEC))
def stream_sliding(spark, d):
    regs = windows.window_registers(events(spark, d), ["user_id"], SPEC, "2 days", "1 day", watermark="10 minutes")
    return rounded(start_text(finished(windows.window_estimates(regs, SPEC), "append")))


@query("stream_session", """
    WITH g AS (SELECT user_id, ts, (lag(ts) OVER w IS NULL OR ts - lag(ts) OVER w >= INTERVAL 6 HOUR)::INTEGER AS first FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts)),
    s AS (SELECT user_id, ts, sum(first) OVER (PARTITION BY user_id ORDER BY ts) AS session FROM g),
    e AS (SELECT user_id, count(*) AS n, max(ts) AS last FROM s GROUP BY user_id, session)
    SELECT user_id, count(*)::BIGINT AS sessions, sum(n)::BIGINT AS rows_in FROM e WHERE last + INTERVAL 6 HOUR <= (SELECT max(ts) - INTERVAL 10 MINUTE FROM events) GROUP BY user_id""")
def stream_session(spark, d):
    s = finished(windows.sessions(events(spark, d), "user_id", "6 hours", "10 minutes"), "append")
    return s.groupBy("user_id").agg(F.count(F.lit(1)).alias("sessions"), F.sum("n").alias("rows_in"))


@query("stream_upsert", T.estimates(T.hashes("events", ["event_type"], "user_id::VARCHAR"), ["event_type"], SPEC))
def stream_upsert(spark, d):
    """Registers kept as a table that every batch is merged into."""
    folder = shared_folder(spark, "upsert")
    last = []

    def path_of(version: int) -> str:
        last.append(version)
        return f"{folder}/v{version}"

    e = events(spark, d)
    ranks = distinct.ranks_by_index(e, ["user_id"], ["event_type"], SPEC)
    stream = ranks.writeStream.foreachBatch(windows.upsert(SPEC, ["event_type"], path_of)).option("checkpointLocation", f"{folder}/log").trigger(availableNow=True).start()
    try:
        stream.awaitTermination()
    finally:
        stream.stop()
    return rounded(distinct.from_registers(spark.read.parquet(f"{folder}/v{max(last)}"), ["event_type"], SPEC).select("event_type", "estimate"))


@query("stream_first_seen", "SELECT count(DISTINCT user_id)::BIGINT AS n FROM events")
def stream_first_seen(spark, d):
    """Each user once, by the watermark's memory; the span covers the whole stream here."""
    e = events(spark, d).select("user_id", "ts")
    return finished(windows.first_seen(e, ["user_id"], "3650 days"), "append").agg(F.count(F.lit(1)).alias("n"))


@query("stream_rate", T.estimates(T.hashes("(SELECT i % 500 AS x FROM range(2000) t(i))", [], "x::VARCHAR"), [], SPEC))
def stream_rate(spark, d):
    """The distinct values of one batch of a made-up load."""
    rows = finished(read_rate(spark, 2000).select((F.col("value") % 500).alias("x")), "append")
    return rounded(distinct.count_distinct(rows, [], ["x"], spec=SPEC))


@query("stream_running_sketch", "SELECT event_type, TRUE AS same FROM events GROUP BY 1")
def stream_running_sketch(spark, d):
    spec = SketchSpec.of("full", p=10)
    out = finished(windows.running_sketch(events(spark, d), "event_type", ["user_id"], spec), "update")
    # later batches give larger counts of growing sets up to the error, and the last is that of all rows
    last = out.groupBy("event_type").agg(F.max("estimate").alias("a"))
    direct = distinct.count_distinct(table(spark, d, "events"), ["event_type"], ["user_id"], spec=spec)
    return last.join(direct, "event_type").select("event_type", (F.abs(F.col("a") - F.col("estimate")) < 1e-6).alias("same"))

