"""Web archives: writing records with deduplicated payloads, and reading them by boundary-chain verification.

Writing uses Spark's text writer, so archives go to whatever file system the path names: a record is one row, its
line separator is the last line break of the record. Of records with equal payloads of at least ``least_bytes``
one is a response and the others are revisits without payload that name it.

Reading trusts no marker by itself, since a payload may hold the text of another record. Spark's text reader cuts files
at the version line, in ranges that different tasks read; so every piece after the first begins with what would be
a header. Tasks parse it and emit the place with the place where the next record would begin. Running sums of the
ranges' bytes turn places in a range into places in the file. Within a range, pointer jumping finds where each
place's chain leaves it; over the ranges of a file, with the jumps doubling each round, which places the chain from
the file's start enters by. Only what that chain reaches is a record. A place whose header does not parse ends its chain.
A payload without markers is hashed where it is read; pieces of other records are fetched once it is known that
the record is reached. So no byte is hashed or searched twice, however many markers a payload holds.

Defined results: a null html is an empty payload; an empty table gives archives without records and an empty
result; rows that share their id keep a record each; of repeated rows with the id that wins, all are responses;
other columns are left behind; a header's field that is repeated counts as last written, and a version line as a field's
value ends the header, so the writer escapes it in addresses. A record has to fit in a task, a file has not.
"""

from __future__ import annotations

import hashlib
import re
from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ndv.llm.common import cut, few, lean

LEAST_BYTES = 1000
RECORDS_PER_FILE = 1000
# fixed values of the format
MAGIC = b"WARC/1.0\r\n"
DATE = "2024-01-01T00:00:00Z"

#: What reading returns for each record.
RECORD = ("file", "at", "next", "record_id", "record_type", "refers_to", "uri", "payload_bytes", "payload_digest", "digest_ok")
PLACE = (
    "file string, block long, rel long, length long, head long, content long, record_id string, record_type string,"
    " refers_to string, uri string, told_bytes long, told_digest string, own_digest string, whole boolean, valid boolean"
)
LENGTH = re.compile(rb"[0-9]{1,18}")


def _line(name: str, value: Column) -> Column:
    return F.concat(F.lit(f"{name}: "), value, F.lit("\r\n"))


def plan_records(
    pages: DataFrame,
    id_col: str = "page_id",
    url_col: str = "url",
    html_col: str = "html",
    least_bytes: int = LEAST_BYTES,
) -> DataFrame:
    """``id, url, html, digest, bytes, winner``: the id of the response for a repeated payload, else null."""
    html = F.coalesce(F.col(html_col), F.lit(""))
    rows = pages.select(
        F.col(id_col).alias("id"),
        F.coalesce(F.col(url_col), F.lit("")).alias("url"),
        html.alias("html"),
        F.sha1(html.cast("binary")).alias("digest"),
        F.octet_length(html).cast("long").alias("bytes"),
    )
    repeated = (
        rows.where(F.col("bytes") >= least_bytes)
        .groupBy("digest")
        .agg(F.max("id").alias("winner"), F.count(F.lit(1)).alias("n"))
        .where("n > 1")
        .select("digest", "winner")
    )
    # payloads stay where they are as long as the repeated digests are few enough to be sent around
    return rows.join(few(cut(repeated)), "digest", "left")


def write_archives(pages: DataFrame, path: str, records_per_file: int = RECORDS_PER_FILE, **columns) -> None:
    """Write a record per row below ``path``."""
    rows = plan_records(pages, **columns)
    revisit = F.col("winner").isNotNull() & ~F.col("id").eqNullSafe(F.col("winner"))
    block = F.when(revisit, F.lit("")).otherwise(F.col("html"))
    name = lambda key: F.concat(F.lit("<urn:page:"), F.coalesce(key.cast("string"), F.lit("null")), F.lit(">"))
    record = F.concat(
        F.lit(MAGIC.decode()),
        _line("WARC-Type", F.when(revisit, F.lit("revisit")).otherwise(F.lit("response"))),
        _line("WARC-Record-ID", name(F.col("id"))),
        _line("WARC-Date", F.lit(DATE)),
        _line("WARC-Target-URI", F.replace(F.regexp_replace("url", r"[\r\n]", "%0A"), F.lit("WARC/"), F.lit("WARC%2F"))),
        _line("WARC-Payload-Digest", F.concat(F.lit("sha1:"), F.col("digest"))),
        _line("WARC-Payload-Length", F.col("bytes").cast("string")),
        F.when(revisit, _line("WARC-Refers-To", name(F.col("winner")))).otherwise(F.lit("")),
        _line("Content-Length", F.octet_length(block).cast("string")),
        F.lit("\r\n"),
        block,
        F.lit("\r\n"),
    )
    rows.select(record.alias("value")).write.option("lineSep", "\r\n").option(
        "maxRecordsPerFile", records_per_file
    ).text(path)


def parse_header(head: bytes) -> dict[str, bytes] | None:
    """Fields of a header, or None where it is none: a line without colon, or no length in plain digits."""
    fields = {}
    for line in head.split(b"\r\n"):
        name, colon, value = line.partition(b":")
        if not colon:
            return None
        fields[name.strip().lower().decode("utf-8", "replace")] = value.strip()
    return fields if LENGTH.fullmatch(fields.get("content-length", b"")) else None


def described(piece: bytes) -> tuple:
    """``head`` to ``whole`` of ``PLACE`` for what follows a version line; nulls where no header parses."""
    end = piece.find(b"\r\n\r\n")
    head = parse_header(piece[:end]) if end >= 0 else None
    if head is None:
        return (None,) * 9 + (True,)
    text = lambda name: head[name].decode("utf-8", "replace") if name in head else None
    size, begin = int(head["content-length"]), end + 4
    told = head.get("warc-payload-length", b"")
    whole = begin + size + 4 <= len(piece)
    own = hashlib.sha1(piece[begin : begin + size]).hexdigest() if whole and text("warc-type") == "response" else None
    digest = (text("warc-payload-digest") or "").removeprefix("sha1:")
    return (
        begin, size, text("warc-record-id"), text("warc-type"), text("warc-refers-to"), text("warc-target-uri"),
        int(told) if LENGTH.fullmatch(told) else None, digest, own, whole,
    )


def _numbered(batches: Iterator[pa.RecordBatch]) -> Iterator[tuple[str, int, int, bytes]]:
    """(file, block, rel, piece): ``rel`` counts a range's bytes before the piece; a range's pieces come in order."""
    of, rel = None, 0
    for batch in batches:
        for file, block, piece in zip(batch.column("file").to_pylist(), batch.column("block").to_pylist(), batch.column("piece"), strict=True):
            if (file, block) != of:
                of, rel = (file, block), 0
            data = piece.as_buffer().to_pybytes()
            yield file, block, rel, data
            rel += len(data) + len(MAGIC)


def _table(rows: list[tuple], schema: str) -> pa.RecordBatch:
    kinds = {"string": pa.string(), "long": pa.int64(), "boolean": pa.bool_(), "binary": pa.binary()}
    fields = [x.split() for x in schema.split(",")]
    columns = list(zip(*rows, strict=True)) if rows else [[] for _ in fields]
    return pa.RecordBatch.from_arrays([pa.array(c, kinds[k]) for c, (_, k) in zip(columns, fields, strict=True)], names=[n for n, _ in fields])


def _places(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    rows, closed = [], True
    for file, block, rel, piece in _numbered(batches):
        # a record follows the end of another one, or the file's start; a range's first piece is given the benefit
        rows.append((file, block, rel, len(piece), *described(piece), closed or not rel))
        closed = piece.endswith(b"\r\n\r\n") or not piece and not rel and not block
        if len(rows) == 1000:
            yield _table(rows, PLACE)
            rows = []
    yield _table(rows, PLACE)


PIECE = "file string, block long, rel long, piece binary"


def _pieces(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for row in _numbered(batches):
        yield _table([row], PIECE)


def leaving(at: np.ndarray, following: np.ndarray, valid: np.ndarray, end: int) -> np.ndarray:
    """Where the chain of each place leaves the range before ``end``, or -1 where it breaks; pointer jumping."""
    n = len(at)
    if not n:
        return following
    pos = np.minimum(np.searchsorted(at, following), n - 1)
    inside = (following >= 0) & (following < end) & (at[pos] == following) & valid[pos]
    # position n stands for a broken chain; places whose chain leaves stay where they are
    jump = np.append(np.where(inside, pos, np.where(following >= end, np.arange(n), n)), n)
    out = np.append(np.where(following >= end, following, -1), -1)
    steps = 1
    while steps < n + 1:
        jump = jump[jump]
        steps *= 2
    return out[jump[:n]]


def reached(at: np.ndarray, following: np.ndarray, valid: np.ndarray, entries: np.ndarray) -> np.ndarray:
    """Mask of the places that chains from the entries reach; ``at`` ascends. Pointer jumping, jumps double."""
    n = len(at)
    if not n:
        return np.zeros(0, bool)
    pos = np.minimum(np.searchsorted(at, following), n - 1)
    jump = np.append(np.where((at[pos] == following) & valid[pos], pos, n), n)
    kept = np.append(np.isin(at, entries) & valid, False)
    steps = 1
    while steps < n + 1:
        kept[jump[np.flatnonzero(kept)]] = True
        jump = jump[jump]
        steps *= 2
    return kept[:n]


def _leave(pdf: pd.DataFrame) -> pd.DataFrame:
    pdf = pdf.sort_values("at", ignore_index=True)
    valid = pdf["valid"].to_numpy(bool)
    out = leaving(pdf["at"].to_numpy(), pdf["next"].to_numpy(), valid, int(pdf["end"].iloc[0]))
    pdf["out"] = np.where(out < pdf["size"].to_numpy(), out, -1)
    return pdf.loc[valid, ["file", "block", "at", "out"]]


def _mark(places: pd.DataFrame, entries: pd.DataFrame) -> pd.DataFrame:
    """``owner``: the last record that begins at or before a place of the range."""
    places = places.sort_values("at", ignore_index=True)
    at = places["at"].to_numpy()
    kept = reached(at, places["next"].to_numpy(), places["valid"].to_numpy(bool), entries["at"].to_numpy())
    last = np.maximum.accumulate(np.where(kept, np.arange(len(at)), -1)) if len(at) else np.zeros(0, int)
    places["owner"] = np.where(last >= 0, at[np.maximum(last, 0)], -1) if len(at) else at
    places["record"] = kept
    return places[["file", "block", "at", "owner", "record"]]


def entered(exits: DataFrame, starts: DataFrame) -> DataFrame:
    """``file, block, at``: the places by which the chains from the files' starts enter their ranges.

    ``exits``: ``file, block, at, out`` of all places. The jumps double each round.
    """
    found = cut(exits.join(starts, ["file", "at"]).select("file", "at", "out"))
    jumps = exits.select("file", "at", "out")
    known = found.select("file", "at")
    while found.where("out >= 0").head() is not None:
        # every place known so far jumps on; those it reaches know no more than the others
        ahead = jumps.select("file", F.col("at").alias("out"), F.col("out").alias("then"))
        more = known.join(jumps, ["file", "at"]).select("file", F.col("out").alias("at")).join(jumps.select("file", "at"), ["file", "at"], "left_semi")
        before = known
        known = cut(known.unionByName(more).distinct())
        found = known.join(before, ["file", "at"], "left_anti").join(jumps, ["file", "at"]).select("file", "at", "out")
        jumps = cut(jumps.join(ahead, ["file", "out"], "left").select("file", "at", F.coalesce("then", F.lit(-1)).alias("out")))
    return exits.join(known, ["file", "at"]).select("file", "block", "at")


def read_archives(spark: SparkSession, path: str) -> DataFrame:
    """A row for each record that the chain from its file's start reaches, with the columns ``RECORD``."""
    lean(spark)
    text = spark.read.option("lineSep", MAGIC.decode()).text(path)
    pieces = text.select(F.col("_metadata.file_path").alias("file"), F.col("_metadata.file_block_start").alias("block"), F.col("value").cast("binary").alias("piece"))
    raw = cut(pieces.mapInArrow(_places, PLACE))
    # ranges of a file: few rows each, their bytes summed in order
    ranges = raw.groupBy("file", "block").agg(F.sum(F.col("length") + len(MAGIC)).alias("bytes"))
    before = Window.partitionBy("file").orderBy("block").rowsBetween(Window.unboundedPreceding, -1)
    ranges = ranges.withColumn("size", F.sum("bytes").over(Window.partitionBy("file")) - len(MAGIC))
    ranges = cut(ranges.withColumn("base", F.coalesce(F.sum("bytes").over(before), F.lit(0))))
    at = F.col("base") + F.col("rel") - len(MAGIC)
    places = raw.join(few(ranges), ["file", "block"]).withColumn("at", at).where("at >= 0")
    after = F.col("at") + len(MAGIC) + F.col("head") + F.col("content") + 4
    places = places.withColumn("next", F.coalesce(after, F.lit(-1))).withColumn("end", F.col("base") + F.col("bytes") - len(MAGIC))
    steps = places.select("file", "block", "at", "next", "valid", "end", "size")
    exits = cut(steps.groupBy("file", "block").applyInPandas(_leave, "file string, block long, at long, out long"))
    entries = cut(entered(exits, ranges.select("file").distinct().withColumn("at", F.lit(0).cast("long"))))
    marked = steps.groupBy("file", "block").cogroup(entries.groupBy("file", "block"))
    marked = cut(marked.applyInPandas(_mark, "file string, block long, at long, owner long, record boolean"))
    records = places.join(marked.where("record").select("file", "block", "at"), ["file", "block", "at"])

    parted = cut(records.where("NOT whole").select("file", "at", "head", "content"))
    if parted.head() is not None:
        own = fetched(pieces, places, marked, ranges, parted)
        records = records.join(own, ["file", "at"], "left").withColumn("own_digest", F.coalesce("own_digest", "fetched"))
    full = F.col("record_type") == "response"
    return records.select(
        "file", "at", "next", "record_id", "record_type", "refers_to", "uri",
        F.when(full, F.col("content")).otherwise(F.col("told_bytes")).alias("payload_bytes"),
        F.when(full, F.col("own_digest")).otherwise(F.col("told_digest")).alias("payload_digest"),
        F.when(full, F.coalesce(F.col("own_digest") == F.col("told_digest"), F.lit(False))).otherwise(F.col("told_digest").isNotNull()).alias("digest_ok"),
    )


def fetched(pieces: DataFrame, places: DataFrame, marked: DataFrame, ranges: DataFrame, parted: DataFrame) -> DataFrame:
    """``file, at, fetched``: digests of records whose payload holds version lines, from all their pieces."""
    # pieces ahead of the first record of a range belong to the last record of the ranges before
    last = marked.where("record").groupBy("file", "block").agg(F.max("at").alias("last"))
    before = Window.partitionBy("file").orderBy("block").rowsBetween(Window.unboundedPreceding, -1)
    carried = ranges.select("file", "block").join(last, ["file", "block"], "left").withColumn("carried", F.last("last", True).over(before)).select("file", "block", "carried")
    owned = marked.join(carried, ["file", "block"]).select("file", "at", F.when(F.col("owner") >= 0, F.col("owner")).otherwise(F.col("carried")).alias("owner"))
    wanted = owned.join(parted.select("file", F.col("at").alias("owner"), "head", "content"), ["file", "owner"])
    wanted = cut(wanted.join(places.select("file", "block", "rel", "at"), ["file", "at"]))
    held = pieces.join(few(wanted.select("file").distinct()), "file").mapInArrow(_pieces, PIECE)
    told = held.join(few(wanted), ["file", "block", "rel"])
    gathered = told.groupBy("file", "owner").agg(F.sort_array(F.collect_list(F.struct("at", "piece"))).alias("parts"), F.first("head").alias("head"), F.first("content").alias("content"))
    return gathered.mapInArrow(_hash, "file string, at long, fetched string")


def _hash(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        for file, at, head, content, parts in zip(*(batch.column(c).to_pylist() for c in ("file", "owner", "head", "content", "parts")), strict=True):
            data = MAGIC.join(p["piece"] for p in parts)
            body = data[head : head + content]
            yield _table([(file, at, hashlib.sha1(body).hexdigest())], "file string, at long, fetched string")


def record_key(name: Column) -> Column:
    """The row id inside a record's name; null for a row without id."""
    return F.regexp_extract(name, r"^<urn:page:(-?[0-9]+)>$", 1).try_cast("long")
