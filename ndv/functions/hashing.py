"""Hashes of elements. An element is one or more columns; it is null, and not counted, if any part is null."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

SEPARATOR = "\x1f"


def canonical(df: DataFrame, name: str) -> Column:
    """A column in the form that is hashed natively: whole numbers as BIGINT, times as microseconds, -0.0 as 0.0."""
    kind, c = df.schema[name].dataType, F.col(f"`{name}`")
    if isinstance(kind, (T.ByteType, T.ShortType, T.IntegerType, T.LongType)):
        return c.cast("bigint")
    if isinstance(kind, T.FloatType | T.DoubleType):
        return F.when(c == 0, F.lit(0.0)).otherwise(c.cast("double"))
    if isinstance(kind, T.TimestampNTZType):
        return F.unix_micros(c.cast("timestamp"))
    if isinstance(kind, T.TimestampType):
        return F.unix_micros(c)
    if isinstance(kind, T.DateType):
        return F.unix_date(c).cast("bigint")
    if isinstance(kind, T.MapType):
        return F.array_sort(F.map_entries(c))
    return c


def portable(df: DataFrame, name: str) -> Column:
    """A column as text that another engine can reproduce: money as whole cents."""
    kind, c = df.schema[name].dataType, canonical(df, name)
    if isinstance(kind, T.FloatType | T.DoubleType):
        return F.round(c * 100).cast("bigint").cast("string")
    if isinstance(kind, T.ArrayType | T.StructType | T.MapType):
        return F.to_json(c)
    return c.cast("string")


def element_text(df: DataFrame, cols: list[str]) -> Column:
    """Portable text of an element; parts of a tuple are joined by a separator."""
    parts = [portable(df, c) for c in cols]
    return parts[0] if len(parts) == 1 else F.concat(*[x for p in parts for x in (p, F.lit(SEPARATOR))][:-1])


def digest64(digest: Column) -> Column:
    """First 16 hex digits as a BIGINT with the same bits."""
    half = lambda at: F.conv(F.substring(digest, at, 8), 16, 10).cast("bigint")
    return F.shiftleft(half(1), 32).bitwiseOR(half(9))


def hash64(df: DataFrame, cols: list[str], kind: str = "xxhash64") -> Column:
    """64-bit hash of an element, null if a part is null."""
    if kind == "xxhash64":
        known = reduce(lambda a, b: a & b, [F.col(f"`{c}`").isNotNull() for c in cols])
        return F.when(known, F.xxhash64(*[canonical(df, c) for c in cols]))
    if kind == "murmur3":
        known = reduce(lambda a, b: a & b, [F.col(f"`{c}`").isNotNull() for c in cols])
        parts = [canonical(df, c) for c in cols]
        low = F.hash(*parts).cast("bigint").bitwiseAND(F.lit(0xFFFFFFFF))
        return F.when(known, F.shiftleft(F.hash(*parts, F.lit(0x5BD1)).cast("bigint"), 32).bitwiseOR(low))
    text = element_text(df, cols)
    if kind == "md5":
        return digest64(F.md5(text))
    if kind == "sha1":
        return digest64(F.sha1(text))
    if kind == "sha256":
        return digest64(F.sha2(text, 256))
    raise ValueError(f"unknown hash {kind}")


def hash_bits(h: Column, bits: int) -> Column:
    """The leading bits of a 64-bit hash."""
    return h if bits == 64 else F.shiftrightunsigned(h, 64 - bits)


def hash_of(df: DataFrame, cols: list[str], kind: str = "xxhash64", bits: int = 64) -> Column:
    return hash_bits(hash64(df, cols, kind), bits)
