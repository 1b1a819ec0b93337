"""Canonical 64-bit keys from columns of any type."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T


def text_key(text: Column) -> Column:
    """A 60-bit integer from the digest of a text; equal in DuckDB by its md5."""
    return F.conv(F.substring(F.md5(text), 1, 15), 16, 10).cast("bigint")


def key64(df: DataFrame, *names: str) -> Column:
    """The key of one or more columns: integers as they are, timestamps as microseconds, all else by digest.

    A composite joins its texts with the unit separator. Null in any part gives null, and
    samples leave null keys out, as COUNT DISTINCT does.
    """
    if len(names) > 1:
        parts = [df[n].cast("string") for n in names]
        return F.when(~F.greatest(*[df[n].isNull().cast("int") for n in names]).cast("boolean"), text_key(F.concat_ws("\x1f", *parts)))
    kind, column = df.schema[names[0]].dataType, df[names[0]]
    if isinstance(kind, (T.ByteType, T.ShortType, T.IntegerType, T.LongType)):
        return column.cast("bigint")
    if isinstance(kind, (T.TimestampType, T.TimestampNTZType)):
        return F.unix_micros(column.cast("timestamp"))
    if isinstance(kind, T.ArrayType):
        raise TypeError("explode arrays before taking keys")
    return text_key(column.cast("string"))


def packed_pair(high: Column, low: Column, bits: int = 20) -> Column:
    """Two small non-negative integers as one, which keeps the structure of a grid."""
    return F.shiftleft(high.cast("bigint"), bits) + low.cast("bigint")
