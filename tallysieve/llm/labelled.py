"""Bounded samples of labelled rows, and the held-out split."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

FOLDS = 5


def fold(key: Column) -> Column:
    """Remainder of the checksum of the key's text; rows of remainder 0 are held out. Null keys are not held out."""
    return F.pmod(F.crc32(F.coalesce(key.cast("string"), F.lit("-")).cast("binary")), F.lit(FOLDS))


def training_rows(docs: DataFrame, labels: DataFrame, target: str, bound: int, text: str = "text", key: str = "doc_id") -> DataFrame:
    """(text, y) of at most ``bound`` labelled rows that are not held out, chosen by a hash of the key.

    The chosen keys, as many as ``bound`` at most, are broadcast, so that the texts stay where they are.
    """
    usable = labels.select(labels[key].alias("k"), labels[target].cast("int").alias("y")).where("k IS NOT NULL AND y IS NOT NULL").where(fold(F.col("k")) != 0)
    chosen = usable.groupBy("k").agg(F.max("y").alias("y")).orderBy(F.xxhash64("k"), "k").limit(bound)
    rows = docs.select(docs[key].alias("k"), F.coalesce(docs[text], F.lit("")).alias("text")).join(F.broadcast(chosen), "k")
    return rows.dropDuplicates(["k"]).select("text", "y")
