"""Plans that shuffle less: a pilot count, then a cut below which the k least hashes surely lie."""

from __future__ import annotations

from collections.abc import Callable

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tallysieve.functions.seeds import HashSpec
from tallysieve.operators.samples import bottom_k, hashed


def pilot_cardinality(df: DataFrame, key: str) -> float:
    """A rough distinct count by Spark's own sketch: one pass, one row a partition."""
    return float(df.agg(F.approx_count_distinct(key, 0.05).alias("n")).first().n)


#: Samples of more values than this are not looked at by the driver, so nothing is cut before they are exchanged.
MOST_LOOKED_AT = 1 << 17


def until_enough(make: Callable[[float | None], DataFrame], df: DataFrame, key: str, k: int, enough: Callable[[pa.Table], bool], slack: float = 1.5, distinct: float | None = None) -> DataFrame:
    """The rows that ``make`` gives for a cut of the hash's fraction: about slack * k / d of them come through
    instead of all. ``make`` keeps a bounded number of rows (about k); the driver looks whether they are
    enough and doubles the cut until they are, so the result is that of ``make(None)``."""
    if k > MOST_LOOKED_AT:
        return make(None)
    d = distinct if distinct is not None else pilot_cardinality(df, key)
    cut = slack * (k + 3 * k**0.5) / max(d, 1.0)
    while cut < 1:
        made = make(cut)
        rows = made.toArrow()
        if enough(rows):
            return df.sparkSession.createDataFrame(rows, made.schema)
        cut *= 2
    return make(None)


def bottom_k_prefiltered(df: DataFrame, key: str, k: int, spec: HashSpec, slack: float = 1.5, distinct: float | None = None) -> DataFrame:
    """The bottom-k sample with a filter before the exchange; always that of ``bottom_k``."""
    return until_enough(lambda cut: bottom_k(df, key, k, spec, below=cut), df, key, k, lambda rows: rows.num_rows >= k, slack, distinct)


def bottom_k_ranged(df: DataFrame, key: str, k: int, spec: HashSpec, bins: int = 1 << 12) -> DataFrame:
    """For a k too large for one task's heap: counts by the hash's top bits find the bin that holds the
    k-th value; bins before it are taken whole and only that one is sorted."""
    rows = hashed(df, key, spec).select("h", key).distinct()
    width = max(1, spec.range // bins)
    counts = rows.groupBy(F.expr(f"h div {width}").alias("bin")).agg(F.count("*").alias("n")).orderBy("bin").toLocalIterator()
    before, cut = 0, None
    for row in counts:  # at most ``bins`` rows
        if before + row.n >= k:
            cut = row.bin
            break
        before += row.n
    if cut is None:
        return rows
    inside = rows.where((F.col("h") >= F.lit(cut * width)) & (F.col("h") < F.lit((cut + 1) * width))).orderBy("h", key).limit(k - before)
    return rows.where(F.col("h") < F.lit(cut * width)).unionByName(inside)


def clustered_by_level(df: DataFrame, key: str, spec: HashSpec, levels: int = 12) -> DataFrame:
    """Rows with their sampling level (cut at ``levels``), to be written partitioned by it: a sample with
    p = 2^-b then reads only the folders of level b and above."""
    from tallysieve.operators.samples import level

    return hashed(df, key, spec).withColumn("level", F.least(level(spec, F.col("h")), F.lit(levels)))
