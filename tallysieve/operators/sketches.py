"""Mergeable sketches: bottom-k value lists and the halving sketch.

A sketch is a row that owners of sets exchange instead of the sets:
struct(family, seed, options, k, n_stored, is_exact, hs), the halving sketch with its level b.
Where two such structures meet, their functions are compared.
"""

from __future__ import annotations

import json
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from tallysieve.functions.seeds import HashSpec
from tallysieve.operators.samples import bottom_k_by, hashed, level


FIELDS = "struct<family string, seed bigint, options string, k int, n_stored int, is_exact boolean, hs array<bigint>>"


def as_sketch(hs: Column, k: int, spec: HashSpec) -> Column:
    """A sorted list of at most k values as the structure that owners exchange: it names its function."""
    options = json.dumps(dict(spec.options), sort_keys=True)
    return F.struct(
        F.lit(spec.family).alias("family"), F.lit(spec.seed).cast("bigint").alias("seed"), F.lit(options).alias("options"), F.lit(k).alias("k"),
        F.size(hs).alias("n_stored"), (F.size(hs) < k).alias("is_exact"), hs.alias("hs"),
    )


def _function_of(sketch: Column) -> Column:
    return F.struct(sketch.family, sketch.seed, sketch.options, sketch.k)


_REFUSED = "sketches of different hash functions cannot be combined"


def checked(a: Column, b: Column, value: Column) -> Column:
    """The value, or an error where the two sketches are not of one function and size."""
    return F.when(_function_of(a).eqNullSafe(_function_of(b)), value).otherwise(value_error(value))


def value_error(like: Column) -> Column:
    """An error of the type of a column: its other branch is never taken."""
    return F.when(F.raise_error(F.lit(_REFUSED)).isNull(), like)


def merge_pair(a: Column, b: Column) -> Column:
    """Of two sketches; associative, commutative and idempotent. Sketches of different functions are refused."""
    hs = F.slice(F.array_sort(F.array_distinct(F.concat(a.hs, b.hs))), 1, a.k)
    made = F.transform(F.array(hs), lambda x: F.struct(a.family.alias("family"), a.seed.alias("seed"), a.options.alias("options"), a.k.alias("k"), F.size(x).alias("n_stored"), (F.size(x) < a.k).alias("is_exact"), x.alias("hs")))[0]
    return checked(a, b, made)


def jaccard_pair(a: Column, b: Column) -> Column:
    """Jaccard similarity from two sketches of one function."""
    union = F.slice(F.array_sort(F.array_union(a.hs, b.hs)), 1, a.k)
    common = F.size(F.array_intersect(union, F.array_intersect(a.hs, b.hs)))
    return checked(a, b, F.try_divide(common.cast("double"), F.size(union).cast("double")))


def sketch_table(df: DataFrame, groups: list[str], key: str, k: int, spec: HashSpec) -> DataFrame:
    """(groups, sketch): for each group the structure of its k least values."""
    return sketch_by(df, groups, key, k, spec).select(*groups, as_sketch(F.col("hs"), k, spec).alias("sketch"))


def merge_sketch_table(sketches: DataFrame, groups: list[str], sketch: str = "sketch") -> DataFrame:
    """Merge the sketches of each group; those of different functions are refused. Values are ranked before
    they are gathered, so that a group of very many sketches gathers k values, not all of theirs."""
    own = F.col(sketch)
    function = _function_of(own)
    kinds = sketches.groupBy(*groups).agg(F.min(function).alias("f"), F.max(function).alias("__g"))
    kinds = kinds.select(*groups, F.when(F.col("f") == F.col("__g"), F.col("f")).otherwise(value_error(F.col("f"))).alias("__f"))
    values = sketches.select(*groups, own.k.alias("__k"), F.explode(own.hs).alias("h")).distinct()
    by = Window.partitionBy(*groups).orderBy("h")
    least = values.withColumn("rank", F.row_number().over(by)).where(F.col("rank") <= F.col("__k")).groupBy(*groups).agg(F.array_sort(F.collect_list("h")).alias("hs"))
    hs = F.coalesce("hs", F.array().cast("array<bigint>"))
    made = F.struct("__f.family", "__f.seed", "__f.options", "__f.k", F.size(hs).alias("n_stored"), (F.size(hs) < F.col("__f.k")).alias("is_exact"), hs.alias("hs"))
    return kinds.join(least, groups, "left").select(*groups, made.alias(sketch))


def merge_bottom_k(a: Column, b: Column, k: int) -> Column:
    """Of two bare value lists, whose functions the caller has compared (``seeds.require_same``)."""
    return F.slice(F.array_sort(F.array_distinct(F.concat(a, b))), 1, k)


def row_sketch(elements: Column, k: int) -> Column:
    """The sketch of a set that one row holds as an array of hashes: no exchange."""
    return F.slice(F.array_sort(F.array_distinct(elements)), 1, k)


def sketch_by(df: DataFrame, groups: list[str], key: str, k: int, spec: HashSpec) -> DataFrame:
    """(groups, hs): a sorted value list for each group."""
    return bottom_k_by(df, groups, key, k, spec).groupBy(*groups).agg(F.array_sort(F.collect_list("h")).alias("hs"))


def merge_sketches(sketches: DataFrame, groups: list[str], k: int, hs: str = "hs") -> DataFrame:
    """Merge the lists of each group. Values are ranked before they are gathered, so that a group of
    very many sketches gathers k values, not all of theirs."""
    values = sketches.select(*groups, F.explode(hs).alias("h")).distinct()
    by = Window.partitionBy(*groups).orderBy("h")
    return values.withColumn("rank", F.row_number().over(by)).where(F.col("rank") <= k).groupBy(*groups).agg(F.array_sort(F.collect_list("h")).alias(hs))


def bottom_k_stream(df: DataFrame, key: str, k: int, spec: HashSpec) -> DataFrame:
    """(hs, updates): the k least distinct values by one pass with bounded state in each partition,
    then a merge. ``updates`` counts how many values entered a partition's list."""
    rows = hashed(df, key, spec).select("h")

    def fold(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held, updates = np.zeros(0, np.int64), 0
        for batch in batches:
            for piece in np.array_split(batch.column(0).to_numpy(), max(1, batch.num_rows // 4096)):
                if len(held) == k:
                    piece = piece[piece < held[-1]]
                if not len(piece):
                    continue
                new = np.setdiff1d(piece, held)
                updates += _entering(piece, held, k)
                held = np.sort(np.concatenate([held, new]))[:k]
        yield pa.RecordBatch.from_pydict({"hs": pa.array([held.tolist()], pa.list_(pa.int64())), "updates": pa.array([updates], pa.int64())})

    parts = rows.mapInArrow(fold, "hs array<bigint>, updates bigint")
    merged = parts.select(F.explode("hs").alias("h")).distinct().orderBy("h").limit(k).agg(F.array_sort(F.collect_list("h")).alias("hs"))
    return merged.crossJoin(F.broadcast(parts.agg(F.sum("updates").alias("updates"))))  # one row each


def _entering(piece: np.ndarray, held: np.ndarray, k: int) -> int:
    """How many values of a piece a queue of the k least distinct ones would take in, one by one."""
    import heapq

    queue, inside, count = [-h for h in held.tolist()], set(held.tolist()), 0
    heapq.heapify(queue)
    for h in piece.tolist():
        if h in inside or len(queue) == k and h >= -queue[0]:
            continue
        count += 1
        inside.add(h)
        if len(queue) == k:
            inside.discard(-heapq.heapreplace(queue, -h))
        else:
            heapq.heappush(queue, -h)
    return count


def halving_levels(df: DataFrame, key: str, spec: HashSpec, groups: list[str] | None = None) -> DataFrame:
    """(groups, level, n): distinct keys at each level, 62 rows at most for a group."""
    rows = hashed(df, key, spec).select(*(groups or []), "h").distinct()
    return rows.groupBy(*(groups or []), level(spec, F.col("h")).alias("level")).agg(F.count("*").alias("n"))


def halving_sketch(df: DataFrame, key: str, k: int, spec: HashSpec, groups: list[str] | None = None) -> DataFrame:
    """(groups, b, stored): the least b with at most k distinct keys below range / 2^b.

    From counts by level, at most 62 for a group, which are gathered in one row: keys at level l
    are below range / 2^b exactly if l >= b.
    """
    groups = groups or []
    gathered = F.collect_list(F.struct("level", "n")).alias("levels")
    levels = halving_levels(df, key, spec, groups)
    levels = levels.groupBy(*groups).agg(gathered) if groups else levels.agg(gathered)
    above = lambda b: F.aggregate(F.filter("levels", lambda x: x.level >= b), F.lit(0).cast("bigint"), lambda s, x: s + x.n)
    steps = F.transform(F.sequence(F.lit(0), F.lit(spec.range.bit_length() + 1)), lambda b: F.struct(b.alias("b"), above(b).alias("stored")))
    best = levels.select(*groups, F.element_at(F.filter(steps, lambda s: s.stored <= k), 1).alias("best"))
    return best.select(*groups, "best.b", "best.stored")


def halving_fold(df: DataFrame, key: str, k: int, spec: HashSpec) -> DataFrame:
    """(b, hs) by one pass with at most k values of state in each partition, then a tree of merges."""
    size = spec.range

    def settle(held: np.ndarray, b: int) -> tuple[np.ndarray, int]:
        held = np.unique(held)
        held = held[held < size >> b] if b else held
        while len(held) > k:
            b += 1
            held = held[held < size >> b]
        return held, b

    def fold(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held, b = np.zeros(0, np.int64), 0
        for batch in batches:
            held, b = settle(np.concatenate([held, batch.column(0).to_numpy()]), b)
        yield pa.RecordBatch.from_pydict({"b": pa.array([b], pa.int32()), "hs": pa.array([held.tolist()], pa.list_(pa.int64()))})

    def merge(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held, b = np.zeros(0, np.int64), 0
        for batch in batches:
            for level_, values in zip(batch.column(0).to_pylist(), batch.column(1), strict=True):
                held, b = settle(np.concatenate([held, np.array(values.values, np.int64)]), max(b, level_))
        yield pa.RecordBatch.from_pydict({"b": pa.array([b], pa.int32()), "hs": pa.array([held.tolist()], pa.list_(pa.int64()))})

    schema = "b int, hs array<bigint>"
    parts = hashed(df, key, spec).select("h").mapInArrow(fold, schema)
    width = max(1, int(df.sparkSession.conf.get("spark.sql.shuffle.partitions")))
    while width > 1:
        width = max(1, width // 16)
        parts = parts.coalesce(width).mapInArrow(merge, schema)
    return parts.coalesce(1).mapInArrow(merge, schema)


def merge_halving(a_b: Column, a_hs: Column, b_b: Column, b_hs: Column, k: int, spec: HashSpec) -> Column:
    """struct(b, hs) of two halving sketches."""
    last = spec.range.bit_length()
    bounds = F.array(*[F.lit(spec.range >> b) for b in range(last + 1)])
    steps = F.sequence(F.greatest(a_b, b_b), F.lit(last))

    def settled(union: Column) -> Column:
        fits = F.filter(steps, lambda b: F.size(F.filter(union, lambda h: h < F.get(bounds, b))) <= k)
        # bound once as the element of an array, so that it is not found anew for each value
        return F.transform(F.array(F.element_at(fits, 1)), lambda b: F.struct(b.alias("b"), F.array_sort(F.filter(union, lambda h: h < F.get(bounds, b))).alias("hs")))[0]

    return F.transform(F.array(F.array_union(a_hs, b_hs)), settled)[0]
