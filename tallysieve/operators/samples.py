"""Sample designs: by threshold, bottom-k, shrinking, coordinated over tables, by trajectory.

A sample is rows of the input with their hash ``h``. Whether a key is in depends on its hash
alone, so samples that were taken apart agree, and no exchange is needed to take them.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from tallysieve.functions.families import fraction, hash_column
from tallysieve.functions.keys import key64
from tallysieve.functions.seeds import HashSpec


def hashed(df: DataFrame, key: str | list[str], spec: HashSpec, name: str = "h") -> DataFrame:
    """The rows with a hash of their key; rows without a key are left out."""
    names = [key] if isinstance(key, str) else list(key)
    return df.where(F.greatest(F.lit(0), *[df[n].isNull().cast("int") for n in names]) == 0).withColumn(name, hash_column(spec, key64(df, *names)))


def bernoulli_sample(df: DataFrame, p: float, seed: int) -> DataFrame:
    """Rows kept by independent coins: the baseline without coordination."""
    return df.where(F.rand(seed) < p)


def threshold_sample(df: DataFrame, key: str | list[str], p: float, spec: HashSpec) -> DataFrame:
    """Rows whose key hashes below p: a filter over the scan, no exchange."""
    return hashed(df, key, spec).where(F.col("h") < F.lit(spec.threshold(p)))


def threshold_for_size(n: float, k: float) -> float:
    return min(1.0, k / n) if n > 0 else 1.0


def shrink(sample: DataFrame, spec: HashSpec, new_p: float) -> DataFrame:
    """A sample for a smaller p from one already taken."""
    return sample.where(F.col("h") < F.lit(spec.threshold(new_p)))


def bottom_k(df: DataFrame, key: str, k: int, spec: HashSpec, below: float | None = None) -> DataFrame:
    """(h, key) of the k distinct keys of least hash; ties by key. ``below`` drops keys that cannot be among them first."""
    rows = hashed(df, key, spec).select("h", key)
    if below is not None:
        rows = rows.where(F.col("h") < F.lit(spec.threshold(below)))
    return rows.distinct().orderBy("h", key).limit(k)


def bottom_k_by(df: DataFrame, groups: list[str], key: str, k: int, spec: HashSpec) -> DataFrame:
    """(groups, h, key): the bottom-k sample of each group.

    The rank is cut inside the window operator before the exchange where k is at most
    spark.sql.optimizer.windowGroupLimitThreshold, so a task sends k rows of a group at most.
    """
    rows = hashed(df, key, spec).select(*groups, "h", key).distinct()
    by = Window.partitionBy(*groups).orderBy("h", key)
    return rows.withColumn("rank", F.row_number().over(by)).where(F.col("rank") <= k).drop("rank")


def cosample(tables: dict[str, tuple[DataFrame, str]], p: float, spec: HashSpec) -> dict[str, DataFrame]:
    """Samples of several tables by the same function of a shared key: their join is the sample of the join."""
    return {name: threshold_sample(df, key, p, spec) for name, (df, key) in tables.items()}


def trajectory_sample(df: DataFrame, key: str, order: list[str], p: float, spec: HashSpec) -> DataFrame:
    """All rows of the sampled keys, with their place on the key's path. Only survivors are sorted."""
    by = Window.partitionBy(key).orderBy(*order)
    return threshold_sample(df, key, p, spec).drop("h").withColumn("step", F.row_number().over(by).cast("bigint"))


def priority_sample(df: DataFrame, key: str, weight: str, k: int, spec: HashSpec) -> DataFrame:
    """Weighted sample: the k rows of highest weight / u. ``estimate`` is the greater of weight and
    the (k+1)-th priority, and its sums are unbiased for sums of weights. Keys must be distinct."""
    u = fraction(spec, F.col("h"))
    ranked = hashed(df, key, spec).where(F.col(weight) > 0).withColumn("priority", F.col(weight).cast("double") / u).orderBy(F.desc("priority"), key).limit(k + 1)
    last = ranked.agg(F.count("*").alias("n"), F.min("priority").alias("tau"))
    tau = F.when(F.col("n") > k, F.col("tau")).otherwise(F.lit(0.0))
    kept = ranked.crossJoin(F.broadcast(last.select(tau.alias("tau"))))  # one row
    return kept.where(F.col("priority") > F.col("tau")).withColumn("estimate", F.greatest(F.col(weight).cast("double"), F.col("tau"))).drop("h")


def level(spec: HashSpec, h: Column) -> Column:
    """How often the threshold can be halved with h still below it (0: h is in the upper half)."""
    bits = spec.range.bit_length() - 1
    if spec.range == 1 << bits:
        return F.when(h == 0, F.lit(bits)).otherwise(F.lit(bits) - F.length(F.bin(h))).cast("int")
    steps = F.array(*[F.lit(spec.range >> b) for b in range(1, bits + 2)])
    return F.size(F.filter(steps, lambda t: h < t))
