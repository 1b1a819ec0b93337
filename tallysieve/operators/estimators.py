"""Estimators over samples and sketches. Each gives a frame with ``estimate`` beside what it was made of."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from tallysieve.functions.families import fraction, hash_column
from tallysieve.functions.keys import key64
from tallysieve.functions.seeds import HashSpec
from tallysieve.operators.samples import hashed, threshold_sample
from tallysieve.operators.sketches import halving_sketch
from tallysieve.plans.prefilter import bottom_k_prefiltered, until_enough


def estimate_count(sample: DataFrame, p: float, where: Column | None = None) -> DataFrame:
    """Size of the population, or of a selection of it."""
    stored = F.count("*") if where is None else F.count_if(where)
    return sample.agg(stored.alias("stored")).withColumn("estimate", F.col("stored") / F.lit(p))


def estimate_by(sample: DataFrame, groups: list[str], p: float) -> DataFrame:
    return sample.groupBy(*groups).agg(F.count("*").alias("stored")).withColumn("estimate", F.col("stored") / F.lit(p))


def estimate_sum(sample: DataFrame, value: str, p: float, groups: list[str] | None = None) -> DataFrame:
    """Sum, mean (a ratio, so p cancels) and count of a value."""
    total = [F.sum(value).alias("sampled"), F.avg(value).alias("mean"), F.count(value).alias("stored")]
    out = sample.groupBy(*groups).agg(*total) if groups else sample.agg(*total)
    return out.withColumn("estimate", F.col("sampled") / F.lit(p))


def distinct_threshold(df: DataFrame, key: str, p: float, spec: HashSpec, groups: list[str] | None = None) -> DataFrame:
    sample = threshold_sample(df, key, p, spec)
    stored = F.count_distinct("h").alias("stored")
    out = sample.groupBy(*groups).agg(stored) if groups else sample.agg(stored)
    return out.withColumn("estimate", F.col("stored") / F.lit(p))


def bottom_k_estimate(spec: HashSpec, k: int, form: str, stored: Column, kth: Column, next_: Column) -> Column:
    """Distinct count from the k-th value (basic, unbiased) or the one after it (next). With too few keys the sample is all of them."""
    made = {"basic": F.lit(float(k)) / fraction(spec, kth), "unbiased": F.lit(float(k - 1)) / fraction(spec, kth), "next": F.lit(float(k)) / fraction(spec, next_)}[form]
    return F.when(stored < (k + 1 if form == "next" else k), stored.cast("double")).otherwise(made)


def distinct_bottom_k(df: DataFrame, key: str, k: int, spec: HashSpec, form: str = "unbiased", distinct: float | None = None) -> DataFrame:
    """(stored, is_exact, estimate) from the k (form next: k + 1) least distinct hashes; ``distinct`` is a rough count, if there is one."""
    need = k + 1 if form == "next" else k
    least = bottom_k_prefiltered(df, key, need, spec, distinct=distinct)
    out = least.agg(F.count("*").alias("stored"), F.max("h").alias("last"))
    return out.select("stored", (F.col("stored") < need).alias("is_exact"), bottom_k_estimate(spec, k, form, F.col("stored"), F.col("last"), F.col("last")).alias("estimate"))


def distinct_from_sketch(hs: Column, k: int, spec: HashSpec, form: str = "unbiased") -> Column:
    """From a sorted value list of a group, of k values (form next: k + 1)."""
    return bottom_k_estimate(spec, k, form, F.size(hs), F.get(hs, k - 1), F.get(hs, k))


def distinct_halving(df: DataFrame, key: str, k: int, spec: HashSpec, groups: list[str] | None = None) -> DataFrame:
    return halving_sketch(df, key, k, spec, groups).withColumn("estimate", F.pow(F.lit(2.0), "b") * F.col("stored"))


def _least_flags(df: DataFrame, key: str, k: int, spec: HashSpec, member: Column, distinct: float | None) -> DataFrame:
    """(h, inside) of the k least distinct hashes; a key with any row that is a member is inside."""

    def make(cut: float | None) -> DataFrame:
        rows = hashed(df, key, spec)
        if cut is not None:
            rows = rows.where(F.col("h") < F.lit(spec.threshold(cut)))
        return rows.groupBy("h").agg(F.max(member.cast("int")).alias("inside")).orderBy("h").limit(k)

    return until_enough(make, df, key, k, lambda rows: rows.num_rows >= k, distinct=distinct)


def subset_bottom_k(df: DataFrame, key: str, k: int, spec: HashSpec, member: Column, distinct: float | None = None) -> DataFrame:
    """Size of a selection from a bottom-k sample that was taken without it: p is the (k+1)-th fraction."""
    least = _least_flags(df, key, k + 1, spec, member, distinct)
    last = least.agg(F.count("*").alias("n"), F.max("h").alias("last"))
    held = least.crossJoin(F.broadcast(last))  # one row
    kept = held.where((F.col("n") <= k) | (F.col("h") < F.col("last")))
    p = F.when(F.first("n") <= k, F.lit(1.0)).otherwise(fraction(spec, F.first("last")))
    out = kept.agg(F.count("*").alias("stored"), F.coalesce(F.sum("inside"), F.lit(0)).alias("members"), p.alias("p"))
    return out.withColumns({"estimate": F.col("members") / F.col("p"), "all_estimate": F.col("stored") / F.col("p"), "ratio": F.try_divide(F.col("members").cast("double"), F.col("stored").cast("double"))})


def frequency_bottom_k(df: DataFrame, key: str, k: int, spec: HashSpec, member: Column, distinct: float | None = None) -> DataFrame:
    """Share of the keys that are members, over the k least hashes."""
    out = _least_flags(df, key, k, spec, member, distinct).agg(F.count("*").alias("stored"), F.coalesce(F.sum("inside"), F.lit(0)).alias("members"))
    return out.withColumn("estimate", F.try_divide(F.col("members").cast("double"), F.col("stored").cast("double")))


def frequency_halving(df: DataFrame, key: str, k: int, spec: HashSpec, member: Column) -> DataFrame:
    """The same over the values of a halving sketch; its level is found first, so that only keys below it are exchanged."""
    top = halving_sketch(df, key, k, spec).select("b")
    rows = hashed(df, key, spec).crossJoin(F.broadcast(top))  # one row
    below = rows.where(F.col("h") < F.lit(float(spec.range)) / F.pow(F.lit(2.0), "b"))
    out = below.groupBy("h").agg(F.max(member.cast("int")).alias("inside"), F.first("b").alias("b")).agg(F.first("b").alias("b"), F.count("*").alias("stored"), F.coalesce(F.sum("inside"), F.lit(0)).alias("members"))
    return out.withColumn("estimate", F.try_divide(F.col("members").cast("double"), F.col("stored").cast("double")))


def setop_threshold(a: DataFrame, b: DataFrame, key: str, p: float, spec: HashSpec) -> DataFrame:
    """Sizes of intersection, union and differences, Jaccard and containments, from two samples taken apart."""
    take = lambda df, name: threshold_sample(df, key, p, spec).select("h").distinct().withColumn(name, F.lit(1))
    both = take(a, "in_a").join(take(b, "in_b"), "h", "full_outer")
    n_a, n_b, n_ab, n_all = F.count("in_a"), F.count("in_b"), F.count(F.col("in_a") + F.col("in_b")), F.count("h")
    scaled = lambda n, name: (n / F.lit(p)).alias(name)
    share = lambda x, y, name: F.try_divide(x.cast("double"), y.cast("double")).alias(name)
    return both.agg(
        n_ab.alias("stored"), scaled(n_ab, "intersection"), scaled(n_all, "union"), scaled(n_a - n_ab, "only_a"), scaled(n_b - n_ab, "only_b"),
        share(n_ab, n_all, "jaccard"), share(n_ab, n_a, "contained_a"), share(n_ab, n_b, "contained_b"),
    )


def jaccard_bottom_k(a: Column, b: Column, k: int) -> Column:
    """From two sorted value lists: the share of the union's k least values that both lists hold."""
    union = F.slice(F.array_sort(F.array_union(a, b)), 1, k)
    common = F.size(F.array_intersect(union, F.array_intersect(a, b)))
    return F.try_divide(common.cast("double"), F.size(union).cast("double"))


def similar_pairs(sketches: DataFrame, name: str, k: int, least: float, hs: str = "hs") -> DataFrame:
    """(a, b, jaccard) of the pairs of sets whose sketches reach ``least``.

    Such a pair shares ceil(least k) values, so in any order of the values one of the first
    k - ceil(least k) + 1 of each list; only these are joined, those that few sets hold first. What two
    sets share beyond is found from the lists themselves.
    """
    first = max(1, k - -(-int(round(least * k * 1_000_000)) // 1_000_000) + 1)
    post = sketches.select(F.col(name).alias("id"), F.explode(hs).alias("h"))
    held = post.join(post.groupBy("h").agg(F.count("*").alias("m")).where("m > 1"), "h")
    # values of one set alone come first in its order, and no pair shares them
    alone = sketches.select(F.col(name).alias("id"), F.size(hs).alias("n")).join(held.groupBy("id").agg(F.count("*").alias("shared")), "id").select("id", (first - (F.col("n") - F.col("shared"))).alias("most"))
    by = Window.partitionBy("id").orderBy("m", "h")
    rare = held.withColumn("rank", F.row_number().over(by)).join(alone, "id").where(F.col("rank") <= F.col("most")).select("id", "h")
    pairs = rare.alias("x").join(rare.alias("y"), F.expr("x.h = y.h AND x.id < y.id")).select(F.col("x.id").alias("a"), F.col("y.id").alias("b")).distinct()
    left = sketches.select(F.col(name).alias("a"), F.col(hs).alias("ha"))
    right = sketches.select(F.col(name).alias("b"), F.col(hs).alias("hb"))
    return pairs.join(left, "a").join(right, "b").select("a", "b", jaccard_bottom_k(F.col("ha"), F.col("hb"), k).alias("jaccard")).where(F.col("jaccard") >= least)


def median_distinct(df: DataFrame, key: str, k: int, specs: list[HashSpec], form: str = "unbiased", distinct: float | None = None) -> DataFrame:
    """Median of r independent estimates of k values each, in one scan.

    A row that lies below the cut of no function is dropped before anything is exchanged, the
    others give a row for each function below whose cut they lie.
    """
    need = k + 1 if form == "next" else k
    rows = df.select(key64(df, key).alias("x")).where("x IS NOT NULL")
    hashes = [hash_column(s, F.col("x")) for s in specs]

    def make(cut: float | None) -> DataFrame:
        if cut is None:
            values = rows.distinct().select(F.posexplode(F.array(*hashes)).alias("i", "h"))
        else:
            below = [h < F.lit(s.threshold(cut)) for h, s in zip(hashes, specs, strict=True)]
            cuts = F.array(*[F.lit(s.threshold(cut)) for s in specs])
            near = F.filter(F.transform("hs", lambda h, i: F.struct(i.alias("i"), h.alias("h"))), lambda v: v.h < F.get(cuts, v.i))
            # the few keys that are left meet before their hashes are made again, as a column: one generated method for all would be too large
            values = rows.where(reduce(Column.__or__, below)).distinct().select(F.array(*hashes).alias("hs")).select(F.explode(near).alias("v")).select("v.i", "v.h")
        ranked = values.distinct().withColumn("rank", F.row_number().over(Window.partitionBy("i").orderBy("h"))).where(F.col("rank") <= need)
        return ranked.groupBy("i").agg(F.count("*").alias("stored"), F.max("h").alias("last"))

    each = until_enough(make, df, key, k, lambda found: found.num_rows == len(specs) and min(found["stored"].to_pylist()) >= need, distinct=distinct)
    est = each.withColumn("estimate", bottom_k_estimate(specs[0], k, form, F.col("stored"), F.col("last"), F.col("last")))
    return est.agg(F.count("*").alias("r"), F.sum("stored").alias("stored"), F.median("estimate").alias("estimate"))


def median_threshold(df: DataFrame, key: str, p: float, specs: list[HashSpec]) -> DataFrame:
    """Median of r counts of distinct keys below p, in one scan and one aggregate."""
    x = key64(df, key)
    held = df.select(x.alias("x")).where("x IS NOT NULL").distinct()
    counts = held.agg(*[F.count_if(hash_column(s, F.col("x")) < F.lit(s.threshold(p))).alias(f"c{i}") for i, s in enumerate(specs)])
    values = F.array_sort(F.array(*[F.col(f"c{i}") / F.lit(p) for i in range(len(specs))]))
    return counts.select(F.get(values, len(specs) // 2).alias("estimate"), F.lit(len(specs)).cast("bigint").alias("r"))


def builtin_distinct(df: DataFrame, key: str, kind: str) -> DataFrame:
    """Spark's own sketches, as external baselines."""
    made = {"hll_plus": F.approx_count_distinct(key, 0.02), "hll": F.hll_sketch_estimate(F.hll_sketch_agg(key)), "theta": F.theta_sketch_estimate(F.theta_sketch_agg(key)), "exact": F.count_distinct(key)}
    return df.agg(made[kind].cast("double").alias("estimate"))


def rel_err(truth: Column, estimate: Column) -> Column:
    """Signed relative error: positive when the estimate is too low."""
    return (truth - estimate) / truth
