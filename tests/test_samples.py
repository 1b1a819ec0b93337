import numpy as np
from pyspark.sql import functions as F

from tallysieve.functions.families import hash_numpy
from tallysieve.functions.seeds import HashSpec
from tallysieve.operators import bounds, estimators, samples, sketches
from tallysieve.plans import prefilter

SPEC = HashSpec.of("permtab", 11)


def frame(spark, keys):
    return spark.createDataFrame([(k,) for k in keys], "key bigint")


def least(keys, k):
    return sorted({int(h) for h in hash_numpy(SPEC, np.array(sorted(set(keys)), np.int64))})[:k]


def test_bottom_k_forms_agree(spark):
    keys = list(range(3000)) + list(range(0, 3000, 3)) + [None]
    df = frame(spark, keys)
    want = least([k for k in keys if k is not None], 50)
    assert [r.h for r in samples.bottom_k(df, "key", 50, SPEC).collect()] == want
    assert sorted(r.h for r in prefilter.bottom_k_prefiltered(df, "key", 50, SPEC).collect()) == want
    assert sorted(r.h for r in prefilter.bottom_k_ranged(df, "key", 50, SPEC).collect()) == want
    assert sketches.bottom_k_stream(df.repartition(3), "key", 50, SPEC).first().hs == want


def test_empty_and_few_keys(spark):
    row = estimators.distinct_bottom_k(frame(spark, []), "key", 5, SPEC).first()
    assert (row.stored, row.is_exact, row.estimate) == (0, True, 0.0)
    row = estimators.distinct_bottom_k(frame(spark, [4, 4, 4, None]), "key", 5, SPEC).first()
    assert (row.stored, row.is_exact, row.estimate) == (1, True, 1.0)


def test_merge_is_that_of_the_union(spark):
    rng = np.random.default_rng(1)
    for _ in range(3):
        a, b = rng.integers(0, 500, 200).tolist(), rng.integers(0, 500, 200).tolist()
        both = spark.createDataFrame([("a", k) for k in a] + [("b", k) for k in b], "g string, key bigint")
        parts = sketches.sketch_by(both, ["g"], "key", 20, SPEC).withColumn("all", F.lit(1))
        assert sketches.merge_sketches(parts, ["all"], 20).first().hs == least(a + b, 20)


def test_jaccard_example(spark):
    row = spark.range(1).select(estimators.jaccard_bottom_k(F.array(*map(F.lit, (1, 3, 5))), F.array(*map(F.lit, (3, 4, 5))), 3).alias("j")).first()
    assert abs(row.j - 1 / 3) < 1e-12


def test_halving_by_levels_equals_fold(spark):
    df = frame(spark, list(range(700)))
    a = sketches.halving_sketch(df, "key", 30, SPEC).first()
    b = sketches.halving_fold(df.repartition(5), "key", 30, SPEC).first()
    assert (a.b, a.stored) == (b.b, len(b.hs)) and len(b.hs) <= 30


def test_threshold_identities(spark):
    df = frame(spark, list(range(2000)))
    whole = samples.threshold_sample(df, "key", 0.3, SPEC)
    assert samples.shrink(whole, SPEC, 0.1).count() == samples.threshold_sample(df, "key", 0.1, SPEC).count()
    est = estimators.distinct_bottom_k(df, "key", 200, SPEC).first().estimate
    assert abs(est - 2000) / 2000 < 0.25
    row = estimators.subset_bottom_k(df, "key", 200, SPEC, F.col("key") < 1000).first()
    direct = estimators.frequency_bottom_k(df, "key", 200, SPEC, F.col("key") < 1000).first()
    assert row.members == direct.members and row.stored == direct.stored == 200


def test_unbiased_sums_of_priority_samples(spark):
    df = spark.createDataFrame([(i, float(i % 7 + 1)) for i in range(400)], "key bigint, w double")
    truth = sum(i % 7 + 1 for i in range(400))
    est = [samples.priority_sample(df, "key", "w", 100, HashSpec.of("permtab", s)).agg(F.sum("estimate")).first()[0] for s in range(5)]
    assert abs(np.mean(est) - truth) / truth < 0.1


def test_bounds():
    assert round(bounds.reps_for(2.0**-20), 1) == 166.4 and round(bounds.space_median(1, 2.0**-20), 1) == 665.4
    assert round(bounds.space_random(1, 2.0**-20), 1) == 43.7 and bounds.space_chebyshev(1, 2.0**-20) == 2**20
    low, high = bounds.interval(100, 3000, 0.01)
    assert low < 100 < high


def test_sketches_of_other_functions_are_refused(spark):
    import pytest

    other = HashSpec.of("permtab", 12)
    df = spark.createDataFrame([("a", 1), ("a", 2), ("b", 2), ("b", 3), ("c", None)], "g string, key bigint")
    mine, theirs = sketches.sketch_table(df, ["g"], "key", 8, SPEC), sketches.sketch_table(df, ["g"], "key", 8, other)
    pair = mine.where("g = 'a'").selectExpr("sketch AS a").crossJoin(mine.where("g = 'b'").selectExpr("sketch AS b"))
    row = pair.select(sketches.merge_pair(F.col("a"), F.col("b")).alias("m"), sketches.jaccard_pair(F.col("a"), F.col("b")).alias("j")).first()
    assert row.m.hs == least([1, 2, 3], 8) and row.m.n_stored == 3 and row.m.is_exact and abs(row.j - 1 / 3) < 1e-12
    bad = mine.where("g = 'a'").selectExpr("sketch AS a").crossJoin(theirs.where("g = 'b'").selectExpr("sketch AS b"))
    for made in (sketches.merge_pair, sketches.jaccard_pair):
        with pytest.raises(Exception, match="different hash functions"):
            bad.select(made(F.col("a"), F.col("b")).alias("m")).collect()
    whole = sketches.merge_sketch_table(mine.withColumn("all", F.lit(1)), ["all"]).first()
    assert whole.sketch.hs == least([1, 2, 3], 8) and whole.sketch.seed == 11
    with pytest.raises(Exception, match="different hash functions"):
        sketches.merge_sketch_table(mine.unionByName(theirs).withColumn("all", F.lit(1)), ["all"]).collect()


def test_prefiltered_estimates_equal_the_plain_ones(spark, monkeypatch):
    df = frame(spark, list(range(4000)) + list(range(0, 4000, 2)))
    specs = [HashSpec.of("mulmodprime", s) for s in (1, 2, 3)]
    run = lambda: [
        tuple(estimators.distinct_bottom_k(df, "key", 100, SPEC).first()), tuple(estimators.subset_bottom_k(df, "key", 100, SPEC, F.col("key") < 900).first()),
        tuple(estimators.frequency_bottom_k(df, "key", 100, SPEC, F.col("key") < 900).first()), tuple(estimators.median_distinct(df, "key", 40, specs).first()),
    ]
    cut = run()
    monkeypatch.setattr(prefilter, "MOST_LOOKED_AT", 0)
    assert run() == cut
    # a pilot count that is far too high only costs another look
    monkeypatch.undo()
    assert estimators.distinct_bottom_k(df, "key", 100, SPEC, distinct=1e6).first().estimate == cut[0][2]


def test_plans_of_halving_and_medians(spark, sf_dir):
    lines = spark.read.parquet(f"{sf_dir}/lineitem.parquet")
    plan = estimators.distinct_halving(lines, "l_orderkey", 64, SPEC)._jdf.queryExecution().executedPlan().toString()
    assert "Join" not in plan and "Python" not in plan
    rows = estimators.median_distinct(lines, "l_orderkey", 10, [HashSpec.of("mulmodprime", s) for s in range(5)])
    assert "LocalTableScan" in rows._jdf.queryExecution().executedPlan().toString()  # the few values that the cut let through


def test_halving_by_groups(spark):
    df = spark.createDataFrame([(g, k) for g, n in (("a", 500), ("b", 3)) for k in range(n)], "g string, key bigint")
    got = {r.g: (r.b, r.stored) for r in sketches.halving_sketch(df, "key", 20, SPEC, ["g"]).collect()}
    one = sketches.halving_sketch(df.where("g = 'a'"), "key", 20, SPEC).first()
    assert got == {"a": (one.b, one.stored), "b": (0, 3)} and one.stored <= 20
    assert tuple(sketches.halving_sketch(df.limit(0), "key", 20, SPEC).first()) == (0, 0)


def test_queue_updates_by_a_plain_queue(spark):
    import heapq

    keys = list(range(3000))
    hashes = hash_numpy(SPEC, np.array(keys, np.int64)).tolist()
    queue, count = [], 0
    for h in hashes:
        if len(queue) < 50 or h < -queue[0]:
            count += 1
            heapq.heappush(queue, -h) if len(queue) < 50 else heapq.heapreplace(queue, -h)
    row = sketches.bottom_k_stream(frame(spark, keys).repartitionByRange(1, "key").sortWithinPartitions("key"), "key", 50, SPEC).first()
    assert row.updates == count and abs(count - bounds.expected_updates(3000, 50)) < 0.3 * count


def test_similar_pairs_lose_none(spark):
    rng = np.random.default_rng(3)
    common = rng.integers(0, 1 << 40, 60)
    rows = [(i, sorted({*rng.choice(common, 40, replace=False).tolist(), *rng.integers(0, 1 << 40, 12).tolist()})[:32]) for i in range(60)]
    rows += [(100 + i, rows[i][1][:-2] + [1 << 41, (1 << 41) + i]) for i in range(20)]
    got = {(r.a, r.b): r.jaccard for r in estimators.similar_pairs(spark.createDataFrame(rows, "id bigint, hs array<bigint>"), "id", 32, 0.5).collect()}
    want = {}
    for a, x in rows:
        for b, y in rows:
            union = sorted({*x, *y})[:32]
            j = len({*union} & {*x} & {*y}) / len(union)
            if a < b and j >= 0.5:
                want[a, b] = j
    assert want and got == want


def test_failures_obey_the_bounds(spark, sf_dir):
    from tallysieve import workloads

    rows = workloads.failure_against_bounds(spark, sf_dir, 400).collect()
    assert len(rows) == 18
    for r in rows:
        assert r.failure_rate <= r.bound + 0.03 and r.covered >= 0.94


def test_tables_of_bounds_come_from_lineitem(spark, sf_dir):
    from tallysieve import workloads
    from tallysieve.sources.tables import table

    flags = {r[0] for r in table(spark, sf_dir, "lineitem").select("l_returnflag").distinct().collect()}
    for name in ("bounds_table", "tails_table"):
        assert {r.flag for r in workloads.QUERIES[name](spark, sf_dir).collect()} == flags
    keys = table(spark, sf_dir, "lineitem").select("l_orderkey").distinct().count()
    assert {(r.c, r["keys"], r.stored_bytes) for r in workloads.QUERIES["table_memory"](spark, sf_dir).collect()} == {(8, keys, 8 * keys), (4, keys, 8 * keys)}
