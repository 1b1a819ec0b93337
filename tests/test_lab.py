import numpy as np

from tallysieve import lab
from tallysieve.functions.families import hash_numpy
from tallysieve.functions.seeds import HashSpec


def errors(family, keys, p, seeds, r=1):
    s = lab.Setting(family, r)
    return np.array([1 - lab.trial(s, seed, keys, "threshold", p) / len(keys) for seed in seeds])


def test_two_independent_families_have_rare_large_errors_on_consecutive_keys():
    keys = np.arange(1500)
    made = {f: np.abs(errors(f, keys, 0.548, range(1, 1501))) for f in ("permtab", "mulmodprime", "mulshift")}
    for f in ("mulmodprime", "mulshift"):
        assert made[f].max() >= 1.5 * made["permtab"].max()
        assert np.median(made[f]) <= 0.5 * np.median(made["permtab"])


def test_one_tabulation_sketch_beats_a_median_of_five_on_random_keys():
    keys = np.random.default_rng(5).integers(0, 1 << 32, 5000)
    assert errors("mulmodprime", keys, 0.64, range(1, 301), r=5).std() >= 1.3 * errors("permtab", keys, 0.64, range(1, 301)).std()


def test_laboratory_equals_columns(spark):
    keys = spark.range(500).withColumnRenamed("id", "key")
    made = {(r.family, r.seed): r.estimate for r in lab.trials(spark, keys, "threshold", 0.5, 2, (lab.Setting("permtab"), lab.Setting("mulmodprime"))).collect()}
    specs = [HashSpec.of(f, s) for f in ("permtab", "mulmodprime") for s in (1, 2)]
    for r in lab.native_trials(keys, 0.5, specs).collect():
        assert made[r.family, r.seed] == r.estimate


def test_more_keys_than_a_task_takes_stay_in_blocks(spark, monkeypatch):
    keys = spark.range(3000).selectExpr("id * 7 AS key").union(spark.range(50).selectExpr("id * 7 AS key"))
    settings = (*lab.SINGLE, lab.Setting("mulmodprime", 3), lab.Setting("mulshift", 5))
    for design, size in (("threshold", 0.3), ("bottom_k", 200), ("bottom_k", 5000)):
        read = lambda: {(r.family, r.seed): (r.r, r.n, r.estimate, r.rel_err) for r in lab.trials(spark, keys, design, size, 4, settings).collect()}  # noqa: B023, E731
        want = read()
        with monkeypatch.context() as m:
            m.setattr(lab, "MOST_KEYS", 1000)
            m.setattr(lab, "BLOCK", 400)
            got = read()
        assert len(want) == 28 and got == want


def test_experiments_compare_all_families():
    from tallysieve import workloads

    for _, _, _, settings in workloads.EXPERIMENTS.values():
        assert {s.family for s in settings} == {"permtab", "mixedtab", "mulshift", "mulmodprime", "fastmix"}


def test_fastmix_in_numpy_equals_the_library():
    import struct

    import xxhash

    from tallysieve.functions.families import hash_numpy

    keys = np.array([0, 1, -1, 7, 1 << 40, -(1 << 63), (1 << 63) - 1])
    for seed in (1, 2, 1 << 40):
        first = xxhash.xxh64_intdigest(struct.pack("<q", seed), 42)
        assert hash_numpy(HashSpec.of("fastmix", seed), keys).tolist() == [xxhash.xxh64_intdigest(struct.pack("<q", v), first) >> 3 for v in keys.tolist()]


def test_experiments_run_the_survey_s_trials_unless_told_otherwise(spark, sf_dir, monkeypatch):
    from tallysieve import workloads

    asked = []

    def trials(spark, keys, design, size, count, settings, first_seed=1):
        asked.append(count)
        return spark.createDataFrame([("permtab", 1, 1, 10, 9.0, 0.1)], "family string, r int, seed bigint, n bigint, estimate double, rel_err double")

    monkeypatch.setattr(lab, "trials", trials)
    for name in ("w01_bottom_k_few_trials", "w03_bottom_k_median", "w12_people_single", "w11_grid_single", "ablation_finish", "outliers_beyond_tabulation"):
        workloads.QUERIES[name](spark, sf_dir)
    workloads.experiment("customers", "threshold", lambda n: 0.5, lab.SINGLE, 7)(spark, sf_dir)
    assert asked == [2000, 3000, 5000, 500, 5000, 5000, 7]
    assert (workloads.TRIALS(100_000), workloads.NAMED_TRIALS["w01_bottom_k_few_trials"](150_000)) == (1000, 500)


def test_timed_plans_are_the_same_for_one_function_and_for_five(spark):
    import re

    keys = spark.range(20_000).withColumnRenamed("id", "key")
    specs = lab.specs_of(lab.Setting("mulmodprime", 5), 1, 20_000)
    shape = lambda f: re.findall(r"[A-Z]\w+(?= |\()", f._jdf.queryExecution().sparkPlan().treeString())
    one, five = (lab.timed_frame(keys, "bottom_k", 500, s, 20_000) for s in (specs[:1], specs))
    from tallysieve.functions.families import hash_numpy

    want = [sorted(hash_numpy(s, np.arange(20_000)).tolist())[k - 1] for s, k in zip(specs, [100] * 5)]
    assert five.first().last == max(want) and one.first().last == sorted(hash_numpy(specs[0], np.arange(20_000)).tolist())[499]
    names = lambda f: [x for x in shape(f) if x in ("Generate", "Filter", "Project", "ObjectHashAggregate", "Exchange", "Sort", "Window")]
    assert names(one) == names(five)
    assert lab.specs_of(lab.Setting("mulshift"), 1, 1 << 20)[0].range == 1 << 32


def test_error_statistics_show_successes_apart(spark):
    rows = [("a", e) for e in (0.01, -0.01, 0.5)]
    made = lab.error_stats(spark.createDataFrame(rows, "family string, rel_err double")).first()
    assert abs(made.failure_rate - 1 / 3) < 1e-12 and abs(made.sd_of_successes - 0.01) < 1e-12 and made.sd > 0.2 and made.max_abs == 0.5


def test_floor_sums_count_runs_of_keys_as_hashes_do():
    for keys in (np.arange(30_000), np.r_[np.arange(7, 30_000), np.arange(1 << 40, (1 << 40) + 40_000)], np.arange((1 << 61) - 40_000, (1 << 61) - 1)):
        runs = lab.runs_of(keys)
        assert sum(n for _, n in runs) == len(keys)
        for family, options in (("mulmodprime", {}), ("mulshift", {"variant": "w32"}), ("mulshift", {"variant": "w64"})):
            if options.get("variant") == "w32" and keys[-1] >= 1 << 32:
                continue
            for seed in range(5):
                spec = HashSpec.of(family, seed, **options)
                for p in (1e-4, 0.3, 1.0):
                    assert lab.count_in_runs(spec, runs, spec.threshold(p)) == int((hash_numpy(spec, keys) < spec.threshold(p)).sum())
    assert lab.runs_of(np.arange(0, 90_000, 3)) == lab.runs_of(np.arange(-5, 90_000)) == lab.runs_of(np.zeros(0, np.int64)) == []


def test_keys_in_pieces_give_the_estimates_of_all_at_once(monkeypatch):
    keys = np.sort(np.random.default_rng(3).choice(1 << 50, 5000, replace=False))
    settings = (*lab.REPEATED, lab.Setting("simpletab"), lab.Setting("permtab", 1, (("permuted", "mix"),)))
    whole = [lab.trial_row(s, [1, 2], keys, "threshold", 0.4).tolist() for s in settings]
    monkeypatch.setattr(lab, "CELLS", 1000)
    monkeypatch.setattr(lab, "PIECE", 300)
    assert [lab.trial_row(s, [1, 2], keys, "threshold", 0.4).tolist() for s in settings] == whole


def test_least_values_of_linear_functions_on_runs_are_those_of_sorted_hashes():
    for keys in (np.arange(30_000), np.r_[np.arange(7, 30_000), np.arange(1 << 40, (1 << 40) + 40_000)]):
        runs = lab.runs_of(keys)
        for family, options in (("mulmodprime", {}), ("mulshift", {"variant": "w32"}), ("mulshift", {"variant": "w64"})):
            if options.get("variant") == "w32" and keys[-1] >= 1 << 32:
                continue
            for seed in range(4):
                spec = HashSpec.of(family, seed, **options)
                want = np.sort(hash_numpy(spec, keys))
                assert all(lab.least_in_runs(spec, runs, k) == want[k - 1] for k in (1, 2, 980, len(keys)))


def test_a_value_outside_of_its_window_is_found_all_the_same(spark, monkeypatch):
    monkeypatch.setattr(lab, "MOST_KEYS", 1000)
    monkeypatch.setattr(lab, "BLOCK", 9000)
    keys = spark.range(40_000).withColumnRenamed("id", "key")
    passes = []
    bins = lab._by_bins
    monkeypatch.setattr(lab, "_by_bins", lambda *a: passes.append(len(a[5])) or bins(*a))
    settings = (lab.Setting("permtab"), lab.Setting("mulmodprime", 5), lab.Setting("mulshift"), lab.Setting("fastmix", 3))
    read = lambda: {(r.family, r.seed): r.estimate for r in lab.trials(spark, keys, "bottom_k", 1960, 3, settings).collect()}
    made = read()
    assert not passes  # linear functions by runs of keys, the others within their windows: keys are hashed once
    own = np.arange(40_000)
    assert made == {(s.label, seed): lab.trial(s, seed, own, "bottom_k", 1960) for s in settings for seed in (1, 2, 3)}
    monkeypatch.setattr(lab, "REACH", 0)  # windows of next to nothing
    monkeypatch.setattr(lab, "runs_of", lambda keys: [])
    assert read() == made and passes


def test_an_experiment_makes_its_distinct_keys_once(spark, sf_dir, monkeypatch):
    from tallysieve import workloads

    held = []
    trials = lab.trials
    monkeypatch.setattr(lab, "trials", lambda spark, keys, *a: held.append((keys, keys.storageLevel.useDisk)) or trials(spark, keys, *a))
    made = workloads.experiment("pairs", "threshold", lambda n: 0.043, lab.SINGLE, 2)(spark, sf_dir)
    assert sorted(r.trials for r in made.collect()) == [2] * 5
    (keys, kept), = held
    assert kept and not keys.storageLevel.useDisk  # kept while it is read, given back after


def test_least_values_of_many_linear_functions_are_found_together(monkeypatch):
    exact = []
    one = lab.least_in_runs
    monkeypatch.setattr(lab, "least_in_runs", lambda *a: exact.append(a) or one(*a))
    for runs in ([(0, 30_000)], [(j * 10**6 + 7, 9_000 + j) for j in range(12)], [(j << 40, 10_000) for j in range(5)], [((1 << 61) - 40_001, 40_000)]):
        keys = np.concatenate(list(lab.keys_of_runs(runs, 9_000)))
        assert lab.runs_of(keys) == runs
        for family, options in (("mulmodprime", {}), ("mulshift", {"variant": "w32"}), ("mulshift", {"variant": "w64"})):
            if options.get("variant") == "w32" and keys[-1] >= 1 << 32:
                continue
            specs = [HashSpec.of(family, seed, **options) for seed in range(6)]
            for k in (1, 2, 980, len(keys)):
                assert lab.leasts_in_runs(specs, runs, k) == [np.sort(hash_numpy(s, keys))[k - 1] for s in specs]
    assert not exact
    # where fractions cannot tell, exact sums do
    monkeypatch.setattr(lab, "PARTS", 1 << 24)
    spec = HashSpec.of("mulmodprime", 3)
    assert lab.leasts_in_runs([spec], [(0, 30_000)], 980) == [np.sort(hash_numpy(spec, np.arange(30_000)))[979]] and exact


def test_seeds_are_dealt_to_tasks_where_keys_lie_in_runs_with_gaps(spark, monkeypatch):
    from pyspark.sql import functions as F

    monkeypatch.setattr(lab, "MOST_KEYS", 1000)
    monkeypatch.setattr(lab, "BLOCK", 90_000)

    def refuse(*a):
        raise AssertionError("keys of runs need not be read for each function")

    monkeypatch.setattr(lab, "_block_windows", refuse)
    keys = spark.range(30_000).select(F.explode(F.sequence(F.lit(0), F.lit(11))).alias("j"), "id").select((F.col("j").cast("bigint") * 1_000_000 + F.col("id")).alias("key"))
    own = np.sort((np.arange(12)[:, None] * 1_000_000 + np.arange(30_000)[None, :]).ravel())
    for design, size in (("bottom_k", 17_640), ("threshold", 0.64)):
        made = {(r.family, r.seed): r.estimate for r in lab.trials(spark, keys, design, size, 3, lab.REPEATED).collect()}
        assert made == {(s.label, seed): lab.trial(s, seed, own, design, size) for s in lab.REPEATED for seed in (1, 2, 3)}
