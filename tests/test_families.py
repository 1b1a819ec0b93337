import numpy as np
import pytest
from pyspark.sql import functions as F

from tallysieve.functions.families import hash_column, hash_numpy
from tallysieve.functions.seeds import PRIME, HashSpec, coefficients, mulmod, permutation, repeat, require_same, table_bytes
from tallysieve.functions.sql_surface import register_functions

EDGES = [0, 1, 255, 256, 65535, 65536, 1 << 31, (1 << 32) - 1, (1 << 60) + 12345, (1 << 61) - 2, (1 << 61) - 1, (1 << 63) - 1, -1]
SPECS = [
    HashSpec.of("simpletab", 3), HashSpec.of("permtab", 3), HashSpec.of("permtab", 3, permuted="low"), HashSpec.of("permtab", 3, permuted="mix"), HashSpec.of("mixedtab", 3),
    HashSpec.of("permtab", 3, c=4), HashSpec.of("mulmodprime", 3), HashSpec.of("poly", 3, degree=4), HashSpec.of("mulshift", 3, variant="w64"), HashSpec.of("mulshift", 3, variant="w32"), HashSpec.of("digest", 3), HashSpec.of("fastmix", 3),
]


@pytest.mark.parametrize("spec", SPECS, ids=lambda s: s.to_json())
def test_columns_equal_numpy(spark, spec):
    keys = [k for k in EDGES if not (spec.option("variant", "") == "w32" and not 0 <= k < 1 << 32)]
    rows = spark.createDataFrame([(k,) for k in keys], "key bigint").select("key", hash_column(spec, F.col("key")).alias("h")).collect()
    got = {r.key: r.h for r in rows}
    assert [got[k] for k in keys] == hash_numpy(spec, np.array(keys, np.int64)).tolist()
    assert all(0 <= h < spec.range for h in got.values())


def test_products_by_python_integers():
    a, b = coefficients(HashSpec.of("mulmodprime", 9), 2, PRIME)
    keys = np.array([k for k in EDGES if k >= 0], np.int64)
    assert hash_numpy(HashSpec.of("mulmodprime", 9), keys).tolist() == [(a * int(k) + b) % PRIME for k in keys]
    wide = coefficients(HashSpec.of("mulshift", 9), 2, 1 << 128)
    assert hash_numpy(HashSpec.of("mulshift", 9, variant="w64"), keys).tolist() == [((wide[0] * int(k) + wide[1]) % (1 << 128)) >> 67 for k in keys]
    x = np.array([PRIME - 1, 12345678901234567, 1], np.uint64)
    assert mulmod(x, x).tolist() == [int(v) * int(v) % PRIME for v in x]


def test_wide_keys_are_refused_by_the_narrow_scheme(spark):
    with pytest.raises(Exception, match="below 2\\^32"):
        spark.createDataFrame([(1 << 32,)], "key bigint").select(hash_column(HashSpec.of("mulshift", 1), F.col("key"))).collect()


def test_specs_and_tables():
    assert sorted(permutation("permtab", 1, 8).tolist()) == list(range(256))
    assert (table_bytes(8, 8), table_bytes(4, 16)) == (18_432, 2_621_440)
    spec = HashSpec.of("permtab", 5, permuted="mix")
    assert HashSpec.from_json(spec.to_json()) == spec and len({s.seed for s in repeat(spec, 5)}) == 5
    with pytest.raises(ValueError):
        require_same(spec, HashSpec.of("permtab", 6))


def test_native_plan_has_no_python_and_sql_surface_agrees(spark):
    spec = HashSpec.of("permtab", 3)
    register_functions(spark, spec)
    frame = spark.range(100).selectExpr("id", "hs_permtab(id) AS a", "hs_hash_arrow(id) AS b", "hs_in_sample(id, 0.5) AS s").withColumn("c", hash_column(spec, F.col("id")))
    rows = frame.collect()
    assert all(r.a == r.b == r.c and r.s == (r.a < spec.threshold(0.5)) for r in rows)
    plan = spark.range(10).select(hash_column(spec, F.col("id")).alias("h"))._jdf.queryExecution().executedPlan().toString()
    assert "Python" not in plan and "split(" not in plan


def test_tabulation_and_table_filling_by_python_integers():
    from tallysieve.functions.seeds import draw, polynomial_values, polynomial_values_many

    for family, seed in (("permtab", 3), ("mixedtab", 8)):
        held = [draw(family, seed, "table", i, PRIME) for i in range(101)]
        want = [sum(c * pow(x, i, PRIME) for i, c in enumerate(held)) % PRIME for x in (1, 2, 300, 9000)]
        assert polynomial_values(family, seed, 9000)[[0, 1, 299, 8999]].tolist() == want
        assert polynomial_values_many(family, [1, seed], 9000)[1, [0, 1, 299, 8999]].tolist() == want
    for c, bits in ((8, 8), (4, 16)):
        spec = HashSpec.of("permtab", 5, c=c)
        words = polynomial_values("permtab", 5, (c + 1) << bits).reshape(c + 1, -1).tolist()
        order = permutation("permtab", 5, bits).tolist()
        for key in (0, 1, 77_777, (1 << 63) - 1):
            h = 0
            for i in range(c):
                h ^= words[i][key >> bits * i & (1 << bits) - 1]
            top = h >> 61 - bits
            h = h & (1 << 61 - bits) - 1 | order[top] << 61 - bits
            assert hash_numpy(spec, np.array([key], np.int64)).tolist() == [h]


@pytest.mark.parametrize("spec", [s for s in SPECS if s.family not in ("digest", "poly")], ids=lambda s: s.to_json())
def test_many_functions_at_once(spec):
    from tallysieve.functions.families import hash_numpy_many

    keys = np.array([*range(600), *([] if spec.option("variant", "") == "w32" else EDGES[6:])], np.int64)
    specs = repeat(spec, 4)
    assert (hash_numpy_many(specs, keys) == np.stack([hash_numpy(s, keys) for s in specs])).all()


def test_stored_random_values_are_one_for_each_key(spark, tmp_path):
    from tallysieve.functions.families import ideal_assign

    made = ideal_assign(spark.range(4000).selectExpr("id % 2000 AS key").union(spark.sql("SELECT CAST(NULL AS BIGINT)")), "key", 3, str(tmp_path / "ideal"))
    h = np.array([r.h for r in made.collect()])
    assert len(h) == 2000 and made.count() == 2000 and 0 <= h.min() and h.max() < 1 << 61 and abs((h < 1 << 60).mean() - 0.5) < 0.05


def test_doubles_and_booleans_as_keys(spark):
    import hashlib

    from tallysieve.functions.keys import key64

    rows = spark.createDataFrame([(1.5, True), (-0.25, None), (None, False)], "d double, b boolean")
    digest = lambda t: int(hashlib.md5(t.encode()).hexdigest()[:15], 16)
    assert [r.k for r in rows.select(key64(rows, "d").alias("k")).collect()] == [digest("1.5"), digest("-0.25"), None]
    assert [r.k for r in rows.select(key64(rows, "d", "b").alias("k")).collect()] == [digest("1.5\x1ftrue"), None, None]


def test_sql_functions_of_sketches(spark):
    spec = HashSpec.of("permtab", 3)
    register_functions(spark, spec)
    assert spark.sql("SELECT hs_jaccard(array(1L, 3L, 5L), array(3L, 4L, 5L), 3) AS j").first().j == 1 / 3
    assert [tuple(r) for r in spark.sql("SELECT * FROM hs_rows(array(4L, 9L))").collect()] == [(1, 4), (2, 9)]
    least = spark.range(300).selectExpr("hs_bottom_64(hs_permtab(id)) AS hs").first().hs
    assert least == sorted(hash_numpy(spec, np.arange(300)).tolist())[:64]
