"""SQL functions for a session: native bodies, and a numpy form for comparison."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F

from tallysieve.functions.families import hash_numpy, tabulation_parts
from tallysieve.functions.seeds import HashSpec


def permtab_sql(spec: HashSpec, x: str = "x") -> str:
    """Tabulation with a permutation finish as Spark SQL text."""
    parts = tabulation_parts(spec)
    bits, low = parts["bits"], (1 << parts["bits"]) - 1
    pick = lambda table, at: f"get(cast(split('{','.join(map(str, table.tolist()))}', ',') AS array<bigint>), cast({at} & {low} AS int))"
    word = " ^ ".join(pick(t, f"shiftrightunsigned({x}, {bits * i})") for i, t in enumerate(parts["first"]))
    finish = pick(parts["finish"], f"shiftrightunsigned(w, {parts['shift']})")
    return f"transform(array({word}), w -> w ^ {finish})[0]"


def register_functions(spark: SparkSession, spec: HashSpec) -> None:
    """hs_permtab(x), hs_in_sample(x, p), hs_jaccard(a, b, k); hs_hash_arrow(x) by numpy; hs_rows(hs), a
    table of a sketch's values; hs_bottom_64(h), an aggregate of the 64 least distinct values."""
    spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION hs_permtab(x BIGINT) RETURNS BIGINT RETURN {permtab_sql(spec)}")
    spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION hs_in_sample(x BIGINT, p DOUBLE) RETURNS BOOLEAN RETURN hs_permtab(x) < CAST(p * {spec.range}D AS BIGINT)")
    union = "slice(array_sort(array_union(a, b)), 1, k)"
    spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION hs_jaccard(a ARRAY<BIGINT>, b ARRAY<BIGINT>, k INT) RETURNS DOUBLE RETURN try_divide(CAST(size(array_intersect({union}, array_intersect(a, b))) AS DOUBLE), CAST(size({union}) AS DOUBLE))")
    spark.udf.register("hs_hash_arrow", arrow_hash(spec))
    spark.udf.register("hs_bottom_64", bottom_k_agg(64))
    spark.udtf.register("hs_rows", SketchRows)


def arrow_hash(spec: HashSpec):
    @F.pandas_udf("bigint")
    def hashed(x: pd.Series) -> pd.Series:
        return pd.Series(hash_numpy(spec, x.to_numpy("int64")))

    return hashed


def bottom_k_agg(k: int):
    """The k least distinct values of a group, as an aggregate function; a group's values meet in one
    task, so for groups that may be large use ``sketches.sketch_by``."""

    @F.pandas_udf("array<bigint>")
    def least(h: pd.Series) -> np.ndarray:
        return np.unique(h.dropna().to_numpy("int64"))[:k]

    return least


@F.udtf(returnType="rank int, h bigint")
class SketchRows:
    """The values of a sketch as rows, in order."""

    def eval(self, hs: list[int]):
        for i, h in enumerate(hs or [], 1):
            yield i, h
