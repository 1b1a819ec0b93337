"""Queries over the given tables: every family, sample, estimator, baseline, measure and experiment,
and, where SQL can say the same, the DuckDB text that checks it with the same functions."""

from __future__ import annotations

import math
import uuid
from collections.abc import Callable

from pyspark import StorageLevel
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from tallysieve import lab
from tallysieve.functions.duck import hash_sql, text_key_sql
from tallysieve.functions.families import hash_column, ideal_assign
from tallysieve.functions.keys import key64, text_key
from tallysieve.functions.seeds import HashSpec, repeat, table_bytes
from tallysieve.operators import bounds as bd
from tallysieve.operators import estimators as es
from tallysieve.operators import samples as sm
from tallysieve.operators import sketches as sk
from tallysieve.plans import prefilter
from tallysieve.sources.tables import file_stream, forget, key_list, key_set, shared_folder, table
from tallysieve.streaming import sketch_streams as st

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
ORACLES: dict[str, str] = {}

PERM = HashSpec.of("permtab", 20240101)
FAMILIES = {
    "simpletab": HashSpec.of("simpletab", 7),
    "permtab": PERM,
    "permtab_low": HashSpec.of("permtab", 7, permuted="low"),
    "permtab_mix": HashSpec.of("permtab", 7, permuted="mix"),
    "mixedtab": HashSpec.of("mixedtab", 7),
    "mulmodprime": HashSpec.of("mulmodprime", 7),
    "mulshift": HashSpec.of("mulshift", 7, variant="w32"),
    "poly_small": HashSpec.of("poly", 7, degree=3),
    "digest": HashSpec.of("digest", 7),
    "digest_sha2": HashSpec.of("digest", 7, algo="sha2"),
}
U = f"(h + 1)::DOUBLE / {PERM.range}::DOUBLE"


def query(name: str, sql: str | None = None) -> Callable[[Query], Query]:
    def add(f: Query) -> Query:
        QUERIES[name] = f
        if sql:
            ORACLES[name] = sql
        return f

    return add


def as_text(values: str) -> Column:
    """A list of values as text, which both engines write alike."""
    return F.array_join(F.col(values).cast("array<string>"), ",").alias("hs")


def hashed_sql(rows: str, key: str, spec: HashSpec = PERM, columns: str = "*") -> str:
    """A FROM item: rows with their hash h."""
    return f"(SELECT {columns}, {hash_sql(spec, key)} AS h FROM {rows} WHERE {key} IS NOT NULL)"


# --- families ---------------------------------------------------------------------------


def _family_query(spec: HashSpec) -> Query:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        keys = table(spark, sf_dir, "orders").select(F.col("o_orderkey").alias("key"))
        return keys.withColumn("h", hash_column(spec, F.col("key")))

    return run


for _name, _spec in FAMILIES.items():
    query(f"hash_{_name}", f"SELECT o_orderkey AS key, {hash_sql(_spec, 'o_orderkey')} AS h FROM orders")(_family_query(_spec))
for _name, _spec in {"mulshift_w64": HashSpec.of("mulshift", 7, variant="w64"), "poly_100": HashSpec.of("poly", 7)}.items():
    query(f"hash_{_name}", f"SELECT o_orderkey AS key, {hash_sql(_spec, 'o_orderkey')} AS h FROM orders")(_family_query(_spec))
for _name, _spec in {"fastmix": HashSpec.of("fastmix", 7), "fastmix_32": HashSpec.of("fastmix", 7, bits=32)}.items():
    query(f"hash_{_name}")(_family_query(_spec))


@query("hash_permtab_c4")
def hash_permtab_c4(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _family_query(HashSpec.of("permtab", 7, c=4))(spark, sf_dir)


@query("hash_ideal")
def hash_ideal(spark: SparkSession, sf_dir: str) -> DataFrame:
    return ideal_assign(table(spark, sf_dir, "orders"), "o_orderkey", 7, shared_folder(spark, "ideal"))


@query("text_keys", f"SELECT DISTINCT p_type, {text_key_sql('p_type')} AS key FROM part")
def text_keys(spark: SparkSession, sf_dir: str) -> DataFrame:
    return table(spark, sf_dir, "part").select("p_type", text_key(F.col("p_type")).alias("key")).distinct()


@query("key64_types", f"""SELECT o_orderkey, epoch_us(o_orderdate) AS by_time, {text_key_sql('o_orderdate::DATE::VARCHAR')} AS by_day, {text_key_sql('o_totalprice::DECIMAL(18,2)::VARCHAR')} AS by_price,
    {text_key_sql('o_orderstatus')} AS by_text, {text_key_sql("(o_custkey::VARCHAR || chr(31) || o_orderstatus)")} AS by_pair, o_custkey::BIGINT AS by_number FROM orders""")
def key64_types(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Keys of times, dates, decimals, texts, integers and pairs."""
    rows = table(spark, sf_dir, "orders").withColumns({"day": F.col("o_orderdate").cast("date"), "price": F.col("o_totalprice").cast("decimal(18,2)")})
    made = {"by_time": ["o_orderdate"], "by_day": ["day"], "by_price": ["price"], "by_text": ["o_orderstatus"], "by_pair": ["o_custkey", "o_orderstatus"], "by_number": ["o_custkey"]}
    return rows.select("o_orderkey", *[key64(rows, *names).alias(name) for name, names in made.items()])


@query("key_lists", "SELECT kind, count(*) AS n, sum(o_orderkey)::BIGINT AS total FROM orders, (VALUES ('csv'), ('json')) AS k(kind) GROUP BY kind")
def key_lists(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Keys written as CSV and as JSON, and read back."""
    keys = table(spark, sf_dir, "orders").select(F.col("o_orderkey").alias("key"))
    out = []
    for kind in ("csv", "json"):
        path = shared_folder(spark, f"keys-{kind}")
        getattr(keys.write, kind)(path)
        out.append(key_list(spark, path, kind).agg(F.count("*").alias("n"), F.sum("key").alias("total")).select(F.lit(kind).alias("kind"), "n", "total"))
    return out[0].unionByName(out[1])


# --- samples and estimators -------------------------------------------------------------

P = 0.1
T = PERM.threshold(P)
LINES = hashed_sql("lineitem", "l_orderkey", columns="l_orderkey, l_partkey, l_linenumber, l_returnflag, l_quantity")
LEAST = f"(SELECT DISTINCT h FROM {LINES})"


@query("bernoulli_poll")
def bernoulli_poll(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The baseline without coordination: share of lines with flag R, from independent coins."""
    rows = sm.bernoulli_sample(table(spark, sf_dir, "lineitem"), P, 11)
    return rows.agg(F.count("*").alias("stored"), F.avg((F.col("l_returnflag") == "R").cast("double")).alias("share"))


@query("threshold_sample", f"SELECT l_orderkey, l_linenumber, h FROM {LINES} WHERE h < {T}")
def threshold_sample(spark: SparkSession, sf_dir: str) -> DataFrame:
    return sm.threshold_sample(table(spark, sf_dir, "lineitem").select("l_orderkey", "l_linenumber"), "l_orderkey", P, PERM)


@query("threshold_shrunk", f"SELECT l_orderkey, l_linenumber, h FROM {LINES} WHERE h < {PERM.threshold(0.02)}")
def threshold_shrunk(spark: SparkSession, sf_dir: str) -> DataFrame:
    return sm.shrink(threshold_sample(spark, sf_dir), PERM, 0.02)


@query("threshold_count_by_flag", f"SELECT l_returnflag, count(*) AS stored, round(count(*) / {P}, 6) AS estimate FROM {LINES} WHERE h < {T} GROUP BY 1")
def threshold_count_by_flag(spark: SparkSession, sf_dir: str) -> DataFrame:
    sample = sm.threshold_sample(table(spark, sf_dir, "lineitem"), "l_orderkey", P, PERM)
    return es.estimate_by(sample, ["l_returnflag"], P).withColumn("estimate", F.round("estimate", 6))


@query("threshold_size", f"SELECT count(*) AS stored, round(count(*) / {P}, 6) AS estimate FROM {LINES} WHERE h < {T}")
def threshold_size(spark: SparkSession, sf_dir: str) -> DataFrame:
    return es.estimate_count(sm.threshold_sample(table(spark, sf_dir, "lineitem"), "l_orderkey", P, PERM), P).withColumn("estimate", F.round("estimate", 6))


@query("threshold_sum", f"SELECT l_returnflag, round(sum(l_quantity), 4) AS sampled, round(avg(l_quantity), 6) AS mean, count(l_quantity) AS stored, round(sum(l_quantity) / {P}, 4) AS estimate FROM {LINES} WHERE h < {T} GROUP BY 1")
def threshold_sum(spark: SparkSession, sf_dir: str) -> DataFrame:
    sample = sm.threshold_sample(table(spark, sf_dir, "lineitem"), "l_orderkey", P, PERM)
    return es.estimate_sum(sample, "l_quantity", P, ["l_returnflag"]).withColumns({"sampled": F.round("sampled", 4), "mean": F.round("mean", 6), "estimate": F.round("estimate", 4)})


@query("distinct_threshold", f"SELECT count(DISTINCT h) AS stored, round(count(DISTINCT h) / {P}, 6) AS estimate FROM {LINES} WHERE h < {T}")
def distinct_threshold(spark: SparkSession, sf_dir: str) -> DataFrame:
    return es.distinct_threshold(table(spark, sf_dir, "lineitem"), "l_orderkey", P, PERM).withColumn("estimate", F.round("estimate", 6))


@query("visitors_by_type", f"SELECT event_type, count(DISTINCT h) AS stored, round(count(DISTINCT h) / 0.5, 6) AS estimate FROM {hashed_sql('events', 'user_id')} WHERE h < {PERM.threshold(0.5)} GROUP BY 1")
def visitors_by_type(spark: SparkSession, sf_dir: str) -> DataFrame:
    return es.distinct_threshold(table(spark, sf_dir, "events"), "user_id", 0.5, PERM, ["event_type"]).withColumn("estimate", F.round("estimate", 6))


@query("visitors_by_day", f"SELECT strftime(ts, '%Y-%m-%d') AS day, count(DISTINCT h) FILTER (WHERE h < {PERM.threshold(0.5)}) AS stored, count(DISTINCT h) FILTER (WHERE h < {PERM.threshold(0.5)}) / 0.5 AS estimate, count(DISTINCT user_id) AS true_count FROM {hashed_sql('events', 'user_id')} GROUP BY 1")
def visitors_by_day(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = sm.hashed(table(spark, sf_dir, "events"), "user_id", PERM)
    stored = F.count_distinct(F.when(F.col("h") < F.lit(PERM.threshold(0.5)), F.col("h"))).alias("stored")
    out = rows.groupBy(F.date_format("ts", "yyyy-MM-dd").alias("day")).agg(stored, F.count_distinct("user_id").alias("true_count"))
    return out.select("day", "stored", (F.col("stored") / 0.5).alias("estimate"), "true_count")


@query("visitors_sliding", f"""SELECT strftime(start, '%Y-%m-%d') AS start, count(DISTINCT h) AS stored, count(DISTINCT h) / 0.5 AS estimate
    FROM (SELECT h, unnest([date_trunc('day', ts), date_trunc('day', ts) - INTERVAL 1 DAY]) AS start FROM {hashed_sql('events', 'user_id')} WHERE h < {PERM.threshold(0.5)}) GROUP BY 1""")
def visitors_sliding(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Unique visitors of two days, for each first day."""
    sample = sm.threshold_sample(table(spark, sf_dir, "events"), "user_id", 0.5, PERM)
    out = sample.groupBy(F.window("ts", "2 days", "1 day").alias("w")).agg(F.count_distinct("h").alias("stored"))
    return out.select(F.date_format("w.start", "yyyy-MM-dd").alias("start"), "stored", (F.col("stored") / 0.5).alias("estimate"))


WORDS = r"""w AS (SELECT coalesce(lang, '') AS lang, unnest(list_filter(regexp_split_to_array(lower(coalesce(text, '')), '[\x09-\x0D\x20]+'), lambda x: x <> '')) AS w FROM documents)"""


@query("words_by_language", f"""WITH {WORDS}, k AS (SELECT DISTINCT lang, {text_key_sql('w')} AS key FROM w), d AS (SELECT * FROM {hashed_sql('k', 'key')}), r AS (SELECT *, row_number() OVER (PARTITION BY lang ORDER BY h) AS rn FROM d),
    b AS (SELECT lang, CASE WHEN count(*) < 256 THEN count(*)::DOUBLE ELSE 255::DOUBLE / ((max(h) + 1)::DOUBLE / {PERM.range}::DOUBLE) END AS e FROM r WHERE rn <= 256 GROUP BY 1)
    SELECT lang, count(*) AS true_count, count(*) FILTER (WHERE h < {PERM.threshold(0.05)}) AS stored, round(count(*) FILTER (WHERE h < {PERM.threshold(0.05)}) / 0.05, 4) AS by_threshold, round(first(e), 4) AS by_bottom_k FROM d JOIN b USING (lang) GROUP BY lang""")
def words_by_language(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Distinct words of each language: exact, by a threshold and by bottom-k sketches."""
    words = table(spark, sf_dir, "documents").select(F.coalesce("lang", F.lit("")).alias("lang"), F.explode(F.split(F.lower(F.coalesce("text", F.lit(""))), r"[\x09-\x0D\x20]+")).alias("w")).where("w != ''")
    keys = words.select("lang", text_key(F.col("w")).alias("key")).distinct()
    counted = sm.hashed(keys, "key", PERM).groupBy("lang").agg(F.count("*").alias("true_count"), F.count_if(F.col("h") < F.lit(PERM.threshold(0.05))).alias("stored"))
    made = sk.sketch_by(keys, ["lang"], "key", 256, PERM).select("lang", F.round(es.distinct_from_sketch(F.col("hs"), 256, PERM), 4).alias("by_bottom_k"))
    return counted.join(made, "lang").select("lang", "true_count", "stored", F.round(F.col("stored") / 0.05, 4).alias("by_threshold"), "by_bottom_k")


@query("selection_rollup", f"SELECT l_returnflag, l_linestatus, count(*) AS stored, round(count(*) / {P}, 6) AS estimate FROM {hashed_sql('lineitem', 'l_orderkey')} WHERE h < {T} GROUP BY ROLLUP (l_returnflag, l_linestatus)")
def selection_rollup(spark: SparkSession, sf_dir: str) -> DataFrame:
    sample = sm.threshold_sample(table(spark, sf_dir, "lineitem"), "l_orderkey", P, PERM)
    return sample.rollup("l_returnflag", "l_linestatus").agg(F.count("*").alias("stored")).withColumn("estimate", F.round(F.col("stored") / P, 6))


@query("selection_cube", f"SELECT l_returnflag, l_linestatus, count(DISTINCT h) AS stored, round(count(DISTINCT h) / {P}, 6) AS estimate FROM {hashed_sql('lineitem', 'l_orderkey')} WHERE h < {T} GROUP BY CUBE (l_returnflag, l_linestatus)")
def selection_cube(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Distinct orders of every selection by flag and status."""
    sample = sm.threshold_sample(table(spark, sf_dir, "lineitem"), "l_orderkey", P, PERM)
    return sample.cube("l_returnflag", "l_linestatus").agg(F.count_distinct("h").alias("stored")).withColumn("estimate", F.round(F.col("stored") / P, 6))


@query("clustered_levels", f"SELECT l_orderkey, l_linenumber, h FROM {LINES} WHERE h < {PERM.range >> 3}")
def clustered_levels(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Lines written in folders by their sampling level; the sample of one in eight reads the folders from level 3."""
    path = shared_folder(spark, "levels")
    prefilter.clustered_by_level(table(spark, sf_dir, "lineitem").select("l_orderkey", "l_linenumber"), "l_orderkey", PERM).write.partitionBy("level").parquet(path)
    return spark.read.parquet(path).where("level >= 3").select("l_orderkey", "l_linenumber", "h")


K = 512


@query("bottom_k_sample", f"SELECT DISTINCT h, l_orderkey FROM {LINES} ORDER BY h LIMIT {K}")
def bottom_k_sample(spark: SparkSession, sf_dir: str) -> DataFrame:
    return sm.bottom_k(table(spark, sf_dir, "lineitem"), "l_orderkey", K, PERM)


QUERIES["bottom_k_prefiltered"] = lambda spark, sf_dir: prefilter.bottom_k_prefiltered(table(spark, sf_dir, "lineitem"), "l_orderkey", K, PERM)
QUERIES["bottom_k_ranged"] = lambda spark, sf_dir: prefilter.bottom_k_ranged(table(spark, sf_dir, "lineitem"), "l_orderkey", K, PERM)
ORACLES["bottom_k_prefiltered"] = ORACLES["bottom_k_ranged"] = ORACLES["bottom_k_sample"]


@query("bottom_k_one_pass", f"SELECT string_agg(h, ',' ORDER BY h) AS hs FROM (SELECT h FROM {LEAST} ORDER BY h LIMIT {K})")
def bottom_k_one_pass(spark: SparkSession, sf_dir: str) -> DataFrame:
    return sk.bottom_k_stream(table(spark, sf_dir, "lineitem"), "l_orderkey", K, PERM).select(as_text("hs"))


def _bottom_k_sql(form: str) -> str:
    need = K + 1 if form == "next" else K
    top = {"basic": K, "unbiased": K - 1, "next": K}[form]
    u = U.replace("h", "max(h)", 1)
    return f"SELECT count(*) AS stored, count(*) < {need} AS is_exact, round(CASE WHEN count(*) < {need} THEN count(*)::DOUBLE ELSE {top}::DOUBLE / ({u}) END, 4) AS estimate FROM (SELECT h FROM {LEAST} ORDER BY h LIMIT {need})"


def _bottom_k_query(form: str) -> Query:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        return es.distinct_bottom_k(table(spark, sf_dir, "lineitem"), "l_orderkey", K, PERM, form).withColumn("estimate", F.round("estimate", 4))

    return run


for _form in ("basic", "unbiased", "next"):
    query(f"distinct_bottom_k_{_form}", _bottom_k_sql(_form))(_bottom_k_query(_form))

FLAG_K = 256


@query(
    "distinct_by_flag",
    f"""WITH d AS (SELECT DISTINCT l_returnflag, h FROM {LINES}), r AS (SELECT *, row_number() OVER (PARTITION BY l_returnflag ORDER BY h) AS rn FROM d),
    e AS (SELECT l_returnflag, count(*) AS true_count FROM d GROUP BY 1)
    SELECT l_returnflag, count(*) AS stored, round(CASE WHEN count(*) < {FLAG_K} THEN count(*)::DOUBLE ELSE {FLAG_K - 1}::DOUBLE / ((max(h) + 1)::DOUBLE / {PERM.range}::DOUBLE) END, 4) AS estimate, first(true_count) AS true_count
    FROM r JOIN e USING (l_returnflag) WHERE rn <= {FLAG_K} GROUP BY 1""",
)
def flagship(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Distinct orders of each return flag from bottom-k sketches, beside the exact count."""
    lines = table(spark, sf_dir, "lineitem").select("l_returnflag", "l_orderkey")
    made = sk.sketch_by(lines, ["l_returnflag"], "l_orderkey", FLAG_K, PERM)
    truth = lines.groupBy("l_returnflag").agg(F.count_distinct("l_orderkey").alias("true_count"))
    out = made.select("l_returnflag", F.size("hs").cast("bigint").alias("stored"), F.round(es.distinct_from_sketch(F.col("hs"), FLAG_K, PERM), 4).alias("estimate"))
    return out.join(F.broadcast(truth), "l_returnflag")


@query("distinct_by_event_type", f"SELECT event_type, string_agg(h, ',' ORDER BY h) AS hs FROM (SELECT *, row_number() OVER (PARTITION BY event_type ORDER BY h) AS rn FROM (SELECT DISTINCT event_type, h FROM {hashed_sql('events', 'user_id')})) WHERE rn <= 64 GROUP BY 1")
def distinct_by_event_type(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _event_sketches(spark, sf_dir).withColumn("hs", as_text("hs"))


def _event_sketches(spark: SparkSession, sf_dir: str) -> DataFrame:
    return sk.sketch_by(table(spark, sf_dir, "events"), ["event_type"], "user_id", 64, PERM)


@query("sketches_merged", f"SELECT string_agg(h, ',' ORDER BY h) AS hs FROM (SELECT DISTINCT h FROM {hashed_sql('events', 'user_id')} ORDER BY h LIMIT 64)")
def sketches_merged(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The sketch of all from the sketches of the event types."""
    return sk.merge_sketches(_event_sketches(spark, sf_dir).withColumn("all", F.lit(1)), ["all"], 64).select(as_text("hs"))


@query("sketch_structs", f"SELECT event_type, 'permtab' AS family, {PERM.seed}::BIGINT AS seed, '{{}}' AS options, 64 AS k, len(hs)::INT AS n_stored, len(hs) < 64 AS is_exact, array_to_string(hs, ',') AS hs FROM (SELECT event_type, list(h ORDER BY h) AS hs FROM (SELECT *, row_number() OVER (PARTITION BY event_type ORDER BY h) AS rn FROM (SELECT DISTINCT event_type, h FROM {hashed_sql('events', 'user_id')})) WHERE rn <= 64 GROUP BY 1)")
def sketch_structs(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The structures that owners exchange: each names its function."""
    made = sk.sketch_table(table(spark, sf_dir, "events"), ["event_type"], "user_id", 64, PERM)
    return made.select("event_type", "sketch.*").withColumn("hs", as_text("hs"))


@query("sketches_of_days_merged", ORACLES["sketches_merged"])
def sketches_of_days_merged(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The sketch of all visitors from the structures of the days, whose functions are compared."""
    days = sk.sketch_table(table(spark, sf_dir, "events").withColumn("day", F.to_date("ts")), ["day"], "user_id", 64, PERM)
    return sk.merge_sketch_table(days.withColumn("all", F.lit(1)), ["all"]).select("sketch.hs").select(as_text("hs"))


HALVING = f"""WITH d AS (SELECT DISTINCT h FROM {LINES}), l AS (SELECT CASE WHEN h = 0 THEN 61 ELSE 61 - length(bin(h)) END AS level FROM d),
    s AS (SELECT b, (SELECT count(*) FROM l WHERE level >= b) AS stored FROM (SELECT unnest(range(0, 63)) AS b))"""


@query("halving_distinct", f"{HALVING} SELECT b::INT AS b, stored, pow(2.0, b) * stored AS estimate FROM s WHERE stored <= {K} ORDER BY b LIMIT 1")
def halving_distinct(spark: SparkSession, sf_dir: str) -> DataFrame:
    return es.distinct_halving(table(spark, sf_dir, "lineitem"), "l_orderkey", K, PERM)


@query("halving_fold", f"{HALVING}, t AS (SELECT b FROM s WHERE stored <= {K} ORDER BY b LIMIT 1) SELECT b::INT AS b, (SELECT string_agg(h, ',' ORDER BY h) FROM d WHERE h < {PERM.range} // pow(2, b)::BIGINT) AS hs FROM t")
def halving_fold(spark: SparkSession, sf_dir: str) -> DataFrame:
    return sk.halving_fold(table(spark, sf_dir, "lineitem"), "l_orderkey", K, PERM).select("b", as_text("hs"))


@query("halving_merged", ORACLES["halving_fold"])
def halving_merged(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The halving sketch of all lines from those of the flags."""
    lines = table(spark, sf_dir, "lineitem")
    part = lambda flag, n: sk.halving_fold(lines.where(F.col("l_returnflag") == flag), "l_orderkey", K, PERM).select(F.col("b").alias(f"b{n}"), F.col("hs").alias(f"h{n}"))
    merged = part("R", 0).crossJoin(part("A", 1)).crossJoin(part("N", 2))  # one row each
    two = merged.withColumn("m", sk.merge_halving(F.col("b0"), F.col("h0"), F.col("b1"), F.col("h1"), K, PERM))
    return two.select(sk.merge_halving(F.col("m.b"), F.col("m.hs"), F.col("b2"), F.col("h2"), K, PERM).alias("m")).select(F.col("m.b").cast("int").alias("b"), as_text("m.hs"))


MEMBERS = f"(SELECT h, max((l_returnflag = 'R')::INT) AS inside FROM {LINES} GROUP BY h)"


@query("frequency_bottom_k", f"SELECT count(*) AS stored, sum(inside)::BIGINT AS members, avg(inside) AS estimate FROM (SELECT * FROM {MEMBERS} ORDER BY h LIMIT {K})")
def frequency_bottom_k(spark: SparkSession, sf_dir: str) -> DataFrame:
    return es.frequency_bottom_k(table(spark, sf_dir, "lineitem"), "l_orderkey", K, PERM, F.col("l_returnflag") == "R")


@query("frequency_halving", f"{HALVING}, t AS (SELECT b FROM s WHERE stored <= {K} ORDER BY b LIMIT 1) SELECT first(b)::INT AS b, count(*) AS stored, sum(inside)::BIGINT AS members, avg(inside) AS estimate FROM {MEMBERS}, t WHERE h < {PERM.range} / pow(2.0, b)")
def frequency_halving(spark: SparkSession, sf_dir: str) -> DataFrame:
    return es.frequency_halving(table(spark, sf_dir, "lineitem"), "l_orderkey", K, PERM, F.col("l_returnflag") == "R")


SUBSET = f"""WITH f AS (SELECT * FROM {MEMBERS} ORDER BY h LIMIT {K + 1}), l AS (SELECT count(*) AS n, max(h) AS top FROM f)
    SELECT count(*) AS stored, sum(inside)::BIGINT AS members, round(CASE WHEN first(n) <= {K} THEN 1.0 ELSE first(top + 1)::DOUBLE / {PERM.range}::DOUBLE END, 9) AS p FROM f, l WHERE n <= {K} OR h < top"""


@query("subset_bottom_k", f"SELECT stored, members, p, round(members / p, 2) AS estimate FROM ({SUBSET.replace('round(', '(').replace(', 9) AS p', ') AS p')})".replace("SELECT stored, members, p,", "SELECT stored, members, round(p, 9) AS p,"))
def subset_bottom_k(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = es.subset_bottom_k(table(spark, sf_dir, "lineitem"), "l_orderkey", K, PERM, F.col("l_returnflag") == "R")
    return out.select("stored", "members", F.round("p", 9).alias("p"), F.round("estimate", 2).alias("estimate"))


@query("sizes_from_bottom_k", f"SELECT stored, members, round(members / p, 2) AS estimate, round(stored / p, 2) AS all_estimate, members / stored AS ratio FROM ({SUBSET.replace('round(', '(').replace(', 9) AS p', ') AS p')})")
def sizes_from_bottom_k(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = es.subset_bottom_k(table(spark, sf_dir, "lineitem"), "l_orderkey", K, PERM, F.col("l_returnflag") == "R")
    return out.select("stored", "members", F.round("estimate", 2).alias("estimate"), F.round("all_estimate", 2).alias("all_estimate"), "ratio")


# --- sets -------------------------------------------------------------------------------

PS = 0.25
BUYERS = f"(SELECT DISTINCT o_orderstatus, h FROM {hashed_sql('orders', 'o_custkey')} WHERE h < {PERM.threshold(PS)})"
SETOPS = f"SELECT coalesce(a.h, b.h) AS h, a.h IS NOT NULL AS in_a, b.h IS NOT NULL AS in_b FROM (SELECT h FROM {BUYERS} WHERE o_orderstatus = 'F') a FULL JOIN (SELECT h FROM {BUYERS} WHERE o_orderstatus = 'O') b ON a.h = b.h"


def _customers(spark: SparkSession, sf_dir: str, status: str) -> DataFrame:
    return table(spark, sf_dir, "orders").where(F.col("o_orderstatus") == status).select("o_custkey")


@query("setops_threshold", f"""SELECT count_if(in_a AND in_b)::BIGINT AS stored, count_if(in_a AND in_b) / {PS} AS intersection, count(*) / {PS} AS "union", count_if(NOT in_b) / {PS} AS only_a, count_if(NOT in_a) / {PS} AS only_b,
    count_if(in_a AND in_b) / count(*) AS jaccard, count_if(in_a AND in_b) / count_if(in_a) AS contained_a, count_if(in_a AND in_b) / count_if(in_b) AS contained_b FROM ({SETOPS})""")
def setops_threshold(spark: SparkSession, sf_dir: str) -> DataFrame:
    return es.setop_threshold(_customers(spark, sf_dir, "F"), _customers(spark, sf_dir, "O"), "o_custkey", PS, PERM)


@query("intersection_threshold", f"SELECT count_if(in_a AND in_b)::BIGINT AS stored, count_if(in_a AND in_b) / {PS} AS intersection, (SELECT count(*) FROM (SELECT o_custkey FROM orders WHERE o_orderstatus = 'F' INTERSECT SELECT o_custkey FROM orders WHERE o_orderstatus = 'O')) AS true_count FROM ({SETOPS})")
def intersection_threshold(spark: SparkSession, sf_dir: str) -> DataFrame:
    f, o = _customers(spark, sf_dir, "F"), _customers(spark, sf_dir, "O")
    truth = f.intersect(o).agg(F.count("*").alias("true_count"))
    return es.setop_threshold(f, o, "o_custkey", PS, PERM).select("stored", "intersection").crossJoin(truth)  # one row each


RETURNED = f"(SELECT DISTINCT l_returnflag, h FROM {hashed_sql('lineitem', 'l_partkey')} WHERE h < {PERM.threshold(PS)})"


@query("intersection_parts", f"""SELECT count_if(in_a AND in_b)::BIGINT AS stored, count_if(in_a AND in_b) / {PS} AS intersection, count_if(in_a AND in_b) / count(*) AS jaccard, count_if(in_a AND in_b) / count_if(in_a) AS contained_a
    FROM (SELECT a.h IS NOT NULL AS in_a, b.h IS NOT NULL AS in_b FROM (SELECT h FROM {RETURNED} WHERE l_returnflag = 'R') a FULL JOIN (SELECT h FROM {RETURNED} WHERE l_returnflag = 'A') b ON a.h = b.h)""")
def intersection_parts(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Parts of lines with flag R and with flag A."""
    parts = lambda flag: table(spark, sf_dir, "lineitem").where(F.col("l_returnflag") == flag).select("l_partkey")
    return es.setop_threshold(parts("R"), parts("A"), "l_partkey", PS, PERM).select("stored", "intersection", "jaccard", "contained_a")


JK = 256
SEGMENT_PARTS = "(SELECT DISTINCT c_mktsegment, l_partkey FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey)"


def _segment_parts(spark: SparkSession, sf_dir: str) -> DataFrame:
    lines = table(spark, sf_dir, "lineitem").select("l_orderkey", "l_partkey")
    orders = table(spark, sf_dir, "orders").select("o_orderkey", "o_custkey")
    customers = table(spark, sf_dir, "customer").select("c_custkey", "c_mktsegment")
    joined = lines.join(orders, F.col("l_orderkey") == F.col("o_orderkey")).join(customers, F.col("o_custkey") == F.col("c_custkey"))
    return joined.select("c_mktsegment", "l_partkey").distinct()


@query("jaccard_segments", f"""WITH d AS {SEGMENT_PARTS}, s AS (SELECT c_mktsegment AS g, list(h ORDER BY h) AS hs FROM (SELECT *, row_number() OVER (PARTITION BY c_mktsegment ORDER BY h) AS rn FROM {hashed_sql('d', 'l_partkey')}) WHERE rn <= {JK} GROUP BY 1),
    p AS (SELECT a.g AS a, b.g AS b, a.hs AS ha, b.hs AS hb, list_sort(list_distinct(a.hs || b.hs))[:{JK}] AS u FROM s a JOIN s b ON a.g < b.g)
    SELECT a, b, round(len(list_intersect(u, list_intersect(ha, hb))) / len(u), 9) AS jaccard FROM p""")
def jaccard_segments(spark: SparkSession, sf_dir: str) -> DataFrame:
    made = sk.sketch_by(_segment_parts(spark, sf_dir), ["c_mktsegment"], "l_partkey", JK, PERM)
    other = made.select(F.col("c_mktsegment").alias("b"), F.col("hs").alias("hb"))
    pairs = made.select(F.col("c_mktsegment").alias("a"), F.col("hs").alias("ha")).join(other, F.col("a") < F.col("b"))  # five sets
    return pairs.select("a", "b", F.round(es.jaccard_bottom_k(F.col("ha"), F.col("hb"), JK), 9).alias("jaccard"))


def _shingle_rows(docs: DataFrame, key: str, width: int = 3) -> DataFrame:
    """(key, hashes): the keys of a text's word shingles, made inside its row."""
    words = F.filter(F.split(F.lower(F.coalesce("text", F.lit(""))), r"[\x09-\x0D\x20]+"), lambda w: w != "")

    def keys_of(w: Column) -> Column:
        grams = F.when(F.size(w) >= width, F.transform(F.sequence(F.lit(1), F.size(w) - width + 1), lambda i: F.array_join(F.slice(w, i, width), " "))).otherwise(F.array().cast("array<string>"))
        return F.array_distinct(F.transform(F.array_distinct(grams), text_key))

    # the words are bound once as the element of an array; a plain column would be split anew for each shingle
    return docs.select(key, F.transform(F.array(words), keys_of)[0].alias("keys"))


DK = 64
SHINGLES = """SELECT {key}, unnest(list_distinct(list_transform(range(1, len(w) - 1), lambda i: array_to_string(w[i:i + 2], ' ')))) AS g FROM
    (SELECT {key}, list_filter(regexp_split_to_array(lower(coalesce(text, '')), '[\\x09-\\x0D\\x20]+'), lambda x: x <> '') AS w FROM {rows})"""


DOCUMENT_SKETCHES = f"""sh AS ({SHINGLES.format(key='doc_id', rows='documents')}), k AS (SELECT DISTINCT doc_id, {text_key_sql('g')} AS h FROM sh),
    s AS (SELECT doc_id, list(h ORDER BY h) AS hs FROM (SELECT *, row_number() OVER (PARTITION BY doc_id ORDER BY h) AS rn FROM k) WHERE rn <= {DK} GROUP BY 1),
    cl AS (SELECT hs, min(doc_id) AS rep, count(*) AS copies FROM s GROUP BY hs)"""


@query("jaccard_documents", f"""WITH {DOCUMENT_SKETCHES}, r AS (SELECT rep, unnest(hs) AS h FROM cl),
    c AS (SELECT DISTINCT x.rep AS a, y.rep AS b FROM r x JOIN r y ON x.h = y.h AND x.rep < y.rep),
    p AS (SELECT a, b, x.copies AS copies_a, y.copies AS copies_b, x.hs AS ha, y.hs AS hb, list_sort(list_distinct(x.hs || y.hs))[:{DK}] AS u FROM c JOIN cl x ON x.rep = a JOIN cl y ON y.rep = b)
    SELECT * FROM (SELECT a, b, copies_a, copies_b, round(len(list_intersect(u, list_intersect(ha, hb))) / len(u), 9) AS jaccard FROM p) WHERE jaccard >= 0.5""")
def jaccard_documents(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Pairs of documents whose sketches (here of the digest keys themselves) are at least half alike, as pairs
    of the first documents of each class of equal sketches; ``jaccard_document_classes`` has the members."""
    classes = _document_sketches(spark, sf_dir).groupBy("hs").agg(F.min("doc_id").alias("rep"), F.count("*").alias("copies"))
    pairs = es.similar_pairs(classes, "rep", DK, 0.5)
    size = classes.select("rep", "copies")
    out = pairs.join(size.toDF("a", "copies_a"), "a").join(size.toDF("b", "copies_b"), "b")
    return out.select("a", "b", "copies_a", "copies_b", F.round("jaccard", 9).alias("jaccard"))


@query("jaccard_document_classes", f"WITH {DOCUMENT_SKETCHES} SELECT doc_id, rep, copies FROM s JOIN cl USING (hs)")
def jaccard_document_classes(spark: SparkSession, sf_dir: str) -> DataFrame:
    """One row for each document with shingles: the first document with an equal sketch, and how many there are."""
    made = _document_sketches(spark, sf_dir)
    return made.join(made.groupBy("hs").agg(F.min("doc_id").alias("rep"), F.count("*").alias("copies")), "hs").select("doc_id", "rep", "copies")


def _document_sketches(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _shingle_rows(table(spark, sf_dir, "documents"), "doc_id").select("doc_id", sk.row_sketch(F.col("keys"), DK).alias("hs")).where(F.size("hs") > 0)


@query("containment_benchmark", f"""WITH i AS ({SHINGLES.format(key='item_id', rows='benchmark')}), d AS ({SHINGLES.format(key='doc_id', rows='documents')}),
    ik AS (SELECT DISTINCT item_id, {text_key_sql('g')} AS h FROM i), dk AS (SELECT DISTINCT doc_id, {text_key_sql('g')} AS h FROM d),
    n AS (SELECT item_id, count(*) AS n FROM ik WHERE h < {1 << 59} GROUP BY 1), c AS (SELECT item_id, doc_id, count(*) AS m FROM ik JOIN dk USING (h) WHERE h < {1 << 59} GROUP BY 1, 2)
    SELECT item_id, doc_id, m AS stored, round(m / n, 9) AS contained FROM c JOIN n USING (item_id) WHERE m >= 0.8 * n""")
def containment_benchmark(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Benchmark items of whose sampled shingles (half of all, by the digest key) a document holds four fifths."""
    half = lambda t, key: _shingle_rows(table(spark, sf_dir, t), key).select(key, F.explode("keys").alias("h")).where(F.col("h") < F.lit(1 << 59))
    items, docs = half("benchmark", "item_id"), half("documents", "doc_id")
    sizes = items.groupBy("item_id").agg(F.count("*").alias("n"))
    found = items.join(docs, "h").groupBy("item_id", "doc_id").agg(F.count("*").alias("stored"))
    return found.join(sizes, "item_id").where(F.col("stored") >= 0.8 * F.col("n")).select("item_id", "doc_id", "stored", F.round(F.col("stored") / F.col("n"), 9).alias("contained"))


@query("cosample_join", f"SELECT count(*) AS n, sum(l_quantity) AS quantity, count(DISTINCT o_orderkey) AS orders FROM (SELECT o_orderkey, l_quantity FROM {hashed_sql('orders', 'o_orderkey', columns='o_orderkey')} o JOIN lineitem ON l_orderkey = o_orderkey WHERE h < {T})")
def cosample_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The join of the samples is the sample of the join."""
    two = sm.cosample({"o": (table(spark, sf_dir, "orders").select("o_orderkey"), "o_orderkey"), "l": (table(spark, sf_dir, "lineitem").select("l_orderkey", "l_quantity"), "l_orderkey")}, P, PERM)
    joined = two["o"].drop("h").join(two["l"].drop("h"), F.col("o_orderkey") == F.col("l_orderkey"))
    return joined.agg(F.count("*").alias("n"), F.sum("l_quantity").alias("quantity"), F.count_distinct("o_orderkey").alias("orders"))


@query("trajectory_events", f"SELECT user_id, event_id, row_number() OVER (PARTITION BY user_id ORDER BY ts, event_id) AS step FROM {hashed_sql('events', 'user_id')} WHERE h < {PERM.threshold(0.2)}")
def trajectory_events(spark: SparkSession, sf_dir: str) -> DataFrame:
    return sm.trajectory_sample(table(spark, sf_dir, "events"), "user_id", ["ts", "event_id"], 0.2, PERM).select("user_id", "event_id", "step")


DAY_US = 86_400_000_000


@query("path_steps", f"""SELECT user_id, event_id, lag(event_type) OVER p AS after_type, lead(event_id) OVER p AS next_event, ntile(4) OVER p AS quarter,
    count(*) OVER (PARTITION BY user_id ORDER BY epoch_us(ts) RANGE BETWEEN {DAY_US} PRECEDING AND CURRENT ROW) AS within_day
    FROM {hashed_sql('events', 'user_id')} WHERE h < {PERM.threshold(0.2)} WINDOW p AS (PARTITION BY user_id ORDER BY ts, event_id)""")
def path_steps(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Steps of sampled paths: what came before and comes next, the path's quarter, and the events of the day before."""
    rows = sm.threshold_sample(table(spark, sf_dir, "events"), "user_id", 0.2, PERM)
    path = Window.partitionBy("user_id").orderBy("ts", "event_id")
    day = Window.partitionBy("user_id").orderBy(F.unix_micros(F.col("ts").cast("timestamp"))).rangeBetween(-DAY_US, 0)
    return rows.select("user_id", "event_id", F.lag("event_type").over(path).alias("after_type"), F.lead("event_id").over(path).alias("next_event"), F.ntile(4).over(path).cast("bigint").alias("quarter"), F.count("*").over(day).alias("within_day"))


@query("conversation_sample", f"SELECT conv_id, turn, row_number() OVER (PARTITION BY conv_id ORDER BY turn) AS step FROM {hashed_sql('conversations', 'conv_id')} WHERE h < {PERM.threshold(0.3)}")
def conversation_sample(spark: SparkSession, sf_dir: str) -> DataFrame:
    return sm.trajectory_sample(table(spark, sf_dir, "conversations"), "conv_id", ["turn"], 0.3, PERM).select("conv_id", "turn", "step")


WK = 300


@query("priority_sample", f"""WITH r AS (SELECT o_orderkey, o_totalprice, o_totalprice / ((h + 1)::DOUBLE / {PERM.range}::DOUBLE) AS q FROM {hashed_sql('orders', 'o_orderkey')} WHERE o_totalprice > 0 ORDER BY q DESC, o_orderkey LIMIT {WK + 1}),
    t AS (SELECT CASE WHEN count(*) > {WK} THEN min(q) ELSE 0.0 END AS tau FROM r)
    SELECT o_orderkey, round(greatest(o_totalprice, tau), 4) AS estimate FROM r, t WHERE q > tau""")
def priority_sample(spark: SparkSession, sf_dir: str) -> DataFrame:
    return sm.priority_sample(table(spark, sf_dir, "orders"), "o_orderkey", "o_totalprice", WK, PERM).select("o_orderkey", F.round("estimate", 4).alias("estimate"))


# --- repetitions and outside baselines ---------------------------------------------------


def _median_sql(specs: list[HashSpec], k: int) -> str:
    each = " UNION ALL ".join(
        f"SELECT {i} AS i, count(*) AS stored, CASE WHEN count(*) < {k} THEN count(*)::DOUBLE ELSE {k - 1}::DOUBLE / ((max(h) + 1)::DOUBLE / {s.range}::DOUBLE) END AS e FROM (SELECT DISTINCT {hash_sql(s, 'l_orderkey')} AS h FROM lineitem ORDER BY h LIMIT {k})"
        for i, s in enumerate(specs)
    )
    return f"SELECT count(*) AS r, sum(stored)::BIGINT AS stored, round(median(e), 4) AS estimate FROM ({each})"


def _median_query(specs: list[HashSpec], k: int) -> Query:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        return es.median_distinct(table(spark, sf_dir, "lineitem"), "l_orderkey", k, specs).withColumn("estimate", F.round("estimate", 4))

    return run


for _name in ("mulmodprime", "mulshift", "permtab", "mixedtab"):
    _specs = repeat(FAMILIES[_name], 5)
    query(f"median_distinct_{_name}", _median_sql(_specs, 100))(_median_query(_specs, 100))
QUERIES["median_distinct_fastmix"] = _median_query(repeat(HashSpec.of("fastmix", 7), 5), 100)


@query("median_threshold_mulmodprime", "SELECT 5::BIGINT AS r, median(e) AS estimate FROM (" + " UNION ALL ".join(f"SELECT count(*) / 0.02 AS e FROM (SELECT DISTINCT l_orderkey FROM lineitem) WHERE {hash_sql(s, 'l_orderkey')} < {s.threshold(0.02)}" for s in repeat(FAMILIES["mulmodprime"], 5)) + ")")
def median_threshold_mulmodprime(spark: SparkSession, sf_dir: str) -> DataFrame:
    return es.median_threshold(table(spark, sf_dir, "lineitem"), "l_orderkey", 0.02, repeat(FAMILIES["mulmodprime"], 5))


for _kind in ("hll_plus", "hll", "theta"):
    QUERIES[f"builtin_{_kind}"] = lambda spark, sf_dir, kind=_kind: es.builtin_distinct(table(spark, sf_dir, "lineitem"), "l_orderkey", kind)
query("exact_distinct", "SELECT count(DISTINCT l_orderkey)::DOUBLE AS estimate FROM lineitem")(lambda spark, sf_dir: es.builtin_distinct(table(spark, sf_dir, "lineitem"), "l_orderkey", "exact"))
query("exact_jaccard_segments", f"WITH d AS {SEGMENT_PARTS}, n AS (SELECT c_mktsegment AS g, count(*) AS n FROM d GROUP BY 1), i AS (SELECT x.c_mktsegment AS a, y.c_mktsegment AS b, count(*) AS m FROM d x JOIN d y ON x.l_partkey = y.l_partkey AND x.c_mktsegment < y.c_mktsegment GROUP BY 1, 2) SELECT a, b, round(m / (x.n + y.n - m), 9) AS jaccard FROM i JOIN n x ON x.g = a JOIN n y ON y.g = b")(
    lambda spark, sf_dir: _exact_jaccard(_segment_parts(spark, sf_dir))
)


def _exact_jaccard(sets: DataFrame) -> DataFrame:
    size = sets.groupBy("c_mktsegment").agg(F.count("*").alias("n"))
    both = sets.alias("x").join(sets.alias("y"), F.expr("x.l_partkey = y.l_partkey AND x.c_mktsegment < y.c_mktsegment")).groupBy(F.col("x.c_mktsegment").alias("a"), F.col("y.c_mktsegment").alias("b")).agg(F.count("*").alias("m"))
    out = both.join(F.broadcast(size.select(F.col("c_mktsegment").alias("a"), F.col("n").alias("na"))), "a").join(F.broadcast(size.select(F.col("c_mktsegment").alias("b"), F.col("n").alias("nb"))), "b")
    return out.select("a", "b", F.round(F.col("m") / (F.col("na") + F.col("nb") - F.col("m")), 9).alias("jaccard"))


# --- bounds ------------------------------------------------------------------------------

EPS_DELTA = [(1.0, 2.0**-20), (0.1, 0.01), (0.05, 0.001)]


def _flags(spark: SparkSession, sf_dir: str) -> list[tuple[str, int]]:
    """Return flags of lineitem and their rows; three."""
    return [tuple(r) for r in table(spark, sf_dir, "lineitem").groupBy("l_returnflag").count().orderBy("l_returnflag").collect()]


#: Chance of a row in the samples of the return flags whose tails the bounds are for.
BOUND_P = 0.01


@query("bounds_table", f"""WITH t(eps, delta) AS (VALUES {', '.join(f'({e}::DOUBLE, {d}::DOUBLE)' for e, d in EPS_DELTA)}), g AS (SELECT l_returnflag AS flag, count(*) AS n, {BOUND_P} * count(*)::DOUBLE AS mu FROM lineitem GROUP BY 1)
    SELECT flag, n, eps, delta, round(12 * ln(1 / delta), 6) AS reps, round(48 * ln(1 / delta) / (eps * eps), 6) AS median_space, round(3 * ln(2 / delta) / (eps * eps), 6) AS random_space, round(3 * ln(2 / delta) / (eps * eps), 6) AS concentrated_space,
    round(1 / (delta * eps * eps), 6) AS chebyshev_space, round(exp(-eps * eps * mu / 3), 9) AS chernoff_upper, round(exp(-eps * eps * mu / 2), 9) AS chernoff_lower, round(1 / (eps * eps * mu), 9) AS chebyshev_tail, round(2 * exp(-eps * eps * mu / 3), 9) AS random_tail FROM t, g""")
def bounds_table(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Space for an error and a failure chance, and the tails of samples of each return flag's rows."""
    rows = [
        (g, n, e, d, round(bd.reps_for(d), 6), round(bd.space_median(e, d), 6), round(bd.space_random(e, d), 6), round(bd.space_concentrated(e, d), 6), round(bd.space_chebyshev(e, d), 6),
         round(bd.chernoff(BOUND_P * n, e), 9), round(bd.chernoff(BOUND_P * n, e, "lower"), 9), round(bd.tail_chebyshev(BOUND_P * n, e), 9), round(bd.tail_random(n, BOUND_P, e), 9))
        for g, n in _flags(spark, sf_dir) for e, d in EPS_DELTA
    ]
    names = "eps delta reps median_space random_space concentrated_space chebyshev_space chernoff_upper chernoff_lower chebyshev_tail random_tail".split()
    return spark.createDataFrame(rows, "flag string, n bigint, " + ", ".join(f"{n} double" for n in names))


TAILS = [(1000.0, 0.1, 5.0), (4000.0, 0.05, 25.0), (300.0, 0.5, 100.0)]


@query("tails_table", f"""WITH t(k, eps, r) AS (VALUES {', '.join(f'({k}::DOUBLE, {e}::DOUBLE, {r}::DOUBLE)' for k, e, r in TAILS)}), g AS (SELECT l_returnflag AS flag, count(*)::DOUBLE / (SELECT count(*) FROM lineitem) AS f FROM lineitem GROUP BY 1)
    SELECT flag, k, eps, r, round(f, 9) AS f, round(exp(-r / 12), 9) AS median_tail, round(exp(-k * eps * eps / (2 * (1 + eps))), 9) AS high, round(exp(-k * eps * eps / (3 * (1 - eps))), 9) AS low,
    round(least(1, exp(-k * eps * eps / (2 * (1 + eps))) + exp(-k * eps * eps / (3 * (1 - eps)))), 9) AS both_sides, round(least(1, 2 * exp(-f * k * (eps / 3) * (eps / 3) / 3)), 9) AS frequency_tail FROM t, g""")
def tails_table(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Tails of bottom-k samples, of medians, and of the frequency of each return flag in such a sample."""
    flags = _flags(spark, sf_dir)
    total = sum(n for _, n in flags)
    rows = [(g, k, e, r, round(n / total, 9), *(round(v, 9) for v in (bd.tail_median(r), *(bd.tail_bottom_k(k, e, side) for side in ("high", "low", "both")), bd.tail_frequency(n / total, k, e)))) for g, n in flags for k, e, r in TAILS]
    return spark.createDataFrame(rows, "flag string, " + ", ".join(f"{n} double" for n in "k eps r f median_tail high low both_sides frequency_tail".split()))


REGIMES = ("concentrated", "random", "chebyshev", "constant")


@query("plan_table", f"""WITH t(eps, delta) AS (VALUES {', '.join(f'({e}::DOUBLE, {d}::DOUBLE)' for e, d in EPS_DELTA)}), n AS (SELECT count(*) AS n FROM lineitem), s AS (
    SELECT eps, delta, n, unnest([3 * ln(2 / delta) / (eps * eps), 3 * ln(2 / delta) / (eps * eps), 1 / (delta * eps * eps), 4 / (eps * eps)]) AS k, unnest(['concentrated', 'random', 'chebyshev', 'constant']) AS regime FROM t, n)
    SELECT eps, delta, regime, n, round(k, 6) AS k, round(least(1, k / n), 12) AS p, round(12 * ln(1 / delta), 6) AS reps FROM s""")
def plan_table(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Sampling chance, stored values and repetitions that an error and a failure chance ask for, by what is known of the function."""
    n = table(spark, sf_dir, "lineitem").count()
    rows = []
    for e, d in EPS_DELTA:
        size = {"concentrated": bd.space_concentrated(e, d), "random": bd.space_random(e, d), "chebyshev": bd.space_chebyshev(e, d), "constant": 4 / e**2}
        for regime in REGIMES:
            p = bd.plan_threshold(e, d, n, regime)
            assert abs(p - sm.threshold_for_size(n, size[regime])) < 1e-12
            rows.append((e, d, regime, n, round(size[regime], 6), round(p, 12), round(bd.reps_for(d), 6)))
    return spark.createDataFrame(rows, "eps double, delta double, regime string, n bigint, k double, p double, reps double")


_WORDS = {"permtab": 9, "mixedtab": 20}


@query("space_and_work", "SELECT family, r, 0.16::DOUBLE * n AS stored, (n * r)::DOUBLE AS evaluations, r * 2048 * words AS table_bytes FROM (SELECT count(*) AS n FROM orders), (VALUES "
    + ", ".join(f"('{s.label}', {s.r}, {_WORDS.get(s.family, 0)})" for s in (*lab.SINGLE, *lab.REPEATED[2:])) + ") AS t(family, r, words)")
def space_and_work(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Stored values, hash evaluations and bytes of tables: equal space, r times the work."""
    rows = lab.space_and_work(table(spark, sf_dir, "orders").count(), 0.16, (*lab.SINGLE, *lab.REPEATED[2:]), "threshold")
    return spark.createDataFrame(rows, "family string, r int, stored double, evaluations double, table_bytes int")


@query("table_memory", "SELECT c, bytes, count(DISTINCT l_orderkey) AS keys, (8 * count(DISTINCT l_orderkey))::BIGINT AS stored_bytes FROM lineitem, (VALUES (8::BIGINT, 18432::BIGINT), (4::BIGINT, 2621440::BIGINT)) AS t(c, bytes) GROUP BY c, bytes")
def table_memory(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Bytes of the tables, beside those of a stored random value for each order key."""
    keys = table(spark, sf_dir, "lineitem").agg(F.count_distinct("l_orderkey").alias("keys"))
    tables = spark.createDataFrame([(c, table_bytes(c, 64 // c)) for c in (8, 4)], "c bigint, bytes bigint")
    return tables.crossJoin(F.broadcast(keys)).select("c", "bytes", "keys", (8 * F.col("keys")).alias("stored_bytes"))


# --- experiments -------------------------------------------------------------------------

STAT_SEEDS = range(1, 7)
STAT_FAMILIES = ("permtab", "mixedtab", "mulshift", "mulmodprime")
STAT_SPECS = [HashSpec.of(f, s, **({"variant": "w32"} if f == "mulshift" else {})) for f in STAT_FAMILIES for s in STAT_SEEDS]
_ONE_TRIAL = "SELECT '{f}' AS family, {s}::BIGINT AS seed, count(*) AS n, count_if({h} < {t}) / 0.5 AS estimate FROM part"
TRIALS_SQL = " UNION ALL ".join(_ONE_TRIAL.format(f=s.family, s=s.seed, h=hash_sql(s, "p_partkey"), t=s.threshold(0.5)) for s in STAT_SPECS)


def _small_trials(spark: SparkSession, sf_dir: str) -> DataFrame:
    return lab.trials(spark, key_set(spark, sf_dir, "parts"), "threshold", 0.5, len(STAT_SEEDS), tuple(map(lab.Setting, STAT_FAMILIES)))


@query("trials_native", f"SELECT *, (n - estimate) / n AS rel_err FROM ({TRIALS_SQL})")
def trials_native(spark: SparkSession, sf_dir: str) -> DataFrame:
    return lab.native_trials(key_set(spark, sf_dir, "parts"), 0.5, STAT_SPECS)


@query("trial_stats_small", f"""WITH t AS (SELECT *, (n - estimate) / n AS e FROM ({TRIALS_SQL})), c AS (SELECT *, avg(e) OVER (PARTITION BY family) AS m FROM t)
    SELECT family, count(*) AS trials, round(first(m), 9) AS mean_err, round(stddev_pop(e), 9) AS sd, round(max(abs(e)), 9) AS max_abs, round(median(abs(e)), 9) AS median_abs, round(1e12 * avg(pow(e - m, 6)), 3) AS sixth_moment_e12, round(avg((abs(e) >= 0.05)::INT), 9) AS failure_rate, round(min(e), 9) AS min_err, round(max(e), 9) AS max_err, round(stddev_pop(CASE WHEN abs(e) < 0.05 THEN e END), 9) AS sd_of_successes FROM c GROUP BY family""")
def trial_stats_small(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The laboratory's numpy trials, whose statistics DuckDB repeats from the same tables."""
    s = lab.error_stats(_small_trials(spark, sf_dir))
    return s.select("family", "trials", *[F.round(c, 9).alias(c) for c in ("mean_err", "sd", "max_abs", "median_abs", "failure_rate", "min_err", "max_err", "sd_of_successes")], F.round(1e12 * F.col("sixth_moment"), 3).alias("sixth_moment_e12"))


@query("error_histogram", f"""WITH t AS (SELECT *, (n - estimate) / n AS e FROM ({TRIALS_SQL}))
    SELECT family, (CASE WHEN e < -0.0973 THEN 0 WHEN e >= 0.0973 THEN 21 ELSE floor((e + 0.0973) / 0.1946 * 20) + 1 END)::BIGINT AS bin, count(*) AS n FROM t GROUP BY 1, 2""")
def error_histogram(spark: SparkSession, sf_dir: str) -> DataFrame:
    return lab.error_histogram(_small_trials(spark, sf_dir), 0.0973, 20)


_BOTTOM_TRIAL = "SELECT '{f}' AS family, {s}::BIGINT AS seed, 299 / ((max(h) + 1)::DOUBLE / {r}::DOUBLE) AS estimate FROM (SELECT {h} AS h FROM part ORDER BY h LIMIT 300)"


@query("trials_bottom_k", "SELECT family, seed, round(estimate, 6) AS estimate FROM (" + " UNION ALL ".join(_BOTTOM_TRIAL.format(f=s.family, s=s.seed, r=s.range, h=hash_sql(s, "p_partkey")) for s in STAT_SPECS) + ") WHERE (SELECT count(*) FROM part) >= 300")
def trials_bottom_k(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The laboratory's bottom-k estimates of single functions."""
    made = lab.trials(spark, key_set(spark, sf_dir, "parts"), "bottom_k", 300, len(STAT_SEEDS), tuple(map(lab.Setting, STAT_FAMILIES)))
    return made.where("n >= 300").select("family", "seed", F.round("estimate", 6).alias("estimate"))


_R3 = {s: repeat(HashSpec.of("mulmodprime", s), 3) for s in STAT_SEEDS}


@query("trials_of_medians", " UNION ALL ".join(f"SELECT {s}::BIGINT AS seed, round(median(e), 6) AS estimate FROM (" + " UNION ALL ".join(f"SELECT count_if({hash_sql(x, 'p_partkey')} < {x.threshold(0.6 / 3)}) / (0.6::DOUBLE / 3) AS e FROM part" for x in specs) + ")" for s, specs in _R3.items()))
def trials_of_medians(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The laboratory's medians of three repetitions."""
    made = lab.trials(spark, key_set(spark, sf_dir, "parts"), "threshold", 0.6, len(STAT_SEEDS), (lab.Setting("mulmodprime", 3),))
    return made.select("seed", F.round("estimate", 6).alias("estimate"))


BANDS = [("low", -1.0, -0.02), ("within", -0.02, 0.02), ("high", 0.02, 1.0)]


@query("errors_by_band", f"SELECT family, band, count(*) AS n FROM (SELECT *, (n - estimate) / n AS e FROM ({TRIALS_SQL})) JOIN (VALUES {', '.join(f"('{b}', {x}::DOUBLE, {y}::DOUBLE)" for b, x, y in BANDS)}) AS t(band, x, y) ON e >= x AND e < y GROUP BY 1, 2")
def errors_by_band(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A range join of errors to bands; three bands."""
    bands = F.broadcast(spark.createDataFrame(BANDS, "band string, x double, y double"))
    return _small_trials(spark, sf_dir).join(bands, (F.col("rel_err") >= F.col("x")) & (F.col("rel_err") < F.col("y"))).groupBy("family", "band").agg(F.count("*").alias("n"))


#: Trials by the number of keys: those of the survey's single-sketch row of events, also where it names none.
TRIALS = lambda n: 5_000 if n <= 50_000 else 1_000
#: Queries for which the survey names other numbers of trials (w08 as its bottom-k twin, w03).
NAMED_TRIALS: dict[str, Callable[[int], int]] = {
    "w01_bottom_k_few_trials": lambda n: 2_000 if n <= 50_000 else 500,
    "w03_bottom_k_median": lambda n: 3_000,
    "w08_threshold_median": lambda n: 3_000,
    "w08_threshold_median_random": lambda n: 3_000,
    "w11_grid_single": lambda n: 500,
    "w11_grid_median": lambda n: 500,
}


def experiment(keys: str, design: str, size: Callable[[int], float], settings: tuple[lab.Setting, ...], count: int | Callable[[int], int] = TRIALS, eps: float = 0.05) -> Query:
    """Error statistics by family over ``count`` seeds; size gives k or p, and count the trials, from the number of keys."""

    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        held = key_set(spark, sf_dir, keys).select("key").distinct().persist(StorageLevel.DISK_ONLY)  # read several times, made once
        n = held.count()
        made = lab.trials(spark, held, design, size(n), count(n) if callable(count) else count, settings)
        held.unpersist()
        return lab.error_stats(made, eps)

    return run


S, R5 = lab.SINGLE, lab.REPEATED
#: (key set, design, size, settings) of each reliability experiment.
EXPERIMENTS: dict[str, tuple[str, str, Callable[[int], float], tuple[lab.Setting, ...]]] = {
    "w01_bottom_k_few_trials": ("orders", "bottom_k", lambda n: round(0.0245 * n), S),
    "w02_bottom_k_single": ("events", "bottom_k", lambda n: round(0.049 * n), S),
    "w03_bottom_k_median": ("events", "bottom_k", lambda n: round(0.049 * n), R5),
    "w06_threshold_single": ("orders", "threshold", lambda n: 0.16, S),
    "w07_threshold_dense": ("events", "threshold", lambda n: 0.64, S),
    "w08_threshold_median": ("events", "threshold", lambda n: 0.64, R5),
    "w08_threshold_median_random": ("random", "threshold", lambda n: 0.64, R5),
    "w11_grid_single": ("pairs", "threshold", lambda n: 0.043, S),
    "w11_grid_median": ("pairs", "threshold", lambda n: 0.043, R5),
    "w12_people_single": ("customers", "bottom_k", lambda n: round(0.548 * n), S),
    "w12_people_median": ("customers", "bottom_k", lambda n: round(0.548 * n), R5),
    "w12_people_threshold": ("customers", "threshold", lambda n: 0.548, S),
    "w13_entropy_single": ("floats", "threshold", lambda n: 0.35, S),
    "w13_entropy_median": ("floats", "threshold", lambda n: 0.35, R5),
}
for _name, _parts in EXPERIMENTS.items():
    QUERIES[_name] = experiment(*_parts, NAMED_TRIALS.get(_name, TRIALS))
FINISHES = (lab.Setting("simpletab"), *(lab.Setting("permtab", 1, (("permuted", v),)) for v in ("high", "low", "mix")), lab.Setting("mixedtab"), lab.Setting("ideal"))
QUERIES["ablation_finish"] = experiment("customers", "threshold", lambda n: 0.548, FINISHES)
QUERIES["ablation_repetitions"] = experiment("events", "threshold", lambda n: 0.64, tuple(lab.Setting("mulmodprime", r) for r in (1, 3, 5, 9)))
QUERIES["fastmix_reliability"] = experiment("customers", "threshold", lambda n: 0.548, (lab.Setting("fastmix"), lab.Setting("fastmix", 5)))


@query("outliers_beyond_tabulation")
def outliers_beyond_tabulation(spark: SparkSession, sf_dir: str) -> DataFrame:
    return lab.tabulation_band(lab.trials(spark, key_set(spark, sf_dir, "customers"), "threshold", 0.548, TRIALS(table(spark, sf_dir, "customer").count()), S))


@query("failure_against_bounds")
def failure_against_bounds(spark: SparkSession, sf_dir: str, count: int = 2000) -> DataFrame:
    """How often threshold estimates miss by eps, beside the bound of a fully random function, and how often the interval for 95 % holds the truth."""
    keys = key_set(spark, sf_dir, "customers")
    out = None
    for p in (0.1, 0.3, 0.548):
        made = lab.trials(spark, keys, "threshold", p, count, (lab.Setting("permtab"), lab.Setting("ideal")))
        n = made.agg(F.max("n")).first()[0] or 0
        reach = math.sqrt(3 * math.log(2 / 0.05) / max(n * p, 1e-9))
        inside = (F.col("estimate") / (1 + reach) <= F.col("n")) & ((F.col("estimate") / (1 - reach) >= F.col("n")) if reach < 1 else F.lit(True))
        for eps in (0.05, 0.1, 0.2):
            row = made.groupBy("family").agg(F.lit(p).alias("p"), F.lit(eps).alias("eps"), F.count("*").alias("trials"), F.avg((F.abs("rel_err") >= eps).cast("double")).alias("failure_rate"), F.lit(min(1.0, bd.tail_random(n, p, eps))).alias("bound"), F.avg(inside.cast("double")).alias("covered"))
            out = row if out is None else out.unionByName(row)
    return out


#: Keys of a timed experiment at least, and its runs.
TIMED_KEYS, TIMED_RUNS = 5_000_000, 10
_TIMED = "family string, design string, keys bigint, runs int, seconds double, net double, floor double, ns_per_key double"


def _times(spark: SparkSession, sf_dir: str, design: str, random_keys: bool, settings: tuple[lab.Setting, ...], size: Callable[[int], float], least: int | None = None, runs: int | None = None) -> DataFrame:
    n = max(1, table(spark, sf_dir, "orders").count())
    keys = key_set(spark, sf_dir, "enlarged", -(-(least or TIMED_KEYS) // n))
    if random_keys:
        # random keys of 32 bits, which the narrow multiply-shift takes too
        keys = keys.select(F.shiftright(text_key(F.col("key").cast("string")), 28).alias("key"))
    path = shared_folder(spark, "timing-keys")
    keys.repartition(2 * spark.sparkContext.defaultParallelism).write.parquet(path)  # materialised, so that making the keys is not timed
    held = spark.read.parquet(path)
    rows = lab.time_per_trial(held, design, size(held.count()), settings, runs or TIMED_RUNS)
    forget(spark, path)
    return spark.createDataFrame([tuple(r[c.split()[0]] for c in _TIMED.split(", ")) for r in rows], _TIMED)


def _timed(design: str, random_keys: bool, settings: tuple[lab.Setting, ...], size: Callable[[int], float], least: int | None = None, runs: int | None = None) -> Query:
    return lambda spark, sf_dir: _times(spark, sf_dir, design, random_keys, settings, size, least, runs)


QUERIES["w04_time_bottom_k"] = _timed("bottom_k", False, lab.SINGLE, lambda n: 3500)
QUERIES["w05_time_bottom_k_median"] = _timed("bottom_k", True, lab.REPEATED, lambda n: 3500)
QUERIES["w09_time_threshold"] = _timed("threshold", False, lab.SINGLE, lambda n: 8e-4)
QUERIES["w10_time_threshold_median"] = _timed("threshold", True, lab.REPEATED, lambda n: 0.16)
#: The digest and the polynomial of degree 100 beside tabulation, on fewer keys: their times are a matter of nanoseconds a key.
QUERIES["w04_time_slow_families"] = _timed("threshold", False, lab.SLOW, lambda n: 0.16, 150_000, 1)


@query("w00_error_and_time")
def error_and_time(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Each family's errors over seeds beside its time: the two sides of the choice."""
    n = key_set(spark, sf_dir, "customers").count()
    errors = lab.error_stats(lab.trials(spark, key_set(spark, sf_dir, "customers"), "threshold", 0.548, TRIALS(n), S)).select("family", "trials", "sd", "median_abs", "max_abs", "failure_rate", "sd_of_successes")
    return errors.join(F.broadcast(_times(spark, sf_dir, "threshold", False, S, lambda n: 0.16, runs=3).select("family", "keys", "net", "ns_per_key")), "family")


#: Rows of a queue at most; more rows make more queues, whose lists are merged.
QUEUE_ROWS = 1_000_000


@query("queue_updates_by_order")
def queue_updates_by_order(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Updates of bounded queues for keys in order, by falling hash (the worst case) and in random order; a queue for each range of the order."""
    keys = table(spark, sf_dir, "orders").select("o_orderkey")
    n, k = keys.count(), 128
    queues = max(1, -(-n // QUEUE_ROWS))
    orders = {"ascending": F.col("o_orderkey"), "falling_hash": hash_column(PERM, F.col("o_orderkey")).desc(), "random": F.xxhash64(F.lit(3), "o_orderkey")}
    out = None
    for name, by in orders.items():
        one = sk.bottom_k_stream(keys.repartitionByRange(queues, by).sortWithinPartitions(by), "o_orderkey", k, PERM)
        row = one.select(F.lit(name).alias("input_order"), "updates", F.lit(n).cast("bigint").alias("n"), F.lit(queues).alias("queues"), F.lit(queues * bd.expected_updates(n / queues, k)).alias("expected_random"))
        out = row if out is None else out.unionByName(row)
    return out


@query("sketch_sizes", f"SELECT count(*) AS sketches, sum(len(string_split(hs, ',')) * 8)::BIGINT AS bytes FROM ({ORACLES['distinct_by_event_type']})")
def sketch_sizes(spark: SparkSession, sf_dir: str) -> DataFrame:
    """What owners of sets exchange: bytes of their sketches."""
    return _event_sketches(spark, sf_dir).agg(F.count("*").alias("sketches"), F.sum(F.size("hs") * 8).cast("bigint").alias("bytes"))


# --- streams -----------------------------------------------------------------------------


@query("stream_sketch_batches", ORACLES["distinct_by_event_type"])
def stream_sketch_batches(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Sketches of a stream's batches, merged: those of the whole table."""
    events = table(spark, sf_dir, "events")
    source, folder = shared_folder(spark, "events"), shared_folder(spark, "sketches")
    events.select("event_type", "user_id").repartition(5, "event_id" if "event_id" in events.columns else "user_id").write.parquet(source)
    held = st.SketchTable(spark, folder, ["event_type"], 64)
    stream = file_stream(spark, source, events.select("event_type", "user_id"))
    st.bottom_k_by_batches(stream, ["event_type"], "user_id", 64, PERM, held, shared_folder(spark, "checkpoint"))
    return held.merged().withColumn("hs", as_text("hs"))


def _event_stream(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The events as a stream of files in the order of their times, whatever the order of their ids: none comes late."""
    events = table(spark, sf_dir, "events").select("event_id", "ts", "user_id", "event_type")
    source = shared_folder(spark, "events")
    cuts = events.agg(F.percentile_approx("ts", [1 / 3, 2 / 3]).alias("cuts"))
    third = F.coalesce(sum((F.col("ts") > F.get("cuts", F.lit(i))).cast("int") for i in range(2)), F.lit(0))
    dealt = events.crossJoin(F.broadcast(cuts)).withColumn("third", third)
    for i in range(3):  # one after the other: files are taken in the order in which they were written
        dealt.where(F.col("third") == i).select(events.columns).coalesce(1).write.mode("append").parquet(source)
    return file_stream(spark, source, events, 1)


def _run_to_table(stream: DataFrame, mode: str) -> DataFrame:
    """Run a stream over what is there into a table of this session; for results of few rows."""
    spark, name = stream.sparkSession, f"stream_{uuid.uuid4().hex}"
    stream.writeStream.format("memory").queryName(name).outputMode(mode).option("checkpointLocation", shared_folder(spark, "checkpoint")).trigger(availableNow=True).start().awaitTermination()
    return spark.table(name)


def _run_to_files(stream: DataFrame) -> DataFrame:
    """The same into files of the shared folder; for results that grow with the table."""
    spark, folder = stream.sparkSession, shared_folder(stream.sparkSession, "stream")
    stream.writeStream.format("parquet").option("path", folder).outputMode("append").option("checkpointLocation", shared_folder(spark, "checkpoint")).trigger(availableNow=True).start().awaitTermination()
    return spark.read.schema(stream.schema).parquet(folder)


@query("stream_windows", f"SELECT strftime(time_bucket(INTERVAL 7 DAY, ts, TIMESTAMP '1970-01-01'), '%Y-%m-%d') AS start, count(DISTINCT h) AS stored, count(DISTINCT h) / 0.5 AS estimate FROM {hashed_sql('events', 'user_id')} WHERE h < {PERM.threshold(0.5)} GROUP BY 1")
def stream_windows(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Unique visitors of each week, from a stream."""
    made = st.windowed_distinct(_event_stream(spark, sf_dir), "ts", "user_id", 0.5, PERM, "7 days", "1 day")
    return _run_to_table(made, "complete").select(F.date_format("window.start", "yyyy-MM-dd").alias("start"), "stored", "estimate")


@query("stream_state_sketches", ORACLES["distinct_by_event_type"])
def stream_state_sketches(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Sketches kept as a stream's state: the last of each event type."""
    made = _run_to_table(st.bottom_k_with_state(_event_stream(spark, sf_dir), "event_type", "user_id", 64, PERM), "update")
    last = made.groupBy("event_type").agg(F.min(F.struct((-F.size("hs")).alias("n"), "hs")).alias("s"))
    return last.select("event_type", F.col("s.hs").alias("hs")).withColumn("hs", as_text("hs"))


@query("stream_first_seen", f"SELECT count(DISTINCT user_id) AS seen, count(DISTINCT user_id) AS users FROM {hashed_sql('events', 'user_id')} WHERE h < {PERM.threshold(0.5)}")
def stream_first_seen(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Sampled visitors, each passed on once within the watermark."""
    made = _run_to_table(st.first_seen(_event_stream(spark, sf_dir), "ts", "user_id", 0.5, PERM, "60 days").select("user_id"), "append")
    return made.agg(F.count("*").alias("seen"), F.count_distinct("user_id").alias("users"))


@query("stream_sessions", f"""WITH e AS (SELECT user_id, ts, ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts) >= INTERVAL 12 HOUR AS fresh FROM {hashed_sql('events', 'user_id')} WHERE h < {PERM.threshold(0.5)}),
    s AS (SELECT *, sum(coalesce(fresh, TRUE)::INT) OVER (PARTITION BY user_id ORDER BY ts) AS number FROM e)
    SELECT user_id, min(ts) AS begun, count(*) AS rows FROM s GROUP BY user_id, number HAVING max(ts) + INTERVAL 12 HOUR <= (SELECT max(ts) - INTERVAL 1 DAY FROM events)""")
def stream_sessions(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Sessions of sampled visitors that the watermark has closed."""
    made = st.sampled_sessions(_event_stream(spark, sf_dir), "ts", "user_id", 0.5, PERM, "12 hours", "1 day")
    return _run_to_files(made.select("user_id", F.col("session.start").alias("begun"), "rows"))
