"""The queries of the training-data operators: one opN_<name> each, and the pipeline."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from tallysieve.llm import bpe_codec, decontam, ngram_join, pii_feistel, prefix_hash, quality_gam, repair_store, secret_scan, token_counts, toxicity_mil
from tallysieve.llm.tables import public_vocabulary, shared_folder, table

#: Key of the example query; a user passes their own.
PII_KEY = "rotate-me-2024"


def op1_token_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Counts under two public vocabularies and the built-in patterns."""
    ledger = token_counts.CountLedger(spark, shared_folder(spark, "token-counts"))
    return token_counts.maintain(ledger, table(spark, sf_dir, "documents"), _vocabularies())


def token_counts_of_patterns(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The same without vocabularies, which SQL can check."""
    ledger = token_counts.CountLedger(spark, shared_folder(spark, "token-counts"))
    return token_counts.maintain(ledger, table(spark, sf_dir, "documents"), {})


def _vocabularies() -> dict[str, str | bytes]:
    with open(public_vocabulary("byte_bpe_50k.json"), encoding="utf-8") as f, open(public_vocabulary("byte_bpe_multi_50k.tiktoken"), "rb") as g:
        return {"byte_bpe_50k": f.read(), "byte_bpe_multi_50k": g.read()}


def op2_pii_feistel(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    return pii_feistel.pseudonymise(docs, PII_KEY)


def op3_secret_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    return secret_scan.span_digest(secret_scan.scan_frame(table(spark, sf_dir, "documents")))


def op4_repair_store(spark: SparkSession, sf_dir: str) -> DataFrame:
    with open(public_vocabulary("byte_bpe_50k.json"), encoding="utf-8") as f:
        vocabulary = f.read()
    path = shared_folder(spark, "token-ids")
    repair_store.write_store(table(spark, sf_dir, "documents"), vocabulary, path)
    return repair_store.decoded(repair_store.read_store(spark, path), "doc_id", repair_store.with_checksums, "n_tokens bigint, ids_crc32 bigint")


def op5_toxicity_mil(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    model = toxicity_mil.fit_frame(docs, table(spark, sf_dir, "labels"))
    return toxicity_mil.toxicity_digest(toxicity_mil.score_frame(docs, model))


def op6_ngram_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    return ngram_join.jaccard_components(table(spark, sf_dir, "documents"), width=3, percent=90)


def op7_decontam(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = decontam.contamination(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark"))
    return decontam.contamination_digest(found)


def op8_quality_gam(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    model = quality_gam.fit_frame(docs, table(spark, sf_dir, "labels"))
    return quality_gam.quality_digest(quality_gam.score_frame(docs, model))


def op9_prefix_hash(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    return prefix_hash.neighbour_frame(docs, prefix_hash.compared, prefix_hash.FINGERPRINT_COLUMNS)


def op10_bpe_codec(spark: SparkSession, sf_dir: str) -> DataFrame:
    codec = bpe_codec.codec_from_file(public_vocabulary("byte_bpe_multi_50k.tiktoken"))
    return bpe_codec.roundtrip_frame(table(spark, sf_dir, "documents"), codec)


QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {
    "op1_token_counts": op1_token_counts,
    "op2_pii_feistel": op2_pii_feistel,
    "op3_secret_scan": op3_secret_scan,
    "op4_repair_store": op4_repair_store,
    "op5_toxicity_mil": op5_toxicity_mil,
    "op6_ngram_join": op6_ngram_join,
    "op7_decontam": op7_decontam,
    "op8_quality_gam": op8_quality_gam,
    "op9_prefix_hash": op9_prefix_hash,
    "op10_bpe_codec": op10_bpe_codec,
    "token_counts_of_patterns": token_counts_of_patterns,
}

ORACLES: dict[str, str] = {
    "token_counts_of_patterns": token_counts.ORACLE,
    "op6_ngram_join": ngram_join.ORACLE,
    "op7_decontam": decontam.ORACLE,
}
