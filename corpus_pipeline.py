"""A corpus pipeline in five stages; each works on all that the one before it kept.

1. toxicity: documents that score 0.5 or more go.
2. near_duplicates: of each group linked by five-word shingles (0.8 or more of the union shared), the smallest doc_id stays.
3. decontamination: documents that hold a window of a benchmark item go.
4. secrets: secrets in the texts are masked; all documents stay, with their new length.
5. tokens: every text is encoded and decoded again; counts and digests are the result.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from tallysieve.llm import bpe_codec, decontam, ngram_join, secret_scan, toxicity_mil
from tallysieve.llm.tables import kept, public_vocabulary, table


def toxicity(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    model = toxicity_mil.fit_frame(docs, table(spark, sf_dir, "labels"))
    return toxicity_mil.without_toxic(docs, model)


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return ngram_join.one_of_each(docs, ngram_join.jaccard_components(docs))


def decontamination(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return decontam.cleaned(docs, table(spark, sf_dir, "benchmark"))


def secrets(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    masked = secret_scan.redact_frame(docs)
    return masked.withColumn("n_chars", F.length("text").cast(docs.schema["n_chars"].dataType)).select(docs.columns)


def tokens(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    codec = bpe_codec.codec_from_file(public_vocabulary("byte_bpe_multi_50k.tiktoken"))
    return bpe_codec.roundtrip_frame(docs, codec)


STAGES: list[tuple[str, Callable[[SparkSession, DataFrame, str], DataFrame]]] = [
    ("toxicity", toxicity),
    ("near_duplicates", near_duplicates),
    ("decontamination", decontamination),
    ("secrets", secrets),
    ("tokens", tokens),
]

#: A fitted model and the tokenizer's merges are beyond SQL; tests/llm compare with a plain version.
ORACLE_SQL: str | None = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    for name, stage in STAGES[:-1]:
        docs = kept(stage(spark, docs, sf_dir), name)
    return STAGES[-1][1](spark, docs, sf_dir)
