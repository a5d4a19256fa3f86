"""Registered queries of the training-data operators, over whole tables, and their SQL where SQL can say it."""

from __future__ import annotations

from scanspark import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession

from scanspark.llm import bpe, classlm, decontaminate, oracles, secrets, simhash, substring, toxicity, warc, winnow
from scanspark.llm.common import table


def op1_toxicity_chain(spark: SparkSession, sf_dir: str) -> DataFrame:
    return toxicity.query(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"))


def op2_winnow_fingerprints(spark: SparkSession, sf_dir: str) -> DataFrame:
    return winnow.query(table(spark, sf_dir, "documents"))


def op3_bpe_transducer(spark: SparkSession, sf_dir: str) -> DataFrame:
    return bpe.encode_documents(table(spark, sf_dir, "documents"), _tokenizer_assets.path("word_bpe_49k.json"))


def op4_class_bigrams(spark: SparkSession, sf_dir: str) -> DataFrame:
    return classlm.query(table(spark, sf_dir, "documents"))


def op5_passage_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return substring.query(table(spark, sf_dir, "documents"))


def op6_token_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    return bpe.count_tokens(table(spark, sf_dir, "documents"), _tokenizer_assets.path("byte_bpe_50k.json"))


def op7_warc_archives(spark: SparkSession, sf_dir: str) -> DataFrame:
    return warc.query(table(spark, sf_dir, "pages"))


def op8_secret_spans(spark: SparkSession, sf_dir: str) -> DataFrame:
    return secrets.query(table(spark, sf_dir, "documents"))


def op9_benchmark_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    return decontaminate.query(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark"))


def op10_simhash_groups(spark: SparkSession, sf_dir: str) -> DataFrame:
    return simhash.query(table(spark, sf_dir, "documents"))


_ALL = (
    op1_toxicity_chain, op2_winnow_fingerprints, op3_bpe_transducer, op4_class_bigrams, op5_passage_dedup, op6_token_counts, op7_warc_archives,
    op8_secret_spans, op9_benchmark_decontamination, op10_simhash_groups,
)
QUERIES = {f.__name__: f for f in _ALL}

#: Fingerprints, tokens, models, spans and components are beyond SQL; tests compare those with brute force.
ORACLE_SQL: dict[str, str] = {"op5_passage_dedup": oracles.OP5, "op7_warc_archives": oracles.OP7, "op9_benchmark_decontamination": oracles.OP9}
