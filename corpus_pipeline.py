"""Training-corpus pipeline: toxicity, near duplicates, benchmark passages, secrets, token ids.

Each stage works on all rows that its predecessor kept and is written as Parquet in the shared folder
before the next one reads it. All but the last return the columns of ``documents``.
"""

from __future__ import annotations

from scanspark import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession

from scanspark.cluster import written
from scanspark.llm import bpe, decontaminate, secrets, simhash, toxicity
from scanspark.llm.common import table


def drop_toxic(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the classifier chain does not reject; it is fitted on a bounded labelled sample of the input."""
    return toxicity.keep_clean(docs, toxicity.train(docs, table(spark, sf_dir, "labels")))


def drop_near_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The document of least id of each group of SimHash near-duplicates."""
    return simhash.representatives(docs)


def drop_contaminated(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents of which less than a twentieth of the words lies in benchmark windows."""
    return decontaminate.keep_clean(docs, table(spark, sf_dir, "benchmark"))


def redact_secrets(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """All documents, with every secret span replaced by a mark; n_chars follows the text."""
    return secrets.redact(docs)


def tokenize(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """doc_id, n_tokens, ids_sha256, decoded_sha256 and the token ids of every document."""
    return bpe.encode_documents(docs, _tokenizer_assets.path("word_bpe_49k.json"), keep_ids=True)


STAGES = [
    ("toxicity", drop_toxic),
    ("simhash_near_dedup", drop_near_copies),
    ("benchmark_decontamination", drop_contaminated),
    ("secret_redaction", redact_secrets),
    ("bpe_encoding", tokenize),
]

#: No stage but the near-duplicate one could be said in SQL; tests compare run() with brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    for name, stage in STAGES:
        docs = written(stage(spark, docs, sf_dir), f"pipeline-{name}")
    return docs
