"""Corpus pipeline: language filter, near-duplicate removal, decontamination, secret redaction, encoding.

Each stage reads what its predecessor kept, written as Parquet in the folder that driver and executors share; what a
later stage has read is removed. Null texts are empty texts to all stages, and any number of rows, also none, may come in.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from pathgraph.llm import bpe_stream, decontaminate, language_id, secret_ledger, simhash_dedup
from pathgraph.llm.common import fresh_path, remove_path, table

COLUMNS = ["doc_id", "text", "lang", "source", "n_chars"]


def keep_known_languages(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents whose language is told; those that the classifier rejects go, null and letterless texts among them.

    Without a labelled row to learn from there is no classifier, and every document stays.
    """
    rows = docs.select(*COLUMNS)
    model = language_id.fit(rows)
    return language_id.predict(rows, model, COLUMNS).where("not rejected").select(*COLUMNS) if model.languages else rows


def keep_one_of_each(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group of near copies: the one with the smallest id; of rows with one id the one whose text
    has the least hash, of equal rows one. Rows without an id stay where their group holds no id."""
    return simhash_dedup.one_of_each(docs.select(*COLUMNS))


def drop_contaminated(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents without any window of a benchmark item; null texts have none, and repeated rows all stay or go."""
    found = decontaminate.contamination(docs.select(*COLUMNS), table(spark, sf_dir, "benchmark"), keep_text=True)
    return found.where("not contaminated").select(*COLUMNS)


def redact_secrets(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """All documents, secrets in their texts replaced by a mark; null texts stay null."""
    return secret_ledger.redact(docs.select(*COLUMNS))


def encode_texts(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Token ids instead of texts: doc_id, lang, source, ids, n_tokens; a null text has no ids."""
    return bpe_stream.encode(docs.select("doc_id", "lang", "source", "text"))


STAGES = [
    ("language_id", keep_known_languages),
    ("simhash_dedup", keep_one_of_each),
    ("decontaminate", drop_contaminated),
    ("secret_ledger", redact_secrets),
    ("bpe_encode", encode_texts),
]
#: SQL can express neither the classifier nor the fingerprints; the tests compare with brute force instead.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The stages applied to the documents table."""
    docs = table(spark, sf_dir, "documents")
    root = fresh_path(spark, "pipeline")
    for i, (name, stage) in enumerate(STAGES):
        stage(spark, docs, sf_dir).write.parquet(f"{root}/{name}")
        docs = spark.read.parquet(f"{root}/{name}")
        if i:
            remove_path(spark, f"{root}/{STAGES[i - 1][0]}")
    return docs


QUERIES = {"pipeline": run}
