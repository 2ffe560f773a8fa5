"""A corpus pipeline from five of the operators: quality, near duplicates, benchmark leaks, personal data, tokens.

Rows of documents are told apart by id and words; of rows that share both one stays. Null texts are empty to every stage and stay
null in the column; null ids stay null, and a row without an id stays only if no other row of its group has one. An empty table gives no rows, very
long texts are read whole, and further columns, whatever their names, pass through all stages but the last.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from spanlex.llm import bpe, common, decontaminate, pii, quality, similar


def good_quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the classifier, fitted on them and on labels, doesn't reject."""
    return quality.keep_good(docs, quality.train(docs, common.table(spark, sf_dir, "labels")))


def one_of_each(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The document with the least id of each group of texts whose fingerprints are near and whose five-word shingles have a similarity of 0.8."""
    return similar.drop_similar(docs)


def without_benchmark(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that hold no benchmark item."""
    return decontaminate.drop_leaks(docs, common.table(spark, sf_dir, "benchmark"))


def without_personal_data(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """All documents, personal data in their texts replaced by its kind."""
    return pii.redact_documents(docs)


def tokens(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Ids of every text, and what they decode to as a digest."""
    return bpe.round_trip(docs)


STAGES = [
    ("quality_classifier", good_quality),
    ("simhash_dedup", one_of_each),
    ("benchmark_decontamination", without_benchmark),
    ("pii_redaction", without_personal_data),
    ("byte_bpe", tokens),
]

#: The first stage is a fitted model, which SQL can't express; the tests hold run() against plain Python.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages in order over documents; each is written to the shared folder and read again by the next."""
    docs = common.table(spark, sf_dir, "documents")
    for k, (name, stage) in enumerate(STAGES):
        docs = stage(spark, docs, sf_dir)
        if k < len(STAGES) - 1:
            path = common.new_path(spark, name)
            docs.write.parquet(path)
            docs = spark.read.parquet(path)
    return docs
