"""The corpus pipeline: stages over ``documents``, each written as Parquet and read again by the next.

Every stage works on all rows that the one before it kept. Toxic documents go; of near-duplicates the document with the
least id stays; documents with a benchmark passage go; personal data is replaced; the texts that remain are encoded.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from cohortfrag.llm import bpe, common, decontam, pii, simhash, toxicity


def drop_toxic(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents whose score is under 0.5; fitted on the labelled documents that are not held out."""
    return toxicity.clean_rows(docs, toxicity.fit(docs, common.read(spark, sf_dir, "labels")))


def drop_near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group of linked fingerprints."""
    return simhash.keep_one(docs)


def drop_benchmark_passages(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents in which no benchmark segment is found."""
    return decontam.clean_rows(docs, common.read(spark, sf_dir, "benchmark"))


def replace_personal_data(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """All documents, with surrogates in their texts and the new lengths."""
    return pii.replace_column(docs).withColumn("n_chars", F.length("text").cast("long"))


def encode(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Count and digests of every text's token ids and of the text decoded from them."""
    return bpe.encode_documents(docs, digests=True)


STAGES = [
    ("toxicity", drop_toxic),
    ("simhash", drop_near_duplicates),
    ("decontamination", drop_benchmark_passages),
    ("pii", replace_personal_data),
    ("bpe", encode),
]

#: Fingerprints by XXH64, edit distances and byte-pair merges have no SQL form; see tests/llm/test_pipeline.py.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = common.read(spark, sf_dir, "documents")
    for k, (name, stage) in enumerate(STAGES):
        docs = stage(spark, docs, sf_dir)
        if k < len(STAGES) - 1:
            docs = common.materialize(docs, name)
    return docs
