"""Corpus pipeline over documents: each stage is written as Parquet and read again as the next one's input.

1. toxicity: documents that the classifier chain rejects go.
2. near_duplicates: of each group of linked SimHash fingerprints the document with the least id stays.
3. decontamination: documents that hold a benchmark item go.
4. personal_data: spans of personal data are replaced by their kind; n_chars follows the new text.
5. tokens: SentencePiece ids of each document, with the digest of the text they decode to.

Stages 1 to 4 keep the columns of documents. Repeated rows, null ids and null texts are treated as the operators
say; empty tables run through. The labels and benchmark tables are read from sf_dir.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from nbr_rank.llm import decontam, pii, simhash_bk, spm, toxicity
from nbr_rank.llm.common import stored, table


def toxic_out(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return toxicity.clean(docs, toxicity.train(docs, table(spark, sf_dir, "labels")))


def near_copies_out(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return simhash_bk.representatives(docs)


def benchmark_out(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return decontam.clean(docs, table(spark, sf_dir, "benchmark"))


def private_out(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    kept = pii.redacted(docs, pii.train(docs))
    return kept.withColumn("n_chars", F.length("text").cast(docs.schema["n_chars"].dataType)) if "n_chars" in docs.columns else kept


def tokens(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return spm.encode_decode(docs)


STAGES = [
    ("toxicity", toxic_out),
    ("near_duplicates", near_copies_out),
    ("decontamination", benchmark_out),
    ("personal_data", private_out),
    ("tokens", tokens),
]

#: Classifiers, fingerprints and the tokenizer are beyond SQL; a test runs the stages in turn and checks the kept rows,
#: columns and left-over spans; the operators are tested against brute force one by one.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    for name, stage in STAGES:
        docs = stored(stage(spark, docs, sf_dir), f"stage_{name}")
    return docs
