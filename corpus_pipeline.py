"""The corpus pipeline: quality rules, near-duplicate classes, decontamination, personal data, packing.

Each stage takes the documents that the one before kept, as written and read back, and all but the last return the
columns of documents. A null text is an empty one; repeated rows of one document count as one from the second stage on.
"""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession

from snapbracket.llm import decontaminate, jaccard_join, packing, pii, quality_rules
from snapbracket.llm.common import shared_folder, table


def good_text(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the quality rules keep."""
    trusted = table(spark, sf_dir, "labels").where("quality = 1").select("doc_id")
    return quality_rules.keep(docs, trusted)


def one_of_each(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The document with the least id of each class of near copies (five-word shingles, similarity 0.8); texts without
    words are in no class and stay."""
    return jaccard_join.representatives(docs, width=5, per=80)


def uncontaminated(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that hold no benchmark item."""
    return decontaminate.without_leaks(docs, table(spark, sf_dir, "benchmark"))


def private_data_hidden(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The same documents with personal data replaced by its kind."""
    return pii.redacted(docs)


def sequences(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The pieces of the documents and their places in training sequences."""
    return packing.packed(docs)


STAGES = [("quality_rules", good_text), ("jaccard_join", one_of_each), ("decontamination", uncontaminated), ("pii", private_data_hidden), ("packing", sequences)]

#: Likelihood ratios of hashed n-grams and a trained tagger are beyond SQL; the tests hold run() against plain Python.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    for k, (_, stage) in enumerate(STAGES):
        docs = stage(spark, docs, sf_dir)
        if k < len(STAGES) - 1:
            path = f"{shared_folder(spark)}/stage-{k}-{uuid.uuid4().hex}"
            docs.write.parquet(path)
            docs = spark.read.parquet(path)
    return docs
