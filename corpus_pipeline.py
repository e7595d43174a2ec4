"""The corpus pipeline: toxic documents go, repeated lines go, one of each group of near-duplicates stays,
contaminated documents go, and what is left is encoded.

Every stage takes the documents that its predecessor kept and decides about each of them on its whole text.  All but
the last return the columns of their input under the same names, also those that an operator's results are called.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from lpindex.llm import decontaminate, line_dedup, near_dedup, piece_lattice, toxicity
from lpindex.llm.common import table


def drop_toxic(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the classifier, fitted on labelled ones outside the held-out fold, doesn't call toxic.

    Null and empty texts have no features and stay unless the bias says otherwise; null ids teach nothing; equal rows are
    judged alike; an empty table gives an empty one.
    """
    model = toxicity.fit(docs, spark.read.parquet(f"{sf_dir}/labels.parquet"))
    return toxicity.drop_documents(docs, model)


def drop_lines(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """All documents, without lines that an earlier one is equal to or one word edit from; ``n_chars`` follows the new text.

    Null texts stay null; documents with a null id come last in the order; equal rows are treated alike; an empty table gives an empty one.
    """
    return line_dedup.drop_lines(docs)


def drop_near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each class of near-duplicates: that with the smallest id (nulls last).

    Null texts stay, each; of equal texts, the empty one included, and of repeated rows one stays; an empty table gives an empty one.
    """
    return near_dedup.keep_one(docs)


def drop_contaminated(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents of which less than a twentieth of the words stand in windows of the benchmark.

    Null and empty texts have no words and stay; equal rows are judged alike; an empty table, or an empty benchmark, changes nothing.
    """
    return decontaminate.drop_documents(docs, spark.read.parquet(f"{sf_dir}/benchmark.parquet"))


def encode(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The number and digest of each document's piece ids, and whether they decode to its text.

    Null and empty texts have no ids; equal rows get equal results; an empty table gives an empty one.
    """
    return piece_lattice.encode(docs, keep=["doc_id"], with_ids=False, digest=True)


STAGES = [
    ("toxicity", drop_toxic),
    ("line dedup", drop_lines),
    ("near dedup", drop_near_duplicates),
    ("decontamination", drop_contaminated),
    ("sentencepiece", encode),
]

#: A learnt score decides in the first stage; SQL can't express that.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for _, stage in STAGES:
        docs = table(stage(spark, docs, sf_dir))
    return docs
