"""Cleaning pipeline over ``documents``: five stages, each written as Parquet and read again.

Every stage but the last returns the columns it was given, of whatever names; the last adds the
ids of the cleaned text as ``token_ids``, in place of a column of that name. No stage is expressible in SQL as a whole, so all are
tested against brute-force versions. Null and empty texts are clean, hold no item and no
personal data and have no ids; null ids stay null; an empty table passes every stage.
"""

from __future__ import annotations

from partwhole import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from partwhole.llm import decontaminate, pieces, pii, simhash, toxicity
from partwhole.llm.common import release, table, written


def toxicity_filter(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that score under 0.5; the classifier learns from the documents it is given."""
    return toxicity.without_toxic(docs, toxicity.train(docs, table(spark, sf_dir, "labels")))


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each SimHash group; rows are told apart by id and text, not by id alone."""
    return simhash.keep_one(docs)


def decontamination(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that hold no benchmark item, each judged by its own text."""
    return decontaminate.clean(docs, table(spark, sf_dir, "benchmark"))


def redaction(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Personal data replaced by its kind; ``n_chars`` follows the text."""
    return pii.redact(docs).withColumn("n_chars", F.char_length("text").cast("long")).select(*docs.columns)


def encoding(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The documents with the piece ids of their texts."""
    return pieces.with_ids(docs, _tokenizer_assets.path("piece_bpe_32k.model"))


STAGES = [
    ("toxicity", toxicity_filter),
    ("near-duplicates", near_duplicates),
    ("decontamination", decontamination),
    ("personal-data", redaction),
    ("encoding", encoding),
]

ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The last stage's rows; what a stage has written is deleted once the next one's is."""
    docs = table(spark, sf_dir, "documents")
    for _, stage in STAGES:
        out = written(stage(spark, docs, sf_dir))
        release(docs)
        docs = out
    return docs
