"""One thin query for each operator, over whole tables and with production parameters."""

from __future__ import annotations

from collections.abc import Callable

from partwhole import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession

from . import decontaminate, neighbours, pieces, pii, repeats, scoring, secrets, simhash, tokens, toxicity
from .common import table


def op1_simhash(spark: SparkSession, sf_dir: str) -> DataFrame:
    return simhash.near_duplicates(table(spark, sf_dir, "documents"))


def op2_token_ids(spark: SparkSession, sf_dir: str) -> DataFrame:
    shards = tokens.encode_shards(table(spark, sf_dir, "documents"), _tokenizer_assets.path("byte_bpe_50k.json"))
    return tokens.read_shards(shards)


def op3_secrets(spark: SparkSession, sf_dir: str) -> DataFrame:
    return secrets.secrets(table(spark, sf_dir, "documents"))


def op4_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    return decontaminate.contaminated(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark"))


def op5_personal_data(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pii.personal_data(table(spark, sf_dir, "documents"))


def op6_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    return toxicity.scores(docs, toxicity.train(docs, table(spark, sf_dir, "labels")))


def op7_embeddings(spark: SparkSession, sf_dir: str) -> DataFrame:
    return neighbours.near_duplicates(table(spark, sf_dir, "embeddings"))


def op8_pseudo_likelihood(spark: SparkSession, sf_dir: str) -> DataFrame:
    return scoring.pseudo_likelihood(table(spark, sf_dir, "documents"))


def op9_pieces(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pieces.encoded(table(spark, sf_dir, "documents"), _tokenizer_assets.path("piece_bpe_32k.model"))


def op10_repeats(spark: SparkSession, sf_dir: str) -> DataFrame:
    return repeats.without_repeats(table(spark, sf_dir, "documents")).drop("kept")


QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {f.__name__: f for f in (op1_simhash, op2_token_ids, op3_secrets, op4_decontamination, op5_personal_data, op6_toxicity, op7_embeddings, op8_pseudo_likelihood, op9_pieces, op10_repeats)}
ORACLES: dict[str, str] = {"op3_secrets": secrets.oracle(), "op7_embeddings": neighbours.oracle()}
