"""From raw documents to SentencePiece ids, in five stages that are each written and read again."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from boolsel.llm import chunk_pieces, mixing, quality, secret_ledger, simhash
from boolsel.llm.entry import vocabulary
from boolsel.plans.scratch import drop, made_in, materialise_alone


def reject_low_quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the base rules and their group's thresholds keep."""
    return quality.keep_good(docs)


def drop_near_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document, that of the smallest id, of each group of near-copies."""
    return simhash.keep_one(docs)


def replace_secrets(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """All documents, with every secret that the rules find replaced."""
    return secret_ledger.without_secrets(docs)


def mix_sources(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The documents as often as the mix of sources takes them: up to twice."""
    return mixing.mixed(docs)


def encode_pieces(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The columns of the documents but the text, with its ids, their number and what they decode to."""
    model = vocabulary("piece_bpe_32k.model")
    kept = [c for c in docs.columns if c != "text"]
    found = chunk_pieces.encode_decode(docs, model, want=("p_ids", "p_n", "p_text_sha"), carry=kept)
    names = {"p_ids": "ids", "p_n": "n_tokens", "p_text_sha": "decoded_sha256"}
    return found.withColumnsRenamed(names)


STAGES = [
    ("quality rules", reject_low_quality),
    ("near-copies", drop_near_copies),
    ("secrets", replace_secrets),
    ("source mix", mix_sources),
    ("pieces", encode_pieces),
]

#: SentencePiece ids and SimHash fingerprints are beyond SQL; tests hold run() against a plain version.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over the documents of ``sf_dir``."""
    docs, read = spark.read.parquet(f"{sf_dir}/documents.parquet"), []
    for name, stage in STAGES:
        before = set(made_in(spark))
        docs = materialise_alone(lambda f=stage, d=docs: f(spark, d, sf_dir), name.replace(" ", "-"), spark)
        drop(spark, read)  # what the stage read may go now that its result is written
        read = sorted(set(made_in(spark)) - before)
    return docs
