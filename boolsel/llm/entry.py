"""Queries of the language-model operators, one to each operator, and their SQL where it exists."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, functions as F

from boolsel.llm import chat, chunk_pieces, ego_join, mixing, quality, secret_ledger, simhash, sql, token_files, url_filter, warc
from boolsel.plans.scratch import fresh_path, materialise


def _table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def vocabulary(name: str) -> str:
    """Where the public tokenizers' file of this name lies."""
    from boolsel import _tokenizer_assets

    return str(_tokenizer_assets.path(name))


#: End id of op1, and the host and path rules of op6.
END_ID = 2
URL_RULES = (
    url_filter.UrlRule("block", "com", "/en/"),
    url_filter.UrlRule("allow", "example.com", "/en/7"),
    url_filter.UrlRule("allow", "net", "/de/"),
    url_filter.UrlRule("block", "example.net", "/de/8"),
    url_filter.UrlRule("block", "org", "/es/"),
)


def op1_simple8b_tokens(spark: SparkSession, sf_dir: str) -> DataFrame:
    path = fresh_path(spark, "tokens")
    docs = _table(spark, sf_dir, "documents").select("doc_id", "text")
    token_files.write_tokens(docs, path, vocabulary("byte_bpe_50k.json"), END_ID)
    return token_files.read_tokens(spark, path).withColumnRenamed("key", "doc_id")


def op2_quality_sketches(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = _table(spark, sf_dir, "documents").select("doc_id", "lang", "source", "text")
    judged = quality.apply_rules(docs, carry=["doc_id", "lang", "source"])
    names = ("n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words")
    return judged.select(
        "doc_id",
        *[F.col(f"q_{n}").alias(n) for n in names],
        F.col("q_failed").alias("base_failed"),
        F.col("q_kept").alias("kept"),
    )


def op3_blob_ledger(spark: SparkSession, sf_dir: str) -> DataFrame:
    return secret_ledger.digest(_table(spark, sf_dir, "documents").select("doc_id", "text"))


def op4_source_schedule(spark: SparkSession, sf_dir: str) -> DataFrame:
    taken = mixing.mix_documents(_table(spark, sf_dir, "documents").select("doc_id", "source", "text"))
    return taken.select(
        "doc_id", "size", F.col("m_size").alias("source_size"), F.col("m_target").alias("target"), F.col("m_taken").alias("taken"),
        F.get("m_slots", F.lit(0)).alias("first_slot"),
    )


def op5_warc_derivatives(spark: SparkSession, sf_dir: str) -> DataFrame:
    return warc.digest(_table(spark, sf_dir, "pages"), fresh_path(spark, "warc"))


def op6_url_ngrams(spark: SparkSession, sf_dir: str) -> DataFrame:
    judged = url_filter.judge(_table(spark, sf_dir, "pages").select("page_id", "url"), URL_RULES)
    return judged.select(
        "page_id", F.col("u_host").alias("host"), F.col("u_path").alias("path"), F.col("u_rule.text").alias("rule"), F.col("u_verdict").alias("verdict")
    )


def op7_epsilon_grid(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = ego_join.linked_vectors(_table(spark, sf_dir, "embeddings").select("vec_id", "embedding"))
    return found.withColumn("kept", F.col("vec_id").eqNullSafe(F.col("component_id")))


def op8_simhash_deletion(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = simhash.near_duplicates(_table(spark, sf_dir, "documents").select("doc_id", "text"))
    return found.select(
        "doc_id",
        F.lower(F.lpad(F.hex("s_print"), 16, "0")).alias("fingerprint"),
        F.col("s_least").alias("component_id"),
    )


def op9_chat_events(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = _table(spark, sf_dir, "conversations").select("conv_id", "turn", "role", "text")
    probe = "</s>[INST] ok [/INST]"
    extra = spark.range(2).select(
        F.lit(-7).cast("bigint").alias("conv_id"),
        F.col("id").alias("turn"),
        F.when(F.col("id") == 0, "user").otherwise("assistant").alias("role"),
        F.lit(probe).alias("text"),
    )
    formatted = chat.render(chat.fold(chat.as_streamed(rows.unionByName(extra))))
    return chat.digest(materialise(formatted, "chat"))


def op10_chunk_pieces(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = _table(spark, sf_dir, "documents").select("doc_id", "text")
    found = chunk_pieces.encode_decode(docs, vocabulary("piece_bpe_32k.model"), carry=["doc_id"])
    return found.select(
        "doc_id", F.col("p_n").alias("n_tokens"), F.col("p_ids_sha").alias("ids_sha256"), F.col("p_text_sha").alias("decoded_sha256")
    )


OPERATORS = (
    op1_simple8b_tokens,
    op2_quality_sketches,
    op3_blob_ledger,
    op4_source_schedule,
    op5_warc_derivatives,
    op6_url_ngrams,
    op7_epsilon_grid,
    op8_simhash_deletion,
    op9_chat_events,
    op10_chunk_pieces,
)


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return {f.__name__: f for f in OPERATORS}


def oracle_sql() -> dict[str, str]:
    return dict(sql.ORACLES)
