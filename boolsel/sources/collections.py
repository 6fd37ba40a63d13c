"""Collections of strings (sid BIGINT, text STRING) from the given tables, files and streams.

A null text is no member of a collection and is left out at the source; equal texts under
different ids are different members.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window, functions as F, types as T

COLLECTION = T.StructType([T.StructField("sid", T.LongType(), False), T.StructField("text", T.StringType(), False)])
TOY = ((1, "ab12"), (2, "abc123"), (3, "bc123"), (4, "ab23"))
NAMES = ("C_toy", "C_clause", "C_pname", "C_url", "C_turn", "C_doc", "C_bench", "C_html", "C_props")
CLAUSE_MIN, CLAUSE_MAX = 8, 40


def load(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """A table of a scale-factor folder."""
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def _pair(df: DataFrame, sid: Column | str, text: Column | str) -> DataFrame:
    column = F.col(text) if isinstance(text, str) else text
    key = F.col(sid) if isinstance(sid, str) else sid
    return df.select(key.cast("bigint").alias("sid"), column.alias("text")).where("text is not null")


def toy(spark: SparkSession) -> DataFrame:
    return spark.createDataFrame(list(TOY), COLLECTION)


def clauses(documents: DataFrame, lang: str = "en") -> DataFrame:
    """Pieces of 8 to 40 characters between punctuation marks, numbered by document and place.

    Numbers come from counts per bucket of documents and a running number inside it, so no task
    orders more than a bucket.
    """
    pieces = documents.where(F.col("lang") == lang).select("doc_id", F.posexplode(F.split("text", "[.,;:!?\\n]")).alias("at", "piece"))
    kept = pieces.withColumn("piece", F.trim("piece")).where(F.length("piece").between(CLAUSE_MIN, CLAUSE_MAX))
    kept = kept.withColumn("bucket", F.expr("doc_id div 1000"))
    inside = F.row_number().over(Window.partitionBy("bucket").orderBy("doc_id", "at")) - 1
    before = F.sum("n").over(Window.orderBy("bucket")) - F.col("n")
    counts = kept.groupBy("bucket").agg(F.count("*").alias("n")).withColumn("before", before).drop("n")
    placed = kept.withColumn("inside", inside).join(counts, "bucket")
    return _pair(placed, F.col("before") + F.col("inside"), "piece")


def collection(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """A named collection over the tables of ``sf_dir``."""
    if name == "C_toy":
        return toy(spark)
    if name == "C_clause":
        return clauses(load(spark, sf_dir, "documents"))
    if name == "C_pname":
        return _pair(load(spark, sf_dir, "part"), "p_partkey", "p_name")
    if name == "C_url":
        return _pair(load(spark, sf_dir, "pages"), "page_id", "url")
    if name == "C_turn":
        return _pair(load(spark, sf_dir, "conversations"), F.col("conv_id") * 1000 + F.col("turn"), "text")
    if name == "C_doc":
        return _pair(load(spark, sf_dir, "documents"), "doc_id", "text")
    if name == "C_bench":
        return _pair(load(spark, sf_dir, "benchmark"), "item_id", "text")
    if name == "C_html":
        return _pair(load(spark, sf_dir, "pages"), "page_id", "html")
    if name == "C_props":
        return _pair(load(spark, sf_dir, "events"), "event_id", F.concat_ws(" ", "event_type", "props"))
    raise ValueError(f"a collection is one of {NAMES}")


def attributes(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Rows (sid, attr, text) of three string attributes of ``part``."""
    part = load(spark, sf_dir, "part")
    return part.select(F.col("p_partkey").cast("bigint").alias("sid"), F.expr("stack(3, 'p_name', p_name, 'p_brand', p_brand, 'p_type', p_type) as (attr, text)")).where("text is not null")


def collection_from(spark: SparkSession, path: str, fmt: str, schema: T.StructType | str, text: str, key: Column) -> DataFrame:
    """A collection from text, CSV, JSON-lines or Parquet files of a stated schema."""
    reader = spark.read.schema(schema)
    if fmt == "csv":
        reader = reader.option("header", True)
    return _pair(reader.format(fmt).load(path), key, text)


def n_null(df: DataFrame, text: str) -> DataFrame:
    """How many rows a collection over ``df`` leaves out."""
    return df.agg(F.count("*").alias("n_rows"), F.count_if(F.col(text).isNull()).alias("n_null"))


def without_tags(html: Column) -> Column:
    return F.regexp_replace(html, "<[^>]*>", " ")
