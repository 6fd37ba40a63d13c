"""Consecutive numbers over a total order without gathering the rows."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window, functions as F

from boolsel.plans.scratch import materialise


def with_rank(df: DataFrame, order: list[Column | str], name: str = "rank") -> DataFrame:
    """``df`` with 0, 1, ... in the order given: a range partitioning, a number within each part, and the
    running sum of the parts' sizes (one row each)."""
    laid = df.repartitionByRange(*order).sortWithinPartitions(*order)
    laid = laid.withColumn("_part", F.spark_partition_id()).withColumn("_at", F.monotonically_increasing_id().bitwiseAND(F.lit((1 << 33) - 1)))
    laid = materialise(laid, "ranked")
    sizes = laid.groupBy("_part").agg(F.count("*").alias("_n"))
    sizes = sizes.select("_part", (F.sum("_n").over(Window.orderBy("_part")) - F.col("_n")).alias("_before"))
    return laid.join(sizes, "_part").withColumn(name, F.col("_before") + F.col("_at")).drop("_part", "_at", "_before")
