"""Accuracy and cost measures over results (query_id, s_true, s_est, ...), as grouped aggregates.

``denominator`` is ``queries`` (the number of evaluated queries) or ``strings``, which divides by the
collection's size instead.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, functions as F


def _count(denominator: str, n_strings: int | None) -> Column:
    if denominator == "queries":
        return F.count("*")
    if denominator == "strings" and n_strings:
        return F.lit(n_strings)
    raise ValueError("denominator is queries, or strings with their number")


def relative() -> Column:
    return F.abs(F.col("s_true") - F.col("s_est")) / F.col("s_true")


def e_abs(results: DataFrame, by: list[str], denominator: str = "queries", n_strings: int | None = None) -> DataFrame:
    """Mean absolute relative error of the positive queries."""
    positive = results.where("s_true > 0")
    return positive.groupBy(*by).agg((F.sum(relative()) / _count(denominator, n_strings)).alias("e_abs"), F.count("*").alias("n_queries"))


def e_std(results: DataFrame, by: list[str], denominator: str = "queries", n_strings: int | None = None) -> DataFrame:
    """Root mean square error of the negative queries."""
    negative = results.where("s_true = 0")
    square = F.pow(F.col("s_true") - F.col("s_est"), 2)
    return negative.groupBy(*by).agg(F.sqrt(F.sum(square) / _count(denominator, n_strings)).alias("e_std"), F.count("*").alias("n_queries"))


def error_ratio(results: DataFrame, by: list[str]) -> DataFrame:
    """Errors of ID over those of SH, for positive and for negative queries."""
    a = e_abs(results, [*by, "method"]).groupBy(*by).pivot("method", ["sh", "id"]).agg(F.first("e_abs"))
    s = e_std(results, [*by, "method"]).groupBy(*by).pivot("method", ["sh", "id"]).agg(F.first("e_std"))
    left = a.select(*by, F.col("sh").alias("abs_sh"), F.col("id").alias("abs_id"), F.try_divide("id", "sh").alias("abs_ratio"))
    right = s.select(*by, F.col("sh").alias("std_sh"), F.col("id").alias("std_id"), F.try_divide("id", "sh").alias("std_ratio"))
    return left.join(right, by, "full")


def profile(results: DataFrame, by: list[str]) -> DataFrame:
    """What a workload is like: positive and negative queries, quartiles of the true selectivity."""
    q = F.percentile("s_true", F.array(F.lit(0.25), F.lit(0.5), F.lit(0.75)))
    return results.groupBy(*by).agg(F.count("*").alias("n"), F.count_if(F.col("s_true") > 0).alias("positive"), q.alias("quartiles"))


def bias(results: DataFrame, by: list[str]) -> DataFrame:
    """Mean signed error, and the shares of over- and underestimates."""
    d = F.col("s_est") - F.col("s_true")
    return results.groupBy(*by).agg(F.avg(d).alias("mean_error"), F.avg((d > 0).cast("int")).alias("over"), F.avg((d < 0).cast("int")).alias("under"))


def spread(results: DataFrame, by: list[str]) -> DataFrame:
    """Median and 90th percentile of the relative error of the positive queries."""
    return results.where("s_true > 0").groupBy(*by).agg(F.percentile(relative(), F.lit(0.5)).alias("median"), F.percentile(relative(), F.lit(0.9)).alias("p90"))


def error_cube(results: DataFrame, by: list[str]) -> DataFrame:
    """Mean relative error over every combination of the columns ``by`` and their totals."""
    return results.where("s_true > 0").cube(*by).agg(F.avg(relative()).alias("e_abs"), F.count("*").alias("n"), F.grouping_id().alias("level"))


def side_by_side(results: DataFrame, by: list[str], methods: list[str]) -> DataFrame:
    """Mean relative error with a column to each method."""
    return results.where("s_true > 0").groupBy(*by).pivot("method", methods).agg(F.avg(relative()))
