"""Pruning a catalogue to what is frequent, short, or fits a byte budget.

All three leave a set that is closed under substrings, as parsing needs: a gram's substrings occur
in no fewer strings and are shorter.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, Window, functions as F

from boolsel.operators.catalogue import ID_NODE, SIG_COMPONENT


def prune(cat: DataFrame, min_count: int | None = None, max_len: int | None = None) -> DataFrame:
    """Grams in at least ``min_count`` strings and of at most ``max_len`` characters."""
    if min_count is not None:
        cat = cat.where(F.col("n_strings") >= min_count)
    if max_len is not None:
        cat = cat.where(F.col("len") <= max_len)
    return cat


def node_cost(mode: str, ell: int) -> int:
    """Bytes of a node beside its gram: count, and components of a signature."""
    return ID_NODE + (SIG_COMPONENT * ell if mode == "sh" else 0)


def prune_to_budget(cat: DataFrame, budget: int, mode: str = "sh", ell: int = 50) -> DataFrame:
    """The most frequent grams whose nodes fit in ``budget`` bytes.

    Grams are taken by count falling, length rising, then gram. The cut is found on the histogram of
    (count, length), whose one running sum is small; only the grams of the cell that the budget
    ends in are ranked one by one.
    """
    cost = F.octet_length("gram") + node_cost(mode, ell)
    cells = cat.groupBy("n_strings", "len").agg(F.sum(cost).alias("bytes"))
    order = Window.orderBy(F.col("n_strings").desc(), "len")
    before = F.sum("bytes").over(order.rowsBetween(Window.unboundedPreceding, 0)) - F.col("bytes")
    cells = cells.withColumn("before", before).where(F.col("before") < budget)
    whole = cells.where(F.col("before") + F.col("bytes") <= budget).select("n_strings", "len")
    kept = cat.join(whole, ["n_strings", "len"], "left_semi")
    last = cells.where(F.col("before") + F.col("bytes") > budget).select("n_strings", "len", "before")
    upto = F.sum(cost).over(Window.partitionBy("n_strings", "len").orderBy("gram").rowsBetween(Window.unboundedPreceding, 0))
    tied = cat.join(last, ["n_strings", "len"]).withColumn("upto", F.col("before") + upto).where(F.col("upto") <= budget)
    return kept.select(*cat.columns).unionByName(tied.select(*cat.columns))


def prune_to_nodes(cat: DataFrame, nodes: int) -> DataFrame:
    """The ``nodes`` most frequent grams, in the same order."""
    return cat.orderBy(F.col("n_strings").desc(), "len", "gram").limit(nodes)


def text_bytes(coll: DataFrame) -> int:
    return coll.agg(F.coalesce(F.sum(F.octet_length("text")), F.lit(0))).first()[0]
