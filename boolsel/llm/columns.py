"""Carrying columns of any names through an operator that adds its own."""

from __future__ import annotations

from collections.abc import Callable, Sequence

from pyspark.sql import DataFrame


def safe_names(names: Sequence[str], used: Sequence[str]) -> list[str]:
    """The first column of each used name keeps it; all others are named by their place.

    So repeated names, names that differ in case and names that an operator adds cannot clash.
    """
    left = list(used)
    out = []
    for i, name in enumerate(names):
        if name in left:
            left.remove(name)
            out.append(name)
        else:
            out.append(f"x_{i}")
    return out


def shielded(docs: DataFrame, used: Sequence[str], operator: Callable[[DataFrame], DataFrame]) -> DataFrame:
    """``operator``, which returns the columns it gets, applied under safe names; then the given ones again."""
    return operator(docs.toDF(*safe_names(docs.columns, used))).toDF(*docs.columns)


def only(docs: DataFrame, *names: str) -> DataFrame:
    """The columns of exactly these names, whatever others are there."""
    return docs.toDF(*safe_names(docs.columns, names)).select(*names)


def extended(docs: DataFrame, used: Sequence[str], operator: Callable[[DataFrame], DataFrame]) -> DataFrame:
    """``operator``, which adds columns after those it gets, applied under safe names; the given ones keep their names and come first."""
    out = operator(docs.toDF(*safe_names(docs.columns, used)))
    return out.toDF(*docs.columns, *out.columns[len(docs.columns) :])
