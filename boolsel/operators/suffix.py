"""The unbounded catalogue: the nodes of a generalised suffix tree with unary paths compressed.

Suffixes are range-partitioned on their first characters, so all suffixes below a node that is at
least that deep meet in one part, in sorted order; a pass with a stack emits the branching nodes
and the ends of suffixes, with counts of distinct strings and signatures. Shallower nodes, few and
known beforehand, come from the gram aggregation. A pattern is answered by the shortest node that
it is a prefix of.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, functions as F

from boolsel.functions.hashing import Family
from boolsel.operators.catalogue import aggregate_grams, explode_grams

HEAD = 2


def suffixes(coll: DataFrame) -> DataFrame:
    """(suffix, sid): every suffix of every string."""
    return coll.where(F.length("text") > 0).select("sid", F.explode(F.transform(F.sequence(F.lit(1), F.length("text")), lambda i: F.substring(F.col("text"), i, F.length("text")))).alias("suffix"))


def _common(a: str, b: str) -> int:
    n = min(len(a), len(b))
    for i in range(n):
        if a[i] != b[i]:
            return i
    return n


def _nodes(rows: Iterator[tuple[str, int]], head: int) -> Iterator[tuple[str, set[int]]]:
    """Branching nodes and suffix ends below depth ``head`` of sorted suffixes, with their strings."""
    stack: list[tuple[int, set[int]]] = []
    last = ""
    for suffix, sid in rows:
        shared = _common(last, suffix)
        yield from _unwind(stack, shared, last, head)
        if not stack or stack[-1][0] < len(suffix):
            stack.append((len(suffix), set()))
        stack[-1][1].add(sid)
        last = suffix
    yield from _unwind(stack, -1, last, head)


def _unwind(stack: list[tuple[int, set[int]]], shared: int, last: str, head: int) -> Iterator[tuple[str, set[int]]]:
    """Close the nodes deeper than ``shared``; where the next suffix branches off, a node is left open."""
    while stack and stack[-1][0] > shared:
        depth, sids = stack.pop()
        if depth > head:
            yield last[:depth], sids
        if stack and stack[-1][0] >= shared:
            stack[-1][1].update(sids)
        elif shared > 0:
            stack.append((shared, set(sids)))


def build_suffix_catalogue(coll: DataFrame, family: Family = Family(kind="linear")) -> DataFrame:  # noqa: B008
    """Node table (gram, len, n_strings, sig) of the whole suffix tree.

    Memory of a part follows the strings below one pair of first characters along a single path; the
    shuffle holds every suffix, so this is for collections of short strings.
    """
    shallow = aggregate_grams(explode_grams(coll, HEAD), family)
    deep = suffixes(coll).where(F.length("suffix") > HEAD).withColumn("head", F.substring("suffix", 1, HEAD))
    draws = np.array(family.draws(), np.int64)

    def walk(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        rows = (r for f in frames for r in zip(f["suffix"], f["sid"], strict=True))
        out: list[tuple] = []
        for gram, sids in _nodes(rows, HEAD):
            x = np.fromiter(sids, np.int64) % (2**31 - 1)
            sig = ((draws[:, :1] * x + draws[:, 1:]) % (2**31 - 1) % family.space).min(axis=1)
            out.append((gram, len(gram), len(sids), sig))
            if len(out) >= 5000:
                yield pd.DataFrame(out, columns=["gram", "len", "n_strings", "sig"])
                out = []
        if out:
            yield pd.DataFrame(out, columns=["gram", "len", "n_strings", "sig"])

    laid = deep.repartitionByRange("head").sortWithinPartitions("suffix").select("suffix", "sid")
    return shallow.unionByName(laid.mapInPandas(walk, "gram string, len int, n_strings bigint, sig array<bigint>"))


def locate_prefix(nodes: DataFrame, patterns: DataFrame) -> DataFrame:
    """(pattern, gram, n_strings, sig): the shortest node that begins with each pattern, null if none does.

    The join is by equality on the pattern's first characters, then by prefix.
    """
    wanted = patterns.select("pattern").distinct().withColumn("head", F.substring("pattern", 1, HEAD))
    exact = wanted.where(F.length("pattern") <= HEAD).join(nodes, F.col("pattern") == F.col("gram"))
    below = wanted.where(F.length("pattern") > HEAD).join(nodes.withColumn("node_head", F.substring("gram", 1, HEAD)), (F.col("head") == F.col("node_head")) & F.col("gram").startswith(F.col("pattern")))
    best = below.groupBy("pattern").agg(F.min_by(F.struct("gram", "n_strings", "sig"), F.struct("len", "gram")).alias("b")).select("pattern", "b.*")
    found = exact.select("pattern", "gram", "n_strings", "sig").unionByName(best)
    return wanted.select("pattern").join(found, "pattern", "left")
