"""Uses of the estimates: ordering filters, refining queries, several attributes, pairs, patterns."""

from __future__ import annotations

import re

from pyspark.sql import Column, DataFrame, functions as F

from boolsel.functions.hashing import Family
from boolsel.operators.catalogue import build_catalogue, distinct_grams
from boolsel.operators.estimate import estimate_sh
from boolsel.plans.local import LocalCatalogue
from boolsel.plans.query import And, Has, Query


def order_filters(q: And, cat: LocalCatalogue) -> list[tuple[float, Query]]:
    """The conjuncts with their estimated selectivity, the most selective first."""
    return sorted(((cat.sh(p), p) for p in q.parts), key=lambda t: (t[0], str(t[1])))


def filter_in_order(df: DataFrame, text: Column, q: And, cat: LocalCatalogue) -> DataFrame:
    """``df`` filtered by the conjuncts one after the other in that order.

    Spark keeps the order of the parts of a conjunction of deterministic filters, so the costly tests run on
    few rows.
    """
    for _, part in order_filters(q, cat):
        df = df.where(part.to_column(text))
    return df


def refine(q: Query, candidates: list[str], cat: DataFrame, total: int, k: int) -> DataFrame:
    """The ``k`` candidate keywords that would narrow ``q`` most without emptying it, with estimated counts."""
    numbered = [(i, And((q, Has(c)))) for i, c in enumerate(candidates)]
    found = estimate_sh(numbered, cat, total)
    names = cat.sparkSession.createDataFrame(list(enumerate(candidates)), "query_id bigint, keyword string")
    ranked = found.join(names, "query_id").where("est_count > 0")
    return ranked.select("keyword", "est_count", "est").orderBy("est_count", "keyword").limit(k)


def build_attribute_catalogue(rows: DataFrame, depth: int, family: Family = Family()) -> DataFrame:  # noqa: B008
    """One catalogue over (attr, gram) of several string attributes of the same tuples (sid, attr, text)."""
    return build_catalogue(rows, depth, family)


def estimate_attributes(queries, cat: DataFrame, total: int, **rules) -> DataFrame:
    """Set-hash estimates of queries whose predicates name an attribute each.

    The ids are the tuples', so signatures of different attributes compare; predicates are renamed to
    attribute and gram, and everything else is as with one attribute.
    """

    def renamed(q: Query) -> Query:
        if isinstance(q, Has):
            return Has(f"{q.attr}\x00{q.pattern}")
        if hasattr(q, "part"):
            return type(q)(renamed(q.part))
        return type(q)(tuple(renamed(p) for p in q.parts))

    named = cat.withColumn("gram", F.concat_ws("\x00", "attr", "gram")).drop("attr")
    return estimate_sh([(i, renamed(q)) for i, q in queries], named, total, **rules)


def pair_catalogue(coll: DataFrame, depth: int = 2) -> DataFrame:
    """(a, b, n_strings) of gram pairs a < b in the same string: the conjunction-only baseline for two keywords.

    Pairs are formed inside each string, whose distinct short grams bound them.
    """
    grams = coll.select("sid", F.array_sort(distinct_grams(F.col("text"), depth)).alias("g"))
    first = grams.select("g", F.posexplode("g").alias("i", "a"))
    return first.select("a", F.explode(F.expr("slice(g, i + 2, size(g))")).alias("b")).groupBy("a", "b").agg(F.count("*").alias("n_strings"))


def gap_pattern(a: str, b: str) -> str:
    """A regular expression for ``a``, white space (or nothing), ``b``."""
    return f"{_quoted(a)}[ \\t\\n\\x0B\\f\\r]*{_quoted(b)}"


def _quoted(text: str) -> str:
    return re.sub(r"([^\w\s])", r"\\\1", text)


def gap(text: Column, a: str, b: str) -> Column:
    """Strings in which nothing but white space stands between ``a`` and ``b``; tested exactly."""
    return text.rlike(gap_pattern(a, b))


def estimate_regex_bound(cat: LocalCatalogue, literals: list[str]) -> float:
    """An upper bound for a pattern from the literal strings that its matches must hold."""
    return min((cat._p(x) for x in literals), default=1.0)


def near(text: Column, a: str, b: str, distance: int) -> Column:
    """Strings in which ``a`` and ``b`` occur, in either order, with at most ``distance`` characters between."""
    x, y = _quoted(a), _quoted(b)
    return text.rlike(f"(?s)({x}.{{0,{distance}}}{y}|{y}.{{0,{distance}}}{x})")


def matching(df: DataFrame, text: str, q: Query) -> DataFrame:
    """The rows of any table whose text satisfies the query."""
    return df.where(q.to_column(F.col(text)))


def selectivity_by_group(df: DataFrame, text: str, q: Query, by: list[str]) -> DataFrame:
    """Matches and rows per group of a relational context."""
    return df.groupBy(*by).agg(F.count_if(q.to_column(F.col(text))).alias("n_match"), F.count("*").alias("n_rows"))


