"""Selectivity estimates of whole workloads, as joins and grouped expressions over a catalogue.

Every estimator takes numbered queries and a catalogue and returns a row per query: query_id,
est_count and est (the fraction of all strings), n_terms and flags. The query side is compiled on
the driver and small; the catalogue is only scanned for the workload's own grams.
"""

from __future__ import annotations

from collections.abc import Container

from pyspark.sql import Column, DataFrame, functions as F

from boolsel.functions.setops import gamma_floored, present, product_size, sigs_of, union_signature, union_size
from boolsel.operators.catalogue import DEPTH, build_catalogue, locate
from boolsel.functions.hashing import Family
from boolsel.plans.compile import LEAF_ROWS, SUBQUERY_ROWS, TERM_ROWS, Numbered, as_table, leaf_rows, subquery_rows, term_rows
from boolsel.plans.query import And, Has, Not, Query

MISSING = ("zero", "half_threshold", "threshold")


def _members(located: DataFrame, keys: list[str]) -> DataFrame:
    """Group located rows to one row per ``keys`` with ``clauses``, an array of arrays of members."""
    member = F.when(F.col("clause").isNotNull(), F.struct("pos", F.col("n_strings").alias("n"), F.col("wanted").alias("gram"), "sig"))
    by_clause = located.groupBy(*keys, "clause").agg(F.sort_array(F.collect_list(member)).alias("members"))
    whole = F.sort_array(F.collect_list(F.when(F.col("clause").isNotNull(), F.struct("clause", "members"))))
    grouped = by_clause.groupBy(*keys).agg(whole.alias("c"))
    return grouped.select(*keys, F.transform("c", lambda c: c["members"]).alias("clauses"))


def _located(rows: DataFrame, cat: DataFrame, missing: float = 0.0) -> DataFrame:
    wanted = rows.select("*", F.col("gram").alias("pattern")).drop("gram")
    found = locate(cat, wanted)
    if missing:
        found = found.withColumn("n_strings", F.coalesce("n_strings", F.lit(missing)))
    return found.withColumnRenamed("pattern", "wanted")


def _clamped(est: Column, low: float, high: float | Column, clamp: bool) -> Column:
    high = F.lit(high) if isinstance(high, float) else high
    return F.greatest(F.lit(low), F.least(high, est)) if clamp else est


def _summed(per_term: DataFrame, total: int, clamp: bool) -> DataFrame:
    raw = F.sum(F.col("coef") * F.col("size"))
    out = per_term.groupBy("query_id").agg(raw.alias("raw"), F.count("*").alias("n_terms"), F.array_distinct(F.flatten(F.collect_list("flags"))).alias("flags"))
    count = _clamped(F.col("raw"), 0.0, float(total), clamp)
    return out.select("query_id", count.alias("est_count"), (count / F.lit(float(max(total, 1)))).alias("est"), "n_terms", "flags")


def estimate_sh(queries: Numbered, cat: DataFrame, total: int, anchor: str = "largest", clamp: bool = True, **rules) -> DataFrame:
    """Set-hash estimates over a catalogue that has every predicate's row if it occurs at all.

    ``rules`` choose how a query is freed of negations (see rewrite.terms). A single predicate gets its
    exact count, a single clause a union, single-predicate clauses an intersection.
    """
    rows = as_table(cat.sparkSession, term_rows(queries, **rules), TERM_ROWS)
    grouped = _members(_located(rows, cat), ["query_id", "term_id", "coef"])
    some = F.flatten(F.transform("clauses", present))
    floored = F.when((F.size(some) > 1) & gamma_floored(some, "largest" if anchor == "largest_clause" else anchor), F.array(F.lit("gamma_floored"))).otherwise(F.array().cast("array<string>"))
    sized = grouped.select("query_id", "term_id", "coef", product_size(F.col("clauses"), F.lit(total), anchor).alias("size"), floored.alias("flags"))
    return _summed(sized, total, clamp)


def shape_of(q: Query) -> tuple[str, list[str]]:
    """The tree with its predicates numbered, and the predicates; equal ones share a number."""
    seen: dict[str, int] = {}

    def name(x: Query) -> str:
        if isinstance(x, Has):
            return str(seen.setdefault(x.pattern, len(seen)))
        if isinstance(x, Not):
            return f"!{name(x.part)}"
        return ("&" if isinstance(x, And) else "|") + "(" + ",".join(map(name, x.parts)) + ")"

    return name(q), list(seen)


def _over(q: Query, numbers: dict[str, int], bit) -> Column:
    if isinstance(q, Has):
        return bit(numbers[q.pattern])
    if isinstance(q, Not):
        return ~_over(q.part, numbers, bit)
    parts = [_over(p, numbers, bit) for p in q.parts]
    out = parts[0]
    for p in parts[1:]:
        out = out & p if isinstance(q, And) else out | p
    return out


def estimate_witness(queries: Numbered, cat: DataFrame, total: int, anchor: str = "largest", clamp: bool = True) -> DataFrame:
    """Estimates without rewriting: each component's least value is a string drawn from the union of
    all predicates' sets, and the query is evaluated on what that string holds.

    A query that holds for strings with none of its predicates is estimated as what is left by its
    complement. Queries of one shape share a plan.
    """
    spark = cat.sparkSession
    shapes: dict[str, list[tuple[int, Query, list[str]]]] = {}
    for qid, q in queries:
        shape, patterns = shape_of(q)
        shapes.setdefault(shape, []).append((qid, q, patterns))
    parts: list[DataFrame] = []
    for group in shapes.values():
        q = group[0][1]
        numbers = {p: i for i, p in enumerate(group[0][2])}
        outside = q.holds(lambda h: False)
        rows = [(qid, 0, 1, 0, i, p) for qid, _, patterns in group for i, p in enumerate(patterns)]
        grouped = _members(_located(as_table(spark, iter(rows), TERM_ROWS), cat), ["query_id"])
        members = F.col("clauses")[0]
        some = present(members)
        union = union_signature(sigs_of(some))
        with_union = grouped.select("query_id", members.alias("m"), some.alias("some"), union.alias("u"))
        test = q if not outside else Not(q)
        bits = _bits(test, numbers)
        share = F.aggregate(bits, F.lit(0), lambda a, b: a + b) / F.size("u")
        size = F.when(F.size("some") == 0, F.lit(0.0)).otherwise(share * union_size(F.col("some"), anchor))
        count = (F.lit(float(total)) - size) if outside else size
        count = _clamped(count, 0.0, float(total), clamp)
        parts.append(with_union.select("query_id", count.alias("est_count"), (count / F.lit(float(max(total, 1)))).alias("est"), F.lit(1).cast("bigint").alias("n_terms"), F.array().cast("array<string>").alias("flags")))
    out = parts[0]
    for more in parts[1:]:
        out = out.unionByName(more)
    return out


def _bits(test: Query, numbers: dict[str, int]) -> Column:
    """Per component: 1 if the query holds for the string that gave the union its least value."""

    def at(i: Column) -> Column:
        bit = lambda j: F.coalesce(F.get(F.col("m")[j]["sig"], i) == F.get(F.col("u"), i), F.lit(False))
        return _over(test, numbers, bit).cast("int")

    return F.transform(F.sequence(F.lit(0), F.size("u") - 1), at)


def estimate_id(queries: Numbered, cat: DataFrame, total: int, form: str = "per_clause") -> DataFrame:
    """The baseline that takes predicates as independent.

    ``per_clause`` multiplies the CNF's clauses, each one minus the product of its literals'
    complements; ``multilinear`` sums the polynomial's products (a repeated predicate counts once);
    ``recursive`` goes up the tree as it is written.
    """
    spark, n = cat.sparkSession, float(max(total, 1))
    counts = cat.select("gram", "len", "n_strings")
    p = F.coalesce(F.col("n_strings"), F.lit(0)) / F.lit(n)
    if form == "per_clause":
        rows = _located(as_table(spark, leaf_rows(queries), LEAF_ROWS), counts)
        truth = F.when(F.col("negated"), 1 - p).otherwise(p)
        clauses = rows.groupBy("query_id", "clause").agg((1 - F.product(1 - truth)).alias("p"))
        out = clauses.groupBy("query_id").agg(F.product("p").alias("est"), F.count("*").alias("n_terms"))
    elif form == "multilinear":
        rows = _located(as_table(spark, term_rows(queries, path="multilinear"), TERM_ROWS), counts)
        found = rows.groupBy("query_id", "term_id", "coef").agg(F.product(F.when(F.col("clause").isNull(), 1.0).otherwise(p)).alias("p"))
        out = found.groupBy("query_id").agg(F.sum(F.col("coef") * F.col("p")).alias("est"), F.count("*").alias("n_terms"))
    elif form == "recursive":
        parts = []
        shapes: dict[str, list] = {}
        for qid, q in queries:
            shape, patterns = shape_of(q)
            shapes.setdefault(shape, []).append((qid, q, patterns))
        for group in shapes.values():
            rows = as_table(spark, iter([(qid, 0, 1, 0, i, x) for qid, _, patterns in group for i, x in enumerate(patterns)]), TERM_ROWS)
            wide = _located(rows, counts).groupBy("query_id").agg(F.sort_array(F.collect_list(F.struct("pos", p.alias("p")))).alias("l"))
            numbers = {x: i for i, x in enumerate(group[0][2])}
            parts.append(wide.select("query_id", _independent(group[0][1], numbers).alias("est"), F.lit(1).cast("bigint").alias("n_terms")))
        out = parts[0]
        for more in parts[1:]:
            out = out.unionByName(more)
    else:
        raise ValueError("form is per_clause, multilinear or recursive")
    return out.select("query_id", (F.col("est") * n).alias("est_count"), "est", "n_terms", F.array().cast("array<string>").alias("flags"))


def _independent(q: Query, numbers: dict[str, int]) -> Column:
    if isinstance(q, Has):
        return F.col("l")[numbers[q.pattern]]["p"]
    if isinstance(q, Not):
        return 1 - _independent(q.part, numbers)
    out = F.lit(1.0)
    for part in q.parts:
        x = _independent(part, numbers)
        out = out * (x if isinstance(q, And) else 1 - x)
    return out if isinstance(q, And) else 1 - out


def combine_signed(per_subquery: DataFrame, keys: list[str], clamp: bool = True) -> DataFrame:
    """Per term: the product of its subqueries' fractions ``p`` to the power ``sign``, those of negative sign dividing.

    A numerator of zero gives zero; a denominator of zero gives zero and a flag. With ``clamp`` the
    result stays within the least numerator. Subqueries may be dealt to factors (``part``) and merged
    (``plus``, ``minus``: whether a numerator and a denominator is among them); ``singly`` gives a flag.
    """
    if "part" not in per_subquery.columns:
        per_subquery = per_subquery.select("*", F.lit(0).alias("part"), (F.col("sign") > 0).alias("plus"), (F.col("sign") < 0).alias("minus"), F.lit(False).alias("singly"))
    by_part = per_subquery.groupBy(*keys, "part").agg(
        F.sum(F.when(F.col("p") > 0, F.col("sign") * F.ln("p")).otherwise(0.0)).alias("log"), F.min(F.when(F.col("plus"), F.col("p"))).alias("top"),
        F.min(F.when(F.col("minus"), F.col("p"))).alias("bottom"), F.count("*").alias("n"), F.max("singly").alias("singly"),
    )
    parts = by_part.groupBy(*keys).agg(
        F.sum("log").alias("log"), F.sort_array(F.collect_list(F.struct("top", "bottom"))).alias("least"), F.sum("n").alias("n_subqueries"), F.max("singly").alias("singly")
    )
    start = F.struct(F.lit(1.0).alias("top"), F.lit(None).cast("double").alias("bottom"))
    step = lambda a, x: F.struct(
        F.least(a["top"] * x["top"], a["bottom"] * x["bottom"]).alias("top"), F.least(a["top"] * x["bottom"], a["bottom"] * x["top"]).alias("bottom")
    )
    parts = parts.withColumn("ends", F.aggregate("least", start, step)).select("*", F.col("ends.top").alias("most"), F.col("ends.bottom").alias("bottom"))
    undefined = (F.col("most") != 0) & F.coalesce(F.col("bottom") == 0, F.lit(False))
    raw = F.when((F.col("most") == 0) | undefined, 0.0).otherwise(F.exp("log"))
    flag = lambda test, name: F.when(test, F.array(F.lit(name))).otherwise(F.array().cast("array<string>"))
    flagged = F.concat(flag(undefined, "zero_overlap"), flag(F.col("singly"), "varied_singly"))
    return parts.select(*keys, _clamped(raw, 0.0, F.col("most"), clamp).alias("p"), "n_subqueries", flagged.alias("flags"))


def missing_count(policy: str, min_count: int) -> float:
    """How often a gram that a pruned catalogue lacks is taken to occur."""
    if policy not in MISSING:
        raise ValueError(f"missing is one of {MISSING}")
    return {"zero": 0.0, "half_threshold": min_count / 2, "threshold": float(min_count)}[policy]


def estimate_pst(
    queries: Numbered, cat: DataFrame, total: int, located: Container[str] | None = None, estimator: str = "sh", parser: str = "mo",
    term_form: str = "cnf", missing: str = "half_threshold", min_count: int | None = None, anchor: str = "largest", clamp: bool = True, beyond: str = "raise", bound: int = 2_000_000, **rules,
) -> DataFrame:
    """Estimates over a pruned catalogue: predicates are parsed into located pieces and every choice of
    pieces is a subquery, of which those with an overlap divide. A term that has too many of them raises
    TooLarge; with ``beyond="singly"`` it varies its predicates one at a time and is flagged ``varied_singly``.

    ``estimator`` sh sizes a subquery by signatures, id by independence. ``located`` is the set of the
    catalogue's grams; without it they are fetched, up to ``bound`` of them. A
    predicate's single character that the catalogue lacks counts by the ``missing`` policy.
    """
    spark, n = cat.sparkSession, float(max(total, 1))
    if located is None:
        if cat.limit(bound + 1).count() > bound:
            raise ValueError(f"over {bound} grams in the pruned catalogue: prune it further or give what is located")
        located = {r[0] for r in cat.select("gram").toLocalIterator()}
    if min_count is None:
        min_count = cat.agg(F.coalesce(F.min("n_strings"), F.lit(1))).first()[0]
    rows = as_table(spark, subquery_rows(queries, located, parser, term_form, estimator, beyond, **rules), SUBQUERY_ROWS)
    keys = ["query_id", "term_id", "coef", "part", "subq_id", "sign", "plus", "minus", "singly"]
    default = missing_count(missing, min_count)
    if estimator == "id":
        found = _located(rows, cat.select("gram", "len", "n_strings"), default)
        p = F.coalesce(F.col("n_strings"), F.lit(0)) / F.lit(n)
        by_clause = found.groupBy(*keys, "clause").agg(F.when(F.col("clause").isNull(), 1.0).otherwise(1 - F.product(1 - p)).alias("p"))
        sized = by_clause.groupBy(*keys).agg(F.product("p").alias("p"))
    else:
        found = _located(rows, cat)
        grouped = _members(found, keys)
        lacking = lambda c: F.filter(c, lambda m: m["n"].isNull())
        absent = F.exists("clauses", lambda c: (F.size(c) > 0) & (F.size(lacking(c)) == F.size(c)))
        size = product_size(F.col("clauses"), F.lit(total), anchor)
        sized = grouped.select(*keys, (F.when(absent, F.lit(default)).otherwise(size) / n).alias("p"))
    combined = combine_signed(sized, ["query_id", "term_id", "coef"], clamp)
    return _summed(combined.withColumn("size", F.col("p") * n), total, clamp)


class SelectivityModel:
    """A fitted catalogue and what is needed to estimate from it."""

    def __init__(self, cat: DataFrame, total: int, family: Family, depth: int, min_count: int = 1):
        self.cat, self.total, self.family, self.depth, self.min_count = cat, total, family, depth, min_count

    @classmethod
    def fit(cls, coll: DataFrame, depth: int = DEPTH, family: Family = Family()) -> SelectivityModel:  # noqa: B008
        """Build the full catalogue to ``depth``; predicates up to that length are located if they occur."""
        from boolsel.plans.scratch import materialise

        return cls(materialise(build_catalogue(coll, depth, family), "catalogue"), coll.count(), family, depth)

    def pruned(self, cat: DataFrame) -> SelectivityModel:
        """The model over a pruned form of its catalogue."""
        least = cat.agg(F.coalesce(F.min("n_strings"), F.lit(1))).first()[0]
        return SelectivityModel(cat, self.total, self.family, self.depth, least)

    def estimate(self, queries: Numbered, method: str = "sh", **rules) -> DataFrame:
        """Estimates by method: sh, id, witness, pst_sh or pst_id."""
        queries = list(queries)
        if method == "sh":
            return estimate_sh(queries, self.cat, self.total, **rules)
        if method == "id":
            return estimate_id(queries, self.cat, self.total, **rules)
        if method == "witness":
            return estimate_witness(queries, self.cat, self.total, **rules)
        if method in ("pst_sh", "pst_id"):
            return estimate_pst(queries, self.cat, self.total, estimator=method[4:], min_count=self.min_count, **rules)
        raise ValueError(f"no method {method}")
