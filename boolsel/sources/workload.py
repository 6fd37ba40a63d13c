"""Query workloads: templates of clauses with predicates drawn from a collection.

A template lists the clause of each predicate, so any shape of conjunction of disjunctions is one.
A predicate's length is uniform in a range; it is cut at a uniform place from a string drawn
uniformly among those long enough. All draws come from one integer recurrence of the query's
number and the predicate's place, v = (A x + B seed) mod p, u = v v mod p, so the same workload
is made by Spark, by SQL and in any partitioning.
"""

from __future__ import annotations

from collections.abc import Iterable

from pyspark.sql import Column, DataFrame, functions as F

from boolsel.plans.query import And, Has, Not, Or, Query
from boolsel.plans.ranking import with_rank
from boolsel.plans.scratch import materialise

TEMPLATES = {"T1": (1, 1, 2, 2), "T2": (1, 1, 2, 2, 3, 3, 4, 4), "T3": (1, 1, 1, 1, 2, 2, 2, 2)}
LENGTHS = (2, 7)
P_NEG = (0.0, 0.05, 0.1, 0.2, 0.3, 0.4, 0.5)
PRIME = 2**31 - 1
# The draws' multipliers, for the string, the length, the place and the negation.
DRAWS = {"string": (1103515245, 69069), "length": (214013, 1664525), "place": (22695477, 134775813), "negation": (1140671485, 16843009)}


def draw(kind: str, x: Column, seed: int) -> Column:
    a, b = DRAWS[kind]
    v = (F.lit(a) * x + F.lit(b * seed % PRIME)) % F.lit(PRIME)
    return v * v % F.lit(PRIME)


def template(name: str | tuple[int, ...]) -> tuple[int, ...]:
    return TEMPLATES[name] if isinstance(name, str) else name


def ranked(coll: DataFrame) -> tuple[DataFrame, dict[int, int]]:
    """The strings ranked by length falling and id, so those of at least k characters are the first ones; and how many these are."""
    low, high = LENGTHS
    rows = materialise(with_rank(coll.where(F.length("text") >= low).withColumn("chars", F.length("text")), [F.col("chars").desc(), F.col("sid").asc()]), "strings")
    sizes = rows.agg(*[F.count_if(F.col("chars") >= k).alias(f"k{k}") for k in range(low, high + 1)]).first()
    return rows, {k: sizes[f"k{k}"] for k in range(low, high + 1)}


def workload(name: str | tuple[int, ...], coll: DataFrame, n: int, p_neg: float = 0.0, seed: int = 7, first: int = 0, strings: tuple[DataFrame, dict[int, int]] | None = None) -> DataFrame:
    """Rows (template, p_neg, query_id, clause, slot, negated, pattern) of ``n`` queries.

    A draw's rank is an equality join with the ranked strings, which may be given. Draws are below
    the prime, so of more than 2 ** 31 - 1 strings only as many, the longest, can be drawn.
    """
    spark = coll.sparkSession
    low, high = LENGTHS
    ordered, counts = ranked(coll) if strings is None else strings
    if not counts[high]:
        raise ValueError(f"the collection has no string of {high} characters")
    clauses = F.array(*[F.lit(c) for c in template(name)])
    slots = spark.range(first, first + n).select(F.col("id").alias("query_id"), F.posexplode(clauses).alias("slot", "clause"))
    x = F.col("query_id") * 16 + F.col("slot") + 1
    slots = slots.withColumn("k", (F.lit(low) + draw("length", x, seed) % (high - low + 1)).cast("int"))
    among = F.element_at(F.create_map(*[F.lit(v) for k, c in counts.items() for v in (k, c)]), F.col("k"))
    slots = slots.withColumn("rank", draw("string", x, seed) % among)
    slots = slots.withColumn("u_place", draw("place", x, seed)).withColumn("negated", draw("negation", x, seed) % 1000 < round(1000 * p_neg))
    drawn = slots.join(ordered.select("rank", "text", "chars"), "rank")
    pattern = F.substring("text", (F.col("u_place") % (F.col("chars") - F.col("k") + 1) + 1).cast("int"), F.col("k"))
    return drawn.select(F.lit(str(name)).alias("template"), F.lit(float(p_neg)).alias("p_neg"), "query_id", "clause", "slot", "negated", pattern.alias("pattern"))


def workload_of_grams(name: str, cat: DataFrame, n: int, p_neg: float = 0.0, seed: int = 7) -> DataFrame:
    """The same with predicates uniform over a catalogue's distinct grams of the length drawn."""
    spark = cat.sparkSession
    low, high = LENGTHS
    ranked = with_rank(cat.where(F.col("len").between(low, high)).select("gram", "len"), ["len", "gram"], "overall")
    starts = {r["len"]: (r["a"], r["n"]) for r in ranked.groupBy("len").agg(F.min("overall").alias("a"), F.count("*").alias("n")).collect()}
    clauses = F.array(*[F.lit(c) for c in template(name)])
    slots = spark.range(n).select(F.col("id").alias("query_id"), F.posexplode(clauses).alias("slot", "clause"))
    x = F.col("query_id") * 16 + F.col("slot") + 1
    lengths = sorted(starts)
    slots = slots.withColumn("k", F.element_at(F.array(*[F.lit(k) for k in lengths]), (draw("length", x, seed) % len(lengths) + 1).cast("int")))
    of = lambda i: F.element_at(F.create_map(*[F.lit(v) for k in lengths for v in (k, starts[k][i])]), F.col("k"))
    slots = slots.withColumn("overall", of(0) + draw("string", x, seed) % of(1)).withColumn("negated", draw("negation", x, seed) % 1000 < round(1000 * p_neg))
    return slots.join(ranked, "overall").select(F.lit(str(name)).alias("template"), F.lit(float(p_neg)).alias("p_neg"), "query_id", "clause", "slot", "negated", F.col("gram").alias("pattern"))


def as_queries(rows: Iterable) -> list[tuple[int, Query]]:
    """Workload rows as numbered queries: a conjunction of their clauses' disjunctions."""
    found: dict[int, dict[int, list[tuple[int, Query]]]] = {}
    for r in rows:
        literal = Not(Has(r["pattern"])) if r["negated"] else Has(r["pattern"])
        found.setdefault(r["query_id"], {}).setdefault(r["clause"], []).append((r["slot"], literal))
    out = []
    for qid in sorted(found):
        clauses = [Or(tuple(x for _, x in sorted(c, key=lambda s: s[0]))) for _, c in sorted(found[qid].items())]
        out.append((qid, And(tuple(clauses))))
    return out
