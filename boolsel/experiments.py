"""The experiments: workloads with their truth, estimates of all methods, and reports of the measures.

A run makes a pool of queries per template and negation probability, finds the truth of all of
them through bitmaps, fills quotas of positive and negative queries in the pool's order, and
estimates each. Patterns, truth and the workload's own catalogue come from Spark jobs over the
whole collection; what the driver handles follows the workload.
"""

from __future__ import annotations

import time
from dataclasses import dataclass, field

from pyspark.sql import DataFrame, SparkSession

from boolsel.functions.hashing import Family
from boolsel.operators.catalogue import build_catalogue, catalogue_by_tasks, catalogue_bytes
from boolsel.operators.exact import exact_bitmap
from boolsel.operators.prune import prune_to_budget, text_bytes
from boolsel.plans.local import LocalCatalogue, n_terms
from boolsel.plans.query import Query
from boolsel.plans.scratch import materialise
from boolsel.sources import workload as W

RESULT = "collection string, template string, p_neg double, tree string, budget double, budget_bytes bigint, method string, query_id bigint, s_true double, s_est double, n_terms int, ms double, singly int, ell int"
BUDGETS = (0.002, 0.004, 0.006, 0.008, 0.01, 0.02, 0.05, 0.1, 0.2)
BUDGET_BYTES = (5_000, 10_000, 15_000, 20_000, 25_000)


@dataclass
class Pool:
    """Queries of one template and negation probability, with their true selectivities."""

    template: str
    p_neg: float
    queries: list[tuple[int, Query]]
    truth: dict[int, float]
    generated: int
    short: dict[str, int] = field(default_factory=dict)


def pools(spark: SparkSession, coll: DataFrame, templates=tuple(W.TEMPLATES), p_negs=W.P_NEG, pool: int = 400, quota: int = 100, seed: int = 7, rounds: int = 1) -> list[Pool]:
    """Pools of queries of which the first ``quota`` positive and negative ones are kept.

    ``pool`` queries are drawn at a time, and again for the pools that lack some of either sign, up to
    ``rounds`` times; what is missing to a quota then is reported in ``short``. A round finds the truth of
    all its queries in one pass over the strings.
    """
    total, strings = coll.count(), W.ranked(coll)
    cells = [(t, p) for t in templates for p in p_negs]
    found: dict[tuple, tuple[list, list, int]] = {c: ([], [], 0) for c in cells}
    counts: dict[int, int] = {}
    first = 0
    for _ in range(rounds):
        drawn = {}
        for c in cells:
            if min(len(found[c][0]), len(found[c][1])) < quota:
                drawn[c] = W.as_queries(W.workload(c[0], coll, pool, c[1], seed, first, strings).collect())
                first += pool
        if not drawn:
            break
        counts |= {r[0]: r[1] for r in exact_bitmap([x for qs in drawn.values() for x in qs], coll, W.LENGTHS[1]).collect()}
        for c, qs in drawn.items():
            positive, negative, n = found[c]
            found[c] = (positive + [x for x in qs if counts.get(x[0], 0) > 0], negative + [x for x in qs if not counts.get(x[0], 0)], n + len(qs))
    out = []
    for (t, p), (positive, negative, n) in found.items():
        kept = positive[:quota] + negative[:quota]
        short = {"positive": max(0, quota - len(positive)), "negative": max(0, quota - len(negative))}
        out.append(Pool(t, p, kept, {i: counts.get(i, 0) / max(total, 1) for i, _ in kept}, n, short))
    return out


def workload_catalogue(coll: DataFrame, found: list[Pool], family: Family, total: int) -> LocalCatalogue:
    """What the full tree holds about the workload's predicates, as a catalogue on the driver."""
    names = {h.pattern for p in found for _, q in p.queries for h in q.leaves()}
    return LocalCatalogue.of(materialise(catalogue_by_tasks(coll, names, family), "workload"), total)


def full_tree(spark: SparkSession, name: str, coll: DataFrame, found: list[Pool], family: Family = Family(), methods=("sh", "id"), space: bool = False, **rules) -> DataFrame:  # noqa: B008
    """Results of the methods over the full tree; with ``space``, budget_bytes is what its nodes up to the longest predicate take."""
    total = coll.count()
    cat = workload_catalogue(coll, found, family, total)
    sizes = {m: 0 for m in methods}
    if space:
        built = materialise(build_catalogue(coll, W.LENGTHS[1], None), "nodes")
        sizes = {m: catalogue_bytes(built, "id" if m == "id" else "sh", family.ell).first()["bytes"] for m in methods}
    rows = []
    for p in found:
        for qid, q in p.queries:
            for m in methods:
                start = time.perf_counter()
                est = cat.sh(q, **rules) if m == "sh" else cat.witness(q) if m == "witness" else cat.independent(q)
                took, size = time.perf_counter() - start, sizes[m]
                rows.append((name, p.template, p.p_neg, "full", 1.0, size, m, qid, p.truth[qid], float(est), n_terms(q, m, **rules), 1000 * took, 0, family.ell if m != "id" else 0))
    return spark.createDataFrame(rows, RESULT)


def pruned_trees(spark: SparkSession, name: str, coll: DataFrame, found: list[Pool], budgets=BUDGETS, absolute=BUDGET_BYTES, depth: int = 7, family: Family = Family(), parser: str = "mo") -> DataFrame:  # noqa: B008
    """Results over trees pruned to the same bytes for both methods; a node without a signature costs
    less, so ID has more of them."""
    total, size = coll.count(), text_bytes(coll)
    cat = materialise(build_catalogue(coll, depth, family), "catalogue")
    rows = []
    wanted = [(b, round(b * size)) for b in budgets] + [(b / size, b) for b in absolute]
    for share, budget in wanted:
        for m in ("sh", "id"):
            kept = prune_to_budget(cat, budget, m, family.ell)
            held = [tuple(r) for r in (kept if m == "sh" else kept.drop("sig")).selectExpr("gram", "n_strings", "sig" if m == "sh" else "null").collect()]
            local = LocalCatalogue(held, total, min((r[1] for r in held), default=1))
            for p in found:
                for qid, q in p.queries:
                    start = time.perf_counter()
                    est, singly = local.pst_flagged(q, m, parser, beyond="singly")
                    rows.append((name, p.template, p.p_neg, "pruned", float(share), budget, m, qid, p.truth[qid], float(est), len(held), 1000 * (time.perf_counter() - start), int(singly), family.ell if m == "sh" else 0))
    return spark.createDataFrame(rows, RESULT)
