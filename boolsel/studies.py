"""Studies of the estimators as queries: effects of shape, seeds, rules and collections, each with its SQL.

Queries without negations and with negations written out as literal terms are restated in SQL in
full; the pools over the clauses of documents, whose terms follow what is drawn, have their truth
and the independence estimates restated elsewhere and no SQL of their own.
"""

from __future__ import annotations

from collections.abc import Callable
from functools import reduce

from pyspark.sql import DataFrame, SparkSession, functions as F

from boolsel import experiments, oracles
from boolsel.functions import setops
from boolsel.functions.hashing import Family
from boolsel.operators import applications, catalogue, estimate, exact, measures, suffix
from boolsel.plans.compile import term_rows
from boolsel.plans.local import LocalCatalogue
from boolsel.plans.query import And, Has, Not, Or, Query, parse_query
from boolsel.plans.scratch import materialise
from boolsel.sources import collections, workload

FAMILY = Family()
QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLES: dict[str, str] = {}


def study(sql: str | None = None):
    """Register a function under its name, with its SQL."""

    def put(f):
        QUERIES[f.__name__] = f
        if sql is not None:
            ORACLES[f.__name__] = sql
        return f

    return put


def _coll(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return collections.collection(spark, sf_dir, name)


def _sql(name: str) -> str:
    return oracles.COLLECTIONS[name]


def _union(parts: list[DataFrame]) -> DataFrame:
    return reduce(DataFrame.unionByName, parts)


def _catalogue(coll: DataFrame, queries, family: Family | None = FAMILY) -> DataFrame:
    names = sorted({h.pattern for _, q in queries for h in q.leaves()})
    return materialise(catalogue.catalogue_for(coll, coll.sparkSession.createDataFrame([(p,) for p in names], "pattern string"), family), "workload")


_REL = "abs(s_true - s_est) / s_true"

# ---- shapes: the number of clauses, and of predicates in a clause

#: Kind of shape, its size, the template.
SHAPES = tuple(("clauses", n, tuple(c for c in range(1, n + 1) for _ in range(2))) for n in (1, 2, 4)) + tuple(("predicates", n, (1,) * n + (2,) * n) for n in (1, 2, 4))
_PER_SHAPE = 40


def _shape_results(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """(kind, n, method, s_true, s_est) of drawn queries of each shape, all in one pass."""
    coll = materialise(_coll(spark, sf_dir, name), "strings")
    strings, queries, rows = workload.ranked(coll), [], []
    for i, (kind, n, shape) in enumerate(SHAPES):
        drawn = workload.as_queries(workload.workload(shape, coll, _PER_SHAPE, 0.0, 7, i * _PER_SHAPE, strings).collect())
        queries += drawn
        rows += [(qid, kind, n) for qid, _ in drawn]
    cat, total = _catalogue(coll, queries), coll.count()
    named = spark.createDataFrame(rows, "query_id bigint, kind string, n int")
    truth = exact.exact_many(queries, coll).select("query_id", F.round("s_true", 9).alias("s_true"))
    made = [(m, f(queries, cat, total)) for m, f in (("sh", estimate.estimate_sh), ("id", estimate.estimate_id))]
    return _union([named.join(truth, "query_id").join(e, "query_id").select("kind", "n", F.lit(m).alias("method"), "s_true", F.round("est", 9).alias("s_est")) for m, e in made])


def _shapes_sql(name: str) -> str:
    coll, parts = _sql(name), []
    for i, (kind, n, shape) in enumerate(SHAPES):
        w = oracles.workload(shape, coll, _PER_SHAPE, first=i * _PER_SHAPE)
        for m, e in (("sh", oracles.set_hash(coll, w, FAMILY)), ("id", oracles.independent(coll, w))):
            parts.append(f"select '{kind}' kind, {n}::int n, '{m}' as \"method\", s_true, est s_est from ({oracles.exact(coll, w)}) join ({e}) using (query_id)")
    return f"select kind, n, \"method\", round(avg({_REL}), 6) e_abs, count(*) n_queries from ({' union all '.join(parts)}) where s_true > 0 group by all"


def _shape_studies() -> None:
    def run(name: str):
        def made(spark, sf_dir):
            return measures.e_abs(_shape_results(spark, sf_dir, name), ["kind", "n", "method"]).withColumn("e_abs", F.round("e_abs", 6))

        return made

    for short, name in (("pname", "C_pname"), ("url", "C_url")):
        QUERIES[f"effect_of_shape_{short}"], ORACLES[f"effect_of_shape_{short}"] = run(name), _shapes_sql(name)


_shape_studies()

# ---- seeds: bias and variance of the resemblance estimate

PAIRS = (("re", "ng"), ("in", "ng"), ("ring", "in"), ("bo", "bolt"), ("t", "l "), ("ed", "gr"))
SEEDS, SEED_ELL = tuple(range(1, 9)), 25
_PAIR_NAMES = sorted({g for p in PAIRS for g in p})


def _seeds_sql() -> str:
    drawn = oracles.values([(s, i, a, b) for s in SEEDS for i, (a, b) in enumerate(Family("linear", SEED_ELL, seed=s).draws())], "seed, i, a, b")
    return f"""with coll as ({_sql("C_pname")}), hit as materialized (select gram, sid from {oracles.values([(g,) for g in _PAIR_NAMES], "gram")}, coll where contains(text, gram)),
      sg as materialized (select gram, seed, i, min({oracles.hashed(FAMILY)}) m from hit, {drawn} group by all), p as {oracles.values(PAIRS, "x, y")},
      rho as (select x, y, s.seed, avg((s.m = t.m)::int) rho from p join sg s on s.gram = x join sg t on t.gram = y and t.seed = s.seed and t.i = s.i group by all),
      e as (select x, y, (select count(*) from hit h join hit k using (sid) where h.gram = x and k.gram = y)::double / (select count(distinct sid) from hit where gram in (x, y)) exact from p)
      select x, y, round(any_value(exact), 6) exact, round(avg(rho) - any_value(exact), 6) bias, round(var_samp(rho), 6) variance, count(*) n_seeds from rho join e using (x, y) group by x, y"""


@study(_seeds_sql())
def resemblance_over_seeds(spark, sf_dir):
    """Bias and variance of the estimated resemblance of pairs over independently drawn families."""
    coll = _coll(spark, sf_dir, "C_pname")
    wanted = spark.createDataFrame([(g,) for g in _PAIR_NAMES], "pattern string")
    made = [catalogue.catalogue_for(coll, wanted, Family("linear", SEED_ELL, seed=s)).select("gram", F.lit(s).alias("seed"), "sig") for s in SEEDS]
    cat = materialise(_union(made), "seeds")
    pairs = spark.createDataFrame(list(PAIRS), "x string, y string")
    a, b = cat.select(F.col("gram").alias("x"), "seed", F.col("sig").alias("a")), cat.select(F.col("gram").alias("y"), "seed", F.col("sig").alias("b"))
    rho = pairs.join(a, "x").join(b, ["y", "seed"]).select("x", "y", setops.resemblance(F.col("a"), F.col("b")).alias("rho"))
    counts = exact.bitmap_pair_counts(coll, _PAIR_NAMES).select("a", "b", (F.col("n_and") / F.col("n_or")).alias("exact"))
    truth = pairs.join(counts, (F.least("x", "y") == F.col("a")) & (F.greatest("x", "y") == F.col("b"))).select("x", "y", "exact")
    found = rho.groupBy("x", "y").agg(F.avg("rho").alias("mean"), F.var_samp("rho").alias("variance"), F.count("*").alias("n_seeds")).join(truth, ["x", "y"])
    return found.select("x", "y", F.round("exact", 6).alias("exact"), F.round(F.col("mean") - F.col("exact"), 6).alias("bias"), F.round("variance", 6).alias("variance"), "n_seeds")


# ---- keyword queries over documents and turns

KEYWORDS = ((1, "tion AND thea"), (2, "tion AND NOT thea"), (3, 'und OR "ing "'), (4, '"de " AND ("la " OR "el ")'), (5, "th AND NOT und"))


def _parsed(texts) -> list[tuple[int, Query]]:
    return [(i, parse_query(t)) for i, t in texts]


def _said(q: Query) -> str:
    if isinstance(q, Has):
        return f"contains(text, {oracles.quoted(q.pattern)})"
    if isinstance(q, Not):
        return f"not {_said(q.part)}"
    return "(" + (" and " if isinstance(q, And) else " or ").join(map(_said, q.parts)) + ")"


def _truth_sql(coll: str, texts) -> str:
    parts = [f"select {i} query_id, count(*) filter ({_said(q)})::double / greatest(count(*), 1) s_true from c" for i, q in _parsed(texts)]
    return f"with c as materialized ({coll}) {' union all '.join(parts)}"


def _independent_sql(coll: str, texts) -> str:
    """The queries' clauses, each a predicate or a disjunction of literals, as workload rows."""
    rows = []
    for i, q in _parsed(texts):
        for c, clause in enumerate(q.parts if isinstance(q, And) else (q,)):
            for x in clause.parts if isinstance(clause, Or) else (clause,):
                negated = isinstance(x, Not)
                rows.append((i, c, (x.part if negated else x).pattern, negated))
    return oracles.independent(coll, f"select * from {oracles.values(rows, 'query_id, clause, pattern, negated')}")


def _keyword_studies() -> None:
    def run(name: str):
        def made(spark, sf_dir):
            coll, queries = _coll(spark, sf_dir, name), _parsed(KEYWORDS)
            cat, total = _catalogue(coll, queries), coll.count()
            sh = estimate.estimate_sh(queries, cat, total).select("query_id", F.round("est", 6).alias("sh"))
            independent = estimate.estimate_id(queries, cat, total).select("query_id", F.round("est", 6).alias("independent"))
            return exact.exact_many(queries, coll).select("query_id", F.round("s_true", 6).alias("s_true")).join(sh, "query_id").join(independent, "query_id")

        return made

    for short, name in (("docs", "C_doc"), ("turns", "C_turn")):
        QUERIES[f"keyword_estimates_{short}"] = run(name)
        sh = oracles.term_sizes(_sql(name), list(term_rows(_parsed(KEYWORDS))), FAMILY)
        ORACLES[f"keyword_estimates_{short}"] = (
            f"select query_id, round(s_true, 6) s_true, round(a.est, 6) sh, round(b.est, 6) independent from ({_truth_sql(_sql(name), KEYWORDS)}) join ({sh}) a using (query_id) join ({_independent_sql(_sql(name), KEYWORDS)}) b using (query_id)"
        )


_keyword_studies()

# ---- rules: paths, orders of inclusion-exclusion

NEGATED = (
    (1, '("re" OR NOT "ng") AND ("bo" OR "in")'),
    (2, '("ring" OR "bolt") AND NOT "re"'),
    (3, 'NOT "re" AND NOT "ng" AND "r"'),
    (4, '("gr" AND "in") OR NOT "t" OR ("ed" AND "bo")'),
    (5, '("ed" AND NOT "bolt") OR ("bl" AND "g") OR ("re" AND "l ")'),
)


def _rule_studies() -> None:
    variants = {f"order_{k}": {"path": "dnf_ie", "order": k} for k in (1, 2, 3)} | {"whole": {"path": "dnf_ie"}, "expand": {"path": "dnf_ie", "negation": "expand"}, "printed": {"path": "dnf_ie", "negation": "printed"}, "multilinear": {"path": "multilinear"}}

    def run(spark, sf_dir):
        queries, coll = _parsed(NEGATED), _coll(spark, sf_dir, "C_pname")
        cat, total = _catalogue(coll, queries), coll.count()
        truth = exact.exact_many(queries, coll).select("query_id", "s_true")
        made = [estimate.estimate_sh(queries, cat, total, **rules).select("query_id", F.lit(name).alias("rule"), "est") for name, rules in variants.items()]
        return _union(made).join(truth, "query_id").select("query_id", "rule", F.round("est", 6).alias("est"), F.round("s_true", 6).alias("s_true"))

    QUERIES["ablation_rules"] = run
    parts = [f"select query_id, '{name}' as \"rule\", est from ({oracles.term_sizes(_sql('C_pname'), list(term_rows(_parsed(NEGATED), **rules)), FAMILY)})" for name, rules in variants.items()]
    ORACLES["ablation_rules"] = f"select query_id, \"rule\", round(est, 6) est, round(s_true, 6) s_true from ({' union all '.join(parts)}) join ({_truth_sql(_sql('C_pname'), NEGATED)}) using (query_id)"


_rule_studies()

# ---- the model, as it is fitted and asked

MODEL_QUERIES = 20


def _model_sql() -> str:
    coll = _sql("C_pname")
    w = oracles.workload("T1", coll, MODEL_QUERIES)
    return f"select query_id, n, s_true, a.est sh, b.est independent from ({oracles.exact(coll, w)}) join ({oracles.set_hash(coll, w, FAMILY)}) a using (query_id) join ({oracles.independent(coll, w)}) b using (query_id)"


@study(_model_sql())
def model_estimates(spark, sf_dir):
    """A full catalogue fitted to part names, asked by set hashing and by independence."""
    coll = _coll(spark, sf_dir, "C_pname")
    queries = workload.as_queries(workload.workload("T1", coll, MODEL_QUERIES).collect())
    model = estimate.SelectivityModel.fit(coll)
    sh = model.estimate(queries).select("query_id", F.round("est", 9).alias("sh"))
    independent = model.estimate(queries, "id").select("query_id", F.round("est", 9).alias("independent"))
    return exact.exact_many(queries, coll).join(sh, "query_id").join(independent, "query_id").select("query_id", "n", F.round("s_true", 9).alias("s_true"), "sh", "independent")


def _nodes_sql() -> str:
    coll, depth = _sql("C_pname"), 12
    return f"""with g as materialized ({oracles.grams(coll, depth)}), n as (select gram, count(*) n from g group by gram),
      ends as (select distinct substring(text, i) gram from (select text, unnest(range(1, length(text) + 1)) i from ({coll}))),
      kids as (select left(gram, length(gram) - 1) gram, count(*) k from n group by all),
      node as materialized (select n.gram, n from n left join kids using (gram) where length(n.gram) <= {suffix.HEAD} or k > 1 or gram in (select gram from ends)),
      m as (select gram, i, min({oracles.hashed(FAMILY)})::bigint v from node join g using (gram), {oracles.draws(FAMILY)} group by gram, i)
      select gram, n n_strings, sig from node join (select gram, string_agg(v::varchar, ',' order by i) sig from m group by gram) using (gram)"""


@study(_nodes_sql())
def suffix_node_signatures(spark, sf_dir):
    """Nodes of the whole suffix tree with their signatures in print."""
    nodes = suffix.build_suffix_catalogue(_coll(spark, sf_dir, "C_pname"), FAMILY)
    return nodes.select("gram", "n_strings", F.array_join(F.transform("sig", lambda x: x.cast("string")), ",").alias("sig"))


@study(
    f"with c as ({_sql('C_turn')}), f as (select k, avg(contains(text, k)::int) p from c, {oracles.values([('of',), ('the',), ('und',)], 'k')} group by k) "
    "select 'of the' as pattern, round(min(p) filter (k in ('of', 'the')), 9) bound from f union all select 'und the', round(min(p) filter (k in ('und', 'the')), 9) from f"
)
def regex_bounds(spark, sf_dir):
    """Upper bounds of patterns from the literals that their matches hold."""
    coll, names = _coll(spark, sf_dir, "C_turn"), ("of", "the", "und")
    cat = LocalCatalogue.of(_catalogue(coll, [(0, And(tuple(map(Has, names))))], None), coll.count())
    rows = [(f"{a} {b}", round(applications.estimate_regex_bound(cat, [a, b]), 9)) for a, b in (("of", "the"), ("und", "the"))]
    return spark.createDataFrame(rows, "pattern string, bound double")


# ---- signatures: length and space, over the same queries

_FAMILIES = tuple(Family("linear", ell, space) for ell, space in ((10, 2**17), (50, 2**12), (50, 2**17), (100, 2**17), (50, 2**31 - 1)))


def _signature_sql() -> str:
    coll = _sql("C_pname")
    w = oracles.workload("T1", coll, 60)
    parts = [f"select {f.ell}::int ell, {f.space}::bigint space, round(avg({_REL}), 6) e_abs, count(*) n_queries from (select s_true, est s_est from ({oracles.exact(coll, w)}) join ({oracles.set_hash(coll, w, f)}) using (query_id)) where s_true > 0" for f in _FAMILIES]
    return " union all ".join(parts)


@study(_signature_sql())
def ablation_signature(spark, sf_dir):
    """Error against signature length and hash space, with the same queries."""
    coll = _coll(spark, sf_dir, "C_pname")
    queries = workload.as_queries(workload.workload("T1", coll, 60).collect())
    truth, total = exact.exact_many(queries, coll).select("query_id", F.round("s_true", 9).alias("s_true")), coll.count()
    parts = []
    for f in _FAMILIES:
        found = truth.join(estimate.estimate_sh(queries, _catalogue(coll, queries, f), total), "query_id").select(F.lit(f.ell).alias("ell"), F.lit(f.space).cast("bigint").alias("space"), "s_true", F.round("est", 9).alias("s_est"))
        parts.append(measures.e_abs(found, ["ell", "space"]).withColumn("e_abs", F.round("e_abs", 6)))
    return _union(parts)


# ---- independence and truth over the whole grid of negation probabilities

_GRID = 40


def _grid_sql() -> str:
    coll, parts = _sql("C_pname"), []
    for i, p in enumerate(workload.P_NEG):
        w = oracles.workload("T1", coll, _GRID, p, first=i * _GRID)
        parts.append(f"select {p}::double p_neg, s_true, est s_est from ({oracles.exact(coll, w)}) join ({oracles.independent(coll, w)}) using (query_id)")
    return f"select p_neg, count(*) n_queries, count(*) filter (s_true > 0) n_positive, round(avg({_REL}) filter (s_true > 0), 6) e_abs from ({' union all '.join(parts)}) group by p_neg"


@study(_grid_sql())
def independence_over_negation(spark, sf_dir):
    """The error of independence on positive queries, by negation probability."""
    coll, queries, rows = _coll(spark, sf_dir, "C_pname"), [], []
    strings = workload.ranked(coll)
    for i, p in enumerate(workload.P_NEG):
        drawn = workload.as_queries(workload.workload("T1", coll, _GRID, p, 7, i * _GRID, strings).collect())
        queries += drawn
        rows += [(qid, p) for qid, _ in drawn]
    named = spark.createDataFrame(rows, "query_id bigint, p_neg double")
    found = exact.exact_many(queries, coll).join(estimate.estimate_id(queries, _catalogue(coll, queries, None), coll.count()), "query_id").join(named, "query_id")
    found = found.select("p_neg", F.round("s_true", 9).alias("s_true"), F.round("est", 9).alias("s_est"))
    error = F.avg(F.when(F.col("s_true") > 0, measures.relative()))
    return found.groupBy("p_neg").agg(F.count("*").alias("n_queries"), F.count_if(F.col("s_true") > 0).alias("n_positive"), F.round(error, 6).alias("e_abs"))


# ---- the published sizes, over the clauses of the English documents

QUOTA, ROUNDS = 1000, 2


@study()
def accuracy_full_tree(spark, sf_dir):
    """Errors over the full tree: 1,000 positive and negative queries of each template, drawn up to twice as often."""
    coll = materialise(_coll(spark, sf_dir, "C_clause"), "clauses")
    found = experiments.pools(spark, coll, p_negs=(0.05,), pool=QUOTA, quota=QUOTA, rounds=ROUNDS)
    results = experiments.full_tree(spark, "C_clause", coll, found, space=True)
    by = ["collection", "template", "p_neg", "tree", "budget_bytes", "ell", "method"]
    return measures.e_abs(results, by).withColumnRenamed("n_queries", "n_positive").join(measures.e_std(results, by).withColumnRenamed("n_queries", "n_negative"), by, "full")


def accuracy_pruned_tree(spark, sf_dir):
    """Errors over trees pruned to 0.2 to 1 % of the text, at the published negation probability.

    Not registered: a set-hash estimate of many pieces takes seconds, and there are hundreds.
    """
    coll = materialise(_coll(spark, sf_dir, "C_clause"), "clauses")
    found = experiments.pools(spark, coll, templates=("T1",), p_negs=(0.05,), pool=100, quota=50, rounds=ROUNDS)
    results = experiments.pruned_trees(spark, "C_clause", coll, found, budgets=(0.002, 0.01), absolute=(5_000, 25_000))
    by = ["collection", "template", "p_neg", "tree", "budget", "budget_bytes", "ell", "method"]
    singly = results.groupBy(*by).agg(F.sum("singly").alias("n_singly"))
    return measures.e_abs(results, by).withColumnRenamed("n_queries", "n_positive").join(measures.e_std(results, by).withColumnRenamed("n_queries", "n_negative"), by, "full").join(singly, by)
