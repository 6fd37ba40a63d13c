"""Catalogues, signatures and estimates on the toy set and on small tables."""

import random
from collections import Counter

import numpy as np
import pytest
from pyspark.sql import functions as F

from boolsel import queries
from boolsel.experiments import Pool, full_tree, pools, workload_catalogue
from boolsel.functions import setops, sql_api
from boolsel.functions.hashing import PRIME, Family, permutation_signature
from boolsel.operators import applications, catalogue, estimate, exact, prune, suffix
from boolsel.plans.local import LocalCatalogue, frechet_bounds
from boolsel.plans.query import And, Has, Not, Or, holds_in, parse_query
from boolsel.sources import collections, workload
from boolsel.streaming.upkeep import CatalogueSink

TEXTS = {1: "ab12", 2: "abc123", 3: "bc123", 4: "ab23"}


def grams(text, depth):
    return {text[i : i + k] for k in range(1, depth + 1) for i in range(len(text) - k + 1)}


def brute(texts, depth):
    return Counter(g for t in texts.values() for g in grams(t, depth))


@pytest.fixture(scope="module")
def toy(spark):
    return collections.toy(spark)


@pytest.fixture(scope="module")
def odd(spark):
    rows = [(1, "é😀é"), (2, ""), (3, "aaaa"), (4, "aaaa"), (5, "x" * 9000 + "yz"), (6, "a%b_"), (7, 'q"u')]
    return spark.createDataFrame(rows, collections.COLLECTION)


def test_counts_of_the_full_catalogue(toy, odd):
    for coll, texts in ((toy, TEXTS), (odd, {r[0]: r[1] for r in odd.collect()})):
        rows = catalogue.build_catalogue(coll, 4, None).collect()
        assert {r["gram"]: r["n_strings"] for r in rows} == brute(texts, 4)
        assert all(r["len"] == len(r["gram"]) for r in rows)


def test_signatures_are_least_hash_values_and_merge(toy):
    family = Family(ell=5)
    cat = {r["gram"]: r["sig"] for r in catalogue.build_catalogue(toy, 3, family).collect()}
    for gram, sig in cat.items():
        sids = [s for s, t in TEXTS.items() if gram in t]
        assert sig == [min(family.value(i, s) for s in sids) for i in range(5)]
    merged = catalogue.merge_catalogues(*[catalogue.build_catalogue(toy.where(F.col("sid") % 2 == i), 3, family) for i in range(2)])
    assert {r["gram"]: r["sig"] for r in merged.collect()} == cat
    shuffled = catalogue.build_catalogue(toy.repartition(4).orderBy(F.col("sid").desc()), 3, family)
    assert {r["gram"]: r["sig"] for r in shuffled.collect()} == cat


def test_hand_computed_signatures():
    family = lambda s: [(7 * s) % 13, (8 * s + 1) % 13, (9 * s + 2) % 13]
    least = lambda sids: [min(v) for v in zip(*map(family, sids))]
    assert least((1, 2, 4)) == [1, 4, 7] and least((1, 2, 3)) == [1, 4, 3]


def test_all_permutations_give_the_exact_resemblance():
    from itertools import permutations

    universe = range(1, 6)
    every = [dict(zip(universe, p)) for p in permutations(universe)]
    rng = random.Random(5)
    for _ in range(10):
        sets = [set(rng.sample(universe, rng.randint(1, 5))) for _ in range(3)]
        sigs = [permutation_signature(s, every) for s in sets]
        agree = sum(len(set(c)) == 1 for c in zip(*sigs)) / len(every)
        assert agree == pytest.approx(len(set.intersection(*sets)) / len(set.union(*sets)))


def test_worked_set_example(spark, toy):
    row = exact.exact_by_sets(parse_query("ab AND 12"), toy).first()
    assert row["sids"] == [1, 2] and row["n"] == 2
    counts = {r["query_id"]: r["n"] for r in exact.exact_many([(1, parse_query("(abc AND 12) OR NOT 23")), (2, parse_query("b AND NOT ab AND NOT 12"))], toy).collect()}
    assert counts == {1: 2, 2: 0}
    assert exact.exact(parse_query('""'), toy).first()["n"] == 4


class Perfect(LocalCatalogue):
    """A catalogue whose signatures are the sets themselves: every permutation of the ids."""

    def __init__(self, texts, depth=9, min_count=1):
        from itertools import permutations

        ids = sorted(texts)
        every = [dict(zip(ids, p)) for p in permutations(range(1, len(ids) + 1))]
        counts = {g: n for g, n in brute(texts, depth).items() if n >= min_count}
        rows = [(g, n, permutation_signature({s for s, t in texts.items() if g in t}, every)) for g, n in counts.items()]
        super().__init__(rows, len(texts), min_count)


def test_exact_signatures_make_every_path_exact():
    cat = Perfect(TEXTS)
    rng = random.Random(9)
    pool = sorted({g for t in TEXTS.values() for g in grams(t, 3)}) + ["zz"]
    for _ in range(150):
        leaf = lambda: Not(Has(rng.choice(pool))) if rng.random() < 0.3 else Has(rng.choice(pool))
        q = And((Or((leaf(), leaf())), Or((leaf(), leaf()))))
        truth = sum(holds_in(q, t) for t in TEXTS.values()) / 4
        for path in ("multilinear", "dnf_ie"):
            assert cat.sh(q, path=path, clamp=False) == pytest.approx(truth), (str(q), path)
        assert cat.sh(q, path="dnf_ie", negation="expand") == pytest.approx(truth)
        assert cat.witness(q) == pytest.approx(truth)
        low, high = frechet_bounds(cat, q)
        assert low - 1e-9 <= truth <= high + 1e-9


def test_the_printed_rule_on_the_toy_set():
    q = parse_query("b AND NOT ab AND NOT 12")
    cat = Perfect(TEXTS)
    assert cat.sh(q, path="dnf_ie") == pytest.approx(0)
    assert cat.sh(q, path="dnf_ie", negation="printed") == pytest.approx(2 / 4)


def test_worked_pruned_example():
    texts = {i: t for i, t in TEXTS.items()}
    cat = Perfect(texts, 2)
    q = parse_query("(abc AND 12) OR NOT 23")
    assert cat.pst(q, path="multilinear") == pytest.approx(0.5)
    assert 0.24 * 0.6 / 0.55 == pytest.approx(0.2618, abs=1e-4)
    assert 1 - 0.75 + 0.24 * 0.6 / 0.55 == pytest.approx(0.5118, abs=1e-4)


def test_batch_and_driver_estimates_agree(spark, sf_dir):
    coll = collections.collection(spark, sf_dir, "C_pname")
    rows = workload.workload("T1", coll, 25, 0.3)
    queries = workload.as_queries(rows.collect())
    model = estimate.SelectivityModel.fit(coll, 7)
    local = LocalCatalogue.of(model.cat, model.total)
    for method, one in (("sh", local.sh), ("id", local.independent), ("witness", local.witness)):
        batch = {r["query_id"]: r["est"] for r in model.estimate(queries, method).collect()}
        assert batch == pytest.approx({i: one(q) for i, q in queries}), method
    pruned = model.pruned(prune.prune_to_budget(model.cat, 6000).cache())
    cut = LocalCatalogue.of(pruned.cat, model.total, pruned.min_count)
    few = queries[:8]
    for method, kind in (("pst_sh", "sh"), ("pst_id", "id")):
        batch = {r["query_id"]: r["est"] for r in pruned.estimate(few, method).collect()}
        assert batch == pytest.approx({i: cut.pst(q, kind) for i, q in few}), method
    truth = {r["query_id"]: r["n"] for r in exact.exact_many(queries, coll).collect()}
    assert truth == {r["query_id"]: r["n"] for r in exact.exact_bitmap(queries, coll, 7).collect()}
    texts = [r["text"] for r in coll.collect()]
    assert truth == {i: sum(holds_in(q, t) for t in texts) for i, q in queries}


def test_bitmaps_and_hits_take_patterns_of_any_length_and_shuffle_no_grams(spark, odd):
    texts = {r["sid"]: r["text"] for r in odd.collect()}
    said = ("aa AND NOT aaaaa", "xxxxxxxxxx AND xyz", '"" AND NOT x', '"é😀é" OR NOT a', "NOT aaaa AND NOT x")
    queries = [(i, parse_query(q)) for i, q in enumerate(said)]
    found = exact.exact_bitmap(queries, odd, 7)
    assert {r["query_id"]: r["n"] for r in found.collect()} == {i: sum(holds_in(q, t) for t in texts.values()) for i, q in queries}
    assert "SortMergeJoin" not in found._jdf.queryExecution().executedPlan().toString()
    names = ["", "x", "xxxxxxxxxx", "xyz", "é😀é", "%b", "nowhere"]
    rows = exact.hits(odd, spark.createDataFrame([(p,) for p in names], "pattern string"), 7).collect()
    assert sorted(map(tuple, rows)) == sorted((p, s) for p in names for s, t in texts.items() if p in t)


def test_the_experiments_scan_part_names_in_as_many_tasks_as_the_session_has(spark, sf_dir):
    coll, found = queries._pools(spark, sf_dir, (0.2,), 6)
    assert coll.rdd.getNumPartitions() == int(spark.conf.get("spark.sql.shuffle.partitions"))
    texts = [r["text"] for r in collections.collection(spark, sf_dir, "C_pname").collect()]
    assert coll.count() == len(texts)
    for p in found:
        assert p.truth == pytest.approx({i: sum(holds_in(q, t) for t in texts) / len(texts) for i, q in p.queries})


def test_the_workload_catalogue_shuffles_no_grams(spark, sf_dir):
    coll = collections.collection(spark, sf_dir, "C_pname")
    names = ["re", "ring", "bolt", "steel wi", "zz"]
    pairs = exact.hits(coll, spark.createDataFrame([(x,) for x in names], "pattern string"), 7)
    assert "SortMergeJoin" not in pairs._jdf.queryExecution().executedPlan().toString()
    texts = [r["text"] for r in coll.collect()]
    counts = {p: n for p in names if (n := sum(p in t for t in texts))}
    found = catalogue.aggregate_grams(pairs.withColumnRenamed("pattern", "gram"), None)
    assert {r["gram"]: r["n_strings"] for r in found.collect()} == counts


def test_bitmaps_count_rows_in_batches_and_sort_none_of_what_is_found(spark, odd):
    coll = odd.unionByName(odd.where("sid <= 3")).unionByName(odd.selectExpr("sid + 100000 sid", "concat(text, 'x') text")).unionByName(odd.selectExpr("sid", "cast(null as string) text"))
    asked = [(i, parse_query(q)) for i, q in enumerate(("aa OR x", "NOT aaaa", '"" AND NOT x', "NOT (x OR nowhere)"))]
    truth = {r["query_id"]: r["n"] for r in exact.exact_many(asked, coll.where("text is not null")).collect()}
    key = "spark.sql.execution.arrow.maxRecordsPerBatch"
    before = spark.conf.get(key)
    try:
        for size in ("3", "10000"):
            spark.conf.set(key, size)
            found = exact.exact_bitmap(asked, coll, 7)
            assert {r["query_id"]: r["n"] for r in found.collect()} == truth
    finally:
        spark.conf.set(key, before)
    plan = found._jdf.queryExecution().executedPlan().toString()
    assert "Sort" not in plan and "Generate" not in plan


def test_the_workload_catalogue_sends_a_row_to_a_pattern_and_task(spark, odd):
    coll = odd.unionByName(odd.selectExpr("sid + 5000000000 sid", "text"))
    names = ["", "x", "xxxxxxxxxx", "aa", "é😀é", "%b", "nowhere"]
    wanted = spark.createDataFrame([(p,) for p in names], "pattern string")
    for family in (Family(ell=5), Family("mixed", 3, 2**31), Family("mixed", 3, 2**40)):
        rows = catalogue.catalogue_by_tasks(coll, names, family)
        assert sorted(map(tuple, rows.collect())) == sorted(map(tuple, catalogue.catalogue_for(coll, wanted, family).collect()))
        assert rows.columns == catalogue.catalogue_for(coll, wanted, family).columns
    found = [Pool("T1", 0.0, [(1, parse_query("x OR aa")), (2, parse_query("NOT nowhere"))], {}, 2)]
    local = workload_catalogue(coll, found, Family(ell=5), coll.count())
    plain = {r["gram"]: (r["n_strings"], r["sig"]) for r in catalogue.catalogue_for(coll, wanted, Family(ell=5)).collect()}
    assert {g: (n, local.sigs[g].tolist()) for g, n in local.counts.items()} == {g: plain[g] for g in ("x", "aa")}
    null = coll.selectExpr("if(sid = 1, null, sid) sid", "text")
    assert {r["gram"]: r["sig"] for r in catalogue.catalogue_by_tasks(null, names, Family(ell=5)).collect()} == {r["gram"]: r["sig"] for r in catalogue.catalogue_for(null, wanted, Family(ell=5)).collect()}


def test_theta_unions_and_slices_are_exact(spark):
    word = F.element_at(F.array(*[F.lit(w) for w in ("red ring", "blue bolt", "grey gear")]), (F.pmod(F.col("id"), F.lit(3)) + 1).cast("int"))
    coll = spark.range(-7000, 7000).select(F.col("id").alias("sid"), word.alias("text"))
    asked = [(1, parse_query("red OR bolt")), (2, parse_query("NOT (ring OR zz)")), (3, parse_query("re AND (gear OR blue)"))]
    truth = {r["query_id"]: r["s_true"] for r in exact.exact_many(asked, coll).collect()}
    for lg, sliced in ((14, False), (6, True)):
        assert {r["query_id"]: r["est"] for r in exact.estimate_theta(asked, coll, lg, sliced).collect()} == pytest.approx(truth, abs=1e-12)


def test_set_operations_on_base_sets_of_part_names_by_slices(spark, sf_dir):
    texts = {r["sid"]: r["text"] for r in collections.collection(spark, sf_dir, "C_pname").collect()}
    rows = queries.base_sets_toy(spark, sf_dir).collect()
    for said in queries._BY_SETS:
        held = sorted(s for s, t in texts.items() if holds_in(parse_query(said), t))
        got = sorted(int(x) for r in rows if r["query"] == said for x in r["sids"].split(",") if x)
        assert got == held and len(held) == sum(r["n"] for r in rows if r["query"] == said)
    coll = spark.createDataFrame([(-3, "ab"), (5, "b"), (6, "ab"), (9, "c")], collections.COLLECTION)
    cut = {r["slice"]: (r["sids"], r["n"]) for r in exact.exact_by_sets(parse_query("NOT (a AND b)"), coll, 2).collect()}
    assert cut == {-1: ([], 0), 1: ([5], 1), 2: ([9], 1)}


def test_permutation_signatures_of_part_names(spark, sf_dir):
    from itertools import permutations

    every = [dict(zip(range(4), p)) for p in permutations(range(1, 5))]
    sets = {}
    for r in collections.collection(spark, sf_dir, "C_pname").collect():
        for g in queries._PERMUTED:
            if g in r["text"]:
                sets.setdefault((r["sid"] // 4, g), set()).add(r["sid"] % 4)
    sigs = {k: permutation_signature(s, every) for k, s in sets.items()}
    want = {(b, x, y): sum(i == j for i, j in zip(sigs[b, x], sigs[c, y])) / 24 for b, x in sigs for c, y in sigs if b == c and x < y}
    assert want == {(r["block"], r["a"], r["b"]): r["rho"] for r in queries.permutation_signatures(spark, sf_dir).collect()}


def test_terms_per_query_are_of_drawn_queries(spark, sf_dir):
    found = {(r["template"], r["query_id"], r["path"]): (r["n_terms"], r["n_predicates"]) for r in queries.terms_per_query(spark, sf_dir).collect()}
    whole = {"T1": 9, "T2": 81, "T3": 225}  # of templates without negations or repeats, by inclusion-exclusion
    seen = set()
    for t in whole:
        for qid, q in queries._drawn(spark, sf_dir, t, 0.2)[1]:
            leaves, negated = [h.pattern for h in q.leaves()], str(q).count("NOT ")
            if len(set(leaves)) == len(leaves) and not negated:
                assert found[t, qid, "dnf_ie"][0] == whole[t]
                seen.add(t)
            assert all(found[t, qid, p][0] > 0 for p in ("dnf_ie", "multilinear"))
    assert "T1" in seen and len(found) == 280


def test_missing_patterns_and_single_predicates(spark, toy):
    model = estimate.SelectivityModel.fit(toy, 3, Family(ell=20))
    got = {r["query_id"]: r["est"] for r in model.estimate([(1, Has("ab")), (2, parse_query("ab AND zz")), (3, parse_query("NOT zz")), (4, parse_query("ab OR zz"))]).collect()}
    assert got == {1: 0.75, 2: 0.0, 3: 1.0, 4: 0.75}


def test_empty_sets_never_match(spark):
    family = Family(ell=4)
    df = spark.range(1).select(F.array(F.struct(F.lit(0).alias("n"), F.lit("a").alias("gram"), family.empty().alias("sig")), F.struct(F.lit(0).alias("n"), F.lit("b").alias("gram"), family.empty().alias("sig"))).alias("m"))
    assert df.select(setops.intersection_size(F.col("m")), setops.union_size(F.col("m"))).first()[:] == (0.0, 0.0)


def test_suffix_nodes_answer_every_substring(spark, toy):
    nodes = suffix.build_suffix_catalogue(toy, Family(ell=6)).cache()
    family = Family(ell=6)
    patterns = sorted({g for t in TEXTS.values() for g in grams(t, 9)}) + ["zz", "abz"]
    found = suffix.locate_prefix(nodes, spark.createDataFrame([(p,) for p in patterns], "pattern string")).collect()
    for r in found:
        sids = [s for s, t in TEXTS.items() if r["pattern"] in t]
        assert (r["n_strings"] or 0) == len(sids)
        if sids:
            assert list(r["sig"]) == [min(family.value(i, s) for s in sids) for i in range(6)]


def test_pruning_is_closed_under_substrings(spark, toy):
    cat = catalogue.build_catalogue(toy, 5, Family(ell=3)).cache()
    for kept in (prune.prune(cat, min_count=2), prune.prune(cat, max_len=2), prune.prune_to_budget(cat, 300, ell=3), prune.prune_to_nodes(cat, 9)):
        held = {r["gram"] for r in kept.collect()}
        assert held and all(grams(g, len(g)) <= held for g in held)
    budget = prune.prune_to_budget(cat, 300, ell=3).collect()
    assert sum(len(r["gram"].encode()) + 20 for r in budget) <= 300
    level = {tuple(r) for r in catalogue.build_pruned(toy, 2, 5, None).collect()}
    assert level == {tuple(r) for r in prune.prune(catalogue.build_catalogue(toy, 5, None), min_count=2).collect()}


def test_workload_catalogue_equals_the_full_one(spark, toy):
    wanted = spark.createDataFrame([("ab",), ("123",), ("nope",)], "pattern string")
    full = {r["gram"]: r["sig"] for r in catalogue.build_catalogue(toy, 3).collect()}
    for bound in (10, 0):
        rows = catalogue.catalogue_for(toy, wanted, bound=bound).collect()
        assert {r["gram"]: r["sig"] for r in rows} == {g: full[g] for g in ("ab", "123")}


def test_mixed_family_estimates_resemblance_within_its_error(spark):
    ids = spark.range(3000).select(F.col("id").alias("sid"), F.explode(F.expr("filter(array(if(id < 2000, 'a', null), if(id >= 1000, 'b', null)), x -> x is not null)")).alias("gram"))
    hits = 0
    for seed in range(5):
        sigs = {r["gram"]: np.array(r["sig"]) for r in catalogue.aggregate_grams(ids, Family("mixed", 200, 2**61, seed)).collect()}
        hits += abs((sigs["a"] == sigs["b"]).mean() - 1 / 3) <= 4 * (1 / 3 * 2 / 3 / 200) ** 0.5
    assert hits >= 4


def test_linear_family_stays_in_range():
    for a, b in Family(ell=400).draws():
        assert 1 <= a < PRIME and 0 <= b < PRIME
    with pytest.raises(ValueError):
        Family("linear", space=2**40)


def test_save_and_load_check_the_family(spark, toy, tmp_path):
    family = Family(ell=4)
    catalogue.save_catalogue(catalogue.build_catalogue(toy, 2, family), str(tmp_path / "c"), 4, family, 2)
    rows, meta = catalogue.load_catalogue(spark, str(tmp_path / "c"), family)
    assert meta["n_total"] == 4 and rows.count() == len(brute(TEXTS, 2))
    with pytest.raises(ValueError):
        catalogue.load_catalogue(spark, str(tmp_path / "c"), Family(ell=5))


def test_pools_and_results(spark, sf_dir):
    coll = collections.collection(spark, sf_dir, "C_pname")
    found = pools(spark, coll, ("T1", "T3"), (0.0, 0.2), 20, 10)
    assert all(p.generated == 20 for p in found)
    rows = full_tree(spark, "C_pname", coll, found).collect()
    assert len(rows) == 2 * sum(len(p.queries) for p in found)
    assert all(0 <= r["s_est"] <= 1 and 0 <= r["s_true"] <= 1 for r in rows)


def test_filters_keep_their_result_in_any_order(spark, sf_dir):
    coll = collections.collection(spark, sf_dir, "C_turn")
    q = And((Has("th"), Has("zzz"), Has("e")))
    cat = LocalCatalogue([("th", 50, None), ("e", 80, None)], coll.count())
    assert [p.pattern for _, p in applications.order_filters(q, cat)][0] == "zzz"
    assert applications.filter_in_order(coll, F.col("text"), q, cat).count() == coll.where(q.to_column(F.col("text"))).count()


def test_sql_names(spark, toy):
    local = LocalCatalogue.of(catalogue.build_catalogue(toy, 2), 4)
    sql_api.register(spark, local)
    assert spark.sql("select sig_union(array(1L, 5L), array(2L, 3L)), sig_matches(array(1L, 5L), array(1L, 3L)), resemblance(array(1L, 5L), array(1L, 3L))").first()[:] == ([1, 3], 1, 0.5)
    assert {r["gram"] for r in spark.sql("select gram from grams('aba', 2)").collect()} == {"a", "b", "ab", "ba"}
    assert [(r["piece"], r["sign"]) for r in spark.sql("select piece, sign from parse_pattern('abc') order by piece_no").collect()] == [("ab", 1), ("b", -1), ("bc", 1)]
    assert spark.sql("select estimate_selectivity('ab') e").first()["e"] == 0.75
    assert spark.sql("select count(*) n from query_terms('a AND NOT b')").first()["n"] == 3


def test_the_sink_takes_a_batch_once(spark, toy, tmp_path):
    sink = CatalogueSink(spark, str(tmp_path / "s"), 3, Family(ell=3))
    half = toy.where("sid <= 2"), toy.where("sid > 2")
    sink.take(half[0], 0)
    sink.take(half[1], 1)
    sink.take(half[1], 1)
    assert {r["gram"]: r["n_strings"] for r in sink.read().collect()} == brute(TEXTS, 3)


def test_gap_and_nearness(spark):
    df = spark.createDataFrame([("a  \n b",), ("ab",), ("a.b",), ("b....a",)], "text string")
    assert [r[0] for r in df.select(applications.gap(F.col("text"), "a", "b")).collect()] == [True, True, False, False]
    assert [r[0] for r in df.select(applications.near(F.col("text"), "a", "b", 4)).collect()] == [True, True, True, True]


def test_null_texts_are_no_members(spark, tmp_path):
    (tmp_path / "x.json").write_text('{"k": 1, "t": "ab"}\n{"k": 2, "t": null}\n')
    coll = collections.collection_from(spark, str(tmp_path / "x.json"), "json", "k bigint, t string", "t", F.col("k"))
    assert coll.count() == 1
    assert collections.n_null(spark.read.schema("k bigint, t string").json(str(tmp_path / "x.json")), "t").first()[:] == (2, 1)
