"""Expressions, normal forms and rewriting, checked against truth tables."""

import math
import random
from itertools import product
from math import prod

import pytest

from boolsel.plans.compile import factors_of, subquery_rows, substitutions
from boolsel.plans.local import LocalCatalogue
from boolsel.plans.normal import polynomial, to_cnf, to_dnf, to_nnf
from boolsel.plans.parsing import parse, parse_greedy, parse_max_overlap
from boolsel.plans.query import And, Has, Not, Or, holds_in, parse_query
from boolsel.plans.rewrite import inclusion_exclusion, terms

NAMES = "abcdef"


def random_query(rng, depth=3):
    if depth == 0 or rng.random() < 0.25:
        return Has(rng.choice(NAMES))
    if rng.random() < 0.25:
        return Not(random_query(rng, depth - 1))
    return rng.choice((And, Or))(tuple(random_query(rng, depth - 1) for _ in range(rng.choice((2, 2, 3)))))


def assignments():
    for bits in product((False, True), repeat=len(NAMES)):
        yield dict(zip(NAMES, bits))


def value(found, world):
    """Of a signed sum of products of disjunctions in one world."""
    return sum(n * all(any(world[h.pattern] for h in c) for c in p) for p, n in found.items())


@pytest.mark.parametrize("seed", range(60))
def test_forms_and_terms_agree_with_the_truth_table(seed):
    q = random_query(random.Random(seed))
    cnf, dnf, poly, nnf = to_cnf(q), to_dnf(q), polynomial(q), to_nnf(q)
    paths = [terms(q, path="multilinear"), terms(q, path="dnf_ie"), terms(q, path="dnf_ie", negation="expand"), terms(q)]
    for world in assignments():
        truth = q.holds(lambda h: world[h.pattern])
        assert truth == nnf.holds(lambda h: world[h.pattern])
        assert truth == all(any(world[h.pattern] != n for h, n in c) for c in cnf)
        assert truth == any(all(world[h.pattern] != n for h, n in c) for c in dnf)
        assert truth == sum(v * all(world[h.pattern] for h in k) for k, v in poly.items())
        for found in paths:
            assert value(found, world) == truth


def test_the_printed_rule_is_right_for_one_negation_only():
    one, two = parse_query("a AND NOT b"), parse_query("a AND NOT b AND NOT c")
    for world in assignments():
        assert value(terms(one, path="dnf_ie", negation="printed"), world) == one.holds(lambda h: world[h.pattern])
    world = dict.fromkeys(NAMES, False) | {"a": True, "b": True}
    assert value(terms(two, path="dnf_ie", negation="printed"), world) == 1
    assert not two.holds(lambda h: world[h.pattern])


def test_truncated_inclusion_exclusion_brackets_the_sum():
    dnf = to_dnf(parse_query("a OR b OR c OR d"))
    for world in assignments():
        at = [sum(n * all(world[h.pattern] != neg for h, neg in k) for k, n in inclusion_exclusion(dnf, order).items()) for order in (1, 2, 3, 4, None)]
        assert at[0] >= at[4] >= at[1] and at[2] >= at[4] and at[3] == at[4]


def test_merged_products_of_the_templates():
    t1 = parse_query("(a OR b) AND (c OR d)")
    assert len(inclusion_exclusion(to_dnf(t1))) == 9
    eight = "(p0 OR p1) AND (p2 OR p3) AND (p4 OR p5) AND (p6 OR p7)"
    assert len(inclusion_exclusion(to_dnf(parse_query(eight)))) == 81
    assert len(inclusion_exclusion(to_dnf(parse_query("(p0 OR p1 OR p2 OR p3) AND (p4 OR p5 OR p6 OR p7)")))) == 225


def test_parser_of_query_texts():
    q = parse_query('("re d" OR "qu\\"ote") AND NOT x')
    assert q == And((Or((Has("re d"), Has('qu"ote'))), Not(Has("x"))))
    assert parse_query(str(q)) == q
    assert parse_query("NOT a AND b OR c") == Or((And((Not(Has("a")), Has("b"))), Has("c")))
    assert parse_query('name:"x y"') == Has("x y", "name")
    for bad in ("", "(a", "a AND", "a b", "a)", '"open'):
        with pytest.raises(ValueError):
            parse_query(bad)
    assert holds_in(parse_query('"" AND NOT "%"'), "any_text")


def test_contradiction_and_tautology():
    assert to_dnf(parse_query("x AND NOT x")) == frozenset()
    assert to_cnf(parse_query("x OR NOT x")) == frozenset()
    assert terms(parse_query("x AND NOT x")) == {}
    assert terms(parse_query("x OR NOT x")) == {frozenset(): 1}


def test_overlap_parsing():
    located = {"a", "b", "c", "ab", "bc", "1", "2"}
    assert parse_max_overlap("abc", located) == [("ab", 1), ("b", -1), ("bc", 1)]
    assert parse_greedy("abc", located) == [("ab", 1), ("c", 1)]
    assert parse("bc", located) == [("bc", 1)]
    assert parse("az", located) == [("a", 1), ("", -1), ("z", 1)]
    assert parse("", located) == [("", 1)]


def test_greedy_pieces_make_up_the_pattern_and_overlaps_cover_it():
    rng = random.Random(3)
    for _ in range(200):
        text = "".join(rng.choice("abc") for _ in range(12))
        depth = rng.choice((1, 2, 3))
        located = {text[i : i + k] for i in range(12) for k in range(1, depth + 1)} | set("abc")
        pattern = "".join(rng.choice("abc") for _ in range(7))
        assert "".join(p for p, _ in parse_greedy(pattern, located)) == pattern
        rebuilt = ""
        for piece, sign in parse_max_overlap(pattern, located):
            rebuilt = rebuilt + piece if sign > 0 else rebuilt[: len(rebuilt) - len(piece)]
        assert rebuilt == pattern


def test_substitution_of_the_worked_example():
    parsed = {"abc": [("ab", 1), ("b", -1), ("bc", 1)], "12": [("12", 1)], "23": [("23", 1)]}
    found = sorted(substitutions([["abc"], ["12"], ["23"]], parsed))
    assert found == [(-1, [["b"], ["12"], ["23"]]), (1, [["ab"], ["12"], ["23"]]), (1, [["bc"], ["12"], ["23"]])]


def test_substitutions_beyond_the_limit_vary_one_predicate_at_a_time():
    parsed = {x: [(x, 1), ("", -1), (x + "1", 1), ("", -1), (x + "2", 1)] for x in "abcd"}
    whole = list(substitutions([["a"], ["b"], ["c"], ["d"]], parsed, 10_000))
    chain = list(substitutions([["a"], ["b"], ["c"], ["d"]], parsed, 10))
    assert len(whole) == 5**4 and len(chain) == 1 + 4 * 4
    one = {"a": parsed["a"]}
    assert sorted(substitutions([["a"]], one, 1)) == sorted(substitutions([["a"]], one, 100))


def test_products_of_more_than_256_choices_are_whole():
    rng = random.Random(4)
    counts = {x: rng.randint(20, 90) for x in [*"abcdefgh", "ab", "bc", "cd", "de", "ef", "fg", "gh"]}
    signatures = {g: [rng.randint(0, 3) for _ in range(50)] for g in counts}
    cat = LocalCatalogue([(g, n, signatures[g]) for g, n in counts.items()], 100, 20)
    for text in ("(abcd OR cdef) AND (efgh OR bcde)", "(abcd OR cdef) AND (efgh OR abcd)", "(abcx OR xhgf) AND (ghg OR dcb)"):
        q = parse_query(text)
        clauses = [sorted({h.pattern for h in c.leaves()}) for c in q.parts]
        parsed = {p: parse(p, counts) for c in clauses for p in c}
        assert prod(len(parsed[p]) for p in parsed) > 124
        for method in ("sh", "id"):
            every = list(substitutions(clauses, parsed, 10**9))
            one = lambda s: cat.size(s, missing=10) / 100 if method == "sh" else prod(1 - prod(1 - cat._p(g, 10) for g in c) for c in s)  # noqa: B023, E731
            sizes = [(sign, one(s)) for sign, s in every]
            raw = math.exp(sum(sign * math.log(p) for sign, p in sizes)) if all(p for _, p in sizes) else 0.0
            got, singly = cat.pst_flagged(q, method)
            assert not singly and got == pytest.approx(min(raw, *(p for sign, p in sizes if sign > 0)))
    assert factors_of([["abcd", "cdef"], ["efgh"]], {p: parse(p, counts) for p in ("abcd", "cdef", "efgh")}, limit=5, beyond="singly")[0][0].singly


def test_subqueries_of_a_query_with_a_negation():
    rows = list(subquery_rows([(1, parse_query("(abc AND 12) OR NOT 23"))], {"ab", "bc", "b", "a", "c", "12", "23", "1", "2", "3"}, path="multilinear"))
    assert {r[4] for r in rows} == {1, -1}
    assert any(r[5] is None for r in rows)
