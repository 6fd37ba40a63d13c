"""DuckDB SQL that recomputes what the queries return, from the raw tables and literal parameters.

Nothing here calls an estimator: patterns are tested on strings with ``contains``, minima are
taken with the family's printed constants, and the formulas are stated again in SQL.
"""

from __future__ import annotations

from boolsel.functions.hashing import PRIME, Family
from boolsel.sources import workload as W

COLLECTIONS = {
    "C_toy": "select * from (values (1, 'ab12'), (2, 'abc123'), (3, 'bc123'), (4, 'ab23')) t(sid, text)",
    "C_pname": "select p_partkey::bigint sid, p_name as text from part where p_name is not null",
    "C_url": "select page_id::bigint sid, url as text from pages where url is not null",
    "C_turn": "select (conv_id * 1000 + turn)::bigint sid, text from conversations where text is not null",
    "C_doc": "select doc_id::bigint sid, text from documents where text is not null",
    "C_bench": "select item_id::bigint sid, text from benchmark where text is not null",
    "C_props": "select event_id::bigint sid, concat_ws(' ', event_type, props) as text from events",
    "C_clause": """select row_number() over (order by doc_id, place) - 1 sid, piece as text from (select doc_id, generate_subscripts(l, 1) place, trim(unnest(l), ' ') piece
      from (select doc_id, string_split_regex(text, '[.,;:!?\\n]') l from documents where lang = 'en')) where length(piece) between 8 and 40""",
}


def quoted(text: str) -> str:
    return "'" + text.replace("'", "''") + "'"


def values(rows, names: str) -> str:
    def one(v) -> str:
        return "null" if v is None else str(v).lower() if isinstance(v, bool) else quoted(v) if isinstance(v, str) else str(v)

    return f"(select * from (values {', '.join('(' + ', '.join(map(one, r)) + ')' for r in rows)}) t({names}))"


def draws(family: Family) -> str:
    return values([(i, a, b) for i, (a, b) in enumerate(family.draws())], "i, a, b")


def hashed(family: Family, sid: str = "sid") -> str:
    return f"(((a * ({sid} % {PRIME}) + b) % {PRIME}) % {family.space})"


def grams(coll: str, depth: int, least: int = 1) -> str:
    """(gram, sid), each pair once."""
    return f"""select distinct substring(text, i, k) gram, sid from (select sid, text, k, unnest(range(1, length(text) - k + 2)) i
      from ({coll}), (select unnest(range({least}, {depth + 1})) k) where length(text) >= k)"""


def counts(coll: str, depth: int) -> str:
    return f"select gram, length(gram)::int len, count(*) n_strings from ({grams(coll, depth)}) group by gram"


def signatures(coll: str, depth: int, family: Family) -> str:
    """(gram, len, n_strings, sig in print)."""
    return f"""with g as materialized ({grams(coll, depth)}), m as (select gram, i, min({hashed(family)})::bigint v from g, {draws(family)} group by gram, i),
    n as (select gram, count(*) n from g group by gram)
    select gram, length(gram)::int len, n n_strings, sig from n join (select gram, string_agg(v::varchar, ',' order by i) sig from m group by gram) using (gram)"""


def workload(name: str | tuple[int, ...], coll: str, n: int, p_neg: float = 0.0, seed: int = 7, first: int = 0) -> str:
    """The workload's rows, from the draws' constants."""
    low, high = W.LENGTHS

    def draw(kind: str) -> str:
        a, b = W.DRAWS[kind]
        v = f"(({a} * x + {b * seed % PRIME}) % {PRIME})"
        return f"(({v} * {v}) % {PRIME})"

    slots = values([(i, c) for i, c in enumerate(W.template(name))], "slot, clause")
    return f"""select {quoted(str(name))} as "template", {float(p_neg)}::double p_neg, query_id, clause, slot, negated, substring(text, (place % (length(text) - k + 1) + 1)::bigint, k) pattern from
      (select query_id, slot, clause, k, neg % 1000 < {round(1000 * p_neg)} negated, place, str % (select count(*) from coll where length(text) >= k) rnk from
        (select *, {low} + {draw("length")} % {high - low + 1} k, {draw("string")} str, {draw("place")} place, {draw("negation")} neg from
          (select *, query_id * 16 + slot + 1 x from (select unnest(range({first}, {first + n})) query_id), {slots})))
      join (select text, row_number() over (order by length(text) desc, sid) - 1 rnk from coll where length(text) >= {low}) using (rnk)"""


#: From ``coll`` and ``w``: the literals of reduced clauses (no tautologies, no clause that another is part of).
REDUCED = """
lit0 as (select distinct query_id, clause, pattern, negated from w),
taut as (select distinct a.query_id, a.clause from lit0 a join lit0 b using (query_id, clause, pattern) where a.negated <> b.negated),
lit1 as (select * from lit0 anti join taut using (query_id, clause)),
lst as (select query_id, clause, list(pattern || ':' || negated) l from lit1 group by all),
gone as (select distinct x.query_id, x.clause from lst x join lst y on x.query_id = y.query_id and x.clause <> y.clause and list_has_all(x.l, y.l)
  and (len(y.l) < len(x.l) or y.clause < x.clause)),
lit as materialized (select * from lit1 anti join gone using (query_id, clause)),
pat as (select distinct pattern from w),
hit as materialized (select pattern, sid from pat, coll where contains(text, pattern)),
cnt as (select pattern, count(sid) n from pat left join hit using (pattern) group by pattern),
tot as (select count(*)::double big from coll)"""


def exact(coll: str, w: str) -> str:
    return f"""with coll as materialized ({coll}), w as materialized ({w}),
    t as (select query_id, clause, sid, bool_or(contains(text, pattern) <> negated) ok from w, coll group by all),
    q as (select query_id, sid, bool_and(ok) ok from t group by all)
    select query_id, count(*) filter (ok) n, round(count(*) filter (ok)::double / count(*), 9) s_true from q group by query_id"""


def independent(coll: str, w: str) -> str:
    return f"""with coll as materialized ({coll}), w as materialized ({w}), {REDUCED},
    p as (select query_id, clause, 1 - product(case when negated then n / big else 1 - n / big end) p from lit join cnt using (pattern), tot group by all)
    select query_id, round(product(p), 9) est from p group by query_id"""


def set_hash(coll: str, w: str, family: Family) -> str:
    """Estimates of queries without negations."""
    ell = family.ell
    return f"""with coll as materialized ({coll}), w as materialized ({w}), {REDUCED},
    sg as materialized (select pattern, i, min({hashed(family)}) m from hit, {draws(family)} group by all),
    leaf as (select query_id, clause, pattern, n from lit join cnt using (pattern) where n > 0),
    need as (select query_id, count(distinct clause) nc from lit group by query_id),
    have as (select query_id, count(distinct clause) got, count(*) k, arg_min(pattern, (-n, pattern)) a, max(n) an from leaf group by query_id),
    cl as (select query_id, clause, i, min(m) m from leaf join sg using (pattern) group by all),
    un as (select query_id, i, min(m) u, max(m) x from cl group by all),
    sh as (select query_id, sum((u = x)::int) / {ell} rho, sum((sg.m = u)::int) / {ell} gam from un join have using (query_id) join sg on sg.pattern = a and sg.i = un.i group by query_id)
    select need.query_id, round(least(big, case when coalesce(got, 0) < nc then 0 when k = 1 then an
      else (case when nc = 1 then 1 else rho end) * an / (case when gam > 0 then gam else greatest(1.0 / {ell}, 1.0 / k) end) end) / big, 9) est
    from need left join have using (query_id) left join sh using (query_id), tot"""


#: What an anchor is chosen by: the least of these.
ANCHOR = {"largest": "(-n, gram)", "smallest": "(n, gram)", "first": "(clause, pos)"}


def term_sizes(coll: str, rows, family: Family, anchor: str = "largest", hit: str = "contains(text, gram)", total: str = "count(*)") -> str:
    """(query_id, est) of literal term rows (query_id, term_id, coef, clause, pos, gram): signed sums of products.

    ``hit`` says when a row of ``coll`` has a gram, ``total`` how many strings there are.
    """
    ell = family.ell
    return f"""with coll as materialized ({coll}), r as {values(rows, "query_id, term_id, coef, clause, pos, gram")}, tot as (select {total}::double big from coll),
    hit as materialized (select gram, sid from (select distinct gram from r where gram is not null), coll where {hit}),
    cnt as (select gram, count(*) n from hit group by gram),
    sg as materialized (select gram, i, min({hashed(family)}) m from hit, {draws(family)} group by all),
    need as (select query_id, term_id, any_value(coef) coef, count(distinct clause) nc from r group by all),
    leaf as (select query_id, term_id, clause, pos, gram, n from r join cnt using (gram)),
    have as (select query_id, term_id, count(distinct clause) got, count(*) k, arg_min(gram, {ANCHOR[anchor]}) a, arg_min(n, {ANCHOR[anchor]}) an from leaf group by all),
    cl as (select query_id, term_id, clause, i, min(m) m from leaf join sg using (gram) group by all),
    un as (select query_id, term_id, i, min(m) u, max(m) x from cl group by all),
    sh as (select query_id, term_id, sum((u = x)::int) / {ell} rho, sum((sg.m = u)::int) / {ell} gam from un join have using (query_id, term_id) join sg on sg.gram = a and sg.i = un.i group by all),
    sz as (select need.query_id, coef * case when nc = 0 then big when coalesce(got, 0) < nc then 0 when k = 1 then an
      else (case when nc = 1 then 1 else rho end) * an / (case when gam > 0 then gam else greatest(1.0 / {ell}, 1.0 / k) end) end s
      from need left join have using (query_id, term_id) left join sh using (query_id, term_id), tot)
    select query_id, round(greatest(0, least(any_value(big), sum(s))) / any_value(big), 9) est from sz, tot group by query_id"""


def witness(coll: str, queries, family: Family) -> str:
    """(query_id, est): per component, whether the string of the least value of all predicates' union satisfies the query.

    ``queries`` are (query_id, predicates, the query over m0, m1, ... as SQL, whether it holds for a string with none).
    """
    ell, parts = family.ell, []
    for qid, patterns, test, outside in queries:
        bits = ", ".join(f"coalesce(bool_or(gram = {quoted(p)} and m = u), false) m{i}" for i, p in enumerate(patterns))
        listed = ", ".join(map(quoted, patterns))
        parts.append(
            f"""select {qid} query_id, greatest(0, least(big, {"big - " if outside else ""}coalesce(any_value(size), 0))) / big est from tot left join
            (select sum(({"not " if outside else ""}({test}))::int) / {ell} * any_value(case when k = 1 then an else an / (case when gam > 0 then gam else greatest(1.0 / {ell}, 1.0 / k) end) end) size
            from (select i, {bits} from sg join (select i, min(m) u from sg where gram in ({listed}) group by i) using (i) group by i),
            (select count(*) k, max(n) an, arg_min(gram, (-n, gram)) a from cnt where gram in ({listed})),
            (select sum((m = u)::int) / {ell} gam from sg join (select i, min(m) u from sg where gram in ({listed}) group by i) using (i)
              where gram = (select arg_min(gram, (-n, gram)) from cnt where gram in ({listed})))) on true group by big"""
        )
    names = values([(p,) for p in sorted({p for _, ps, _, _ in queries for p in ps})], "gram")
    return f"""with coll as materialized ({coll}), tot as (select count(*)::double big from coll), hit as materialized (select gram, sid from {names}, coll where contains(text, gram)),
    cnt as (select gram, count(*) n from hit group by gram), sg as materialized (select gram, i, min({hashed(family)}) m from hit, {draws(family)} group by all)
    select query_id, round(est, 9) est from ({" union all ".join(parts)})"""


def pruned(coll: str, located: str, parses: str, rows, family: Family, method: str, missing: float) -> str:
    """(query_id, est) over a pruned tree, every choice of pieces of a term's predicates written out.

    ``located`` gives the tree's grams, ``parses`` the pieces (pattern, piece_no, piece, sign), ``rows`` the
    literal term rows. A choice's fraction is by set hashing or independence; those of sign -1 divide.
    """
    ell = family.ell
    if method == "id":
        sized = """pc as (select query_id, term_id, c, clause, 1 - product(1 - coalesce(n, {miss}) / big) p from (select distinct query_id, term_id, c, clause, piece from live) left join cnt on piece = gram, tot group by all),
        sz as (select query_id, term_id, c, product(p) p from pc group by all)"""
    else:
        sized = """leaf as (select distinct query_id, term_id, c, clause, piece gram, n from live join cnt on piece = gram),
        need as (select query_id, term_id, c, count(distinct clause) nc from live group by all),
        have as (select query_id, term_id, c, count(distinct clause) got, count(*) k, arg_min(gram, (-n, gram)) a, max(n) an from leaf group by all),
        cl as (select query_id, term_id, c, clause, i, min(m) m from leaf join sg using (gram) group by all),
        un as (select query_id, term_id, c, i, min(m) u, max(m) x from cl group by all),
        sh as (select query_id, term_id, c, sum((u = x)::int) / {ell} rho, sum((sg.m = u)::int) / {ell} gam from un join have using (query_id, term_id, c) join sg on sg.gram = a and sg.i = un.i group by all),
        sz as (select query_id, term_id, c, case when coalesce(got, 0) < nc then {miss} when k = 1 then an
          else (case when nc = 1 then 1 else rho end) * an / (case when gam > 0 then gam else greatest(1.0 / {ell}, 1.0 / k) end) end / big p
          from need left join have using (query_id, term_id, c) left join sh using (query_id, term_id, c), tot)"""
    return f"""with recursive coll as materialized ({coll}), tot as (select count(*)::double big from coll), loc as materialized ({located}), parses as materialized ({parses}),
    r as {values(rows, "query_id, term_id, coef, clause, pos, gram")}, term as (select query_id, term_id, any_value(coef) coef, count(clause) members from r group by all),
    hit as materialized (select gram, sid from loc, coll where contains(text, gram)), cnt as (select gram, count(*) n from hit group by gram),
    sg as materialized (select gram, i, min({hashed(family)}) m from hit, {draws(family)} group by all),
    preds as materialized (select *, row_number() over (partition by query_id, term_id order by gram) k, count(*) over (partition by query_id, term_id) ks from (select distinct query_id, term_id, gram from r where gram is not null)),
    pick(query_id, term_id, k, ks, c, sign, chosen) as (select query_id, term_id, 0::bigint, max(ks), '', 1, []::struct(gram varchar, piece varchar)[] from preds group by all
      union all select pick.query_id, pick.term_id, preds.k, pick.ks, pick.c || ',' || piece_no, pick.sign * parses.sign, list_append(chosen, {{'gram': preds.gram, 'piece': piece}})
      from pick join preds on preds.query_id = pick.query_id and preds.term_id = pick.term_id and preds.k = pick.k + 1 join parses on parses.pattern = preds.gram),
    done as materialized (select * from pick where k = ks), flat as (select query_id, term_id, c, unnest(chosen, recursive := true) from done),
    member as (select query_id, term_id, c, clause, piece from flat join r using (query_id, term_id, gram)),
    true_clause as (select distinct query_id, term_id, c, clause from member where piece = ''),
    live as materialized (select * from member anti join true_clause using (query_id, term_id, c, clause)),
    {sized.format(ell=ell, miss=missing)},
    every as (select query_id, term_id, c, sign, coalesce(p, 1) p from done left join sz using (query_id, term_id, c)),
    ends as (select query_id, term_id, min(p) filter (sign > 0) top, min(p) filter (sign < 0) bottom, sum(case when p > 0 then sign * ln(p) else 0 end) l from every group by all),
    val as (select query_id, coef * case when members = 0 then 1 when top = 0 or bottom = 0 then 0 else greatest(0, least(top, exp(l))) end v from term left join ends using (query_id, term_id))
    select query_id, round(greatest(0, least(1, sum(v))), 9) est from val group by query_id"""
