"""The operators' queries in DuckDB SQL, written against the raw tables and apart from the Spark plans."""

from __future__ import annotations

from functools import reduce
from html.entities import html5

from boolsel.llm import mixing, quality, secret_ledger, warc

_W = r"[^\x20\x09-\x0D]+"


def _quote(text: str) -> str:
    return text.replace("'", "''")


def _quality() -> str:
    n = quality.WINDOW
    rates, fences, tests = [], [], []
    for i, r in enumerate(quality.RULES):
        rates.append(f"({i}, {r.scale} * {r.over} // greatest({r.under}, 1))")
        low = f"q1 - {r.steps} * greatest(q3 - q1, {r.spread_floor})" if r.low else "-1"
        fences.append(f"when {i} then v between {low} and q3 + {r.steps} * greatest(q3 - q1, {r.spread_floor})")
        tests.append(r.name)
    unnest = f"(select doc_id, lang, source, u.r rule, u.v v from m, lateral (values {', '.join(rates)}) u(r, v) where not failed)"
    shift = f"greatest(length(bin(v)) - {quality.SUB_BITS + 1}, 0)"
    floor = f"((b - greatest(b // {1 << quality.SUB_BITS} - 1, 0) * {1 << quality.SUB_BITS}) * (1::bigint << greatest(b // {1 << quality.SUB_BITS} - 1, 0)))"
    quart = lambda keys: (
        f"select {keys} rule, any_value(total) total, min(case when 4 * seen >= total then {floor} end) q1, min(case when 4 * seen >= 3 * total then {floor} end) q3 "
        f"from (select *, sum(n) over (partition by {keys} rule) total, sum(n) over (partition by {keys} rule order by b) seen "
        f"from (select {keys} rule, b, count(*) n from bucketed group by all)) group by all"
    )
    return f"""
with w as (select doc_id, lang, source, coalesce(text, '') t, regexp_extract_all(coalesce(text, ''), '{_W}') ws from documents),
lines as (select doc_id, count(*) n_lines, count(*) - count(distinct l) n_dup from (select doc_id, unnest(string_split(t, chr(10))) l from w)
  where regexp_matches(l, '{_W}') group by doc_id),
win as (select doc_id, i, list_aggregate(ws[i:i + {n - 1}], 'string_agg', ' ') g from (select doc_id, ws, unnest(range(1, len(ws) - {n - 2})) i from w where len(ws) >= {n})),
twice as (select doc_id, i from (select *, count(*) over (partition by doc_id, g) c from win) where c > 1),
cover as (select doc_id, count(distinct j) c from (select doc_id, unnest(range(i, i + {n})) j from twice) group by doc_id),
stut as (select doc_id, len(list_filter(range(1, len(ws)), lambda i: ws[i] = ws[i + 1])) c from w),
m as (select w.doc_id, lang, source, len(ws) n_words, list_sum(list_transform(ws, lambda x: length(x)))::bigint word_chars0,
  length(t) - length(regexp_replace(t, '[#*$%&|<>]', '', 'g')) n_symbols, coalesce(n_dup, 0) n_dup_lines, coalesce(cover.c, 0) n_repeat_words, coalesce(n_lines, 0) n_lines,
  length(t) - length(regexp_replace(t, '[A-Z]', '', 'g')) n_capitals, length(t) - length(regexp_replace(t, '[!?]', '', 'g')) n_marks, stut.c n_stutter,
  coalesce(word_chars0, 0) word_chars, len(ws) < 20 or 100 * coalesce(cover.c, 0) > 30 * len(ws) failed
  from w left join lines using (doc_id) left join cover using (doc_id) left join stut using (doc_id)),
rated as {unnest},
bucketed as (select *, {shift} * {1 << quality.SUB_BITS} + (v >> {shift}) b from rated),
own as ({quart("lang, source,")}), bylang as ({quart("lang,")}), corpus as ({quart("")}),
chosen as (select o.lang, o.source, o.rule,
  case when o.total >= {quality.LEAST_GROUP} then o.q1 when l.total >= {quality.LEAST_GROUP} then l.q1 else c.q1 end q1,
  case when o.total >= {quality.LEAST_GROUP} then o.q3 when l.total >= {quality.LEAST_GROUP} then l.q3 else c.q3 end q3
  from own o join bylang l on o.lang is not distinct from l.lang and o.rule = l.rule join corpus c on o.rule = c.rule),
inside as (select doc_id, bool_and(case rated.rule {" ".join(fences)} end) ok from rated join chosen
  on rated.lang is not distinct from chosen.lang and rated.source is not distinct from chosen.source and rated.rule = chosen.rule group by doc_id)
select m.doc_id, n_words::bigint n_words, word_chars, n_symbols::bigint n_symbols, n_dup_lines::bigint n_dup_lines, n_repeat_words::bigint n_repeat_words,
  failed base_failed, not failed and coalesce(ok, true) kept from m left join inside using (doc_id)"""


def _secrets() -> str:
    parts = []
    for i, r in enumerate(secret_ledger.RULES):
        p = _quote(r.pattern)
        size = f"length(regexp_extract(m, '{p}', {r.group}))" if r.group else "length(m)"
        parts.append(
            f"select doc_id, {i} rule, '{r.kind}' kind, pos, length(gap) gap, length(m) size, {size} >= {r.least} ok from "
            f"(select doc_id, unnest(regexp_extract_all(t, '{p}')) m, unnest(string_split_regex(t, '{p}')) gap, generate_subscripts(regexp_extract_all(t, '{p}'), 1) pos "
            f"from d where regexp_matches(t, '{p}')) where m is not null"
        )
    n = len(secret_ledger.BASE)
    counts = ", ".join(f"count(*) filter (rule = {i}) n_{r.kind}" for i, r in enumerate(secret_ledger.BASE))
    zero = ", ".join(f"coalesce(n_{r.kind}, 0)::bigint n_{r.kind}" for r in secret_ledger.BASE)
    return f"""
with d as (select doc_id, coalesce(text, '') t from documents),
hits as ({" union all ".join(parts)}),
placed as (select *, sum(gap + size) over (partition by doc_id, rule order by pos)::bigint stop from hits),
named as (select doc_id, rule, stop - size start, kind || ':' || (stop - size) || ':' || stop s from placed where ok),
told as (select doc_id, {counts}, string_agg(s, ',' order by start, rule) spans, string_agg(s, ',' order by start, rule) filter (rule < {n}) base from named group by doc_id)
select d.doc_id, {zero}, sha256(coalesce(base, '')) base_sha256, coalesce(spans, '') spans from d left join told using (doc_id)"""


def _mix() -> str:
    a, b, c = mixing.WEIGHTS
    return f"""
with s as (select doc_id, source, len(regexp_extract_all(coalesce(text, ''), '{_W}')) size from documents),
src as (select source, sum(size)::bigint ssize, row_number() over (order by source nulls last) - 1 k from s group by source),
wt as (select *, case k % 3 when 0 then {a} when 1 then {b} else {c} end w, {mixing.CAP} * ssize cap from src),
lv as (select *, row_number() over o place, ({mixing.SHARE}::double * (select sum(ssize)::bigint from wt)
  - coalesce(sum(cap) over (order by cap / w, k rows between unbounded preceding and 1 preceding), 0)::bigint)
  / sum(w) over (order by cap / w, k rows between current row and unbounded following)::bigint lev from wt window o as (order by cap / w, k)),
tg as (select *, least(cap::double, coalesce((select arg_min(lev, place) from lv where lev * w < cap) * w, cap::double)) target from lv),
tk as (select *, floor(target + 0.5)::bigint take from tg),
pos as (select s.doc_id, s.size, ssize, target, take, (sum(size) over (partition by k order by md5('mix:' || coalesce(s.doc_id::varchar, '')), s.doc_id, size
  rows between unbounded preceding and current row))::bigint - size st from s join tk on s.source is not distinct from tk.source),
lay as (select *, greatest(1, floor(ssize / {mixing.BLOCK}::double + 0.5))::bigint blocks from tk where ssize > 0),
cutting as (select *, ssize // blocks short, ssize % blocks long, take // ssize full_passes, take % ssize rest from lay),
counted as (select *, full_passes * blocks + case when rest > 0 then {_block_of("rest - 1")} + 1 else 0 end n_slots from cutting),
spans as materialized (select *, sum(n_slots) over (order by k)::bigint hi, sum(n_slots) over ()::bigint total from counted),
every as (select distinct total, greatest(1, length(bin(total - 1))) bits from spans),
slots as (select slot, floor(list_sum(list_transform(range(bits), lambda j: ((slot >> j) & 1) << (bits - 1 - j))) / (1::bigint << bits)::double * total)::bigint x
  from (select *, unnest(range(total)) slot from every)),
ranked as materialized (select slot, k, n_slots, row_number() over (partition by k order by slot) - 1 r from slots join spans on x >= hi - n_slots and x < hi),
lack as (select k, r, row_number() over (order by k, r) i from (select k, unnest(range(coalesce(got, 0), n_slots)) r from spans left join (select k, count(*) got from ranked group by k) using (k))),
spare as (select slot, row_number() over (order by slot) i from ranked where r >= n_slots),
drawn as materialized (select slot, k, r from ranked where r < n_slots union all select slot, k, r from spare join lack using (i)),
doc as (select doc_id, pos.size, st, c.*, unnest(range({_block_of("st")}, {_block_of("st + size - 1")} + 1)) b from (select s.doc_id, s.size, tk.k, (sum(s.size) over (partition by k order by md5('mix:' || coalesce(s.doc_id::varchar, '')), s.doc_id, s.size
  rows between unbounded preceding and current row))::bigint - s.size st from s join tk on s.source is not distinct from tk.source) pos join counted c using (k) where pos.size > 0),
hits as (select doc_id, b, slot from doc join drawn on drawn.k = doc.k and r % blocks = b and (r // blocks < full_passes or greatest(st, b * short + least(b, long)) < least(rest, st + size))),
firsts as (select doc_id, arg_min(slot, (b, slot)) first_slot from hits group by doc_id)
select doc_id, size::bigint size, ssize source_size, target, case when ssize = 0 then 0 else (take // ssize) * size
  + greatest(0, least(st + size, take % ssize) - st) end::bigint taken, first_slot from pos left join firsts using (doc_id)"""


def _block_of(at: str) -> str:
    return f"case when {at} < long * (short + 1) then ({at}) // (short + 1) else long + ({at} - long * (short + 1)) // short end"


def _links() -> str:
    return """
with recursive v as materialized (select vec_id, embedding::double[] e from embeddings where embedding is not null and len(list_filter(embedding, lambda x: x is null or not isfinite(x))) = 0
  and list_max(list_transform(embedding, lambda x: abs(x))) > 0),
l as materialized (select a.vec_id a, b.vec_id b from v a join v b on a.vec_id <> b.vec_id and list_cosine_similarity(a.e, b.e) >= 0.95),
r(a, b) as (select vec_id, vec_id from v union select r.a, l.b from r join l on r.b = l.a),
c as (select a, min(b) b from r group by a), n as (select a, count(*) n from l group by a)
select vec_id, coalesce(n.n, 0)::bigint n_links, coalesce(c.b, vec_id) component_id, coalesce(c.b, vec_id) = vec_id kept
from embeddings left join c on c.a = vec_id left join n on n.a = vec_id"""


def _chat() -> str:
    codes = [("\\", "\\0"), ("<s>", "\\1"), ("</s>", "\\2"), ("[INST]", "\\3"), ("[/INST]", "\\4")]
    esc = lambda x: reduce(lambda a, c: f"replace({a}, '{c[0]}', '{c[1]}')", codes, x)
    probe = "</s>[INST] ok [/INST]"
    return f"""
with c as (select conv_id, turn, coalesce(role, '') r, coalesce(text, '') t from conversations
  union all values (-7, 0, 'user', '{probe}'), (-7, 1, 'assistant', '{probe}')),
s as (select *, '<s>' || {esc("r")} || '[INST]' || {esc("t")} || '[/INST]</s>' f from c)
select conv_id, count(*) n_turns, sha256(string_agg(r || chr(10) || t || chr(10), '' order by turn, r, t)) turns_sha256,
  coalesce(sum(length(t)) filter (r = 'assistant'), 0)::bigint loss_chars, sha256(coalesce(string_agg(t, '' order by turn, r, t) filter (r = 'assistant'), '')) loss_sha256,
  sum(length(f))::bigint formatted_chars from s group by conv_id"""


def _references(text: str) -> tuple[str, str]:
    """``text`` with its character references decoded once each, and the table of names and numbers that it needs."""
    spaces = "\t\n\f\r \xa0"
    names = "map {" + ", ".join(f"'{_quote(n)}': '{_quote(''.join(' ' if c in spaces else c for c in v))}'" for n, v in html5.items()) + "}"
    windows = "map {" + ", ".join(f"{n}: '{bytes([n]).decode('cp1252', 'ignore') or chr(n)}'" for n in range(128, 160)) + "}"
    short = "|".join(sorted((n for n in html5 if not n.endswith(";")), key=lambda n: -len(n)))
    digits = "regexp_replace(regexp_extract(p, '^#([0-9]+|[xX][0-9a-fA-F]+)', 1), '^[xX]?0*', '')"
    number = f"case when length({digits}) not between 1 and 7 then 0 when regexp_matches(p, '^#[xX]') then ('0x' || {digits})::bigint else {digits}::bigint end"
    said = f"""list_transform([{number}], lambda n: case when n = 0 or n between 55296 and 57343 or n > 1114111 then chr(65533) when n in ({", ".join(str(ord(c)) for c in spaces)}) then ' '
      when n between 1 and 31 or n = 127 or n between 64976 and 65007 or n & 65534 = 65534 then '' when n between 128 and 159 then windows_map[n] else chr(n::int) end)[1]"""
    decoded = f"""case when regexp_matches(p, '^#([0-9]|[xX][0-9a-fA-F])') then {said} || regexp_replace(regexp_replace(p, '^#([0-9]+|[xX][0-9a-fA-F]+)', ''), '^;', '')
      when starts_with(p, '#') then null when instr(p, ';') between 2 and 33 and names_map[left(p, instr(p, ';'))] is not null then names_map[left(p, instr(p, ';'))] || substring(p, instr(p, ';') + 1)
      else names_map[nullif(regexp_extract(p, '^({short})'), '')] || substring(p, length(regexp_extract(p, '^({short})')) + 1) end"""
    return f"array_to_string(list_transform(string_split({text}, '&'), lambda p, i: case when i = 1 then p else coalesce({decoded}, '&' || p) end), '')", f"refs as materialized (select {names} names_map, {windows} windows_map)"


def _warc() -> str:
    text = f"translate(regexp_replace(coalesce(html, ''), '{_quote(warc.HIDDEN)}', ' ', 'g'), chr(10) || chr(13) || chr(9) || chr(12) || chr(11), '     ')"
    text = f"regexp_replace({text}, '{_quote(warc.BREAKS)}', chr(10), 'g')"
    text, refs = _references(f"regexp_replace({text}, '{warc.TAG}', '', 'g')")
    text = f"regexp_replace(regexp_replace({text}, ' {{2,}}', ' ', 'g'), ' ?\\n[ \\n]*', chr(10), 'g')"
    text = f"trim(regexp_replace({text}, '^\\n|\\n$', '', 'g'), ' ')"
    uid = lambda k, a, b: (
        f"'<urn:uuid:' || regexp_replace(md5('{k} ' || {a} || ' ' || {b}), '(.{{8}})(.{{4}})(.{{4}})(.{{4}})(.{{12}})', '\\1-\\2-\\3-\\4-\\5') || '>'"
    )
    crlf = "chr(13) || chr(10)"
    return f"""
with {refs}, p as (select page_id, replace(replace(coalesce(url, ''), chr(13), '%0D'), chr(10), '%0A') target, coalesce(html, '') html, strlen(coalesce(html, '')) n from pages),
b as (select *, 'HTTP/1.1 200 OK' || {crlf} || 'Content-Type: text/html; charset=utf-8' || {crlf} || 'Content-Length: ' || n || {crlf} || {crlf} || html block from p),
r as (select *, 'sha256:' || sha256(block) bd, 'sha256:' || sha256(html) pd, {uid("response", "target", "'sha256:' || sha256(block)")} rid from b),
m as (select page_id, target, 'metadata' kind, 'application/warc-fields' ct, rid, pd, 'source-record: ' || rid || {crlf} || 'source-block-digest: ' || bd || {crlf} || 'source-payload-digest: ' || pd || {crlf}
  || 'http-status: 200' || {crlf} || 'http-content-type: text/html; charset=utf-8' || {crlf} || 'payload-bytes: ' || n || {crlf}
  || 'title: ' || trim(regexp_replace(regexp_extract(html, '{_quote(warc.TITLE)}', 1), '\\s+', ' ', 'g'), ' ') || {crlf}
  || 'links: ' || len(regexp_extract_all(html, '{_quote(warc.LINK)}')) || {crlf} block from r
  union all select page_id, target, 'conversion', 'text/plain', rid, pd, {text} from r, refs),
i as (select *, case kind when 'metadata' then {uid("metadata", "target", "rid")} else {uid("conversion", "target", "rid")} end record_id, 'sha256:' || sha256(block) block_digest from m),
w as (select *, '{warc.VERSION}' || {crlf} || 'WARC-Type: ' || kind || {crlf} || 'WARC-Record-ID: ' || record_id || {crlf} || 'WARC-Refers-To: ' || rid || {crlf} || 'WARC-Target-URI: ' || target || {crlf}
  || 'WARC-Date: {warc.DATE}' || {crlf} || 'WARC-Block-Digest: ' || block_digest || {crlf} || 'WARC-Payload-Digest: ' || pd || {crlf} || coalesce('Page-ID: ' || page_id || {crlf}, '')
  || 'Content-Type: ' || ct || {crlf} || 'Content-Length: ' || strlen(block) || {crlf} || {crlf} || block || {crlf} || {crlf} rec from i)
select page_id, kind, record_id, rid refers_to, block_digest, pd payload_digest, strlen(block) block_bytes, strlen(rec) record_bytes, sha256(rec) record_sha256 from w"""


ORACLES = {
    "op2_quality_sketches": _quality(),
    "op3_blob_ledger": _secrets(),
    "op4_source_schedule": _mix(),
    "op5_warc_derivatives": _warc(),
    "op7_epsilon_grid": _links(),
    "op9_chat_events": _chat(),
}
