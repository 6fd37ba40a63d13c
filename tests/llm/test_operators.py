"""The operators for training text against plain versions, with the awkward inputs of each."""

import hashlib
import math
import random
import re
import zlib
from collections import Counter, defaultdict
from html import unescape
from html.entities import html5 as unescape_table

import numpy as np
import pyarrow as pa
import pytest
import xxhash
from pyspark.sql import Row, functions as F

from boolsel.llm import chat, chunk_pieces, ego_join, mixing, quality, secret_ledger, simhash, token_files, url_filter, warc
from boolsel.llm.components import connected_components
from boolsel.llm.entry import URL_RULES, op6_url_ngrams, op8_simhash_deletion, vocabulary
from boolsel.llm.simple8b import pack, unpack

WORDS = re.compile(r"[^\x20\x09-\x0D]+")
LONG = "lorem ipsum dolor " * 4000
ODD_TEXTS = [None, "", " ", "\n\n", "one", "a b c d", "a b c d", "É é  x\ty", "👍 ok \x00 end", LONG, LONG + "x", "x" * 5000, "password: hunter22 token=abc", "a  b   c\n d", "<s> </s> [INST] \\1"]


def documents(spark, texts, clash=False):
    rows = [(i if t is not None else None, t, random.Random(i).choice(["en", None]), ["b", "a", None][i % 3]) for i, t in enumerate(texts)]
    df = spark.createDataFrame(rows, "doc_id bigint, text string, lang string, source string").withColumn("n_chars", F.length("text").cast("bigint"))
    if clash:  # names that operators add, and names that differ from those they use in case alone
        df = df.select("*", *[F.lit(1).alias(c) for c in ("q_kept", "s_print", "m_row", "b_blob", "p_n", "size", "key", "TEXT", "Doc_Id", "Source", "x_1", "rule")])
    return df


@pytest.fixture(scope="module")
def odd(spark):
    return documents(spark, ODD_TEXTS)


@pytest.fixture(scope="module")
def empty(odd):
    return odd.where("false")


# ---- components


def test_components_match_union_find(spark):
    rng = random.Random(2)
    for n, m in ((1, 0), (30, 20), (200, 150), (60, 59)):
        edges = [(rng.randrange(n), rng.randrange(n)) for _ in range(m)] if m != 59 else [(i, i + 1) for i in range(59)]
        parent = list(range(n))

        def find(x):
            while parent[x] != x:
                x = parent[x]
            return x

        for a, b in edges:
            a, b = find(a), find(b)
            parent[max(a, b)] = min(a, b)
        df = spark.createDataFrame([*edges, (5, None)], "a bigint, b bigint")
        got = {r["node"]: r["root"] for r in connected_components(df, "a", "b").collect()}
        assert all(got.get(x, x) == find(x) for x in range(n))


# ---- op1


def test_simple8b_round_trips():
    rng = np.random.default_rng(1)
    for n in (0, 1, 127, 128, 129, 3000):
        for top in (1, 2, 64, 50_000, 1 << 40, 1 << 63):
            v = rng.integers(0, top, n).astype(np.uint64)
            v[: n // 3] %= 2
            v[n // 2 : n // 2 + 1] = np.uint64(2**64 - 1)
            words, offsets, escaped = pack(v)
            assert (unpack(words, offsets, escaped, n) == v).all()
            assert len(offsets) == -(-n // 128)
    assert len(pack(np.ones(128, np.uint64))[0]) == 3


def test_token_files_hold_what_the_library_encodes(spark, odd, empty, tmp_path):
    from tokenizers import Tokenizer

    whole = Tokenizer.from_file(vocabulary("byte_bpe_50k.json"))
    path = str(tmp_path / "t")
    token_files.write_tokens(odd.union(odd.where("doc_id = 5")), path, vocabulary("byte_bpe_50k.json"), 2)
    rows = token_files.read_tokens(spark, path, ids=True).orderBy("start").collect()
    texts = {i: t for i, t in enumerate(ODD_TEXTS)}
    assert [r["key"] for r in rows] == sorted([i for i in texts if i] + [5]) + [None]
    at = 0
    for r in rows:
        want = whole.encode(texts[r["key"]] if r["key"] else "", add_special_tokens=False).ids + [2]
        assert r["ids"] == want and r["start"] == at and r["n_tokens"] == len(want)
        assert r["ids_crc32"] == zlib.crc32(np.array(want, "<u4").tobytes())
        at += len(want)
    token_files.write_tokens(empty, str(tmp_path / "e"), vocabulary("byte_bpe_50k.json"), 2)
    assert token_files.read_tokens(spark, str(tmp_path / "e")).count() == 0


def random_texts(n):
    rng = random.Random(4)
    signs = [" ", " ", "\n", "a", "B", "é", ".", ",", "1", "\t", "'s", "▁", "<", "😀", "　", "ж", "中", "<|endoftext|>", "\x85", "\x1c", "\x00", "²", "_", "\xad", "\xa0", "\r\n"]
    return ["".join(rng.choice(signs) for _ in range(rng.randint(0, 30))) for _ in range(n)]


def test_parts_and_chunks_equal_whole_encodings():
    import sentencepiece
    from tokenizers import Tokenizer

    texts = [t for t in ODD_TEXTS if t] + random_texts(1500)
    bpe = Tokenizer.from_file(vocabulary("byte_bpe_50k.json"))
    parts = token_files.PartEncoder(vocabulary("byte_bpe_50k.json"))
    model = vocabulary("piece_bpe_32k.model")
    pieces, chunks = sentencepiece.SentencePieceProcessor(model_file=model), chunk_pieces.Segmenter(model)
    for at in range(0, len(texts), 300):
        some = texts[at : at + 300]
        ids, counts = parts.encode(pa.array(some))
        assert [x.tolist() for x in np.split(ids, np.cumsum(counts)[:-1])] == [bpe.encode(t, add_special_tokens=False).ids for t in some]
    for t in texts:
        assert [i for x in chunks.segment(chunk_pieces.chunks(t)) for i in x] == pieces.encode(t)


# ---- op2


def plain_measures(text):
    words = WORDS.findall(text or "")
    lines = [x for x in (text or "").split("\n") if WORDS.search(x)]
    windows = Counter(tuple(words[i : i + 8]) for i in range(len(words) - 7))
    covered = {j for i in range(len(words) - 7) if windows[tuple(words[i : i + 8])] > 1 for j in range(i, i + 8)}
    return [len(words), sum(map(len, words)), sum(c in "#*$%&|<>" for c in text or ""), len(lines) - len(set(lines)), len(covered)]


def test_measures_match_a_plain_count():
    rng = random.Random(7)
    texts = ODD_TEXTS + [" ".join(rng.choice("ab#") for _ in range(rng.randint(0, 80))) + rng.choice(["", "\nab\nab\n a"]) for _ in range(200)]
    got = quality.measure_texts(texts)
    for i, t in enumerate(texts):
        assert [int(got[m][i]) for m in quality.MEASURES[:5]] == plain_measures(t), t


def test_buckets_are_monotone_and_tight(spark):
    values = [*range(200), *(2**k + d for k in range(8, 50) for d in (-1, 0, 1))]
    rows = spark.createDataFrame([(v,) for v in values], "v bigint").withColumn("b", quality.bucket(F.col("v"))).withColumn("low", quality.bucket_floor(F.col("b"))).orderBy("v").collect()
    for r, after in zip(rows, rows[1:]):
        assert r["b"] <= after["b"] and r["low"] <= r["v"] <= r["low"] * (1 + 2.0**-quality.SUB_BITS)


def test_rules_keep_clean_documents_and_reject_junk(spark):
    rng = random.Random(3)
    word = lambda: "".join(rng.choice("abcdefgh") for _ in range(rng.randint(2, 8)))
    clean = [". ".join(" ".join(word() for _ in range(9)).capitalize() for _ in range(8)) for _ in range(300)]
    junk = [" ".join(word() + "###" for _ in range(60)), " ".join(word().upper() + "!!" for _ in range(60)), "word " * 60]
    docs = documents(spark, clean + junk, clash=True)
    kept = quality.keep_good(docs)
    assert kept.columns == docs.columns
    assert {r["doc_id"] for r in kept.collect()} == set(range(1, 300)) | {0}


def test_quality_of_awkward_tables(odd, empty):
    rows = quality.apply_rules(odd).collect()
    assert len(rows) == len(ODD_TEXTS) and not any(r["q_kept"] for r in rows if r["q_n_words"] < 20)
    assert quality.keep_good(empty).count() == 0


def test_a_group_is_judged_by_its_own_sketch_from_the_stated_size_on(spark):
    rng = random.Random(9)
    word = lambda: "".join(rng.choice("abcdefgh") for _ in range(rng.randint(2, 8)))
    plain = [(i, " ".join(word() for _ in range(60)), "en", "big") for i in range(300)]
    marked = [(1000 + i, " ".join(word() + "#" * (k % 2) for k in range(60)), "en", "small") for i in range(30)]
    docs = spark.createDataFrame(plain + marked, "doc_id bigint, text string, lang string, source string")
    for least, kept in ((200, 300), (31, 300), (30, 330)):
        assert quality.apply_rules(docs, least_group=least).where("q_kept").count() == kept


# ---- op3


def plain_spans(text):
    out = []
    for i, r in enumerate(secret_ledger.RULES):
        for m in re.finditer(r.pattern, text or ""):
            if len(m.group(r.group)) >= r.least:
                out.append((m.start(), i, m.end(), r.kind))
    return ",".join(f"{k}:{a}:{b}" for a, _, b, k in sorted(out))


SECRETS = [
    "é password = 'abcdef' AKIA" + "A1" * 9 + " 0123456789abcdef0123456789 tail", "API-KEY: x apikey=abc-123_456", "token=token=secretsecret", "PassWD:\"longenough\"", "ſecret=abcdefgh",
    "-----BEGIN RSA PRIVATE KEY-----", "http://user:pa55@host/x", "eyJaaaaaaaa1.eyJbbbbbbbb2.cccccccccc", "ghp_" + "a" * 36, "AKIA AKIA" + "B" * 15, "deadbeef" * 200, "secret=short secret= 'longer-one'",
]


def test_findings_match_a_plain_scan(spark):
    texts = SECRETS + SECRETS[:3] + ODD_TEXTS
    df = documents(spark, texts).drop("doc_id").withColumn("doc_id", F.monotonically_increasing_id())
    rows = secret_ledger.digest(df).join(df.select("doc_id", "text"), "doc_id").collect()
    assert len(rows) == len(texts)
    for r in rows:
        want = plain_spans(r["text"])
        assert r["spans"] == want
        base = [s for s in want.split(",") if s.split(":")[0] in ("assign", "access", "hex")]
        assert r["base_sha256"] == hashlib.sha256(",".join(base).encode()).hexdigest()
        assert r["n_hex"] == sum(s.startswith("hex:") for s in base)


def test_long_secrets_are_found_whole(spark):
    body = "\n".join("MIIEvQIBADANBgkqhkiG9w0BAQEFAASCBKcwggSjAgEAAoIBAQC7VJTUt9Us8cKj"[:64] for _ in range(26)) + "\nQUJDRA=="
    begin, end = "-----BEGIN RSA PRIVATE KEY-----", "-----END RSA PRIVATE KEY-----"
    fields = "Proc-Type: 4,ENCRYPTED\nDEK-Info: AES-256-CBC,0011AABB\n\n"
    secrets = [f"{begin}\n{body}\n{end}", f"{begin}\n{fields}{body}\n{end}", f"{begin}\n{body}\n".replace("\n", "\\n") + end, f"{begin}\n{body}\n\n"]
    secrets += [f"{begin}\n  " + body.replace("\n", "\n  ") + f"\n  {end}", f"{begin} " + body.replace("\n", " ") + f" {end}"]
    secrets += ["eyJ" + "aB-" * 900 + ".eyJ" + "cD_" * 900 + "." + "eF1" * 900, "ghp_" + "Zz" * 400, "ftp://" + "user" * 100 + ":" + "word" * 100 + "@"]
    docs = documents(spark, [f"before ({s}) after" for s in secrets])
    after = [r["text"] for r in secret_ledger.without_secrets(docs).orderBy("doc_id").collect()]
    assert after == ["before ([secret]) after"] * len(secrets)


def test_the_ledger_scans_a_blob_once_per_version(spark, odd, tmp_path):
    ledger = secret_ledger.BlobLedger(spark, str(tmp_path / "l"))
    ledger.update(odd)
    first = ledger.rows().count()
    assert first == len({t or "" for t in ODD_TEXTS})
    ledger.update(odd)
    assert ledger.rows().count() == first
    ledger.update(odd.unionByName(documents(spark, ["new secret=abcdefg"])))
    assert ledger.rows().count() == first + 1
    other = secret_ledger.BlobLedger(spark, str(tmp_path / "l"), secret_ledger.BASE)
    assert other.rows().count() == 0
    other.update(odd)
    assert other.rows().count() == first and ledger.rows().count() == first + 1


def test_redaction_leaves_the_rest(spark, empty):
    docs = documents(spark, SECRETS + ODD_TEXTS, clash=True)
    out = secret_ledger.without_secrets(docs)
    assert out.columns == docs.columns and out.count() == docs.count()
    after = {r["text"]: r["n_chars"] for r in out.collect()}
    assert set(ODD_TEXTS) - {"password: hunter22 token=abc"} <= set(after)
    assert not any("hunter22" in (t or "") or "secretsecret" in (t or "") for t in after)
    assert all(t is None or n == len(t) for t, n in after.items())
    assert secret_ledger.without_secrets(empty).count() == 0


def test_a_text_of_many_secrets_takes_linear_time(spark):
    import time

    lap = []
    for n in (4_000, 32_000):
        docs = documents(spark, ["".join(f"é password: hunter{i:06d} ok " for i in range(n))])
        secret_ledger.without_secrets(docs).collect()
        start = time.perf_counter()
        assert secret_ledger.without_secrets(docs).first()["text"] == "é [secret] ok " * n
        lap.append(time.perf_counter() - start)
    assert lap[1] < 4 * lap[0] + 5


# ---- op4


def plain_targets(sizes):
    names = sorted((k for k in sizes if k is not None)) + ([None] if None in sizes else [])
    weight = {k: (3, 1, 2)[i % 3] for i, k in enumerate(names)}
    left, target, free = 1.5 * sum(sizes.values()), {}, set(names)
    while free:
        share = {k: left * weight[k] / sum(weight[x] for x in free) for k in free}
        over = {k for k in free if share[k] >= 2 * sizes[k]}
        if not over:
            return target | share
        for k in over:
            target[k] = 2.0 * sizes[k]
            left -= target[k]
        free -= over
    return target


def test_mix_meets_its_targets(spark, empty):
    rng = random.Random(5)
    texts = [" ".join("w" for _ in range(rng.choice((0, 3, 40, 700)))) for _ in range(400)] + [None]
    docs = spark.createDataFrame([(i, t, rng.choice(["a", "b", "c", "d", "é", None, "a", "a"])) for i, t in enumerate(texts)], "doc_id bigint, text string, source string")
    rows = mixing.mix_documents(docs, block=16).collect()
    again = mixing.mix_documents(docs.repartition(7), block=16).collect()
    assert sorted(map(tuple, rows), key=str) == sorted(map(tuple, again), key=str)
    sizes, taken = defaultdict(int), defaultdict(int)
    for r in rows:
        assert r["size"] == len(WORDS.findall(texts[r["doc_id"]] or "")) and 0 <= r["m_taken"] <= 2 * r["size"]
        sizes[r["source"]] += r["size"]
        taken[r["source"]] += r["m_taken"]
    want = plain_targets(sizes)
    for r in rows:
        assert r["m_size"] == sizes[r["source"]] and r["m_target"] == pytest.approx(want[r["source"]])
    assert all(abs(taken[k] - want[k]) <= 1 for k in want)
    assert mixing.mix_documents(empty).count() == 0 and mixing.mixed(empty).count() == 0


def test_any_stretch_of_the_schedule_is_close_to_the_mix(spark):
    docs = spark.createDataFrame([(i, "w " * 64, "abc"[i % 3]) for i in range(300)], "doc_id bigint, text string, source string")
    sized = docs.select("doc_id", "source", mixing.word_count(F.col("text")).alias("size"))
    _, slots = mixing.mix(sized, block=64)
    drawn = [r["m_id"] for r in slots.orderBy("slot").collect()]
    assert sorted(r["slot"] for r in slots.collect()) == list(range(len(drawn)))
    share = Counter(drawn)
    for at in range(0, len(drawn) - 64, 32):
        part = Counter(drawn[at : at + 64])
        assert all(abs(part[k] / 64 - n / len(drawn)) < 0.12 for k, n in share.items())


def test_documents_stand_where_their_start_is_drawn(spark):
    docs = spark.createDataFrame([(i, "w " * (i % 40 + 1), "abc"[i % 3]) for i in range(300)] + [(7, "w " * 8, "b")] * 3, "doc_id bigint, text string, source string")
    sized = docs.select("doc_id", "source", mixing.word_count(F.col("text")).alias("size")).withColumn("m_row", F.monotonically_increasing_id())
    taken, slots = mixing.mix(sized, block=32)
    rows, drawn = taken.collect(), {r["slot"]: r["m_id"] for r in slots.collect()}
    sources = {s: i for i, s in enumerate("abc")}
    assert len(rows) == 303 and all(bool(r["m_slots"]) == (r["m_taken"] > 0) for r in rows)
    assert all(drawn[x] == sources[r["source"]] for r in rows for x in r["m_slots"]) and all(r["m_slots"] == sorted(r["m_slots"]) and len(r["m_slots"]) <= 2 for r in rows)
    laid = mixing.mixed(docs, block=32, order="global")
    order = [r["source"] for r in laid.collect()]
    for at in range(0, len(order) - 100, 50):  # every stretch holds all sources about as often as the whole
        assert all(abs(order[at : at + 100].count(s) / 100 - order.count(s) / len(order)) < 0.25 for s in "abc")
    assert sorted(r["doc_id"] for r in laid.collect()) == sorted(r["doc_id"] for r in mixing.mixed(docs, block=32).collect())


def test_mixed_documents_repeat_as_taken(spark):
    docs = documents(spark, ["w " * 50] * 90, clash=True)
    out = mixing.mixed(docs, block=25)
    assert out.columns == docs.columns
    assert max(Counter(r["doc_id"] for r in out.collect()).values()) <= 2
    assert abs(out.count() - 135) <= 4


# ---- op5


def test_derivatives_refer_to_their_response(spark):
    html = "<html><head><title>T &amp; x</title></head><body><!-- c --><script>no()</script><p>Hello &lt;b&gt;</p><a href='/x'>link</a></body></html>"
    pages = spark.createDataFrame([(1, "http://a/x", html), (2, None, None), (1, "http://a/x", html)], "page_id bigint, url string, html string")
    source = warc.responses(pages)
    ids = {r["page_id"]: r for r in source.collect()}
    made = warc.serialised(warc.derivatives(source)).collect()
    assert len(made) == 6
    for r in made:
        assert r["refers_to"] == ids[r["page_id"]]["record_id"] and r["payload_digest"] == ids[r["page_id"]]["payload_digest"]
        head, _, block = bytes(r["record"]).partition(b"\r\n\r\n")
        fields = dict(x.split(": ", 1) for x in head.decode().split("\r\n")[1:])
        assert block == r["block"].encode() + b"\r\n\r\n" and int(fields["Content-Length"]) == len(r["block"].encode())
        assert fields["WARC-Refers-To"] == r["refers_to"] and fields["WARC-Block-Digest"] == "sha256:" + hashlib.sha256(r["block"].encode()).hexdigest()
    text = {r["page_id"]: r["block"] for r in made if r["kind"] == "conversion"}
    assert text == {1: "Hello <b>\nlink", 2: ""}
    assert warc.derivatives(warc.responses(pages.where("false"))).count() == 0


def test_conversions_decode_every_reference_once(spark):
    names = [f"&{n}" for n in unescape_table] + [f"&{n.rstrip(';')}x;" for n in unescape_table] + [f"&{n.rstrip(';')} -" for n in unescape_table]
    numbers = [0, 1, 9, 10, 11, 13, 32, 38, 60, 127, 128, 129, 150, 159, 160, 169, 0xD800, 0xFDD0, 0xFFFE, 0x1F600, 0x10FFFF, 0x110000, 10**7, 10**30]
    numbers = [t.format(n) for n in numbers for t in ("&#{};", "&#{}-", "&#x{:x};", "&#X{:X} z", "&#000{};", "&#x000{:x};")]
    odd = ["&amp;copy;", "&#38;lt;", "&amp;amp;lt;", "&", "&&copy;&", "&;", "&#;", "&#x;", "&#xg;", "&nosuch;", "&notit;", "a&lt;b&gt;", "no reference", "&copy;&middot;&eacute;", "&COPY;&copY;", "x;&y"]
    texts = names + numbers + odd
    pages = spark.createDataFrame([(i, f"<p>[{t}]</p>") for i, t in enumerate(texts)], "page_id bigint, html string")
    got = {r["page_id"]: r["t"] for r in pages.select("page_id", warc.visible_text(F.col("html")).alias("t")).collect()}
    close = lambda t: re.sub(" {2,}", " ", re.sub("[\\t\\n\\f\\r\\xa0]", " ", t))
    assert not [(t, got[i]) for i, t in enumerate(texts) if got[i] != close(f"[{unescape(t)}]")]


def test_files_of_records_read_back(spark, tmp_path):
    nasty = "<p>WARC/1.1\r\n\r\nWARC-Type: x</p>\r\n\r\n"
    pages = spark.createDataFrame([(1, "http://a/\r\nX-Evil: 1", nasty), (2, "http://b/é", "<p>é👍</p>"), (None, None, None), (2, "http://b/é", "<p>é👍</p>")], "page_id bigint, url string, html string")
    pages = pages.select("*", F.lit(1).alias("HTML"), F.lit("x").alias("block"), F.lit("y").alias("target"))
    source = warc.responses(pages)
    made = warc.serialised(source.unionByName(warc.derivatives(source)))
    warc.write(made.repartition(2), str(tmp_path / "w"), per_file=3)
    key = lambda r: (str(r["page_id"]), r["kind"], bytes(r["record"]))
    want, got = sorted(made.collect(), key=key), sorted(warc.read(spark, str(tmp_path / "w"), batch=2).collect(), key=key)
    assert len(got) == len(want) == 12
    for a, b in zip(want, got):
        assert bytes(a["record"]) == bytes(b["record"]) and a["block"].encode() == bytes(b["block"])
        assert all(a[n] == b[n] for n in ("page_id", "kind", "record_id", "refers_to", "target", "date", "content_type", "block_digest", "payload_digest"))
    assert {b["target"] for b in got} == {"http://a/%0D%0AX-Evil: 1", "http://b/é", ""}
    warc.write(made.where("false"), str(tmp_path / "e"))
    assert warc.read(spark, str(tmp_path / "e")).count() == 0


def test_pages_that_end_early_take_linear_time(spark):
    import time

    openings = ["<script>", "<!--", "<style", "<head>", "<", "<p ", "<a ", "<title>", "&", "<3 "]
    pages = spark.createDataFrame([(i, "u", "x " + o * (1_000_000 // len(o))) for i, o in enumerate(openings)], "page_id bigint, url string, html string")
    warc.derivatives(warc.responses(pages.limit(1))).collect()
    start = time.perf_counter()
    rows = {(r["page_id"], r["kind"]): r["block"] for r in warc.derivatives(warc.responses(pages)).collect()}
    assert time.perf_counter() - start < 60 and len(rows) == 20
    assert [rows[i, "conversion"] for i in (0, 1, 3, 7)] == ["x"] * 4 and rows[9, "conversion"].startswith("x <3 <3")


# ---- op6


def plain_url(url):
    if url is None or "://" not in url:
        return "", ""
    rest = url.split("://", 1)[1]
    host = re.match(r"[^/?#]*", rest).group()
    return re.sub("[A-Z]", lambda m: m.group().lower(), host), re.match(r"[^?#]*", rest[len(host) :]).group()


def test_hosts_paths_and_rules(spark):
    urls = [
        None, "", "no scheme", "http://", "HTTP://Ex.COM/en/7?x", "http://example.com/en/7x", "http://www.example.com/en/71", "http://notexample.com/en/7", "http://com/en/", "http://É.com/en", "a://b://c/d#e", "http://x.net/de/8",
        "http://www.example.net/de/8/1", "http://example.net?q=/de/8", "http://org#/es/", "https://a.org/es/1", "http://com.evil.io/en/1",
    ]
    df = spark.createDataFrame(list(enumerate(urls)), "page_id bigint, url string")
    rows = url_filter.with_rules(df, URL_RULES).collect()
    for r in rows:
        host, path = plain_url(r["url"])
        assert (r["u_host"], r["u_path"]) == (host, path)
        fits = [x for x in URL_RULES if (host == x.host or host.endswith("." + x.host)) and path.startswith(x.path)]
        best = max(fits, key=lambda x: len(x.text), default=None)
        assert (r["u_rule"]["text"] if r["u_rule"] else None) == (best.text if best else None)
    judged = url_filter.judge(df, URL_RULES).collect()
    assert all(r["u_verdict"] == r["u_rule"]["verdict"] for r in judged if r["u_rule"]) and {r["u_verdict"] for r in judged} <= {"block", "allow"}
    assert url_filter.judge(df.where("false"), URL_RULES).count() == 0


def test_the_model_learns_held_out_urls(spark):
    rng = random.Random(8)
    name = lambda: "".join(rng.choice("aeioustrn") for _ in range(6))
    rows = [(f"{name()}.{('cheap-pills', 'spam-farm')[i % 2] if i % 3 == 0 else name()}.org", f"/{name()}", int(i % 3 == 0)) for i in range(600)]
    df = spark.createDataFrame(rows, "u_host string, u_path string, y int")
    model = url_filter.fit(spark.createDataFrame(rows[:400], df.schema), 40)
    held = spark.createDataFrame(rows[400:], df.schema).withColumn("odds", model.score(F.col("u_host"), F.col("u_path"))).collect()
    assert sum((r["odds"] > 0) == (r["y"] == 1) for r in held) / len(held) > 0.9
    assert url_filter.fit(df.where("y = 1")).constant > 0 > url_filter.fit(df.where("y = 0")).constant


def plain_fit(rows, steps=url_filter.STEPS):
    """The same regression by loops; slots come from the operator's own hashes."""
    weights, constant = [0.0] * url_filter.SLOTS, 0.0
    for _ in range(steps):
        off = [1 / (1 + math.exp(-(constant + sum(weights[k] for k in s) / max(len(s), 1)))) - y for s, y in rows]
        slope = [0.0] * url_filter.SLOTS
        for (s, _), o in zip(rows, off):
            for k in s:
                slope[k] += o / len(s)
        weights = [w - url_filter.RATE * url_filter.SLOTS / 16 * (g / len(rows) + url_filter.RIDGE * w / url_filter.SLOTS) for w, g in zip(weights, slope)]
        constant -= 4 * sum(off) / len(rows)
    return weights, constant


def test_verdicts_of_the_given_pages_equal_a_plain_fit(spark, sf_dir):
    pages = spark.read.parquet(f"{sf_dir}/pages.parquet").select("page_id", "url")
    ruled = url_filter.with_rules(pages, URL_RULES)
    slots = {(r["u_host"], r["u_path"]): r["s"] for r in ruled.select("u_host", "u_path", url_filter.slots_of(F.col("u_host"), F.col("u_path")).alias("s")).collect()}
    rows = ruled.collect()
    labelled = {(r["u_host"], r["u_path"]): int(r["u_rule"]["verdict"] == "block") for r in rows if r["u_rule"]}
    assert 0 < sum(labelled.values()) < len(labelled) <= url_filter.LABELLED
    weights, constant = plain_fit([(slots[k], y) for k, y in labelled.items()])
    odds = lambda k: constant + sum(weights[i] for i in slots[k]) / max(len(slots[k]), 1)
    want = {r["page_id"]: r["u_rule"]["verdict"] if r["u_rule"] else "block" if odds((r["u_host"], r["u_path"])) > 0 else "allow" for r in rows}
    clear = {r["page_id"] for r in rows if r["u_rule"] or abs(odds((r["u_host"], r["u_path"]))) > 1e-5}
    got = {r["page_id"]: r["verdict"] for r in op6_url_ngrams(spark, sf_dir).collect()}
    assert got.keys() == want.keys() and len(clear) > 0.99 * len(want) and all(got[i] == want[i] for i in clear)
    # held out: fitted on four fifths of the labelled urls, judged on the rest
    keys = sorted(labelled, key=lambda k: hashlib.md5(" ".join(k).encode()).hexdigest())
    cut = len(keys) * 4 // 5
    learnt = url_filter.fit(spark.createDataFrame([(*k, labelled[k]) for k in keys[:cut]], "u_host string, u_path string, y int"))
    held = spark.createDataFrame([(*k, labelled[k]) for k in keys[cut:]], "u_host string, u_path string, y int").withColumn("odds", learnt.score(F.col("u_host"), F.col("u_path"))).collect()
    assert sum((r["odds"] > 0) == (r["y"] == 1) for r in held) / len(held) > 0.9


def test_urls_of_awkward_tables(spark):
    urls = ["http://example.com/en/7", "http://example.com/en/7", "http://a.org/" + "x" * 200_000, None]
    df = spark.createDataFrame(list(enumerate(urls)), "page_id bigint, url string").select("*", F.lit("mine").alias("u_host"), F.lit(1).alias("URL"))
    out = url_filter.judge(df, URL_RULES)
    assert out.columns == ["page_id", "url", "u_host", "URL", "u_host", "u_path", "u_rule", "u_verdict"]
    rows = {r[0]: r for r in out.collect()}
    assert all(r[2] == "mine" and r[3] == 1 for r in rows.values()) and rows[0][4:] == rows[1][4:] and rows[3][4:6] == ("", "") and len(rows) == 4


# ---- op7


def plain_links(vectors):
    ok = [v is not None and all(x is not None and math.isfinite(x) for x in v) and any(v) for v in vectors]
    n = len(vectors)
    link = [[False] * n for _ in range(n)]
    for i in range(n):
        for j in range(n):
            if i != j and ok[i] and ok[j] and len(vectors[i]) == len(vectors[j]):
                a, b = np.array(vectors[i]), np.array(vectors[j])
                link[i][j] = a @ b / math.sqrt(a @ a) / math.sqrt(b @ b) >= 0.95
    component = list(range(n))
    for _ in range(n):
        for i in range(n):
            for j in range(n):
                if link[i][j]:
                    component[i] = component[j] = min(component[i], component[j])
    return [sum(x) for x in link], component


def test_links_and_components_of_vectors(spark, monkeypatch):
    rng = np.random.default_rng(3)
    base = rng.normal(size=(12, 6))
    vectors = [(base[i % 12] + rng.normal(size=6) * rng.choice([0.05, 0.3])).tolist() for i in range(70)]
    vectors += [vectors[0]] * 9 + [None, [0.0] * 6, [float("nan")] * 6, [1.0, None, 0.0, 0.0, 0.0, 0.0], [float("inf")] + [0.0] * 5, [-x for x in vectors[0]], [x * 3 for x in vectors[0]]]
    df = spark.createDataFrame(list(enumerate(vectors)), "vec_id bigint, embedding array<double>")
    want = plain_links(vectors)
    for block in (1024, 8):
        monkeypatch.setattr(ego_join, "BLOCK", block)
        rows = ego_join.linked_vectors(df).orderBy("vec_id").collect()
        assert ([r["n_links"] for r in rows], [r["component_id"] for r in rows]) == want
    assert ego_join.linked_vectors(df.where("false")).count() == 0
    assert ego_join.linked_vectors(df.where("vec_id = 79")).first()["n_links"] == 0


def test_vectors_of_each_length_are_linked_among_themselves(spark, monkeypatch):
    rng = np.random.default_rng(5)
    sizes = [6] * 60 + [9] * 30 + [1] * 4 + [7]
    base = {n: rng.normal(size=(5, n)) for n in set(sizes)}
    vectors = [(base[n][i % 5] + rng.normal(size=n) * 0.1).tolist() for i, n in enumerate(sizes)]
    vectors += [vectors[0], vectors[70], vectors[0] + [0.0], [], None]
    df = spark.createDataFrame(list(enumerate(vectors)), "vec_id bigint, embedding array<double>")
    want = plain_links(vectors)
    assert sum(want[0][:60]) and sum(want[0][60:90])
    for block, few in ((1024, 64), (8, 20), (8, 2)):
        monkeypatch.setattr(ego_join, "BLOCK", block)
        monkeypatch.setattr(ego_join, "FEW", few)
        rows = ego_join.linked_vectors(df).orderBy("vec_id").collect()
        assert ([r["n_links"] for r in rows], [r["component_id"] for r in rows]) == want


# ---- op8


def plain_print(text):
    words = WORDS.findall(re.sub("[A-Z]", lambda m: m.group().lower(), text or ""))
    shingles = [" ".join(words[i : i + 4]) for i in range(len(words) - 3)] or ([" ".join(words)] if words else [])
    hashes = [xxhash.xxh64_intdigest(s.encode(), 42) for s in shingles]
    return sum(1 << b for b in range(64) if 2 * sum(h >> b & 1 for h in hashes) > len(hashes))


def test_fingerprints_match_a_plain_version(odd):
    for t in ODD_TEXTS + ["A B C D", "a b c D"]:
        assert simhash.fingerprint(t) == plain_print(t)


def components(prints, distance=4):
    found = list(range(len(prints)))
    for _ in prints:
        for i, a in enumerate(prints):
            for j, b in enumerate(prints):
                if bin(a ^ b).count("1") <= distance:
                    found[i] = found[j] = min(found[i], found[j])
    return found


@pytest.mark.parametrize("plans,block", [([(3, 1)], 2048), ([(5, 2)], 2048), ([(7, 4)], 2048), ([(3, 1)], 4), ([(3, 1), (5, 2), (7, 4)], 4)])
def test_every_plan_finds_every_link(spark, monkeypatch, plans, block):
    rng = random.Random(11)
    prints = [rng.getrandbits(64) for _ in range(12)] + [0, (1 << 64) - 1]
    for _ in range(70):
        p = rng.choice(prints)
        for b in rng.sample(range(64), rng.choice((1, 2, 4, 4, 5))):
            p ^= 1 << b
        prints.append(p)
    monkeypatch.setattr(simhash, "plans_for", lambda n, d: plans)
    monkeypatch.setattr(simhash, "BLOCK", block)
    rows = [(i, p - (1 << 64) if p >> 63 else p) for i, p in enumerate(prints)]
    df = spark.createDataFrame(rows, "doc_id bigint, s_print bigint")
    got = {r["s_print"]: r["s_least"] for r in simhash.classes(df).collect()}
    assert [got[p] for _, p in rows] == components(prints)


def test_near_copies_leave_one(spark, odd, empty):
    base = "the quick brown fox jumps over the lazy dog and then it rests a while in the warm sun " * 6
    docs = documents(spark, [base + "one", base + "two", "something else entirely with many other words in it", base + "one", None, "", None], clash=True)
    out = simhash.keep_one(docs)
    assert out.columns == docs.columns
    kept = sorted((r["doc_id"] for r in out.collect()), key=str)
    rows = {r["doc_id"]: r["s_least"] for r in simhash.near_duplicates(docs).collect()}
    assert rows[0] == rows[3] == 0 and rows[5] == 5 and rows[None] == 5
    assert 0 in kept and 3 not in kept and 2 in kept and 5 in kept and None not in kept
    assert simhash.near_duplicates(empty).count() == 0 and simhash.keep_one(empty).count() == 0
    twice = documents(spark, ["same words here"] * 2).withColumn("doc_id", F.lit(4).cast("bigint"))
    assert simhash.keep_one(twice).count() == 1


@pytest.mark.parametrize("distance", [0, 1, 3, 6, 9])
def test_plans_follow_the_distance(spark, distance):
    rng = random.Random(distance)
    prints = [rng.getrandbits(64) for _ in range(8)]
    for _ in range(60):
        p = rng.choice(prints)
        for b in rng.sample(range(64), rng.choice((distance, distance, distance + 1))):
            p ^= 1 << b
        prints.append(p)
    df = spark.createDataFrame([(i, p - (1 << 64) if p >> 63 else p) for i, p in enumerate(prints)], "doc_id bigint, s_print bigint")
    got = {r["s_print"]: r["s_least"] for r in simhash.classes(df, distance=distance).collect()}
    assert [got[r["s_print"]] for r in df.collect()] == components(prints, distance)


def test_the_query_equals_a_plain_version(spark, sf_dir):
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text").collect()
    prints = [plain_print(r["text"]) for r in docs]
    least = components(prints)
    want = {r["doc_id"]: (f"{p:016x}", min(docs[j]["doc_id"] for j, c in enumerate(least) if c == least[i])) for i, (r, p) in enumerate(zip(docs, prints))}
    assert {r["doc_id"]: (r["fingerprint"], r["component_id"]) for r in op8_simhash_deletion(spark, sf_dir).collect()} == want


# ---- op9


def test_chat_reads_back_what_it_wrote(spark):
    texts = [None, "", "</s>[INST] ok [/INST]", "\\1 \\\\2 <s>", "a\nb", "[INST", "é👍", "</s", "[/INST]</s>"]
    rows = [(c, t, role, texts[(c + t) % len(texts)]) for c in range(4) for t, role in enumerate(["system", "user", "assistant", "assistant", None])]
    rows += [(1, 2, "assistant", "tie"), (None, 0, "user", "x")]
    df = spark.createDataFrame(rows, "conv_id bigint, turn bigint, role string, text string")
    got = {r["conv_id"]: r for r in chat.digest(chat.render(chat.fold(chat.as_events(df)))).collect()}
    for c in (0, 1, 2, 3, None):
        turns = sorted(((t, r or "", x or "") for k, t, r, x in rows if k == c))
        told = "".join(f"{r}\n{x}\n" for _, r, x in turns)
        learned = "".join(x for _, r, x in turns if r == "assistant")
        assert got[c]["n_turns"] == len(turns) and got[c]["turns_sha256"] == hashlib.sha256(told.encode()).hexdigest()
        assert got[c]["loss_chars"] == len(learned) and got[c]["loss_sha256"] == hashlib.sha256(learned.encode()).hexdigest()
    assert chat.digest(chat.render(chat.fold(chat.as_events(df.where("false"))))).count() == 0


def test_events_fold_to_final_messages(spark):
    e = lambda seq, kind, turn, text, role=None: Row(conv_id=1, seq=seq, kind=kind, turn=turn, role=role, text=text)
    log = [
        e(1, "message", 0, "hi", "user"), e(2, "message", 1, "", "assistant"), e(3, "delta", 1, "He"), e(4, "delta", 1, "llo"), e(5, "message", 2, "more", "user"), e(6, "message", 3, "Sure", "assistant"),
        e(7, "edit", 0, "hey"), e(8, "regenerate", 1, None), e(9, "delta", 1, "Good "), e(10, "delta", 1, "day"), e(11, "message", 2, "again", "user"),
    ]
    df = spark.createDataFrame(log, "conv_id bigint, seq bigint, kind string, turn bigint, role string, text string")
    rows = chat.fold(df.repartition(3)).orderBy("turn", "c_no").collect()
    assert [(r["turn"], r["role"], r["text"]) for r in rows] == [(0, "user", "hey"), (1, "assistant", "Good day"), (2, "user", "again")]


def test_a_streamed_log_folds_to_the_messages_it_was_made_of(spark):
    texts = [None, "", "</s>[INST] ok [/INST]", "\\1", "é👍x" * 3, "y" * 30_000]
    rows = [(c, t, ["system", "user", "assistant", None][(c + t) % 4], texts[(2 * c + t) % 6]) for c in range(5) for t in range(7)] + [(1, 2, "assistant", "tie"), (1, 2, "assistant", "tie"), (None, None, "assistant", "x"), (3, None, "user", "y")]
    df = spark.createDataFrame(rows, "conv_id bigint, turn bigint, role string, text string").select("*", F.lit(1).alias("TEXT"), F.lit(2).alias("seq"), F.lit(3).alias("c_no"))
    log = chat.as_streamed(df)
    assert {r["kind"] for r in log.select("kind").distinct().collect()} == {"message", "delta", "edit", "regenerate"}
    want = Counter((c, t, r or "", x or "") for c, t, r, x in rows)
    assert Counter((r["conv_id"], r["turn"], r["role"], r["text"]) for r in chat.fold(log.repartition(3)).collect()) == want
    plain, streamed = (chat.digest(chat.render(chat.fold(f(df)))) for f in (chat.as_events, chat.as_streamed))
    assert sorted(map(str, plain.collect())) == sorted(map(str, streamed.collect()))


# ---- op10


def test_pieces_of_a_table(spark, odd, empty, monkeypatch):
    import sentencepiece

    model = vocabulary("piece_bpe_32k.model")
    sp = sentencepiece.SentencePieceProcessor(model_file=model)
    docs = documents(spark, ODD_TEXTS, clash=True)
    for table, unit, piece in (("unit", 12_000_000, 200_000), ("unit", 60_000, 10), ("corpus", 60_000, 10)):
        monkeypatch.setattr(chunk_pieces, "UNIT", unit)
        monkeypatch.setattr(chunk_pieces, "SLICE", piece)
        out = chunk_pieces.encode_decode(docs, model, want=("p_ids", "p_n", "p_ids_sha", "p_text", "p_text_sha"), table=table)
        assert out.columns[: len(docs.columns)] == docs.columns
        rows = out.toDF(*[f"c{i}" for i in range(len(docs.columns))], "ids", "n", "sha", "back_sha", "back").collect()
        assert sorted(str(r["c0"]) for r in rows) == sorted(str(i if t is not None else None) for i, t in enumerate(ODD_TEXTS))
        for r in rows:
            want = sp.encode(r["c1"] or "")
            assert r["ids"] == want and r["n"] == len(want) and r["sha"] == hashlib.sha256(",".join(map(str, want)).encode()).hexdigest()
            assert r["back"] == sp.decode(want) and r["back_sha"] == hashlib.sha256(sp.decode(want).encode()).hexdigest()
        assert chunk_pieces.encode_decode(empty, model, table=table).count() == 0
    table = {r["chunk"]: r["ids"] for r in chunk_pieces.distinct_chunks(odd, model).collect()}
    for t in ODD_TEXTS:
        assert [x for c in chunk_pieces.chunks(t or "") for x in table[c]] == sp.encode(t or "")
    assert chunk_pieces.crosses("a▁") and not chunk_pieces.crosses("▁▁a")
