"""The pipeline against a plain version of its stages, and the queries against their SQL."""

import hashlib
from collections import Counter, defaultdict

import duckdb
import pytest

import corpus_pipeline
from boolsel.plans import scratch
from boolsel.llm import entry, mixing, quality, secret_ledger, sql
from test_operators import plain_print


def test_stages_return_the_documents_columns(spark, sf_dir):
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    assert [n for n, _ in corpus_pipeline.STAGES] == ["quality rules", "near-copies", "secrets", "source mix", "pieces"]
    for _, stage in corpus_pipeline.STAGES[:-1]:
        assert stage(spark, docs, sf_dir).columns == docs.columns


def test_run_matches_a_plain_version(spark, sf_dir):
    import sentencepiece

    got = Counter((r["doc_id"], r["n_tokens"], r["decoded_sha256"]) for r in corpus_pipeline.run(spark, sf_dir).select("doc_id", "n_tokens", "decoded_sha256").collect())
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").collect()
    con = duckdb.connect()
    con.execute(f"create view documents as select * from '{sf_dir}/documents.parquet'")
    verdict = dict(con.execute(f"select doc_id, kept from ({sql.ORACLES['op2_quality_sketches']})").fetchall())
    docs = [d for d in docs if verdict[d["doc_id"]]]
    prints = [plain_print(d["text"]) for d in docs]
    least = {d["doc_id"]: d["doc_id"] for d in docs}
    for _ in range(3):
        for a, x in zip(docs, prints):
            for b, y in zip(docs, prints):
                if bin(x ^ y).count("1") <= 4:
                    least[a["doc_id"]] = least[b["doc_id"]] = min(least[a["doc_id"]], least[b["doc_id"]])
    docs = [d for d in docs if least[d["doc_id"]] == d["doc_id"]]
    texts = {d["doc_id"]: plain_redaction(d["text"] or "") for d in docs}
    sources = defaultdict(list)
    for d in docs:
        sources[d["source"]].append(d["doc_id"])
    size = {i: len(t.encode().split()) for i, t in texts.items()}
    total = {s: sum(size[i] for i in ids) for s, ids in sources.items()}
    targets = plain_targets(total)
    model = sentencepiece.SentencePieceProcessor(model_file=entry.vocabulary("piece_bpe_32k.model"))
    want = Counter()
    for s, ids in sources.items():
        take, at = int(targets[s] + 0.5), 0
        for i in sorted(ids, key=lambda i: (hashlib.md5(f"mix:{i}".encode()).hexdigest(), i)):
            taken = take // total[s] * size[i] + max(0, min(at + size[i], take % total[s]) - at)
            at += size[i]
            found = model.encode(texts[i])
            want[i, len(found), hashlib.sha256(model.decode(found).encode()).hexdigest()] += (2 * taken + size[i]) // (2 * size[i])
    assert got == +want


def plain_redaction(text):
    import re

    spans = sorted((m.start(), m.end()) for r in secret_ledger.RULES for m in re.finditer(r.pattern, text) if len(m.group(r.group)) >= r.least)
    out, at = "", 0
    for a, b in spans:
        if a >= at:
            out += text[at:a] + "[secret]"
        at = max(at, b)
    return out + text[at:]


def plain_targets(sizes):
    names = sorted(sizes)
    weight = {k: mixing.WEIGHTS[i % 3] for i, k in enumerate(names)}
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


def test_run_leaves_its_last_table_only(spark, sf_dir):
    before = set(scratch.made_in(spark))
    rows = corpus_pipeline.run(spark, sf_dir)
    assert len(set(scratch.made_in(spark)) - before) == 1 and rows.count() > 0


def test_clean_documents_are_kept(spark):
    labels = spark.read.parquet("/root/testdata/sf0.01/labels.parquet").collect()
    kept = {r["doc_id"]: (r["kept"], r["base_failed"]) for r in entry.op2_quality_sketches(spark, "/root/testdata/sf0.01").collect()}
    good = [kept[r["doc_id"]] for r in labels if r["quality"] == 1]
    bad = [kept[r["doc_id"]] for r in labels if r["quality"] == 0]
    assert all(k or f for k, f in good) and sum(k for k, _ in bad) <= 0.05 * len(bad)
    assert len(quality.RULES) == 7


@pytest.mark.parametrize("name", sorted(sql.ORACLES))
def test_equals_sql(spark, sf_dir, name):
    df = entry.queries()[name](spark, sf_dir)
    order = sorted(df.columns)
    con = duckdb.connect()
    for t in ("documents", "pages", "embeddings", "conversations"):
        con.execute(f"create view {t} as select * from '{sf_dir}/{t}.parquet'")
    found = con.execute(sql.ORACLES[name])
    names = [d[0] for d in found.description]
    assert sorted(names) == order
    plain = lambda rows: sorted((tuple(round(v, 6) if isinstance(v, float) else v for v in r) for r in rows), key=repr)
    assert plain(df.select(*order).collect()) == plain([tuple(r[names.index(c)] for c in order) for r in found.fetchall()])
