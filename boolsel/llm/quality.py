"""Quality rules with thresholds read from mergeable quantile sketches.

Each document is measured once. Rates are whole numbers, so a rate falls in a bucket of a
log-linear histogram (32 buckets to each power of two, under 3.2 % wide) by integer arithmetic
alone; a sketch is the table of bucket counts, merged by addition. Every (language, source) has
its own sketch; a thin one (fewer than ``least_group`` documents) is replaced by its language's merged sketch, then by the corpus's. A
threshold is a quartile plus a multiple of the spread between quartiles, and no spread counts as
less than a stated width, so a group of uniform clean documents is never cut at its own tail.
The thresholds are then joined to the documents on their group.

Defined results: a null text has no words and fails the base rules; null languages and sources
form groups of their own; repeated rows are measured and judged alike; an empty table gives an
empty result. ``keep_good`` passes columns of any other names through untouched; the columns that
the other functions add carry the prefix ``q_``.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window, functions as F, types as T

from boolsel.llm.columns import safe_names, shielded
from boolsel.llm.memo import give_back
from boolsel.llm.words import BLANK, byte_words, slices
from boolsel.plans.scratch import materialise

SYMBOLS = "#*$%&|<>"
WINDOW = 8
SUB_BITS = 5
MEASURES = ("n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "n_lines", "n_capitals", "n_marks", "n_stutter")


@dataclass(frozen=True)
class Rule:
    """A rate (``scale`` times a measure over another), its fences and the least spread that counts."""

    name: str
    scale: int
    over: str
    under: str
    spread_floor: int
    steps: int = 6
    low: bool = False


RULES = (
    Rule("word_length", 1000, "word_chars", "n_words", 300, low=True),
    Rule("symbols", 10000, "n_symbols", "n_words", 300),
    Rule("dup_lines", 10000, "n_dup_lines", "n_lines", 800),
    Rule("repeats", 10000, "n_repeat_words", "n_words", 500),
    Rule("capitals", 10000, "n_capitals", "word_chars", 300),
    Rule("marks", 10000, "n_marks", "n_words", 300),
    Rule("stutter", 10000, "n_stutter", "n_words", 300),
)
#: Documents from which on a group's own sketch decides: a quartile of fewer moves with single documents.
LEAST_GROUP = 200


def _repeat_coverage(ids: np.ndarray, doc: np.ndarray, docs: int) -> np.ndarray:
    """Per document: words inside windows of WINDOW words that its text holds twice or more."""
    out, n = np.zeros(docs, np.int64), len(ids)
    if n < WINDOW + 1:
        return out
    starts = np.flatnonzero(doc[: n - WINDOW + 1] == doc[WINDOW - 1 :])
    if not len(starts):
        return out
    key = np.zeros(n - WINDOW + 1, np.uint64)
    with np.errstate(over="ignore"):
        wide = ids.astype(np.uint64) + np.uint64(0x9E3779B97F4A7C15)
        for k in range(WINDOW):
            key = key * np.uint64(0xD6E8FEB86659FD93) + wide[k : n - WINDOW + 1 + k]
            key ^= key >> np.uint64(29)
        key = (key[starts] + doc[starts].astype(np.uint64)) * np.uint64(0xBF58476D1CE4E5B9)
    order = np.argsort(key, kind="stable")
    ordered = key[order]
    same = ordered[1:] == ordered[:-1]
    if not same.any():
        return out
    twice = np.zeros(len(order), bool)
    twice[1:] |= same
    twice[:-1] |= same
    at = starts[order[twice]]
    windows = np.concatenate([doc[at, None], ids[at[:, None] + np.arange(WINDOW)]], axis=1)
    _, inverse, counts = np.unique(windows, axis=0, return_inverse=True, return_counts=True)
    at = at[counts[inverse.reshape(-1)] > 1]
    edge = np.zeros(n + 1, np.int64)
    np.add.at(edge, at, 1)
    np.add.at(edge, at + WINDOW, -1)
    np.add.at(out, doc[np.flatnonzero(np.cumsum(edge[:-1]) > 0)], 1)
    return out


def measure_texts(texts: list[str | None]) -> dict[str, np.ndarray]:
    """The MEASURES of each text, as whole numbers."""
    out = {k: np.zeros(len(texts), np.int64) for k in MEASURES}
    number: dict[bytes, int] = {}
    ids: list[int] = []
    for i, text in enumerate(texts):
        if not text:
            continue
        words = byte_words(text)
        ids += [number.setdefault(w, len(number)) for w in words]
        out["n_words"][i] = len(words)
        out["word_chars"][i] = len(text) - sum(map(text.count, BLANK))
        out["n_symbols"][i] = sum(map(text.count, SYMBOLS))
        out["n_marks"][i] = text.count("!") + text.count("?")
        raw = text.encode("utf-8", "surrogatepass")
        out["n_capitals"][i] = len(raw) - len(raw.translate(None, b"ABCDEFGHIJKLMNOPQRSTUVWXYZ"))
        lines = [x for x in text.split("\n") if x.strip(BLANK)]
        out["n_lines"][i] = len(lines)
        out["n_dup_lines"][i] = len(lines) - len(set(lines))
    doc = np.repeat(np.arange(len(texts)), out["n_words"])
    row = np.array(ids, np.int64)
    out["n_repeat_words"] = _repeat_coverage(row, doc, len(texts))
    again = np.flatnonzero((row[1:] == row[:-1]) & (doc[1:] == doc[:-1]))
    out["n_stutter"] = np.bincount(doc[again], minlength=len(texts)).astype(np.int64)
    return out


@F.arrow_udf(T.StructType([T.StructField(m, T.LongType(), False) for m in MEASURES]))
def _measured(texts: pa.Array) -> pa.Array:
    found = [measure_texts(part.to_pylist()) for part in slices(texts)]
    give_back()
    return pa.StructArray.from_arrays([pa.array(np.concatenate([np.zeros(0, np.int64), *[f[m] for f in found]])) for m in MEASURES], list(MEASURES))


def measure(docs: DataFrame, text: str = "text", carry: list[str] | None = None) -> DataFrame:
    """``carry`` columns (all by default) and the MEASURES of the whole text in the struct ``q_measures``; only the text goes to Python."""
    keep = docs.columns if carry is None else carry
    return docs.select(*[F.col(f"`{c}`") for c in keep], _measured(F.col(f"`{text}`")).alias("q_measures"))


def flattened(measured: DataFrame) -> DataFrame:
    """q_<measure> columns in the place of q_measures."""
    keep = [F.col(f"`{c}`") for c in measured.columns if c != "q_measures"]
    return measured.select(*keep, *[F.col("q_measures")[m].alias(f"q_{m}") for m in MEASURES])


def rate(rule: Rule) -> Column:
    return F.expr(f"cast({rule.scale} * q_{rule.over} div greatest(q_{rule.under}, 1) as bigint)")


def bucket(value: Column) -> Column:
    """The histogram bucket of a whole number, rising with it and exact up to 2 ** SUB_BITS."""
    shift = F.greatest(F.length(F.bin(value)) - F.lit(SUB_BITS + 1), F.lit(0))
    return (shift.cast("bigint") * F.lit(1 << SUB_BITS) + F.call_function("shiftright", value, shift)).cast("bigint")


def bucket_floor(b: Column) -> Column:
    """The smallest value of a bucket."""
    shift = F.greatest(F.expr("0"), F.floor(b / F.lit(1 << SUB_BITS)) - 1).cast("int")
    return F.call_function("shiftleft", b - shift.cast("bigint") * F.lit(1 << SUB_BITS), shift)


def base_failed(prefix: str = "q_") -> Column:
    n, r = F.col(f"{prefix}n_words"), F.col(f"{prefix}n_repeat_words")
    return (n < 20) | (100 * r > 30 * n)


def sketches(measured: DataFrame) -> DataFrame:
    """Bucket counts by (lang, source, rule) of the documents that pass the base rules."""
    rates = F.array(
        *[F.struct(F.lit(i).alias("rule"), bucket(rate(r)).alias("bucket")) for i, r in enumerate(RULES)]
    )
    return (
        measured.where(~base_failed())
        .select("lang", "source", F.explode(rates).alias("r"))
        .groupBy("lang", "source", "r.rule", "r.bucket")
        .agg(F.count("*").alias("n"))
    )


def _quartiles(sketch: DataFrame, keys: list[str]) -> DataFrame:
    """Merge sketches to ``keys`` and read their quartiles: by rule, n and the two quartiles."""
    merged = sketch.groupBy(*keys, "rule", "bucket").agg(F.sum("n").alias("n"))
    upto = Window.partitionBy(*keys, "rule").orderBy("bucket")
    total = F.sum("n").over(Window.partitionBy(*keys, "rule"))
    run = merged.select(*keys, "rule", "bucket", total.alias("total"), F.sum("n").over(upto).alias("seen"))
    read = lambda q: F.min(F.when(4 * F.col("seen") >= q * F.col("total"), F.col("bucket")))
    return run.groupBy(*keys, "rule").agg(
        F.max("total").alias("total"), bucket_floor(read(1)).alias("q1"), bucket_floor(read(3)).alias("q3")
    )


def thresholds(sketch: DataFrame, least_group: int = LEAST_GROUP) -> DataFrame:
    """One row per (lang, source): arrays ``low`` and ``high`` of fences in the order of RULES."""
    own = _quartiles(sketch, ["lang", "source"]).withColumnRenamed("lang", "own_lang")
    lang = _quartiles(sketch, ["lang"]).select(
        F.col("lang").alias("l_lang"), F.col("rule").alias("l_rule"), F.struct("total", "q1", "q3").alias("l")
    )
    corpus = _quartiles(sketch, []).select(F.col("rule").alias("c_rule"), F.struct("total", "q1", "q3").alias("c"))
    chosen = (
        own.join(lang, own.own_lang.eqNullSafe(lang.l_lang) & (own.rule == lang.l_rule))
        .join(corpus, F.col("rule") == F.col("c_rule"))
        .select(
            F.col("own_lang").alias("lang"),
            "source",
            "rule",
            F.when(F.col("total") >= least_group, F.struct("total", "q1", "q3"))
            .when(F.col("l.total") >= least_group, F.col("l"))
            .otherwise(F.col("c"))
            .alias("s"),
        )
    )
    pick = lambda field: F.element_at(
        F.array(*[F.lit(getattr(r, field)) for r in RULES]), F.col("rule") + 1
    )
    reach = pick("steps") * F.greatest(F.col("s.q3") - F.col("s.q1"), pick("spread_floor").cast("bigint"))
    fence = F.struct(
        "rule",
        F.when(pick("low"), F.col("s.q1") - reach).otherwise(F.lit(-1)).cast("bigint").alias("low"),
        (F.col("s.q3") + reach).cast("bigint").alias("high"),
    )
    return (
        chosen.select("lang", "source", fence.alias("f"))
        .groupBy("lang", "source")
        .agg(F.sort_array(F.collect_list("f")).alias("f"))
        .select("lang", "source", F.col("f.low").alias("low"), F.col("f.high").alias("high"))
    )


def judge(measured: DataFrame, fences: DataFrame) -> DataFrame:
    """``measured`` with q_failed and q_kept.

    The fences hold a row per group, few beside the documents; Spark broadcasts them while they
    stay under its size limit and otherwise splits a hot group of the sort-merge join.
    """
    f = fences.select(
        F.col("lang").alias("f_lang"), F.col("source").alias("f_source"), F.col("low").alias("f_low"), F.col("high").alias("f_high")
    )
    joined = measured.join(
        f, measured.lang.eqNullSafe(f.f_lang) & measured.source.eqNullSafe(f.f_source), "left"
    )
    inside = F.lit(True)
    for i, r in enumerate(RULES):
        inside &= rate(r).between(F.col("f_low")[i], F.col("f_high")[i])
    failed = base_failed()
    kept = F.when(failed, False).otherwise(F.coalesce(inside, F.lit(True)))
    return joined.withColumn("q_failed", failed).withColumn("q_kept", kept).drop("f_lang", "f_source", "f_low", "f_high")


def apply_rules(docs: DataFrame, carry: list[str] | None = None, least_group: int = LEAST_GROUP) -> DataFrame:
    """Measure, sketch, set thresholds and judge: the ``carry`` columns (all by default), then those added.

    The measured rows are written once and read twice. A group's own sketch decides from ``least_group``
    documents on that pass the base rules; of fewer, its language's does, and of fewer there the corpus's.
    """
    used = ("text", "lang", "source")
    safe = safe_names(docs.columns, used)
    keep = safe if carry is None else [safe[docs.columns.index(c)] for c in carry]
    needed = list(dict.fromkeys([*keep, "lang", "source"]))
    measured = flattened(materialise(measure(docs.toDF(*safe), carry=needed), "quality"))
    judged = judge(measured, thresholds(sketches(measured), least_group))
    added = judged.columns[len(needed) :]
    return judged.select(*[F.col(f"`{c}`") for c in [*keep, *added]]).toDF(*(docs.columns if carry is None else carry), *added)


def keep_good(docs: DataFrame, least_group: int = LEAST_GROUP) -> DataFrame:
    """The documents that the rules keep, with the columns they came with."""
    return shielded(docs, ("text", "lang", "source"), lambda d: apply_rules(d, least_group=least_group).where("q_kept").select(*d.columns))
