"""Secret scans over a ledger of blobs.

A version of a file is known by the SHA-256 digest of its content. The ledger, a folder of
Parquet files by rule version, has a row for each (blob, rule version) that was ever scanned, with
its findings, empty ones included. An update drops the blobs that the ledger has under the
current version, keeps one copy of each other blob, scans that and appends the rows; findings
are then joined to every path that has the blob. Changing a rule changes the version, so all blobs
become unseen for it, while older findings stay readable.

Positions come from built-in functions alone: a pattern splits the text into the gaps between its
matches, and the running sum of gap and match lengths gives each match's place. The sum is a window
over one row per match, linear in the number of matches, in the partitioning that the removal of
copies has already made.

Defined results: a null text is empty; rows with equal texts share a blob and its findings;
offsets count code points, ends exclusive; texts without a match yield empty findings; an empty
table yields an empty ledger and result. The input may have any further columns, which
``without_secrets`` passes through; those added carry the prefix ``b_``.
"""

from __future__ import annotations

import hashlib
from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, SparkSession, Window, functions as F

from boolsel.llm.columns import extended, only, shielded
from boolsel.plans.scratch import fresh_path


def _either(word: str) -> str:
    return "".join(f"[{c.upper()}{c}]" for c in word)


@dataclass(frozen=True)
class Secret:
    """A kind of secret: its pattern, what a match must pass, and a plain string that texts with a match contain."""

    kind: str
    pattern: str
    group: int
    least: int
    sign: str | None = None


_NAMES = "|".join([*map(_either, ("password", "passwd", "secret", "token")), f"{_either('api')}_?{_either('key')}"])

#: A private key: its first line and header fields, then all to its last line or, when that is missing, the base64 lines
#: that follow (of indented ones 180, as a pattern's groups cost stack). Line breaks may be written out.
_LINES = r"(?:[\x20\x09>]+[A-Za-z0-9+/=]{16,}[\r\n\\]*){0,60}"
_END = r"-----END [A-Z0-9 ]{0,40}PRIVATE KEY-----"
_PEM = (
    r"-----BEGIN [A-Z0-9 ]{0,40}PRIVATE KEY-----(?:[\x20\x09\r\n>\\]*[A-Za-z][A-Za-z0-9-]*:\x20[^\r\n\\]*){0,8}"
    rf"""(?:[A-Za-z0-9+/=\x20\x09\r\n>\\"',]*{_END}|[A-Za-z0-9+/=\r\n\\]*{_LINES * 3})"""
)

#: The base kinds in their order, then the further ones.
BASE = (
    Secret("assign", rf"""({_NAMES})["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", 2, 6),
    Secret("access", "AKIA[A-Z0-9]+", 0, 20, "AKIA"),
    Secret("hex", "[0-9a-f]+", 0, 24),
)
FURTHER = (
    Secret("pem", _PEM, 0, 1, "PRIVATE KEY-----"),
    Secret("signed", r"eyJ[A-Za-z0-9_-]{8,}\.eyJ[A-Za-z0-9_-]{8,}\.[A-Za-z0-9_-]{8,}", 0, 1, "eyJ"),
    Secret("forge", "gh[pousr]_[A-Za-z0-9]{36,}", 0, 1),
    Secret("login", r"[A-Za-z][A-Za-z0-9+.-]{0,30}://[^\x20\x09-\x0D/:@]+:[^\x20\x09-\x0D/:@]+@", 0, 1, "://"),
)
RULES = (*BASE, *FURTHER)


def version_of(rules: tuple[Secret, ...]) -> str:
    """A name for a set of rules that changes with any of them."""
    return hashlib.sha256(repr(rules).encode()).hexdigest()[:16]


def blob_of(text: Column) -> Column:
    return F.unhex(F.sha2(F.coalesce(text, F.lit("")).cast("binary"), 256))


def _shape(i: int, r: Secret) -> Callable[[Column, Column], Column]:
    def shape(gap: Column, m: Column) -> Column:
        tested = F.regexp_extract(m, r.pattern, r.group) if r.group else m
        sizes = [F.length(gap).alias("gap"), F.length(m).alias("size"), F.octet_length(gap).alias("gap_bytes"), F.octet_length(m).alias("size_bytes")]
        return F.struct(F.lit(i).alias("rule"), *sizes, (F.length(tested) >= r.least).alias("passes"))

    return shape


def _hits(text: Column, rules: tuple[Secret, ...]) -> Column:
    """Per match, in the order of the rules and then of the text: rule, gap before it and length in code points and in bytes, whether it passes."""
    found = []
    for i, r in enumerate(rules):
        some = F.zip_with(F.split(text, r.pattern, -1), F.regexp_extract_all(text, F.lit(r.pattern), F.lit(0)), _shape(i, r))
        if r.kind == "hex":  # cheaper than running through all the short matches of most texts
            test = text.rlike("[0-9a-f]{%d}" % r.least)
        else:
            test = text.rlike(r.pattern) if r.sign is None else text.contains(r.sign)
        found.append(F.when(test, F.filter(some, lambda x: x["size"].isNotNull())).otherwise(F.expr("array()")))
    return F.concat(*found)


def scan(blobs: DataFrame, rules: tuple[Secret, ...] = RULES) -> DataFrame:
    """Rows (blob, spans) for distinct blobs with a ``text``: spans ordered by start, then rule, with the bytes from which and to which they go."""
    hits = blobs.select("blob", F.posexplode_outer(_hits(F.col("text"), rules)).alias("at", "h")).select("blob", "at", "h.*")
    upto = Window.partitionBy("blob", "rule").orderBy("at").rowsBetween(Window.unboundedPreceding, 0)
    placed = hits.withColumn("end", F.sum(F.col("gap") + F.col("size")).over(upto)).withColumn("till", F.sum(F.col("gap_bytes") + F.col("size_bytes")).over(upto))
    span = F.when(F.col("passes"), F.struct((F.col("end") - F.col("size")).alias("start"), "rule", "end", (F.col("till") - F.col("size_bytes")).alias("from"), "till"))
    return placed.groupBy("blob").agg(F.sort_array(F.collect_list(span)).alias("spans"))


class BlobLedger:
    """Findings by blob and rule version in a folder; ``update`` scans what it lacks."""

    def __init__(self, spark: SparkSession, path: str | None = None, rules: tuple[Secret, ...] = RULES):
        self.spark, self.rules = spark, rules
        self.path = path or fresh_path(spark, "ledger")
        self.version = version_of(rules)

    def _folder(self) -> str:
        return f"{self.path}/rule_version={self.version}"

    def _exists(self) -> bool:
        jvm = self.spark._jvm
        path = jvm.org.apache.hadoop.fs.Path(self._folder())
        return path.getFileSystem(self.spark.sparkContext._jsc.hadoopConfiguration()).exists(path)

    def rows(self) -> DataFrame:
        """The rows of the current rule version."""
        schema = "blob binary, spans array<struct<start bigint, rule int, end bigint, `from` bigint, till bigint>>"
        if not self._exists():
            return self.spark.createDataFrame([], schema)
        return self.spark.read.schema(schema).parquet(self._folder())

    def update(self, versions: DataFrame, text: str = "text") -> None:
        """Scan one copy of each blob that the ledger lacks under this rule version."""
        blobs = only(versions, text).toDF("text").select(F.coalesce("text", F.lit("")).alias("text")).select(blob_of(F.col("text")).alias("blob"), "text")
        if self._exists():
            blobs = blobs.join(self.rows().select("blob"), "blob", "left_anti")
        once = blobs.groupBy("blob").agg(F.first("text").alias("text"))
        scan(once, self.rules).write.mode("append").parquet(self._folder())

    def findings(self, paths: DataFrame, text: str = "text") -> DataFrame:
        """``paths`` with, after its columns, b_blob and b_spans, the spans of its blob.

        A blob that many paths share is a hot key of the join; it has one row on the ledger's side, and
        Spark splits the paths' side of such a partition.
        """
        found = self.rows().select(F.col("blob").alias("b_blob"), F.col("spans").alias("b_spans"))

        def joined(rows: DataFrame) -> DataFrame:
            own = rows.withColumn("b_own", blob_of(F.col(f"`{text}`")))
            return own.join(found, F.col("b_own") == F.col("b_blob"), "left").select(*[F.col(f"`{c}`") for c in rows.columns], F.col("b_own").alias("b_blob"), "b_spans")

        return extended(paths, [text], joined)


def printed(spans: Column, rules: tuple[Secret, ...] = RULES, first: int | None = None) -> Column:
    """kind:start:end of the spans, those of the ``first`` rules only if given, with commas."""
    kinds = F.array(*[F.lit(r.kind) for r in rules])
    chosen = spans if first is None else F.filter(spans, lambda s: s["rule"] < first)
    return F.array_join(
        F.transform(chosen, lambda s: F.concat_ws(":", F.element_at(kinds, s["rule"] + 1), s["start"].cast("string"), s["end"].cast("string"))), ","
    )


def gaps(found: DataFrame) -> DataFrame:
    """From ledger rows with spans: b_blob, b_gaps (from, till), the stretches of bytes before each span that none before
    it overlaps, and b_on, where the rest begins. A running maximum per blob, linear in its spans but for their order."""
    spans = found.select("blob", F.explode("spans").alias("s")).select("blob", "s.from", "s.till", "s.rule")
    before = Window.partitionBy("blob").orderBy("from", "rule").rowsBetween(Window.unboundedPreceding, -1)
    placed = spans.withColumn("reached", F.coalesce(F.max("till").over(before), F.lit(0)))
    gap = F.when(F.col("from") >= F.col("reached"), F.struct(F.col("reached").alias("from"), F.col("from").alias("till")))
    return placed.groupBy(F.col("blob").alias("b_blob")).agg(F.sort_array(F.collect_list(gap)).alias("b_gaps"), F.max("till").alias("b_on"))


def redact(text: Column, cut: Column, on: Column, mark: str = "[secret]") -> Column:
    """The text with what lies between the stretches ``cut`` and the rest from byte ``on`` replaced by ``mark``.

    Bytes are cut by place, so the work is linear in the text however many spans it has.
    """
    # The bytes and stretches are an array's only element: a lambda's variable is computed once, a column inside it for every stretch.
    held = F.array(F.struct(text.cast("binary").alias("bytes"), cut.alias("cut"), on.alias("on")))
    part = lambda x, a, b: F.substring(x["bytes"], (a + 1).cast("int"), (b - a).cast("int")).cast("string")
    pieces = lambda x: F.concat(F.transform(x["cut"], lambda c: part(x, c["from"], c["till"])), F.array(part(x, x["on"], F.octet_length(x["bytes"]))))
    return F.transform(held, lambda x: F.array_join(pieces(x), mark))[0]


def without_secrets(docs: DataFrame, text: str = "text", length: str | None = "n_chars") -> DataFrame:
    """The documents with secrets replaced, and ``length`` (if there is such a column) set anew."""
    return shielded(docs, [text, *([length] if length else [])], lambda d: _without_secrets(d, text, length))


def _without_secrets(docs: DataFrame, text: str, length: str | None) -> DataFrame:
    ledger = BlobLedger(docs.sparkSession)
    ledger.update(docs, text)
    found = gaps(ledger.rows().where(F.size("spans") > 0))
    joined = docs.withColumn("b_blob", blob_of(F.col(f"`{text}`"))).join(found, "b_blob", "left")
    clean = F.when(F.col("b_on").isNull(), F.col(f"`{text}`")).otherwise(redact(F.col(f"`{text}`"), F.col("b_gaps"), F.col("b_on")))
    out = joined.withColumn("b_text", clean)
    columns = []
    for c in docs.columns:
        column = F.col(f"`{c}`")
        if c == text:
            column = F.col("b_text")
        elif c == length:
            column = F.when(F.col("b_on").isNull(), column).otherwise(F.length("b_text").cast(docs.schema[c].dataType))
        columns.append(column.alias(c))
    return out.select(*columns)


def digest(docs: DataFrame, key: str = "doc_id", text: str = "text") -> DataFrame:
    """Per document: counts of the base kinds, the digest of their spans, and all spans in print."""
    ledger = BlobLedger(docs.sparkSession)
    ledger.update(docs, text)
    found = ledger.findings(only(docs, key, text), text)
    count = lambda i: F.size(F.filter("b_spans", lambda s: s["rule"] == i)).cast("bigint")
    base = printed(F.col("b_spans"), first=len(BASE))
    return found.select(
        key, *[count(i).alias(f"n_{r.kind}") for i, r in enumerate(BASE)], F.sha2(base.cast("binary"), 256).alias("base_sha256"), printed(F.col("b_spans")).alias("spans")
    )
