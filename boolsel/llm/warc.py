"""Derived WARC records: from each response, a metadata record and a plain-text conversion record.

A response record carries the page as an HTTP message. Its derivatives name it in
``WARC-Refers-To`` and keep its target, date and digests: the metadata record describes the
response (status, type, lengths, digests, title, link count) as lines of fields, the conversion
record holds the page's visible text. Record ids are name-based, from the target and the digest of
the source block, so a rerun writes the same ids. Everything is built from SQL functions; ``write``
lays the records one after the other in files, which ``read`` takes apart by their content lengths.

Defined results: a null page is an empty one and a null url an empty target; repeated rows give
repeated records with equal ids; an empty table gives no records. Character references of text are
decoded once each, by the standard's table of names (those that may stand without a semicolon
included) or by number; white space and no-break spaces so written are spaces. A comment, script,
style, head or tag that is not closed goes on to the page's end; a "<" that no letter, "/", "!" or "?"
follows is text. Line breaks of a url are written as its percent codes. The input may have any
further columns; what is added carries the prefix ``w_`` inside.
"""

from __future__ import annotations

from collections.abc import Iterator
from html.entities import html5, name2codepoint

import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession, functions as F

from boolsel.llm.columns import only

VERSION, SOFTWARE = "WARC/1.1", "boolsel-derivatives"
DATE = "2024-01-01T00:00:00Z"
# The pattern of what has no visible text, tags that break a line, named characters.
# All accept the end of the page where they lack theirs, so no opening is searched to the end twice.
HIDDEN = r"(?is)<(?:!--.*?(?:-->|\z)|script\b.*?(?:</script\s*>|\z)|style\b.*?(?:</style\s*>|\z)|head\b.*?(?:</head\s*>|\z))"
BLANKS = "\n\r\t\f\x0b"
BREAKS = r"(?i)</?(?:p|br|div|li|ul|ol|h[1-6]|tr|table|article|nav|section|header|footer|body|html|title)\b[^>]*(?:>|\z)"
TAG = r"<[A-Za-z/!?][^>]*(?:>|\z)"
TITLE, LINK = r"(?is)<title\b[^>]*(?:>|\z)(.*?)(?:</title|\z)", r"(?i)<a\b[^<>]*href"

SPACES = "\t\n\f\r \xa0"


def _tables() -> tuple[str, str, str]:
    """Names with their text and numbers 128 to 159 with theirs, as strings of a map; a pattern of names without semicolon, longest first."""
    usual = ["amp", "nbsp", "lt", "gt", "quot", "apos", "copy", "middot", *name2codepoint]
    names = list(dict.fromkeys([f"{n};" for n in usual] + list(html5)))
    plain = {n: "".join(" " if c in SPACES else c for c in html5[n]) for n in names}
    windows = {n: bytes([n]).decode("cp1252", "ignore") or chr(n) for n in range(128, 160)}
    short = sorted((n for n in names if not n.endswith(";")), key=lambda n: -len(n))
    write = lambda d: "\x01".join(f"{k}\x02{v}" for k, v in d.items())
    return write(plain), write(windows), "^(?:" + "|".join(short) + ")"


PLAIN, WINDOWS, SHORT = _tables()


def _map(written: str) -> Column:
    return F.str_to_map(F.lit(written), F.lit("\x01"), F.lit("\x02"))


def _numbered(digits: Column) -> Column:
    """The character of a number, written in decimal or as x and hexadecimal digits."""
    hexadecimal = digits.rlike("^[xX]")
    bare = F.regexp_replace(digits, "^[xX]?0*", "")
    n = F.when(F.length(bare) > 7, F.lit(0)).when(bare == "", F.lit(0)).otherwise(F.conv(bare, 16, 10).cast("int"))
    n = F.when(hexadecimal, n).otherwise(F.when(F.length(bare).between(1, 7), bare.cast("int")).otherwise(F.lit(0)))
    blank = n.isin(*map(ord, SPACES))
    none = n.between(1, 31) | (n == 127) | n.between(0xFDD0, 0xFDEF) | (n.bitwiseAND(0xFFFE) == 0xFFFE)
    return (
        F.when((n == 0) | n.between(0xD800, 0xDFFF) | (n > 0x10FFFF), F.lit("\ufffd")).when(blank, F.lit(" ")).when(none, F.lit(""))
        .when(n.between(128, 159), F.element_at(_map(WINDOWS), n.cast("string"))).otherwise(F.decode(F.unhex(F.lpad(F.hex(n), 8, "0")), "UTF-32"))
    )


def _decoded(text: Column) -> Column:
    """``text`` with each character reference replaced by what it stands for; what is decoded is not read again."""

    def after(p: Column, i: Column) -> Column:
        end = F.instr(p, ";")
        named = F.when(end.between(2, 33), F.concat(F.element_at(_map(PLAIN), F.substring(p, F.lit(1), end)), F.substring(p, end + 1, F.length(p))))
        short = F.regexp_extract(p, SHORT, 0)
        unclosed = F.when(short != "", F.concat(F.element_at(_map(PLAIN), short), F.substring(p, F.length(short) + 1, F.length(p))))
        number = F.regexp_extract(p, "^#([0-9]+|[xX][0-9a-fA-F]+)", 1)
        by_number = F.when(number != "", F.concat(_numbered(number), F.regexp_replace(F.substring(p, F.length(number) + 2, F.length(p)), "^;", "")))
        found = F.when(p.startswith("#"), by_number).otherwise(F.coalesce(named, unclosed))
        return F.when(i == 0, p).otherwise(F.coalesce(found, F.concat(F.lit("&"), p)))

    return F.array_join(F.transform(F.split(text, "&", -1), after), "")


def visible_text(html: Column) -> Column:
    """The text of a page, one line to a block element, white space closed up."""
    text = F.translate(F.regexp_replace(html, HIDDEN, " "), BLANKS, " " * len(BLANKS))
    text = F.regexp_replace(text, BREAKS, "\n")
    text = _decoded(F.regexp_replace(text, TAG, ""))
    text = F.regexp_replace(F.regexp_replace(text, " {2,}", " "), " ?\\n[ \\n]*", "\n")
    return F.trim(F.regexp_replace(text, "^\\n|\\n$", ""))


def _digest(text: Column) -> Column:
    return F.concat(F.lit("sha256:"), F.sha2(text.cast("binary"), 256))


def _record_id(kind: str, target: Column, digest: Column) -> Column:
    h = F.md5(F.concat(F.lit(f"{kind} "), target, F.lit(" "), digest))
    cut = [F.substring(h, a, n) for a, n in ((1, 8), (9, 4), (13, 4), (17, 4), (21, 12))]
    return F.concat(F.lit("<urn:uuid:"), F.concat_ws("-", *cut), F.lit(">"))


def responses(pages: DataFrame, key: str = "page_id", url: str = "url", html: str = "html", date: str = DATE) -> DataFrame:
    """Response records of crawled pages, in the columns of ``RECORD``."""
    pages = only(pages, key, url, html).toDF("page_id", "url", "html")
    body = F.coalesce("html", F.lit(""))
    head = F.concat(F.lit("HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\nContent-Length: "), F.octet_length(body).cast("string"), F.lit("\r\n\r\n"))
    target = F.replace(F.replace(F.coalesce("url", F.lit("")), F.lit("\r"), F.lit("%0D")), F.lit("\n"), F.lit("%0A"))
    rows = pages.select("page_id", target.alias("target"), body.alias("w_body"), head.alias("w_head"))
    rows = rows.withColumn("block", F.concat("w_head", "w_body")).withColumn("block_digest", _digest(F.col("block")))
    return rows.select(
        "page_id", F.lit("response").alias("kind"), _record_id("response", F.col("target"), F.col("block_digest")).alias("record_id"), F.lit(None).cast("string").alias("refers_to"),
        "target", F.lit(date).alias("date"), F.lit("application/http; msgtype=response").alias("content_type"), "block_digest", _digest(F.col("w_body")).alias("payload_digest"), "block",
    )


def derivatives(source: DataFrame) -> DataFrame:
    """A metadata and a conversion record for each response record of ``source``."""
    rows = source.where("kind = 'response'").withColumn("w_html", F.substring(F.col("block"), F.instr("block", "\r\n\r\n") + 4, F.length("block")))
    title = F.trim(F.regexp_replace(F.regexp_extract("w_html", TITLE, 1), r"\s+", " "))
    links = F.regexp_count("w_html", F.lit(LINK))
    lines = {
        "source-record": F.col("record_id"), "source-block-digest": F.col("block_digest"), "source-payload-digest": F.col("payload_digest"),
        "http-status": F.regexp_extract("block", r"^HTTP/\S+ (\d+)", 1), "http-content-type": F.regexp_extract("block", r"(?i)\r\nContent-Type: ([^\r\n]*)", 1),
        "payload-bytes": F.octet_length("w_html").cast("string"), "title": title, "links": links.cast("string"),
    }
    fields = F.concat(*[F.concat(F.lit(f"{k}: "), v, F.lit("\r\n")) for k, v in lines.items()])
    kinds = F.array(
        F.struct(F.lit("metadata").alias("kind"), F.lit("application/warc-fields").alias("content_type"), fields.alias("block")),
        F.struct(F.lit("conversion").alias("kind"), F.lit("text/plain").alias("content_type"), visible_text(F.col("w_html")).alias("block")),
    )
    made = rows.select("page_id", F.col("record_id").alias("refers_to"), "target", "date", "payload_digest", F.explode(kinds).alias("r"))
    made = made.select("page_id", "refers_to", "target", "date", "payload_digest", "r.*").withColumn("block_digest", _digest(F.col("block")))
    name = F.when(F.col("kind") == "metadata", _record_id("metadata", F.col("target"), F.col("refers_to"))).otherwise(_record_id("conversion", F.col("target"), F.col("refers_to")))
    return made.select("page_id", "kind", name.alias("record_id"), "refers_to", "target", "date", "content_type", "block_digest", "payload_digest", "block")


def _written(records: DataFrame) -> Column:
    """A record as it stands in a file, without the two line breaks that end it."""
    header = [
        ("WARC-Type", F.col("kind")), ("WARC-Record-ID", F.col("record_id")), ("WARC-Refers-To", F.col("refers_to")), ("WARC-Target-URI", F.col("target")), ("WARC-Date", F.col("date")),
        ("WARC-Block-Digest", F.col("block_digest")), ("WARC-Payload-Digest", F.col("payload_digest")), ("Page-ID", F.col("page_id").cast("string")), ("Content-Type", F.col("content_type")),
        ("Content-Length", F.octet_length("block").cast("string")),
    ]
    lines = [F.coalesce(F.concat(F.lit(f"{k}: "), v, F.lit("\r\n")), F.lit("")) for k, v in header]
    return F.concat(F.lit(f"{VERSION}\r\n"), *lines, F.lit("\r\n"), F.col("block"))


def serialised(records: DataFrame) -> DataFrame:
    """``records`` with ``record``: the whole record in bytes, as it stands in a WARC file."""
    return records.withColumn("record", F.concat(_written(records), F.lit("\r\n\r\n")).cast("binary"))


def write(records: DataFrame, path: str, per_file: int = 20_000) -> None:
    """WARC files of at most ``per_file`` records each in the folder ``path``.

    The text sink ends each record with the two line breaks that the format asks for, and its commit
    protocol makes the write safe against lost executors.
    """
    records.select(_written(records)).write.option("lineSep", "\r\n\r\n").option("maxRecordsPerFile", per_file).text(path)


FIELDS = (("kind", "warc-type"), ("record_id", "warc-record-id"), ("refers_to", "warc-refers-to"), ("target", "warc-target-uri"), ("date", "warc-date"), ("content_type", "content-type"), ("block_digest", "warc-block-digest"), ("payload_digest", "warc-payload-digest"))


def parsed(data: bytes) -> Iterator[tuple[dict[str, str], bytes, bytes]]:
    """The records of a file: header fields by lower-case name, block, and the whole record."""
    at = 0
    while at < len(data):
        head = data.index(b"\r\n\r\n", at)
        version, *lines = data[at:head].decode().split("\r\n")
        if not version.startswith("WARC/"):
            raise ValueError(f"no record begins at byte {at}")
        fields = {k.lower(): v for k, v in (x.split(": ", 1) for x in lines)}
        end = head + 4 + int(fields["content-length"])
        if data[end : end + 4] != b"\r\n\r\n":
            raise ValueError(f"the record at byte {at} does not end where its length says")
        yield fields, data[head + 4 : end], data[at : end + 4]
        at = end + 4


def read(spark: SparkSession, path: str, batch: int = 2_000) -> DataFrame:
    """Records of WARC files: page_id, the FIELDS, block and record (both in binary). A file is read whole, records leave in batches."""
    names = ["page_id", *[n for n, _ in FIELDS], "block", "record"]
    schema = "page_id bigint, " + ", ".join(f"{n} string" for n, _ in FIELDS) + ", block binary, record binary"
    kinds = [pa.int64(), *[pa.string()] * len(FIELDS), pa.binary(), pa.binary()]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for files in batches:
            for i in range(files.num_rows):
                rows: list[tuple] = []
                for fields, block, record in parsed(files.column(0)[i].as_buffer().to_pybytes()):
                    page = fields.get("page-id")
                    rows.append((None if page is None else int(page), *[fields.get(k) for _, k in FIELDS], block, record))
                    if len(rows) == batch:
                        yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(zip(*rows, strict=True), kinds, strict=True)], names)
                        rows = []
                if rows:
                    yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(zip(*rows, strict=True), kinds, strict=True)], names)

    return spark.read.format("binaryFile").load(path).select("content").mapInArrow(run, schema)


def digest(pages: DataFrame, path: str) -> DataFrame:
    """Per derived record of the pages, read back from the files that are written to ``path``: ids, digests and sizes."""
    write(derivatives(responses(pages)), path)
    made = read(pages.sparkSession, path)
    return made.select(
        "page_id", "kind", "record_id", "refers_to", "block_digest", "payload_digest",
        F.octet_length("block").cast("bigint").alias("block_bytes"), F.octet_length("record").cast("bigint").alias("record_bytes"), F.sha2("record", 256).alias("record_sha256"),
    )
