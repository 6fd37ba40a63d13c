"""Token ids of documents in Simple-8b token files, and their reading.

A token file set is a folder ``blocks`` of Parquet files. A row is a block of whole documents of
one shard, about ``BLOCK_IDS`` ids: magic and version, shard, block, the documents' keys and id
counts, the id count of the block, and three binaries of little-endian numbers: 64-bit words,
32-bit offsets of the first word of every 128 ids, and 64-bit escaped values. Shards follow each
other in ascending key order, blocks within a shard too, so the index of an id in the whole set
is the sum of what stands before it. Parquet is only the container: its commit protocol makes the
write safe against lost executors on any file system that Spark can reach.

Texts are encoded with the ``tokenizers`` library's model. They are first cut at the vocabulary's
added tokens, as the library does, then before every lone space that a visible character follows;
no merge of a byte-level vocabulary crosses such a cut. The distinct parts of a slice of texts are
encoded once, by way of the distinct pieces that the byte-level rule cuts them to, and the ids are
put together by position. A worker remembers pieces in two generations of bounded bytes.

Defined results: a null text is empty and holds the end id alone; null keys come last; rows of
one key are ordered by a hash of their text and stay separate rows; an empty table gives an
empty set; the other columns of the table may have any names.
"""

from __future__ import annotations

import json
import re
import zlib
from array import array
from codecs import charmap_decode
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
import regex
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession, Window, functions as F, types as T

from boolsel.llm.columns import only
from boolsel.llm.memo import Memo, at_spaces, give_back, spread
from boolsel.llm.simple8b import pack, unpack
from boolsel.llm.words import slices

MAGIC = "S8BTOK1"
BLOCK_IDS = 1 << 18
#: Bytes that a worker remembers of pieces, twice over.
PIECES_BYTES = 40_000_000
#: Bytes of text whose distinct parts are found at once.
SLICE = 12_000_000
_CUT = re.compile(r" (?=\S)")
# Fixed value: the rule by which byte-level vocabularies cut texts to pieces.
_PIECES = regex.compile(r"'s|'t|'re|'ve|'m|'ll|'d| ?\p{L}+| ?\p{N}+| ?[^\s\p{L}\p{N}]+|\s+(?!\S)|\s+")
#: Texts in which some space does not start a part: it is the last character or white space follows.
_ODD = r" [\s\x0b\x1c-\x1f\x{85}\x{a0}\x{1680}\x{2000}-\x{200a}\x{2028}\x{2029}\x{202f}\x{205f}\x{3000}]| \z"
#: Words of characters that all versions of the Unicode tables put in the same classes.
_USUAL = r"\A[!-~\x{a1}-\x{ac}\x{ae}-\x{24f}][\t\n\r!-~\x{a1}-\x{ac}\x{ae}-\x{24f}]*\z"


def _byte_letters() -> str:
    """Byte-level alphabet: visible bytes stand for themselves, the others for letters from 256 on; zero, which no usual word holds, for itself."""
    shown = {*range(0x21, 0x7F), *range(0xA1, 0xAD), *range(0xAE, 0x100)}
    hidden = [b for b in range(256) if b not in shown]
    letters = {b: chr(256 + i) for i, b in enumerate(hidden)} | {b: chr(b) for b in shown} | {0: "\0"}
    return "".join(letters[b] for b in range(256))


class PartEncoder:
    """Ids of whole texts, from those of their distinct parts; ``added`` says whether the vocabulary's added tokens are found in texts."""

    def __init__(self, path: str, added: bool = True):
        from tokenizers import Tokenizer

        self.tokenizer = Tokenizer.from_file(path)
        self.before, self.model = self.tokenizer.pre_tokenizer, self.tokenizer.model
        parts = json.loads(self.tokenizer.to_str())
        rule, known = parts["pre_tokenizer"] or {}, parts["added_tokens"]
        usual = rule.get("type") == "ByteLevel" and rule["use_regex"] and not rule["add_prefix_space"] and parts["normalizer"] is None
        if not usual or any(t["single_word"] or t["lstrip"] or t["rstrip"] for t in known):
            raise ValueError("the vocabulary is not a byte-level one whose added tokens stand for themselves")
        self.added = {t["content"]: t["id"] for t in known} if added else {}
        self.at_added = re.compile("(" + "|".join(map(re.escape, sorted(self.added, key=len, reverse=True))) + ")")
        self.letters = _byte_letters()
        self.pieces = Memo(self._piece_ids, PIECES_BYTES)

    def _piece_ids(self, pieces: list[str]) -> list[bytes]:
        tokenize = self.model.tokenize
        return [array("I", [t.id for t in tokenize(p)]).tobytes() for p in pieces]

    def _usual_pieces(self, words: list[str]) -> tuple[list[str], np.ndarray]:
        """The pieces of a space and each of the words, in the byte-level alphabet, and their number for each word.

        The words hold no space, so a piece that begins with one begins a word.
        """
        if not words:
            return [], np.zeros(0, np.int64)
        found = _PIECES.findall(" " + " ".join(words))
        firsts = np.flatnonzero(np.fromiter((p[0] == " " for p in found), bool, len(found)))
        written, _ = charmap_decode("\0".join(found).encode(), "strict", self.letters)
        return written.split("\0"), np.diff(np.append(firsts, len(found)))

    def _ids(self, words: pa.Array, heads: list[str]) -> tuple[np.ndarray, np.ndarray]:
        """Ids of a space and each of the words, then of the heads as they are: one after the other, and their numbers."""
        usual = pc.match_substring_regex(words, _USUAL).to_numpy(zero_copy_only=False)
        pieces, counts = self._usual_pieces(words.filter(pa.array(usual)).to_pylist())
        others = [f" {w}" for w in words.filter(pa.array(~usual)).to_pylist()] + heads
        cut = [[p for p, _ in self.before.pre_tokenize_str(x)] for x in others]
        pieces += [p for c in cut for p in c]
        counts = np.concatenate([counts, np.fromiter(map(len, cut), np.int64, len(cut))])
        coded = pa.array(pieces, pa.large_string()).dictionary_encode()
        ids = self.pieces(coded.dictionary.to_pylist())
        at, each = spread(np.fromiter(map(len, ids), np.int64, len(ids)) // 4, coded.indices.to_numpy())
        flat = np.frombuffer(b"".join(ids), "<u4")[at]
        upto = np.concatenate([[0], np.cumsum(each)])[np.concatenate([[0], np.cumsum(counts)])]
        place = np.empty(len(counts), np.int64)  # of each of words and heads in the order in which they were cut
        place[np.concatenate([np.flatnonzero(usual), np.flatnonzero(~usual), np.arange(len(words), len(counts))])] = np.arange(len(counts))
        at, each = spread(np.diff(upto), place)
        return flat[at], each

    def _stretches(self, texts: pa.Array) -> tuple[np.ndarray, np.ndarray]:
        """Ids of texts without added tokens, one after the other, and their number for each text."""
        if not len(texts):
            return np.zeros(0, "<u4"), np.zeros(0, np.int64)
        words, offsets = at_spaces(texts, _ODD, _CUT.split)
        coded = words.dictionary_encode()
        index = coded.indices.to_numpy().astype(np.int64)
        heads = words.take(pa.array(offsets[:-1])).dictionary_encode()  # a text's start has no space before it
        index[offsets[:-1]] = len(coded.dictionary) + heads.indices.to_numpy()
        ids, lengths = self._ids(coded.dictionary, heads.dictionary.to_pylist())
        at, each = spread(lengths, index)
        return ids[at], np.add.reduceat(each, offsets[:-1])

    def encode(self, texts: pa.Array) -> tuple[np.ndarray, np.ndarray]:
        """Ids of whole texts, one after the other, and their number for each text."""
        special = np.zeros(len(texts), bool)
        for content in self.added:
            special |= pc.match_substring(texts, content).to_numpy(zero_copy_only=False)
        if not special.any():
            return self._stretches(texts)
        cut = [self.at_added.split(t) if s else [t] for t, s in zip(texts.to_pylist(), special.tolist(), strict=True)]
        ids, counts = self._stretches(pa.array([x for c in cut for x in c[::2]], pa.string()))
        ends = np.cumsum(counts)
        out, total, n = [], [], 0
        for c in cut:
            total.append(len(c) // 2)
            for i, x in enumerate(c):
                if i % 2:
                    out.append(np.array([self.added[x]], "<u4"))
                else:
                    out.append(ids[ends[n] - counts[n] : ends[n]])
                    total[-1] += int(counts[n])
                    n += 1
        return np.concatenate(out), np.array(total, np.int64)


_ENCODERS: dict[str, PartEncoder] = {}


def encoder(path: str) -> PartEncoder:
    """This worker's encoder for the vocabulary file."""
    if path not in _ENCODERS:
        _ENCODERS[path] = PartEncoder(path)
    return _ENCODERS[path]


_BLOCKS = T.StructType(
    [
        T.StructField("magic", T.StringType(), False),
        T.StructField("shard", T.IntegerType(), False),
        T.StructField("block", T.IntegerType(), False),
        T.StructField("keys", T.ArrayType(T.LongType(), True), False),
        T.StructField("counts", T.ArrayType(T.LongType(), False), False),
        T.StructField("n_ids", T.LongType(), False),
        T.StructField("words", T.BinaryType(), False),
        T.StructField("offsets", T.BinaryType(), False),
        T.StructField("escaped", T.BinaryType(), False),
    ]
)


def write_tokens(docs: DataFrame, path: str, vocabulary: str, end_id: int, key: str = "doc_id", text: str = "text") -> None:
    """Encode the whole texts, append ``end_id`` to each and write a token file set at ``path``.

    One range shuffle orders the documents; encoding and packing then share a single pass.
    """
    rows = only(docs, key, text).toDF("key", "text").select(F.col("key").cast("long").alias("key"), F.coalesce("text", F.lit("")).alias("text"))
    order = [F.col("key").asc_nulls_last(), F.col("mark").asc()]
    ordered = rows.withColumn("mark", F.xxhash64("text")).repartitionByRange(*order).sortWithinPartitions(*order, "text")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        encode, shard, block = encoder(vocabulary).encode, TaskContext.get().partitionId(), 0
        keys: list[int | None] = []
        parts: list[np.ndarray] = []
        counts: list[int] = []
        held = 0

        def close() -> pa.RecordBatch:
            ids = np.concatenate(parts)
            words, offsets, escaped = pack(ids)
            row = {
                "magic": MAGIC, "shard": shard, "block": block, "keys": keys, "counts": counts, "n_ids": len(ids),
                "words": words.astype("<u8").tobytes(), "offsets": offsets.astype("<u4").tobytes(), "escaped": escaped.astype("<u8").tobytes(),
            }
            types = {"shard": pa.int32(), "block": pa.int32(), "keys": pa.list_(pa.int64()), "counts": pa.list_(pa.int64()), "n_ids": pa.int64()}
            return pa.RecordBatch.from_arrays([pa.array([row[f.name]], types.get(f.name)) for f in _BLOCKS], [f.name for f in _BLOCKS])

        for batch in batches:
            for part in slices(batch, SLICE):
                ids, n = encode(part.column("text"))
                ids, ends = np.insert(ids, np.cumsum(n), end_id), np.cumsum(n + 1)
                at = 0  # texts that are in a block already
                while at < len(n):
                    before = int(ends[at - 1]) if at else 0
                    to = min(len(n), int(np.searchsorted(ends, before + BLOCK_IDS - held)) + 1)
                    keys += part.column("key")[at:to].to_pylist()
                    counts += (n[at:to] + 1).tolist()
                    parts.append(ids[before : ends[to - 1]])
                    held += len(parts[-1])
                    at = to
                    if held >= BLOCK_IDS:
                        yield close()
                        keys, parts, counts, held, block = [], [], [], 0, block + 1
        if keys:
            yield close()
        give_back()

    ordered.select("key", "text").mapInArrow(run, _BLOCKS).write.parquet(f"{path}/blocks")


def _decode(row_words: bytes, offsets: bytes, escaped: bytes, n: int) -> np.ndarray:
    return unpack(np.frombuffer(row_words, "<u8"), np.frombuffer(offsets, "<u4"), np.frombuffer(escaped, "<u8"), n)


def read_tokens(spark: SparkSession, path: str, ids: bool = False) -> DataFrame:
    """Per document of a token file set: key, start, n_tokens, ids_crc32 and, if asked, its ids.

    ``start`` is the number of ids before the document in the whole set. The shards' totals are
    summed over a table with a row per shard, the only rows that meet in one task.
    """
    blocks = spark.read.schema(_BLOCKS).parquet(f"{path}/blocks")
    totals = blocks.groupBy("shard", "block").agg(F.sum("n_ids").alias("n_ids"))
    shards = totals.groupBy("shard").agg(F.sum("n_ids").alias("n"))
    before = Window.orderBy("shard").rowsBetween(Window.unboundedPreceding, -1)
    within = Window.partitionBy("shard").orderBy("block").rowsBetween(Window.unboundedPreceding, -1)
    shards = shards.select("shard", F.coalesce(F.sum("n").over(before), F.lit(0)).alias("shard_start"))
    starts = totals.select("shard", "block", F.coalesce(F.sum("n_ids").over(within), F.lit(0)).alias("in_shard"))
    starts = starts.join(shards, "shard").select("shard", "block", (F.col("shard_start") + F.col("in_shard")).alias("block_start"))
    schema = "shard int, block int, key bigint, in_block bigint, n_tokens bigint, ids_crc32 bigint" + ", ids array<bigint>" * ids

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for row in (r for i in range(batch.num_rows) for r in batch.slice(i, 1).to_pylist()):
                if row["magic"] != MAGIC:
                    raise ValueError("not a token file of this version")
                flat = _decode(row["words"], row["offsets"], row["escaped"], row["n_ids"]).astype("<u4")
                counts = np.array(row["counts"], np.int64)
                upto = np.cumsum(counts)
                cut = [memoryview(flat)[a:b] for a, b in zip(upto - counts, upto, strict=True)]
                columns = [
                    pa.array(np.full(len(counts), row["shard"], np.int32)), pa.array(np.full(len(counts), row["block"], np.int32)),
                    pa.array(row["keys"], pa.int64()), pa.array(upto - counts), pa.array(counts), pa.array([zlib.crc32(c) for c in cut], pa.int64()),
                ]
                if ids:
                    columns.append(pa.array([c.tolist() for c in cut], pa.list_(pa.int64())))
                names = ["shard", "block", "key", "in_block", "n_tokens", "ids_crc32", "ids"]
                yield pa.RecordBatch.from_arrays(columns, names[: len(columns)])

    found = blocks.mapInArrow(run, schema).join(starts, ["shard", "block"])
    extra = ["ids"] if ids else []
    return found.select("key", (F.col("block_start") + F.col("in_block")).alias("start"), "n_tokens", "ids_crc32", *extra)
