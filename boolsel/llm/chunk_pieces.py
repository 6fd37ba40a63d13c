"""SentencePiece ids by way of a table of distinct marked words.

The library marks the start of a text and every space with one sign before it segments. If no
piece of the model has the sign after another character, no segment can reach from one marked
word into the next, so a text's ids are those of its marked words (a run of signs and what
follows it) in order. The condition is checked when the model is loaded.

A unit of about ``UNIT`` bytes of texts is cut to marked words column-wise; each distinct word of
the unit is segmented once, and the ids of its texts are put together by the words' numbers at each
position. A worker also remembers words of earlier units, in two generations of bounded bytes.

With ``table="corpus"`` each distinct word is segmented once in the whole job. The first of three
passes writes each unit's distinct words with their numbers in it, and for each text the numbers
of its words by position. The second deals the units' words out by value and sorts them, so that
equal words of all units meet one after the other, each distinct one is segmented once, and its
ids go back to the units that asked for it. A word is a row per unit that has it, however often
it occurs there, so no word is hotter than there are units. The third puts each unit's texts
together. It moves three times the input over the disks to save segmenting a word again in each
unit, so it is not the usual way. Memory follows a unit, a slice of sorted words, and the longest
text, either way.

Defined results: a null text is empty and has no ids; repeated rows give equal rows; an empty
table gives an empty result; other columns may have any names.
"""

from __future__ import annotations

import hashlib
import re
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, functions as F, types as T

from boolsel.llm.columns import safe_names
from boolsel.llm.memo import Memo, at_spaces, give_back, spread
from boolsel.llm.words import slices
from boolsel.plans.scratch import materialise

SIGN = "▁"
#: Bytes of text to a unit, distinct words to a row of its list, words to a slice of the second pass, and of the third.
UNIT, LISTED, SLICE, PLACED = 8_000_000, 512, 200_000, 250_000
#: Bytes that a worker remembers of words, twice over.
KNOWN_BYTES = 12_000_000
_CHUNK = re.compile(f"{SIGN}+[^{SIGN}]*")
#: Texts whose marked words are not what stands between their spaces.
_ODD = f"^$|^ | $|  |{SIGN}".replace("^", r"\A").replace("$", r"\z")


def crosses(piece: str) -> bool:
    """Whether a piece has the sign after another character."""
    return SIGN in piece.lstrip(SIGN)


def chunks(text: str) -> list[str]:
    """The marked words of a text, as what the library must be given to yield each of them."""
    if not text:
        return []
    parts = text.split(" ")
    if "" not in parts and SIGN not in text:
        return parts
    return [c[1:].replace(SIGN, " ") for c in _CHUNK.findall(SIGN + text.replace(" ", SIGN))]


class Segmenter:
    """A worker's model, and how its ids are printed."""

    def __init__(self, path: str):
        import sentencepiece

        self.model = sentencepiece.SentencePieceProcessor(model_file=path)
        names = [self.model.id_to_piece(i) for i in range(self.model.get_piece_size())]
        if any(map(crosses, names)):
            raise ValueError("a piece of this model reaches across words")
        self.lone = [self.model.piece_to_id(SIGN)]  # the library yields nothing when given the empty string
        self.printed = [str(i).encode() for i in range(len(names))]
        self.known = Memo(lambda words: [np.array(x, "<i4").tobytes() for x in self.segment(words)], KNOWN_BYTES)

    def segment(self, words: list[str]) -> list[list[int]]:
        """Ids of marked words."""
        found = self.model.encode(words, num_threads=1)
        return [x if w else self.lone for w, x in zip(words, found, strict=True)]


_MODELS: dict[str, Segmenter] = {}


def segmenter(path: str) -> Segmenter:
    """This worker's model for the file."""
    if path not in _MODELS:
        _MODELS[path] = Segmenter(path)
    return _MODELS[path]


def _squeezed(numbers: np.ndarray) -> bytes:
    """32-bit numbers, mostly small, in compressed binary: their lowest bytes first, then the next ones."""
    planes = np.ascontiguousarray(numbers.astype("<u4").view(np.uint8).reshape(-1, 4).T)
    return pa.compress(planes, codec="zstd", asbytes=True)


def _widened(squeezed: bytes, n: int) -> np.ndarray:
    raw = pa.decompress(squeezed, decompressed_size=4 * n, codec="zstd", asbytes=True)
    return np.ascontiguousarray(np.frombuffer(raw, np.uint8).reshape(4, n).T).view("<u4").reshape(-1)


def _units(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.Table]:
    """The rows in units of about UNIT bytes."""
    held: list[pa.RecordBatch] = []
    size = 0
    for batch in batches:
        for part in slices(batch, UNIT // 4):
            held.append(part)
            size += part.nbytes
            if size >= UNIT:
                yield pa.Table.from_batches(held).combine_chunks()
                held, size = [], 0
    if held:
        yield pa.Table.from_batches(held).combine_chunks()


def _words(unit: pa.Table) -> tuple[pa.Array, np.ndarray, np.ndarray]:
    """The distinct words of a unit's texts, the number of the word at each position, and where each text's positions start and the last's end."""
    words, offsets = at_spaces(unit.column("p_source").combine_chunks(), _ODD, chunks)
    coded = words.dictionary_encode()
    return coded.dictionary, coded.indices.to_numpy(), offsets


_UNIT_ROWS = [("p_unit", "bigint"), ("p_first", "int"), ("p_chunks", "array<string>"), ("p_count", "bigint"), ("p_places", "binary")]


def _cut_to_units(docs: DataFrame, keep: list[str]) -> DataFrame:
    """Rows of two kinds: LISTED distinct words of a unit from number p_first on, and texts (``keep``) with p_count and p_places of their words."""
    fields = [T.StructField(c, docs.schema[c].dataType, True) for c in keep]
    schema = T.StructType([*fields, *[T.StructField(n, T._parse_datatype_string(k), True) for n, k in _UNIT_ROWS]])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        names, base = schema.names, TaskContext.get().partitionId() << 32
        for n, unit in enumerate(_units(batches)):
            words, index, offsets = _words(unit)
            starts, rows, number = np.arange(0, len(words), LISTED), unit.num_rows, base + n
            if len(starts):
                listed = pa.ListArray.from_arrays(pa.array(np.append(starts, len(words)).astype(np.int32)), words.cast(pa.string()))
                lists = [pa.array(np.full(len(starts), number)), pa.array(starts, pa.int32()), listed, pa.nulls(len(starts), pa.int64()), pa.nulls(len(starts), pa.binary())]
                yield pa.RecordBatch.from_arrays([*[pa.nulls(len(starts), unit.schema.field(i).type) for i in range(len(keep))], *lists], names)
            places = [_squeezed(index[a:b]) for a, b in zip(offsets[:-1], offsets[1:], strict=True)]
            texts = [pa.array(np.full(rows, number)), pa.nulls(rows, pa.int32()), pa.nulls(rows, pa.list_(pa.string())), pa.array(np.diff(offsets)), pa.array(places, pa.binary())]
            yield pa.RecordBatch.from_arrays([*[unit.column(i).combine_chunks() for i in range(len(keep))], *texts], names)

    return docs.mapInArrow(run, schema)


def _segmented(words: DataFrame, model: str) -> DataFrame:
    """From rows (p_unit, p_at, chunk): rows of a unit with some of its words' numbers, id counts and ids in binary.

    The words are dealt out by value and sorted, so each distinct one is segmented once.
    """
    schema = "p_unit bigint, p_ats binary, p_lengths binary, p_ids binary"

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own = segmenter(model)
        last: dict[str, list[int]] = {}

        def settle(parts: list[pa.RecordBatch]) -> pa.RecordBatch:
            table = pa.Table.from_batches(parts)
            coded = table.column("chunk").combine_chunks().dictionary_encode()
            distinct = coded.dictionary.to_pylist()
            known = 1 if distinct[0] in last else 0  # the run that the slice before ended with
            ids = [last[x] for x in distinct[:known]] + own.segment(distinct[known:])
            last.clear()
            last[distinct[-1]] = ids[-1]
            lengths = np.fromiter(map(len, ids), np.int64, len(ids))
            flat = np.fromiter((i for x in ids for i in x), "<i4", int(lengths.sum()))
            units, ats = table.column("p_unit").to_numpy(), table.column("p_at").to_numpy()
            order = np.argsort(units, kind="stable")
            units, ats, index = units[order], ats[order].astype("<i4"), coded.indices.to_numpy()[order]
            at, each = spread(lengths, index)
            flat, upto = flat[at], np.concatenate([[0], np.cumsum(each)])
            cuts = np.flatnonzero(np.concatenate([[True], units[1:] != units[:-1], [True]]))
            spans = list(zip(cuts[:-1].tolist(), cuts[1:].tolist(), strict=True))
            columns = [
                pa.array(units[cuts[:-1]]), pa.array([ats[a:b].tobytes() for a, b in spans], pa.binary()),
                pa.array([each[a:b].astype("<u4").tobytes() for a, b in spans], pa.binary()), pa.array([flat[upto[a] : upto[b]].tobytes() for a, b in spans], pa.binary()),
            ]
            return pa.RecordBatch.from_arrays(columns, ["p_unit", "p_ats", "p_lengths", "p_ids"])

        held: list[pa.RecordBatch] = []
        n = 0
        for batch in batches:
            if batch.num_rows:
                held.append(batch)
                n += batch.num_rows
                if n >= SLICE:
                    yield settle(held)
                    held, n = [], 0
        if held:
            yield settle(held)

    return words.repartition("chunk").sortWithinPartitions("chunk").mapInArrow(run, schema)


_ADDED = [("p_ids", pa.list_(pa.int32()), "array<int>"), ("p_n", pa.int64(), "bigint"), ("p_ids_sha", pa.string(), "string"), ("p_text_sha", pa.string(), "string"), ("p_text", pa.string(), "string")]
TABLES = ("unit", "corpus")


def _put_together(own: Segmenter, lengths: np.ndarray, pool: np.ndarray, texts: Iterator[np.ndarray], want: tuple[str, ...]) -> list[pa.Array]:
    """The wanted columns of texts, each given by its words' rows in a table of ids: their lengths, and the ids one after the other."""
    got: dict[str, list] = {a[0]: [] for a in _ADDED}
    decoding = bool({"p_text", "p_text_sha"} & set(want))
    starts = np.cumsum(lengths) - lengths

    def put(rows: list[np.ndarray]) -> None:
        at, each = spread(lengths, np.concatenate(rows), starts)
        ids = pool[at].tolist()
        upto = np.concatenate([[0], np.cumsum(each)])[np.cumsum([0, *map(len, rows)])].tolist()
        for a, b in zip(upto[:-1], upto[1:], strict=True):
            some = ids[a:b]
            got["p_n"].append(b - a)
            if "p_ids_sha" in want:
                got["p_ids_sha"].append(hashlib.sha256(b",".join([own.printed[i] for i in some])).hexdigest())
            if "p_ids" in want:
                got["p_ids"].append(np.array(some, np.int32))
            if decoding:
                back = own.model.decode(some)
                got["p_text_sha"].append(hashlib.sha256(back.encode()).hexdigest())
                if "p_text" in want:
                    got["p_text"].append(back)

    held: list[np.ndarray] = []
    n = 0
    for rows in texts:
        held.append(rows)
        n += len(rows)
        if n >= PLACED:
            put(held)
            held, n = [], 0
    if held:
        put(held)
    return [pa.array(got[name], kind) for name, kind, _ in _ADDED if name in want]


def encode_decode(
    docs: DataFrame, model: str, text: str = "text", want: tuple[str, ...] = ("p_n", "p_ids_sha", "p_text_sha"), carry: list[str] | None = None, table: str = "unit"
) -> DataFrame:
    """``carry`` columns (all by default) with what is wanted of the whole text's pieces.

    p_ids are the ids, p_n their number, p_ids_sha the digest of their print, p_text what they
    decode to and p_text_sha its digest. ``table`` says where a distinct word is segmented once: in
    a unit or in the corpus; the result is the same.
    """
    if table not in TABLES:
        raise ValueError(f"table is one of {TABLES}")
    names = docs.columns if carry is None else carry
    safe = dict(zip(docs.columns, safe_names(docs.columns, (text,)), strict=True))
    docs = docs.toDF(*safe_names(docs.columns, (text,)))
    keep = list(docs.columns) if carry is None else [safe[c] for c in carry]
    source = docs.select(*keep, F.coalesce(F.col(f"`{text}`"), F.lit("")).alias("p_source"))
    added = [a for a in _ADDED if a[0] in want]
    schema = T.StructType([T.StructField(c, docs.schema[c].dataType, True) for c in keep])
    for name, _, kind in added:
        schema = schema.add(name, T._parse_datatype_string(kind), True)
    shown = [*names, *[a[0] for a in added]]

    def by_unit(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own = segmenter(model)
        for unit in _units(batches):
            words, index, offsets = _words(unit)
            ids = own.known(words.to_pylist())
            lengths, pool = np.fromiter(map(len, ids), np.int64, len(ids)) // 4, np.frombuffer(b"".join(ids), "<i4")
            made = _put_together(own, lengths, pool, (index[a:b] for a, b in zip(offsets[:-1], offsets[1:], strict=True)), want)
            yield pa.RecordBatch.from_arrays([*[unit.column(i).combine_chunks() for i in range(len(keep))], *made], schema.names)
        give_back()

    if table == "unit":
        return source.mapInArrow(by_unit, schema).toDF(*shown)

    units = materialise(_cut_to_units(source, keep), "units")
    listed = units.where("p_chunks is not null").select("p_unit", "p_first", F.posexplode("p_chunks").alias("place", "chunk"))
    found = _segmented(listed.select("p_unit", (F.col("p_first") + F.col("place")).alias("p_at"), "chunk"), model)
    texts = units.where("p_places is not null").select(*keep, "p_unit", "p_count", "p_places")

    def together(texts: pa.Table, found: pa.Table) -> pa.Table:
        own = segmenter(model)
        joined = lambda name, kind: np.frombuffer(b"".join(found.column(name).to_pylist()), kind)
        ats, lengths, pool = joined("p_ats", "<i4"), joined("p_lengths", "<u4").astype(np.int64), joined("p_ids", "<i4")
        row = np.zeros(len(ats), np.int64)
        row[ats] = np.arange(len(ats))
        places = (row[_widened(x, n)] for n, x in zip(texts.column("p_count").to_pylist(), texts.column("p_places").to_pylist(), strict=True))
        return pa.Table.from_arrays([*[texts.column(c) for c in keep], *_put_together(own, lengths, pool, places, want)], names=schema.names)

    return texts.groupBy("p_unit").cogroup(found.groupBy("p_unit")).applyInArrow(together, schema).toDF(*shown)


def distinct_chunks(docs: DataFrame, model: str, text: str = "text") -> DataFrame:
    """The table of the corpus's distinct marked words with their ids."""
    units = _cut_to_units(docs.select(F.coalesce(F.col(f"`{text}`"), F.lit("")).alias("p_source")), [])
    words = units.where("p_chunks is not null").select(F.explode("p_chunks").alias("chunk")).distinct()

    def segment(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own = segmenter(model)
        for batch in batches:
            found = own.segment(batch.column(0).to_pylist())
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(found, pa.list_(pa.int32()))], ["chunk", "ids"])

    return words.mapInArrow(segment, "chunk string, ids array<int>")
