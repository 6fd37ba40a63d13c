"""SimHash near-duplicates by equality joins on segments with one bit left out.

A 64-bit fingerprint is cut into segments so few that two fingerprints within the stated distance
have a segment (or a set of segments) that differs in one bit at most: ``distance`` bits over s
segments leave the best one with at most distance // s of them. For each such choice the index
holds the key with each of its bits wiped in turn; two keys that differ in one bit share the
entry that wipes it, and equal keys share all, of which the first is enough. Candidates meet by
equality on (choice, wiped bit, key) and are verified on all 64 bits.

Which choices to index is a plan that follows the count of distinct fingerprints: for distance 4,
three segments (20 shared bits) while these are few, two of five (24 to 25 bits) and four of seven
(35 or more) beyond; all are exact. Rows with the same fingerprint are one entry of the index. A
bucket is never expanded to pairs: a task emits at most a spanning forest of the links that it
verified. What shares a bucket too large for one task is indexed again by the next finer plan, and
by the finest one such a bucket is cut into blocks whose pairs are dealt out as rows.

Defined results: a null or wordless text has fingerprint zero and is linked like any other;
repeated rows fall in the same class; a null id takes part but never names a class that has
other ids; an empty table gives an empty result. Other columns of any names pass through ``keep_one``;
added ones carry the prefix ``s_``.
"""

from __future__ import annotations

from collections.abc import Iterator
from functools import reduce
from itertools import combinations

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, functions as F, types as T

from boolsel.llm.columns import only, shielded
from boolsel.llm.components import connected_components
from boolsel.llm.memo import give_back
from boolsel.llm.words import byte_words, slices
from boolsel.plans.scratch import materialise

SHINGLE, DISTANCE, SEED = 4, 4, 42
#: Longest run of a key that a task settles by itself, and the block size beyond it.
BLOCK = 2048


def shingle_hashes(text: str, shingle: int = SHINGLE) -> np.ndarray:
    """XXH64 of each run of ``shingle`` lower-cased words, repeats included."""
    words = byte_words(text, lower=True)
    if not words:
        return np.zeros(0, np.uint64)
    line = b" ".join(words)
    ends = np.cumsum([len(w) + 1 for w in words]) - 1
    starts = np.concatenate([[0], ends[:-1] + 1])
    if len(words) > shingle:
        starts, ends = starts[: len(words) - shingle + 1], ends[shingle - 1 :]
    else:
        starts, ends = starts[:1], ends[-1:]
    h = xxhash.xxh64_intdigest
    return np.array([h(line[a:b], SEED) for a, b in zip(starts.tolist(), ends.tolist(), strict=True)], np.uint64)


def fingerprint(text: str | None) -> int:
    """The unsigned fingerprint: bit i is set if over half of the shingle hashes have it."""
    hashes = shingle_hashes(text or "")
    if not len(hashes):
        return 0
    counts = np.zeros(64, np.int64)
    for at in range(0, len(hashes), 1 << 16):
        part = hashes[at : at + (1 << 16)].astype("<u8").view(np.uint8).reshape(-1, 8)
        counts += np.unpackbits(part, axis=1, bitorder="little").sum(axis=0, dtype=np.int64)
    return int(np.packbits(2 * counts > len(hashes), bitorder="little").view("<u8")[0])


@F.arrow_udf(T.LongType())
def _prints(texts: pa.Array) -> pa.Array:
    found = [np.array([fingerprint(x) for x in part.to_pylist()], np.uint64).view(np.int64) for part in slices(texts)]
    give_back()
    return pa.array(np.concatenate([np.zeros(0, np.int64), *found]))


def with_fingerprints(docs: DataFrame, text: str = "text", carry: list[str] | None = None) -> DataFrame:
    """``carry`` columns (all by default) and the fingerprint as the signed long ``s_print``; only the text goes to Python."""
    keep = docs.columns if carry is None else carry
    return docs.select(*[F.col(f"`{c}`") for c in keep], _prints(F.col(f"`{text}`")).alias("s_print"))


def choices(segments: int, take: int) -> list[np.ndarray]:
    """For each set of ``take`` out of ``segments`` near-equal segments: the bits it covers."""
    cuts = [64 * i // segments for i in range(segments + 1)]
    return [
        np.concatenate([np.arange(cuts[i], cuts[i + 1]) for i in some]) for some in combinations(range(segments), take)
    ]


def plans_for(distinct: int, distance: int = DISTANCE) -> list[tuple[int, int]]:
    """Plans, coarsest first, for this many distinct fingerprints: segments, and how many of them form a key.

    Of distance // 2 + 1 segments one differs in one bit at most; of distance + 1, two together; of
    distance + 3, four together (to have two bits in them, more than ``distance`` bits must differ).
    """
    if not 0 <= distance <= 61:
        raise ValueError("the distance is from 0 to 61 bits")
    plans = [(distance // 2 + 1, 1), (max(distance + 1, 2), 2), (max(distance + 3, 4), 4)]
    return plans[0 if distinct < 1 << 24 else 1 if distinct < 1 << 30 else 2 :]


def _index(prints: DataFrame, plan: tuple[int, int]) -> DataFrame:
    """Rows (key, s_print): one for each choice and wiped bit; the choice is hashed into the key."""
    entries = []
    for c, bits in enumerate(choices(*plan)):
        mask = sum(1 << int(b) for b in bits)
        entries += [(c, mask & ~(1 << int(b))) for b in bits]
    signed = lambda m: m - (1 << 64) if m >= 1 << 63 else m
    masks = F.array(*[F.lit(signed(m)).cast("bigint") for _, m in entries])
    exploded = prints.select("s_print", F.posexplode(masks).alias("entry", "mask"))
    rest = F.col("s_print").bitwiseAND(F.col("mask"))
    return exploded.select(F.xxhash64("entry", rest).alias("key"), "s_print")


def _forest(a: np.ndarray, b: np.ndarray | None, distance: int) -> list[tuple[int, int]]:
    """Links that join all that are joined within ``a``, or between ``a`` and ``b``."""
    same = b is None
    other = a if same else b
    links = []
    near = np.empty((len(a), len(other)), bool)
    for i in range(0, len(a), 256):
        near[i : i + 256] = np.bitwise_count(a[i : i + 256, None] ^ other[None, :]) <= distance
    if same:
        np.fill_diagonal(near, False)
    if not near.any():
        return links
    left = near.any(axis=1)
    seen_a, seen_b = np.zeros(len(a), bool), np.zeros(len(other), bool)
    for start in np.flatnonzero(left):
        if seen_a[start]:
            continue
        seen_a[start] = True
        front = [start]
        while front:
            i = front.pop()
            fresh = np.flatnonzero(near[i] & ~seen_b)
            if same:
                fresh = fresh[~seen_a[fresh]]
                seen_a[fresh] = True
                links += [(int(a[i]), int(a[j])) for j in fresh]
                front += fresh.tolist()
                continue
            seen_b[fresh] = True
            for j in fresh:
                links.append((int(a[i]), int(other[j])))
                more = np.flatnonzero(near[:, j] & ~seen_a)
                seen_a[more] = True
                links += [(int(a[m]), int(other[j])) for m in more]
                front += more.tolist()
    return links


_EDGE = "a bigint, b bigint, key bigint, block int, members binary"


def _settle(distance: int):
    """Over rows sorted by key: links within short runs; runs over BLOCK leave as their blocks."""

    def close(keys: np.ndarray, prints: np.ndarray) -> tuple[list[tuple[int, int]], list[tuple[int, int, bytes]]]:
        links: list[tuple[int, int]] = []
        big: list[tuple[int, int, bytes]] = []
        cut = np.flatnonzero(np.concatenate([[True], keys[1:] != keys[:-1], [True]]))
        sizes = np.diff(cut)
        widest = int(min(sizes.max(initial=0), 16))
        short = np.repeat(sizes <= 16, sizes)
        for d in range(1, widest):
            hit = (keys[d:] == keys[:-d]) & short[d:] & (np.bitwise_count(prints[d:] ^ prints[:-d]) <= distance)
            links += zip(prints[:-d][hit].tolist(), prints[d:][hit].tolist(), strict=True)
        for i in np.flatnonzero(sizes > 16):
            run = np.unique(prints[cut[i] : cut[i + 1]])
            if len(run) <= BLOCK:
                links += _forest(run, None, distance)
            else:
                big += [(int(keys[cut[i]]), n, run[at : at + BLOCK].tobytes()) for n, at in enumerate(range(0, len(run), BLOCK))]
        return links, big

    def emit(links: list, big: list) -> pa.RecordBatch:
        pairs = np.array(links, np.uint64).reshape(-1, 2).view(np.int64)
        pairs = np.unique(pairs, axis=0)
        n, m = len(pairs), len(big)
        return pa.RecordBatch.from_arrays(
            [
                pa.concat_arrays([pa.array(pairs[:, 0]), pa.nulls(m, pa.int64())]),
                pa.concat_arrays([pa.array(pairs[:, 1]), pa.nulls(m, pa.int64())]),
                pa.array([None] * n + [x[0] for x in big], pa.int64()),
                pa.array([None] * n + [x[1] for x in big], pa.int32()),
                pa.array([None] * n + [x[2] for x in big], pa.binary()),
            ],
            ["a", "b", "key", "block", "members"],
        )

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[tuple[np.ndarray, np.ndarray]] = []
        rows, left = 0, 0  # rows held; blocks of the first run held that have left already

        def settled(last: bool) -> Iterator[pa.RecordBatch]:
            """Close the runs held but, unless it is the ``last``, the last one, of which whole blocks leave if it is large."""
            nonlocal held, rows, left
            keys, prints = (np.concatenate(x) for x in zip(*held, strict=True))
            if left:  # the first run goes on, or ends
                n = int(np.searchsorted(keys, keys[0], "right"))
                if last or n < len(keys):
                    yield emit([], [(int(keys[0]), left + i, np.sort(prints[at : min(at + BLOCK, n)]).tobytes()) for i, at in enumerate(range(0, n, BLOCK))])
                    keys, prints, left = keys[n:], prints[n:], 0
            whole = len(keys) if last or not len(keys) else 0 if left else int(np.searchsorted(keys, keys[-1], "left"))
            if whole:
                yield emit(*close(keys[:whole], prints[:whole]))
            keys, prints = keys[whole:], prints[whole:]
            if len(keys) > 2 * BLOCK:
                n = len(keys) // BLOCK - 1
                yield emit([], [(int(keys[0]), left + i, np.sort(prints[i * BLOCK : (i + 1) * BLOCK]).tobytes()) for i in range(n)])
                keys, prints, left = keys[n * BLOCK :], prints[n * BLOCK :], left + n
            held, rows = ([(keys, prints)] if len(keys) else []), len(keys)

        for batch in batches:
            if batch.num_rows:
                held.append((batch.column(0).to_numpy(), batch.column(1).to_numpy().view(np.uint64)))
                rows += batch.num_rows
                if rows >= 100_000:
                    yield from settled(False)
        if held:
            yield from settled(True)

    return run


def _blocks_to_prints(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        for members in batch.column(0).to_pylist():
            yield pa.RecordBatch.from_arrays([pa.array(np.frombuffer(members, np.int64))], ["s_print"])


def links(prints: DataFrame, distance: int = DISTANCE) -> DataFrame:
    """Links (a, b) between distinct fingerprints ``s_print``, enough to join all within reach."""
    out: list[DataFrame] = []
    for plan in plans_for(prints.count(), distance):
        keyed = _index(prints, plan).repartition("key").sortWithinPartitions("key")
        found = materialise(keyed.mapInArrow(_settle(distance), _EDGE), "simhash")
        out.append(found.where("a is not null").select("a", "b"))
        blocks = found.where("members is not null").select("key", "block", "members")
        if blocks.isEmpty():
            break
        prints = blocks.select("members").mapInArrow(_blocks_to_prints, "s_print bigint").distinct()
    pairs = blocks.alias("x").join(blocks.alias("y"), (F.col("x.key") == F.col("y.key")) & (F.col("x.block") <= F.col("y.block")))
    pairs = pairs.select(F.col("x.members").alias("x"), F.col("y.members").alias("y"), (F.col("x.block") == F.col("y.block")).alias("same"))

    def cross(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for x, y, same in zip(*[batch.column(i).to_pylist() for i in range(3)], strict=True):
                got = _forest(np.frombuffer(x, np.uint64), None if same else np.frombuffer(y, np.uint64), distance)
                pair = np.array(got, np.uint64).reshape(-1, 2).view(np.int64)
                yield pa.RecordBatch.from_arrays([pa.array(pair[:, 0]), pa.array(pair[:, 1])], ["a", "b"])

    out.append(pairs.mapInArrow(cross, "a bigint, b bigint"))
    return reduce(DataFrame.unionByName, out)


def classes(printed: DataFrame, key: str = "doc_id", distance: int = DISTANCE) -> DataFrame:
    """Per distinct fingerprint: ``s_print`` and ``s_least``, the least ``key`` that it reaches."""
    reps = materialise(printed.groupBy("s_print").agg(F.min(key).alias("own")), "prints")
    roots = connected_components(links(reps.select("s_print"), distance), "a", "b")
    rooted = reps.join(roots, reps.s_print == roots.node, "left").select("s_print", "own", F.coalesce("root", "s_print").alias("root"))
    least = rooted.groupBy("root").agg(F.min("own").alias("s_least"))
    return rooted.join(least, "root").select("s_print", "s_least")


def near_duplicates(docs: DataFrame, key: str = "doc_id", text: str = "text") -> DataFrame:
    """One row per document: ``key``, s_print and s_least, the class that it belongs to."""
    printed = materialise(with_fingerprints(only(docs, key, text), text, [key]), "fingerprints")
    return printed.join(classes(printed, key), "s_print").select(key, "s_print", "s_least")


def keep_one(docs: DataFrame, key: str = "doc_id", text: str = "text") -> DataFrame:
    """The documents with one of each class left: its least key, and one row of that."""
    return shielded(docs, (key, text), lambda d: _keep_one(d, key, text))


def _keep_one(docs: DataFrame, key: str, text: str) -> DataFrame:
    numbered = docs.withColumn("s_row", F.monotonically_increasing_id())
    printed = materialise(with_fingerprints(numbered, text), "fingerprints")
    rank = F.struct(F.col(f"`{key}`").isNull().alias("none"), F.col(f"`{key}`").alias("key"), F.col("s_row").alias("row"))
    ranked = printed.select("s_print", rank.alias("rank"))
    chosen = classes(ranked, "rank").select(F.col("s_least.row").alias("s_row")).distinct()
    return printed.join(chosen, "s_row", "left_semi").select(*[F.col(f"`{c}`") for c in docs.columns])
