"""Near-duplicate vectors by an epsilon grid order join.

Cosine of at least c means unit vectors no further apart than eps = sqrt(2 - 2c). Unit vectors are
projected on their leading principal directions, which never lengthens a distance, and sorted by
their cells of width eps in that space. The sorted sequence is cut into blocks with a bounding
box each; intervals of ``FANOUT`` blocks form the leaves' parents, and so on to the root. Starting
from the root paired with itself, every level's pairs are replaced by pairs of their children,
and a pair whose boxes are more than eps apart is dropped: nothing inside can be linked. The
block pairs that are left are compared in full by matrix products in double precision. They are
dealt out as square tiles of ``TILE`` by ``TILE`` blocks, so a block travels once to a tile and not
once to a pair.

Vectors of each length are joined among themselves: the length leads the grid order, a block holds
one length only, and boxes have the length as a side on which different lengths are too far apart.
The directions of a length come from a bounded sample of ``SAMPLE`` vectors over all lengths
(smallest digests); a length with fewer than ``FEW`` in it has its first components instead. Both
bear on how much is skipped and never on what is found. Equal vectors are one entry with a count. A
block pair emits at most a spanning forest of its links and one count per vector; links of a dense
group are never written out.

Defined results: a vector that is null, zero, or with a null, infinite or NaN component links with
nothing; vectors of different lengths are never linked; repeated rows are linked to each other; a null id
is compared but never names a component that has other ids; an empty table gives an empty
result. Added columns carry the prefix ``v_``.
"""

from __future__ import annotations

from collections.abc import Iterator
from math import sqrt

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, functions as F, types as T

from boolsel.llm.columns import only
from boolsel.llm.components import connected_components
from boolsel.plans.ranking import with_rank
from boolsel.plans.scratch import materialise

COSINE = 0.95
BLOCK, FANOUT, TILE, DIRECTIONS, SAMPLE, FEW = 1024, 8, 6, 8, 4096, 64
#: A step of length on its side of a box; unit vectors are no further apart than 2.
APART = 4.0


def _packed(vectors: DataFrame, key: str, vector: str) -> DataFrame:
    """Rows (key, v_raw): the numbers of a valid vector in binary as wide as they came, else null."""
    width = _width(vectors, vector)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            lists = batch.column(1)
            out: list[bytes | None] = []
            flat, sizes = lists.flatten(), lists.value_lengths().fill_null(0).to_numpy(zero_copy_only=False)
            values = flat.cast(pa.float64()).fill_null(float("nan")).to_numpy(zero_copy_only=False) + 0.0
            upto = np.cumsum(sizes)
            for lo, hi in zip(upto - sizes, upto, strict=True):
                row = values[lo:hi]
                size = float(np.abs(row).max(initial=0.0))
                out.append(row.astype(width).tobytes() if 0.0 < size < np.inf else None)
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(out, pa.binary())], [key, "v_raw"])

    return vectors.select(key, F.col(vector).alias("v_vector")).mapInArrow(run, f"{key} bigint, v_raw binary")


def _width(vectors: DataFrame, vector: str) -> str:
    return "<f4" if vectors.schema[vector].dataType.elementType == T.FloatType() else "<f8"


def _unit(rows: list[bytes], width: str, n: int | None = None) -> np.ndarray:
    """Unit vectors in double precision, a row to each."""
    m = np.frombuffer(b"".join(rows), width).astype(np.float64).reshape(n or len(rows), -1)
    m = m / np.abs(m).max(axis=1, keepdims=True)
    return m / np.sqrt(np.einsum("ij,ij->i", m, m))[:, None]


def _directions(distinct: DataFrame, width: str) -> dict[int, np.ndarray]:
    """By size in bytes: leading principal directions of the unit vectors of a bounded sample."""
    sampled: dict[int, list[bytes]] = {}
    for row in distinct.orderBy(F.xxhash64("v_raw"), "v_raw").select("v_raw").limit(SAMPLE).collect():
        sampled.setdefault(len(row[0]), []).append(bytes(row[0]))
    found = {}
    for size, rows in sampled.items():
        if len(rows) >= FEW:
            m = _unit(rows, width)
            _, axes = np.linalg.eigh(np.atleast_2d(np.cov(m, rowvar=False)) + 1e-12 * np.eye(m.shape[1]))
            found[size] = np.ascontiguousarray(axes[:, ::-1][:, :DIRECTIONS])
    return found


def _in_grid_order(distinct: DataFrame, axes: dict[int, np.ndarray], eps: float, width: str) -> DataFrame:
    """The distinct vectors with their places: ``seq`` in epsilon grid order, ``block`` and ``spots``, the
    length and the places on its axes. A block's numbers start at a multiple of ``BLOCK``."""

    def project(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            if batch.num_rows:
                raws = batch.column("v_raw").to_pylist()
                sizes = np.array([len(x) for x in raws])
                spots = np.zeros((len(raws), 1 + DIRECTIONS))
                spots[:, 0] = APART * (sizes // np.dtype(width).itemsize)
                for size in np.unique(sizes):
                    at = np.flatnonzero(sizes == size)
                    m = _unit([raws[i] for i in at], width)
                    m = m @ axes[int(size)] if int(size) in axes else m[:, :DIRECTIONS]
                    spots[at, 1 : 1 + m.shape[1]] = m
                cells = np.floor(spots / eps).astype(np.int64)
                listed = [pa.array(list(x), pa.list_(t)) for x, t in ((cells, pa.int64()), (spots, pa.float64()))]
                yield pa.RecordBatch.from_arrays([*batch.columns, *listed], [*batch.schema.names, "cells", "spots"])

    placed = distinct.mapInArrow(project, "v_raw binary, v_own bigint, v_copies bigint, cells array<bigint>, spots array<double>")
    ranked = with_rank(placed, ["cells", "spots", "v_raw"], "place").drop("cells")
    shifts, before, blocks = [], 0, 0
    for size, n in sorted(distinct.groupBy(F.length("v_raw")).count().collect()):
        shifts.append((size, blocks * BLOCK - before))
        before, blocks = before + n, blocks - -n // BLOCK
    shifts = distinct.sparkSession.createDataFrame(shifts, "v_size int, shift bigint")
    moved = ranked.join(F.broadcast(shifts), F.length("v_raw") == F.col("v_size"))
    return moved.withColumn("seq", F.col("place") + F.col("shift")).drop("place", "shift", "v_size").withColumn("block", F.expr(f"seq div {BLOCK}"))


def _packed_blocks(numbered: DataFrame) -> DataFrame:
    """A row per block: its vectors in order in one binary, and their counts in another."""
    member = F.struct("seq", "v_raw", "v_copies")
    grouped = numbered.groupBy("block").agg(F.sort_array(F.collect_list(member)).alias("m"))
    lists = grouped.select("block", F.col("m.v_raw").alias("rows"), F.col("m.v_copies").alias("copies"))

    def pack(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for i in range(batch.num_rows):
                block, rows, copies = (batch.column(c)[i].as_py() for c in range(3))
                packed = [pa.array([block], pa.int64()), pa.array([b"".join(rows)], pa.binary()), pa.array([np.array(copies, "<i8").tobytes()], pa.binary())]
                yield pa.RecordBatch.from_arrays(packed, ["block", "rows", "copies"])

    return materialise(lists.mapInArrow(pack, "block bigint, rows binary, copies binary"), "blocks")


def _apart(x: str, y: str, directions: int) -> Column:
    """Squared distance of two boxes."""
    total = F.lit(0.0)
    for i in range(directions):
        gap = F.greatest(F.lit(0.0), F.col(f"{x}.lo")[i] - F.col(f"{y}.hi")[i], F.col(f"{y}.lo")[i] - F.col(f"{x}.hi")[i])
        total = total + gap * gap
    return total


def _children(node: str, steps: Column) -> Column:
    return F.explode(F.transform(steps, lambda s: F.col(node) * FANOUT + s)).alias(node)


def _near_pairs(boxes: DataFrame, leaves: int, directions: int, eps: float) -> DataFrame:
    """Pairs (x, y), x <= y, of blocks whose boxes are within eps, by descent from the root."""
    tops = 0
    while FANOUT**tops < leaves:
        tops += 1
    least = [F.min(F.col("lo")[i]).alias(f"l{i}") for i in range(directions)] + [F.max(F.col("hi")[i]).alias(f"h{i}") for i in range(directions)]
    spark = boxes.sparkSession
    pairs = spark.range(1).select(F.lit(0).cast("bigint").alias("x"), F.lit(0).cast("bigint").alias("y"))
    steps = F.sequence(F.lit(0), F.lit(FANOUT - 1))
    for level in range(tops - 1, -1, -1):
        node = F.expr(f"block div {FANOUT**level}L")
        own = boxes.groupBy(node.alias("node")).agg(*least)
        own = own.select("node", F.array(*[f"l{i}" for i in range(directions)]).alias("lo"), F.array(*[f"h{i}" for i in range(directions)]).alias("hi"))
        pairs = pairs.select(_children("x", steps), "y").select("x", _children("y", steps)).where("x <= y")
        joined = pairs.join(own.alias("a"), F.col("x") == F.col("a.node")).join(own.alias("b"), F.col("y") == F.col("b.node"))
        pairs = materialise(joined.where(_apart("a", "b", directions) <= eps * eps + 1e-9).select("x", "y"), "intervals")
    return pairs


def _linked(cosine: float, width: str):
    """Over a tile's pairs and its blocks: rows (a, b) of a spanning forest of each pair's links, and (a, add) of links counted."""

    def forest(near: np.ndarray, rows: np.ndarray, cols: np.ndarray, same: bool) -> list[tuple[int, int]]:
        out: list[tuple[int, int]] = []
        seen_r, seen_c = np.zeros(len(rows), bool), np.zeros(len(cols), bool)
        for start in np.flatnonzero(near.any(axis=1)):
            if seen_r[start]:
                continue
            seen_r[start] = True
            front = [int(start)]
            while front:
                i = front.pop()
                if same:
                    fresh = np.flatnonzero(near[i] & ~seen_r)
                    seen_r[fresh] = True
                    out += [(int(rows[i]), int(rows[j])) for j in fresh]
                    front += fresh.tolist()
                    continue
                fresh = np.flatnonzero(near[i] & ~seen_c)
                seen_c[fresh] = True
                for j in fresh:
                    out.append((int(rows[i]), int(cols[j])))
                    more = np.flatnonzero(near[:, j] & ~seen_r)
                    seen_r[more] = True
                    out += [(int(rows[m]), int(cols[j])) for m in more]
                    front += more.tolist()
        return out

    def run(pairs: pa.Table, blocks: pa.Table) -> pa.Table:
        held = {}
        for block, rows, copies in zip(*[blocks.column(c).to_pylist() for c in ("block", "rows", "copies")], strict=True):
            n = np.frombuffer(copies, "<i8")
            held[block] = (_unit([rows], width, len(n)), n, np.zeros(len(n), np.int64))
        ends: list[np.ndarray] = []
        for x, y in sorted(zip(pairs.column("x").to_pylist(), pairs.column("y").to_pylist(), strict=True)):
            (a, cx, sum_x), (b, cy, sum_y) = held[x], held[y]
            near = a @ b.T >= cosine
            same = x == y
            if same:
                np.fill_diagonal(near, False)
            if not near.any():
                continue
            sum_x += near @ cy
            if not same:
                sum_y += cx @ near
            ends.append(np.array(forest(near, x * BLOCK + np.arange(len(cx)), y * BLOCK + np.arange(len(cy)), same), np.int64).reshape(-1, 2))
        links = np.concatenate([np.zeros((0, 2), np.int64), *ends])
        counted = [(block * BLOCK + np.flatnonzero(n), n[n > 0]) for block, (_, _, n) in held.items()]
        rows, adds = (np.concatenate([np.zeros(0, np.int64), *x]) for x in zip(*counted, strict=True))
        columns = [
            pa.array(np.concatenate([links[:, 0], rows])), pa.concat_arrays([pa.array(links[:, 1]), pa.nulls(len(rows), pa.int64())]), pa.concat_arrays([pa.nulls(len(links), pa.int64()), pa.array(adds)]),
        ]
        return pa.Table.from_arrays(columns, names=["a", "b", "add"])

    return run


def linked_vectors(vectors: DataFrame, key: str = "vec_id", vector: str = "embedding", cosine: float = COSINE) -> DataFrame:
    """Per row: key, n_links (other rows within reach of a link) and component_id (least key reached)."""
    eps = sqrt(2 - 2 * cosine)
    vectors = only(vectors, key, vector)
    packed = materialise(_packed(vectors, key, vector), "vectors")
    alone = F.lit(0).cast("bigint").alias("n_links")
    valid = packed.where("v_raw is not null")
    if valid.isEmpty():
        return packed.select(key, alone, F.col(key).alias("component_id"))
    distinct = valid.groupBy("v_raw").agg(F.min(key).alias("v_own"), F.count("*").alias("v_copies"))
    distinct = materialise(distinct, "distinct")
    width = _width(vectors, vector)
    axes = _directions(distinct, width)
    numbered = _in_grid_order(distinct, axes, eps, width)
    side = _packed_blocks(numbered)
    corner = lambda f: F.array(*[f(F.col("spots")[i]) for i in range(1 + DIRECTIONS)])
    boxes = numbered.groupBy("block").agg(corner(F.min).alias("lo"), corner(F.max).alias("hi"))
    pairs = _near_pairs(materialise(boxes, "boxes"), side.select("block").count(), 1 + DIRECTIONS, eps)
    tile = [F.expr(f"x div {TILE}").alias("tx"), F.expr(f"y div {TILE}").alias("ty")]
    dealt = pairs.select(*tile, "x", "y")
    needed = dealt.select(F.col("tx").alias("nx"), F.col("ty").alias("ny"), F.explode(F.array("x", "y")).alias("block")).distinct().join(side, "block")
    tiles = dealt.groupBy("tx", "ty").cogroup(needed.groupBy("nx", "ny"))
    found = materialise(tiles.applyInArrow(_linked(cosine, width), "a bigint, b bigint, add bigint"), "links")
    roots = connected_components(found.where("b is not null").select("a", "b"), "a", "b")
    adds = found.where("b is null").groupBy(F.col("a").alias("seq")).agg(F.sum("add").alias("add"))
    entries = numbered.select("seq", "v_raw", "v_own", "v_copies")
    entries = entries.join(roots, entries.seq == roots.node, "left").withColumn("root", F.coalesce("root", "seq")).drop("node")
    least = entries.groupBy("root").agg(F.min("v_own").alias("least"))
    entries = entries.join(least, "root").join(adds, "seq", "left")
    entries = entries.select("v_raw", "least", (F.col("v_copies") - 1 + F.coalesce("add", F.lit(0))).alias("links"))
    joined = packed.join(entries, "v_raw", "left")
    return joined.select(key, F.coalesce("links", F.lit(0)).cast("bigint").alias("n_links"), F.coalesce("least", key).alias("component_id"))
