"""Exact evaluation: by scanning, by sets of ids, and by bitmaps of ids."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, functions as F

from boolsel.functions.hashing import PRIME, Family
from boolsel.functions.patterns import Patterns, distinct
from boolsel.operators.catalogue import distinct_grams, in_tasks
from boolsel.plans.compile import Numbered
from boolsel.plans.query import And, Has, Not, Query

_BITS = 32768  # ids to a bucket of Spark's bitmap functions, and strings to a bitmap of ours
_PIECE = 256  # characters of text that go beside each gram of theirs


def exact(q: Query, coll: DataFrame) -> DataFrame:
    """n and n_total of one query by one scan."""
    return coll.agg(F.count_if(q.to_column(F.col("text"))).alias("n"), F.count("*").alias("n_total"))


def exact_many(queries: Numbered, coll: DataFrame, chunk: int = 100) -> DataFrame:
    """(query_id, s_true, n) of many queries: conditional counts, ``chunk`` queries to a scan."""
    queries = list(queries)
    parts = []
    for at in range(0, len(queries), chunk):
        some = queries[at : at + chunk]
        counted = coll.agg(F.count("*").alias("total"), *[F.count_if(q.to_column(F.col("text"))).alias(f"q{i}") for i, (_, q) in enumerate(some)])
        pairs = F.array(*[F.struct(F.lit(qid).cast("bigint").alias("query_id"), F.col(f"q{i}").alias("n")) for i, (qid, _) in enumerate(some)])
        parts.append(counted.select("total", F.explode(pairs).alias("r")).select("r.query_id", (F.col("r.n") / F.greatest("total", F.lit(1))).alias("s_true"), "r.n"))
    out = parts[0]
    for more in parts[1:]:
        out = out.unionByName(more)
    return out


def _dealt(coll: DataFrame) -> DataFrame:
    """The strings with their bucket of ids, a bucket to one task: what is found in them need not be shuffled again.

    The number of tasks is the session's, however few bytes the strings are: each of them meets many patterns.
    """
    tasks = int(coll.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    return coll.select(F.bitmap_bucket_number("sid").alias("bucket"), "sid", "text").repartition(tasks, "bucket")


def _meet(dealt: DataFrame, patterns: DataFrame, depth: int, bound: int = 100_000) -> tuple[DataFrame, DataFrame]:
    """Rows (bucket, pattern, sid): of short strings, each once, and of long ones, once for each piece that holds the pattern.

    Only grams as long as the shortest pattern leave a string, and meet the patterns that begin with
    them; the rest of a pattern is looked for in the text. The patterns, counted against ``bound``, are
    broadcast. A string over ``_PIECE`` characters is cut into pieces that overlap by the longest pattern.
    The empty pattern is in every string.
    """
    wanted = patterns.select("pattern").where("pattern is not null").distinct()
    size = F.length("pattern")
    n, least, most = wanted.agg(F.count("*"), F.min(F.when(size > 0, size)), F.max(size)).first()
    heads = wanted.withColumn("head", F.substring("pattern", 1, least or 1))
    heads = F.broadcast(heads) if n <= bound else heads
    overlap = max(depth, most or 0) - 1
    starts = F.sequence(F.lit(1), F.length("text"), F.lit(_PIECE))
    long = dealt.where(F.length("text") > _PIECE)
    pieces = long.withColumn("text", F.explode(F.transform(starts, lambda i: F.substring("text", i, F.lit(_PIECE + overlap)))))

    def met(df: DataFrame) -> DataFrame:
        found = F.concat(F.array(F.lit("")), distinct_grams(F.col("text"), least or 1, least or 1))
        return df.withColumn("head", F.explode(found)).join(heads, "head").where(F.col("text").contains(F.col("pattern"))).select("bucket", "pattern", "sid")

    return met(dealt.where(F.length("text") <= _PIECE)), met(pieces)


def hits(coll: DataFrame, patterns: DataFrame, depth: int) -> DataFrame:
    """Rows (pattern, sid), each pair once, of patterns of any length; strings are cut for at least ``depth`` characters."""
    short, long = _meet(_dealt(coll), patterns, depth)
    return short.unionByName(long.distinct()).select("pattern", "sid")


def base_sets(coll: DataFrame, patterns: DataFrame, bound: int = 100_000) -> DataFrame:
    """(pattern, sids): the sorted ids of the strings that hold each pattern; empty sets included.

    The patterns, counted against ``bound``, are broadcast into one scan of the strings. A set is a row, so
    this is for sets that a task holds; ``bitmaps`` keeps sets of any size, 32,768 ids to a row.
    """
    wanted = patterns.select("pattern").distinct()
    if wanted.limit(bound + 1).count() > bound:
        raise ValueError(f"over {bound} patterns: use bitmaps")
    pairs = coll.join(F.broadcast(wanted), F.col("text").contains(F.col("pattern"))).select("pattern", "sid")
    found = pairs.groupBy("pattern").agg(F.sort_array(F.collect_list("sid")).alias("sids"))
    return wanted.join(found, "pattern", "left").select("pattern", F.coalesce("sids", F.expr("cast(array() as array<bigint>)")).alias("sids"))


def exact_by_sets(q: Query, coll: DataFrame, bits: int | None = None) -> DataFrame:
    """The ids that satisfy a query (sids) and their number (n), by array set operations on base sets.

    All ids meet in one row: the set-oriented baseline as it is described, for small collections. With
    ``bits`` there is a row for every slice of 2 ** bits numbers that ids can take, which holds no more than
    so many. ``exact_bitmap`` does the same by bitmaps.
    """
    names = [h.pattern for h in dict.fromkeys(q.leaves())]
    base = [F.sort_array(F.collect_list(F.when(F.col("text").contains(p), F.col("sid")))).alias(f"s{i}") for i, p in enumerate(names)]
    sets = [F.sort_array(F.collect_list("sid")).alias("every"), *base]
    wide = coll.agg(*sets) if bits is None else coll.groupBy(F.shiftright("sid", bits).alias("slice")).agg(*sets)
    number = {p: i for i, p in enumerate(names)}

    def up(x: Query):
        if isinstance(x, Has):
            return F.col(f"s{number[x.pattern]}")
        if isinstance(x, Not):
            return F.array_except("every", up(x.part))
        out = up(x.parts[0])
        for p in x.parts[1:]:
            out = F.array_intersect(out, up(p)) if isinstance(x, And) else F.array_union(out, up(p))
        return out

    kept = [] if bits is None else ["slice"]
    return wide.select(*kept, F.sort_array(up(q)).alias("sids")).withColumn("n", F.size("sids").cast("bigint"))


def bitmaps(pairs: DataFrame) -> DataFrame:
    """(pattern, bucket, bits): hits (pattern, sid) as bitmaps of 32,768 ids."""
    bucket = F.col("bucket") if "bucket" in pairs.columns else F.bitmap_bucket_number("sid").alias("bucket")
    return pairs.groupBy("pattern", bucket).agg(F.bitmap_construct_agg(F.bitmap_bit_position("sid")).alias("bits"))


def exact_bitmap(queries: Numbered, coll: DataFrame, depth: int = 0) -> DataFrame:
    """(query_id, n) by bitmaps: a string of a batch is a bit in the bitmap of each pattern that it holds, and all
    queries are evaluated on these. Only a task's counts leave it; a batch holds up to 4 KiB for each pattern of the
    workload, whatever the size of the collection. Patterns may have any length, so ``depth`` bears on nothing.
    """
    queries = list(queries)
    patterns = Patterns(h.pattern for _, q in queries for h in q.leaves())

    def evaluate(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total, seen = np.zeros(len(queries), np.int64), False
        for batch in batches:
            for at in range(0, batch.num_rows, _BITS):
                texts, row = distinct(batch.column("text").slice(at, _BITS))
                every = np.packbits(np.ones(len(row), bool))
                none = np.zeros_like(every)
                bits: dict[str, np.ndarray] = {}
                for i, places in patterns.places(texts):
                    held = np.zeros(len(texts), bool)
                    held[places] = True
                    bits[patterns.names[i]] = np.packbits(held[row])

                def up(x: Query, bits=bits, every=every, none=none) -> np.ndarray:
                    if isinstance(x, Has):
                        return bits.get(x.pattern, none)
                    if isinstance(x, Not):
                        return every & ~up(x.part, bits, every, none)
                    fold = np.bitwise_and.reduce if isinstance(x, And) else np.bitwise_or.reduce
                    return fold([up(p, bits, every, none) for p in x.parts])

                total += np.array([int(np.bitwise_count(up(q)).sum()) for _, q in queries], np.int64)
                seen = True
        if seen:
            yield pa.record_batch({"query_id": pa.array([i for i, _ in queries], pa.int64()), "n": pa.array(total)})

    return in_tasks(coll).select("text").mapInArrow(evaluate, "query_id bigint, n bigint").groupBy("query_id").agg(F.sum("n").alias("n"))


def bitmap_pair_counts(coll: DataFrame, patterns: list[str]) -> DataFrame:
    """(a, b, n_and, n_or) of pairs of patterns by Spark's bitmap aggregates alone."""
    spark = coll.sparkSession
    table = spark.createDataFrame([(p,) for p in patterns], "pattern string")
    maps = bitmaps(coll.join(F.broadcast(table), F.col("text").contains(F.col("pattern"))).select("pattern", "sid"))
    pairs = spark.createDataFrame([(a, b) for i, a in enumerate(patterns) for b in patterns[i + 1 :]], "a string, b string")
    both = pairs.select("*", F.explode(F.array("a", "b")).alias("pattern")).join(maps, "pattern")
    per = both.groupBy("a", "b", "bucket").agg(F.count("*").alias("k"), F.bitmap_and_agg("bits").alias("x"), F.bitmap_or_agg("bits").alias("y"))
    shared = F.when(F.col("k") == 2, F.bitmap_count("x")).otherwise(0)
    sums = per.groupBy("a", "b").agg(F.sum(shared).alias("n_and"), F.sum(F.bitmap_count("y")).alias("n_or"))
    zero = lambda c: F.coalesce(c, F.lit(0)).cast("bigint").alias(c)
    return pairs.join(sums, ["a", "b"], "left").select("a", "b", zero("n_and"), zero("n_or"))


def estimate_sample(queries: Numbered, coll: DataFrame, fraction: float, seed: int = 7) -> DataFrame:
    """The sampling baseline: true selectivities in a sample of the strings.

    A string is in the sample if a linear hash of its id, of a space of the prime's size, is under the fraction of it.
    """
    family = Family("linear", 1, PRIME, seed)
    sampled = coll.where(family.columns(F.col("sid"))[0] < int(fraction * PRIME))
    return exact_many(queries, sampled).select("query_id", F.col("s_true").alias("est"))


def estimate_theta(queries: Numbered, coll: DataFrame, lg: int = 12, sliced: bool = False) -> DataFrame:
    """The baseline of Spark's theta sketches: their set operations along the tree of each query.

    A sketch of up to 2 ** lg ids is exact. With ``sliced`` there are sketches for every 2 ** (lg - 1) numbers
    that ids can take, and their estimates add up: all of them are exact, however many strings there are.
    """
    queries = list(queries)
    names = sorted({h.pattern for _, q in queries for h in q.leaves()})
    column = {p: f"s{i}" for i, p in enumerate(names)}
    text = F.col("text")
    made = [F.theta_sketch_agg(F.when(text.contains(p), F.col("sid")), lg).alias(column[p]) for p in names]
    sets = [F.count("*").alias("total"), F.theta_sketch_agg("sid", lg).alias("every"), *made]
    wide = coll.groupBy(F.shiftright("sid", lg - 1).alias("slice")).agg(*sets) if sliced else coll.agg(*sets)

    def up(x: Query):
        if isinstance(x, Has):
            return F.col(column[x.pattern])
        if isinstance(x, Not):
            return F.theta_difference("every", up(x.part))
        out = up(x.parts[0])
        for p in x.parts[1:]:
            out = F.theta_intersection(out, up(p)) if isinstance(x, And) else F.theta_union(out, up(p), lg)
        return out

    sums = wide.agg(F.sum("total").alias("total"), *[F.sum(F.theta_sketch_estimate(up(q))).alias(f"n{i}") for i, (_, q) in enumerate(queries)])
    share = lambda i: F.coalesce(F.col(f"n{i}") / F.greatest("total", F.lit(1)), F.lit(0.0))
    pairs = F.array(*[F.struct(F.lit(qid).cast("bigint").alias("query_id"), share(i).alias("est")) for i, (qid, _) in enumerate(queries)])
    return sums.select(F.explode(pairs).alias("r")).select("r.*")
