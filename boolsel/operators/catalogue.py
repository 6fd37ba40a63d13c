"""The catalogue of substrings: one row per gram with its exact string count and signature.

Building is a flat aggregation in the place of a tree: each string emits its distinct grams, and
counts and component-wise minima are grouped by gram. The hash values are computed inside the
aggregate from the 8-byte id, so what is shuffled is one row per gram and task; grams that occur
nearly everywhere are combined before the shuffle, which also takes the skew out of them.
"""

from __future__ import annotations

from collections.abc import Iterable, Iterator
from dataclasses import asdict

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession, functions as F

from boolsel.functions.hashing import Family, signature_agg
from boolsel.functions.patterns import Patterns, distinct

DEPTH = 7
ID_NODE, SIG_COMPONENT = 8, 4


def distinct_grams(text: Column, depth: int, least: int = 1) -> Column:
    """The distinct substrings of ``least`` to ``depth`` characters of a string.

    One array per length, so the intermediate never exceeds depth times the length in entries.
    """
    size = F.length(text)
    of_length = lambda k: F.when(
        size >= k, F.transform(F.sequence(F.lit(1), size - (k - 1)), lambda i: F.substring(text, i, F.lit(k)))
    ).otherwise(F.expr("array()"))
    return F.array_distinct(F.concat(*[of_length(k) for k in range(least, depth + 1)]))


def explode_grams(coll: DataFrame, depth: int = DEPTH, least: int = 1, chunk: int = 4096) -> DataFrame:
    """Rows (gram, sid), each pair once.

    A string of over ``chunk`` characters is cut into pieces that overlap by depth - 1, so no row holds
    the grams of a whole long text; the pairs are then made distinct again. Shorter strings, nearly
    all of most collections, take no part in that shuffle.
    """
    keep = [c for c in coll.columns if c not in ("sid", "text")]
    short = coll.where(F.length("text") <= chunk)
    long = coll.where(F.length("text") > chunk)
    starts = F.sequence(F.lit(1), F.length("text"), F.lit(chunk))
    pieces = long.select(*keep, "sid", F.explode(F.transform(starts, lambda i: F.substring(F.col("text"), i, F.lit(chunk + depth - 1)))).alias("text"))
    emit = lambda df: df.select(*keep, "sid", F.explode(distinct_grams(F.col("text"), depth, least)).alias("gram"))
    return emit(short).unionByName(emit(pieces).distinct())


def aggregate_grams(pairs: DataFrame, family: Family | None, by: tuple[str, ...] = ()) -> DataFrame:
    """Group (gram, sid) pairs to catalogue rows; without a family only counts are kept."""
    made = [F.count("*").alias("n_strings")]
    if family is not None:
        made.append(signature_agg(F.col("sid"), family).alias("sig"))
    rows = pairs.groupBy(*by, "gram").agg(*made)
    return rows.withColumn("len", F.length("gram")).select(*by, "gram", "len", "n_strings", *(["sig"] if family is not None else []))


def build_catalogue(coll: DataFrame, depth: int = DEPTH, family: Family | None = Family()) -> DataFrame:  # noqa: B008
    """All grams of up to ``depth`` characters: gram, len, n_strings, sig. One scan, one shuffle.

    A collection with an ``attr`` column gets one catalogue over (attr, gram).
    """
    by = ("attr",) if "attr" in coll.columns else ()
    return aggregate_grams(explode_grams(coll, depth), family, by)


def catalogue_for(coll: DataFrame, patterns: DataFrame, family: Family | None = Family(), bound: int = 100_000) -> DataFrame:  # noqa: B008
    """The catalogue rows of the given ``patterns`` (pattern) alone, of any length.

    The patterns are a workload whose size is checked: up to ``bound`` they are broadcast and every
    string is tested once for each; nothing but matches leaves the scan. More of them are located
    through their grams of one length instead, by an equality join.
    """
    wanted = patterns.select(F.col("pattern").alias("gram")).where("gram is not null").distinct()
    if wanted.limit(bound + 1).count() <= bound:
        pairs = coll.join(F.broadcast(wanted), F.col("text").contains(F.col("gram")), "inner").select("gram", "sid")
        return aggregate_grams(pairs, family)
    shortest = wanted.agg(F.min(F.length("gram"))).first()[0]
    if not shortest:
        raise ValueError("an empty pattern cannot be located by its grams")
    heads = wanted.withColumn("head", F.substring("gram", 1, shortest))
    grams = coll.select("sid", "text", F.explode(distinct_grams(F.col("text"), shortest, shortest)).alias("head"))
    return aggregate_grams(grams.join(heads, "head").where(F.col("text").contains(F.col("gram"))).select("gram", "sid"), family)


def in_tasks(coll: DataFrame) -> DataFrame:
    """The strings in as many tasks as the session has, however few bytes they are: each of them meets many patterns."""
    tasks = int(coll.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    return coll.where("text is not null").repartition(tasks, "sid")


def catalogue_by_tasks(coll: DataFrame, patterns: Iterable[str], family: Family = Family()) -> DataFrame:  # noqa: B008
    """The catalogue rows of the given patterns, as ``catalogue_for`` has them, with one row to a pattern leaving a task.

    A task adds up counts and takes minima batch by batch, in room that follows the patterns. The hash
    values of an id are computed once, equal texts of a batch are looked through once.
    """
    wanted, ell, empty = Patterns(patterns), family.ell, family.space  # which no hash takes

    def gather(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        counts = np.zeros(len(wanted.names), np.int64)
        least = np.full((len(wanted.names), ell), empty, np.int64)
        for batch in batches:
            if not batch.num_rows:
                continue
            texts, row = distinct(batch.column("text"))
            hashes = batch.column("hashes").flatten().fill_null(empty)  # a null id counts, but has no hash values
            hashes = hashes.to_numpy(zero_copy_only=False).reshape(-1, ell)
            order = np.argsort(row, kind="stable")
            sizes = np.bincount(row, minlength=len(texts))
            of_text = np.minimum.reduceat(hashes[order], np.cumsum(sizes) - sizes, axis=0)
            for i, places in wanted.places(texts):
                counts[i] += sizes[places].sum()
                least[i] = np.minimum(least[i], of_text[places].min(axis=0))
        for at in range(0, len(counts), 1000):
            held = [i for i in range(at, min(at + 1000, len(counts))) if counts[i]]
            sigs = pa.ListArray.from_arrays(pa.array(np.arange(len(held) + 1) * ell, pa.int32()), pa.array(least[held].ravel()))
            yield pa.record_batch({"gram": pa.array([wanted.names[i] for i in held], pa.string()), "n": pa.array(counts[held]), "least": sigs})

    # As they are: a coalesce or cast around each of 50 values took Spark eight times as long, a cast of their array over twenty.
    hashed = in_tasks(coll).select("text", F.array(*family.columns(F.col("sid"))).alias("hashes"))
    rows = hashed.mapInArrow(gather, "gram string, n bigint, least array<bigint>").groupBy("gram")
    made = rows.agg(F.sum("n").alias("n_strings"), F.array(*[F.min(F.col("least")[i]) for i in range(ell)]).alias("sig"))
    return made.select("gram", F.length("gram").alias("len"), "n_strings", "sig")


def build_pruned(coll: DataFrame, min_count: int, depth: int = DEPTH, family: Family | None = Family(), bound: int = 1_000_000) -> DataFrame:  # noqa: B008
    """What pruning a full catalogue at ``min_count`` leaves, built level by level.

    A gram can only be frequent if its prefix and suffix of one character less are. While a level has
    at most ``bound`` survivors, which a count confirms, they are broadcast and rare grams are dropped in
    the scan; a larger level meets the grams by shuffled joins. An ``attr`` column parts the catalogue.
    """
    from boolsel.plans.scratch import materialise

    by = ("attr",) if "attr" in coll.columns else ()
    levels: list[DataFrame] = []
    survivors, few = None, True
    for k in range(1, depth + 1):
        pairs = explode_grams(coll, k, k)
        if survivors is not None:
            known = survivors.select(*by, F.col("gram").alias("part"))
            known = F.broadcast(known) if few else known
            for start in (1, 2):
                pairs = pairs.withColumn("part", F.expr(f"substring(gram, {start}, {k - 1})")).join(known, [*by, "part"], "left_semi").drop("part")
        survivors = materialise(aggregate_grams(pairs, family, by).where(F.col("n_strings") >= min_count), f"level-{k}")
        n = survivors.limit(bound + 1).count()
        few = n <= bound
        if not n:
            break
        levels.append(survivors)
    if not levels:
        return aggregate_grams(explode_grams(coll, 1), family, by).where(F.lit(False))
    out = levels[0]
    for more in levels[1:]:
        out = out.unionByName(more)
    return out


def merge_catalogues(*catalogues: DataFrame) -> DataFrame:
    """One catalogue of collections with disjoint ids: counts add up, signatures take the minimum."""
    whole = catalogues[0]
    for c in catalogues[1:]:
        whole = whole.unionByName(c)
    by = [c for c in whole.columns if c not in ("len", "n_strings", "sig")]
    made = [F.first("len").alias("len"), F.sum("n_strings").alias("n_strings")]
    if "sig" in whole.columns:
        ell = whole.select(F.size("sig")).first()
        made.append(F.array(*[F.min(F.col("sig")[i]) for i in range(ell[0] if ell else 0)]).alias("sig"))
    return whole.groupBy(*by).agg(*made)


def locate(cat: DataFrame, patterns: DataFrame, bound: int = 1_000_000) -> DataFrame:
    """``patterns`` (pattern, ...) with gram, n_strings and sig where the catalogue has them, null where not.

    The patterns are the small side: they are broadcast into the catalogue's scan while a count
    confirms it; the rows that match come back by a join on the few that were found.
    """
    distinct = patterns.select(F.col("pattern").alias("gram")).distinct()
    small = distinct.limit(bound + 1).count() <= bound
    found = cat.join(F.broadcast(distinct) if small else distinct, "gram", "left_semi")
    return patterns.join(found, patterns.pattern == found.gram, "left")


def catalogue_bytes(cat: DataFrame, mode: str = "sh", ell: int | None = None) -> DataFrame:
    """Nodes and bytes: the gram and a count for each, and with ``sh`` four bytes per component."""
    size = F.octet_length("gram") + ID_NODE
    if mode == "sh":
        size = size + SIG_COMPONENT * (F.size("sig") if ell is None else F.lit(ell))
    elif mode == "packed":
        size = size + F.ceil((F.size("sig") if ell is None else F.lit(ell)) * 17 / 8)
    elif mode != "id":
        raise ValueError("mode is sh, packed or id")
    return cat.agg(F.count("*").alias("nodes"), F.coalesce(F.sum(size), F.lit(0)).cast("bigint").alias("bytes"))


def by_length(cat: DataFrame) -> DataFrame:
    """Nodes and gram bytes by gram length, with a total row (len null)."""
    return cat.rollup("len").agg(F.count("*").alias("nodes"), F.sum(F.octet_length("gram")).cast("bigint").alias("bytes"))


def save_catalogue(cat: DataFrame, path: str, n_total: int, family: Family, depth: int, min_count: int = 1) -> None:
    """Write the rows by length, sorted by gram within files, and one metadata row beside them."""
    spark = cat.sparkSession
    cat.repartitionByRange("len", "gram").sortWithinPartitions("len", "gram").write.mode("overwrite").partitionBy("len").parquet(f"{path}/rows")
    meta = {"n_total": n_total, "depth": depth, "min_count": min_count, **asdict(family)}
    spark.createDataFrame([tuple(meta.values())], list(meta)).write.mode("overwrite").json(f"{path}/meta")


def load_catalogue(spark: SparkSession, path: str, family: Family | None = None) -> tuple[DataFrame, dict]:
    """The rows and the metadata; raises if the signatures are of another family than asked for."""
    schema = "n_total bigint, depth int, min_count bigint, kind string, ell int, space bigint, seed bigint"
    meta = spark.read.schema(schema).json(f"{path}/meta").first().asDict()
    if family is not None and any(meta[k] != v for k, v in asdict(family).items()):
        raise ValueError(f"the catalogue's signatures are of {meta}")
    return spark.read.parquet(f"{path}/rows"), meta
