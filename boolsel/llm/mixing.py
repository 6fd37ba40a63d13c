"""Mixing sources to target weights by a low-discrepancy schedule of equal-token blocks.

Every source's documents, in an order fixed by a digest of their ids, form one run of tokens that
is cut into blocks of equal length (to within a token). A schedule has as many slots as the
targets need blocks. Slot i gets the source whose stretch of the cumulative slot counts holds the
i-th van der Corput point, so any stretch of the schedule is close to the target mix; slots are
ranked within their source, and the r-th slot of a source takes its block r modulo the number of
its blocks. The few slots by which the points miss a source's count are moved to the sources
that lack them, and a source's last block is cut where its target is reached, so every source
contributes its target to within a token and no document is taken more than twice. A document has the
slots at which the schedule draws the block with its start, and ``mixed`` lays documents out by them.

Nothing depends on one task holding a source: positions and ranks are running sums over fine
buckets plus sums over the buckets' totals.

Defined results: a null text has size 0; a null source is the last one; documents of size 0 are
taken 0 times; equal rows are interchangeable; an empty table gives an empty result. Other columns
of any names pass through ``mixed``; those used inside carry the prefix ``m_``.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window, functions as F

from boolsel.llm.columns import only, shielded
from boolsel.llm.words import WORD
from boolsel.plans.scratch import materialise

WEIGHTS, SHARE, CAP = (3, 1, 2), 1.5, 2
BLOCK = 256
_CHUNK, _BINS, _ROWS = 4096, 1024, 256
# The masks that swap neighbouring groups of 1, 2, 4, 8 and 16 bits.
_SWAPS = ((1, 0x5555555555555555), (2, 0x3333333333333333), (4, 0x0F0F0F0F0F0F0F0F), (8, 0x00FF00FF00FF00FF), (16, 0x0000FFFF0000FFFF))


def word_count(text: Column) -> Column:
    return F.coalesce(F.regexp_count(text, F.lit(WORD)), F.lit(0)).cast("bigint")


def targets(sized: DataFrame, weights: tuple[int, ...] = WEIGHTS, share: float = SHARE, cap: int = CAP) -> DataFrame:
    """One row per source: m_id, m_source, m_size, m_weight, m_target.

    Weights repeat along the sources in code-point order, nulls last. What a source cannot take
    beyond ``cap`` times its size goes to the others by weight: with the sources in the order of
    cap over weight, the first that stays under its cap sets the level of all that follow. Only this
    table, a row per source, meets in one task.
    """
    by = Window.orderBy(F.col("m_source").asc_nulls_last())
    sources = sized.groupBy(F.col("source").alias("m_source")).agg(F.sum("size").alias("m_size"))
    sources = sources.withColumn("m_id", F.row_number().over(by) - 1)
    weight = F.element_at(F.array(*[F.lit(w) for w in weights]), (F.col("m_id") % len(weights) + 1).cast("int"))
    sources = sources.withColumn("m_weight", weight).withColumn("cap", cap * F.col("m_size"))
    order = [(F.col("cap") / F.col("m_weight")).asc(), F.col("m_id").asc()]
    before = Window.orderBy(*order).rowsBetween(Window.unboundedPreceding, -1)
    on = Window.orderBy(*order).rowsBetween(0, Window.unboundedFollowing)
    every = Window.partitionBy()
    room = F.lit(share) * F.sum("m_size").over(every) - F.coalesce(F.sum("cap").over(before), F.lit(0))
    level = room / F.sum("m_weight").over(on)
    staged = sources.withColumn("level", level).withColumn("place", F.row_number().over(Window.orderBy(*order)))
    free = F.when(F.col("level") * F.col("m_weight") < F.col("cap"), F.struct("place", "level"))
    staged = staged.withColumn("common", F.min(free).over(every)["level"])
    target = F.least(F.col("cap").cast("double"), F.coalesce(F.col("common") * F.col("m_weight"), F.col("cap").cast("double")))
    return staged.select("m_id", "m_source", "m_size", "m_weight", target.alias("m_target"))


def _laid_out(table: DataFrame, block: int) -> DataFrame:
    """Add how each source is cut: m_take tokens, m_blocks, m_short (block length), m_long (blocks with one more),
    m_full whole passes, m_rest tokens of the last one, m_slots."""
    take = F.floor(F.col("m_target") + 0.5).cast("bigint")
    blocks = F.greatest(F.lit(1), F.floor(F.col("m_size") / block + 0.5)).cast("bigint")
    out = table.withColumn("m_take", take).withColumn("m_blocks", blocks)
    out = out.withColumn("m_short", F.expr("m_size div m_blocks")).withColumn("m_long", F.expr("m_size % m_blocks"))
    out = out.withColumn("m_full", F.expr("if(m_size = 0, 0L, m_take div m_size)")).withColumn("m_rest", F.expr("if(m_size = 0, 0L, m_take % m_size)"))
    last = F.when(F.col("m_rest") > 0, block_of(F.col("m_rest") - 1) + 1).otherwise(F.lit(0))
    return out.withColumn("m_slots", F.when(F.col("m_size") > 0, F.col("m_full") * F.col("m_blocks") + last).otherwise(F.lit(0)).cast("bigint"))


def block_of(at: Column) -> Column:
    """The block of a source that holds its token number ``at``."""
    wide = F.col("m_long") * (F.col("m_short") + 1)
    return F.when(at < wide, F.floor(at / (F.col("m_short") + 1))).otherwise(F.col("m_long") + F.floor((at - wide) / F.col("m_short"))).cast("bigint")


def block_start(b: Column) -> Column:
    return b * F.col("m_short") + F.least(b, F.col("m_long"))


def _bit_reversed(i: Column) -> Column:
    """The 64 bits of a whole number in reverse."""
    for by, mask in _SWAPS:
        i = F.shiftleft(i.bitwiseAND(F.lit(mask)), by).bitwiseOR(F.shiftright(i, by).bitwiseAND(F.lit(mask)))
    return F.shiftleft(i, 32).bitwiseOR(F.shiftrightunsigned(i, 32))


def _before(sums: DataFrame, at: str, coarse: Column) -> DataFrame:
    """Sums ``n`` per (m_id, ``at``) with ``before``, those of a source's smaller ``at``: running sums over ``coarse`` parts and inside each, so no task orders all of a source's."""
    parted = sums.withColumn("m_part", coarse)
    parts = parted.groupBy("m_id", "m_part").agg(F.sum("n").alias("m_sum"))
    parts = parts.withColumn("m_sum", F.sum("m_sum").over(Window.partitionBy("m_id").orderBy("m_part")) - F.col("m_sum"))
    inside = F.sum("n").over(Window.partitionBy("m_id", "m_part").orderBy(at)) - F.col("n")
    return parted.withColumn("before", inside).join(parts, ["m_id", "m_part"]).withColumn("before", F.col("before") + F.col("m_sum")).drop("m_part", "m_sum")


def schedule(sources: DataFrame) -> DataFrame:
    """Rows (slot, m_id, rank): what source each slot draws from, and its how-manieth block that is.

    The points miss a source's count by a few slots that grow as the logarithm of all slots; these alone are
    numbered in one task.
    """
    spark = sources.sparkSession
    counts = sources.where("m_slots > 0").select("m_id", "m_slots")
    total = counts.agg(F.coalesce(F.sum("m_slots"), F.lit(0))).first()[0]
    upto = Window.orderBy("m_id").rowsBetween(Window.unboundedPreceding, 0)
    stretch = counts.withColumn("hi", F.sum("m_slots").over(upto)).withColumn("lo", F.col("hi") - F.col("m_slots"))
    wide = max(1, total // _BINS)
    stretch = stretch.withColumn("bin", F.explode(F.sequence(F.expr(f"lo div {wide}"), F.expr(f"(hi - 1) div {wide}"))))
    bits = max(1, (total - 1).bit_length())
    point = F.shiftrightunsigned(_bit_reversed(F.col("id")), 64 - bits)
    x = F.floor(point / float(1 << bits) * float(total)).cast("bigint")
    slots = spark.range(total).select(F.col("id").alias("slot"), x.alias("x")).withColumn("bin", F.expr(f"x div {wide}"))
    drawn = slots.join(stretch, "bin").where("x >= lo and x < hi").select("slot", "m_id", "m_slots", F.expr(f"slot div {_CHUNK}").alias("chunk"))
    drawn = materialise(drawn, "slots")
    chunks = drawn.groupBy("m_id", "chunk").agg(F.count("*").alias("n"))
    chunks = _before(chunks, "chunk", F.expr(f"chunk div {_CHUNK}"))
    inside = F.row_number().over(Window.partitionBy("m_id", "chunk").orderBy("slot")) - 1
    ranked = drawn.withColumn("inside", inside).join(chunks, ["m_id", "chunk"])
    ranked = ranked.select("slot", "m_id", "m_slots", (F.col("before") + F.col("inside")).alias("rank"))
    got = chunks.groupBy("m_id").agg(F.sum("n").alias("got"))
    lack = counts.join(got, "m_id", "left").withColumn("got", F.coalesce("got", F.lit(0))).where("got < m_slots")
    lack = lack.select("m_id", F.explode(F.expr("sequence(got, m_slots - 1)")).alias("rank"))
    lack = lack.withColumn("n", F.row_number().over(Window.orderBy("m_id", "rank")))
    spare = ranked.where("rank >= m_slots").select("slot", F.row_number().over(Window.orderBy("slot")).alias("n"))
    moved = spare.join(lack, "n").select("slot", "m_id", "rank")
    return ranked.where("rank < m_slots").select("slot", "m_id", "rank").unionByName(moved)


def positions(sized: DataFrame, sources: DataFrame, key: str) -> DataFrame:
    """The sized rows with their source's layout and ``m_start``, their place in its run of tokens."""
    digits = 1
    rows = sized.count()
    while rows > _ROWS * 16**digits:
        digits += 1
    joined = sized.join(sources, sized.source.eqNullSafe(sources.m_source))
    shuffled = F.md5(F.concat(F.lit("mix:"), F.coalesce(F.col(key).cast("string"), F.lit(""))))
    joined = joined.withColumn("m_hash", shuffled).withColumn("m_bucket", F.substring("m_hash", 1, digits))
    totals = joined.groupBy("m_id", "m_bucket").agg(F.sum("size").alias("n"))
    totals = _before(totals, "m_bucket", F.substring("m_bucket", 1, digits // 2)).select("m_id", "m_bucket", F.col("before").alias("m_before"))
    ties = [c for c in (key, "size", "m_row") if c in sized.columns]
    inner = Window.partitionBy("m_id", "m_bucket").orderBy("m_hash", *ties).rowsBetween(Window.unboundedPreceding, 0)
    placed = joined.withColumn("m_upto", F.sum("size").over(inner)).join(totals, ["m_id", "m_bucket"])
    return placed.withColumn("m_start", F.col("m_before") + F.col("m_upto") - F.col("size"))


def mix(sized: DataFrame, key: str = "doc_id", block: int = BLOCK, **rules) -> tuple[DataFrame, DataFrame]:
    """The mix of rows (key, source, size): what each row gives, and the schedule.

    The first result has the given columns, m_size and m_target of the source, m_taken, the tokens that
    the mix takes of the row, repeats counted, and m_slots, the slots of the schedule at which the block
    with the row's start (with its first taken token, if only a later block is taken) is drawn, in order.
    """
    sources = materialise(_laid_out(targets(sized, **rules), block), "sources")
    slots = materialise(schedule(sources), "schedule")
    placed = positions(sized, sources, key)
    cut = placed.where("size > 0").withColumn("m_block", F.explode(F.sequence(block_of(F.col("m_start")), block_of(F.col("m_start") + F.col("size") - 1))))
    cut = cut.withColumn("lo", F.greatest("m_start", block_start(F.col("m_block"))))
    cut = cut.withColumn("hi", F.least(F.col("m_start") + F.col("size"), block_start(F.col("m_block") + 1)))
    layout = sources.select("m_id", "m_blocks", "m_full")
    drawn = slots.join(layout, "m_id").groupBy("m_id", F.expr("rank % m_blocks").alias("m_block"))
    drawn = drawn.agg(
        F.sum(F.when(F.expr("rank div m_blocks") < F.col("m_full"), 1).otherwise(0)).alias("whole"),
        F.sum(F.when(F.expr("rank div m_blocks") >= F.col("m_full"), 1).otherwise(0)).alias("part"),
        F.sort_array(F.collect_list(F.when(F.expr("rank div m_blocks") < F.col("m_full"), F.col("slot")))).alias("whole_slots"),  # a block is drawn once a pass
        F.min(F.when(F.expr("rank div m_blocks") >= F.col("m_full"), F.col("slot"))).alias("part_slot"),
    )
    length = F.col("hi") - F.col("lo")
    part = F.greatest(F.lit(0), F.least("hi", "m_rest") - F.col("lo"))
    given = F.coalesce(F.col("whole") * length + F.col("part") * part, F.lit(0))
    out = [*sized.columns, "m_size", "m_target"]
    at = F.when(part > 0, F.sort_array(F.concat("whole_slots", F.array_compact(F.array("part_slot"))))).otherwise(F.col("whole_slots"))
    first = F.min_by(at, F.when(F.size(at) > 0, F.col("m_block")))
    joined = cut.join(drawn, ["m_id", "m_block"], "left")
    taken = joined.groupBy("m_id", "m_start", *out).agg(F.sum(given).cast("bigint").alias("m_taken"), first.alias("m_slots"))
    nowhere = F.expr("cast(array() as array<bigint>)")
    none = placed.where("size = 0").select(*out, F.lit(0).cast("bigint").alias("m_taken"), nowhere.alias("m_slots"))
    return taken.select(*out, "m_taken", F.coalesce("m_slots", nowhere).alias("m_slots")).unionByName(none), slots


def mix_documents(docs: DataFrame, key: str = "doc_id", text: str = "text", source: str = "source", block: int = BLOCK) -> DataFrame:
    """Per document: key, source, size, m_size, m_target, m_taken and m_slots."""
    sized = only(docs, key, text, source).select(F.col(f"`{key}`"), F.col(f"`{source}`").alias("source"), word_count(F.col(f"`{text}`")).alias("size"))
    return mix(materialise(sized, "sizes"), key, block)[0]


def mixed(docs: DataFrame, key: str = "doc_id", text: str = "text", source: str = "source", block: int = BLOCK, order: str = "file") -> DataFrame:
    """The documents as often as the mix takes them (their taken share of their size, rounded), in the order of the schedule.

    A copy stands where its start is drawn. With ``order="file"`` each partition, and so each file written of
    it, holds a random part of the documents in that order; with "global" the partitions follow each other
    in it too, for one more shuffle of the texts.
    """
    if order not in ("file", "global"):
        raise ValueError("order is file or global")
    return shielded(docs, (key, text, source), lambda d: _mixed(d, key, text, source, block, order))


def _mixed(docs: DataFrame, key: str, text: str, source: str, block: int, order: str) -> DataFrame:
    numbered = materialise(docs.withColumn("m_row", F.monotonically_increasing_id()), "numbered")
    sized = numbered.select(F.col(f"`{key}`").alias("m_key"), F.col(f"`{source}`").alias("source"), word_count(F.col(f"`{text}`")).alias("size"), "m_row")
    taken = mix(materialise(sized, "sizes"), "m_key", block)[0]
    times = F.floor((2 * F.col("m_taken") + F.col("size")) / (2 * F.col("size"))).cast("int")
    copies = taken.where("size > 0").select("m_row", times.alias("m_copies"), "m_slots")
    chosen = copies.where("m_copies > 0")
    repeated = numbered.join(chosen, "m_row").withColumn("m_copy", F.explode(F.sequence(F.lit(1), F.col("m_copies"))))
    slot = F.get("m_slots", F.least(F.col("m_copy"), F.size("m_slots")) - 1)
    laid = repeated.withColumn("m_slot", slot)
    laid = laid.repartitionByRange("m_slot", "m_row") if order == "global" else laid
    return laid.sortWithinPartitions("m_slot", "m_row", "m_copy").select(*[F.col(f"`{c}`") for c in docs.columns])
