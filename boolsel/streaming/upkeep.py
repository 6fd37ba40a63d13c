"""Keeping a catalogue up to date from streams.

Counts add and signatures take minima, so a batch's own catalogue is merged into the stored one.
A signature can't forget a string; windows therefore keep a catalogue to a pane and expire by
dropping panes, and sliding windows merge panes.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, functions as F
from pyspark.sql.streaming.query import StreamingQuery

from boolsel.functions.hashing import Family, signature_agg
from boolsel.operators.catalogue import build_catalogue, distinct_grams, merge_catalogues
from boolsel.plans.query import Query


def event_text() -> Column:
    return F.concat_ws(" ", "event_type", "props")


def read_events(spark: SparkSession, path: str, schema, glob: str = "*.parquet", files: int = 1) -> DataFrame:
    """A stream of event files of a folder, with ``ts`` as an instant.

    Times without a zone are read as UTC, whatever the session's zone, so panes start at UTC midnight.
    """
    stream = spark.readStream.schema(schema).option("maxFilesPerTrigger", files).option("pathGlobFilter", glob).parquet(path)
    if schema["ts"].dataType.typeName() == "timestamp_ntz":
        stream = stream.withColumn("ts", F.from_utc_timestamp(F.col("ts").cast("timestamp"), F.current_timezone()))
    return stream


def without_zone(instant: Column) -> Column:
    """The UTC reading of an instant as a time without a zone."""
    return F.to_utc_timestamp(instant, F.current_timezone()).cast("timestamp_ntz")


def gram_rows(events: DataFrame, depth: int, *keep: str) -> DataFrame:
    """(keep..., sid, gram) of a stream or table of events; stateless."""
    rows = events.select(*keep, F.col("event_id").alias("sid"), event_text().alias("text"))
    return rows.select(*keep, "sid", F.explode(distinct_grams(F.col("text"), depth)).alias("gram"))


def windowed_catalogue(events: DataFrame, width: str = "1 hour", late: str = "2 hours", depth: int = 3, family: Family | None = None, slide: str | None = None) -> DataFrame:
    """A catalogue per window of event time; rows later than the watermark are dropped.

    Sliding windows are grouped directly here; over stored tumbling panes use merge_panes.
    """
    grams = gram_rows(events.withWatermark("ts", late), depth, "ts")
    pane = F.window("ts", width, slide) if slide else F.window("ts", width)
    made = [F.count("*").alias("n_strings")] + ([signature_agg(F.col("sid"), family).alias("sig")] if family else [])
    found = grams.groupBy(pane.alias("pane"), "gram").agg(*made)
    return found.select(F.col("pane.start").alias("start"), F.col("pane.end").alias("end"), "gram", "n_strings", *(["sig"] if family else []))


def session_selectivity(events: DataFrame, q: Query, gap: str = "30 minutes", late: str = "2 hours") -> DataFrame:
    """Per user session: events, and those that satisfy the query."""
    rows = events.withWatermark("ts", late).withColumn("text", event_text())
    found = rows.groupBy(F.session_window("ts", gap).alias("s"), "user_id").agg(F.count("*").alias("n_rows"), F.count_if(q.to_column(F.col("text"))).alias("n_match"))
    return found.select("user_id", F.col("s.start").alias("start"), F.col("s.end").alias("end"), "n_rows", "n_match")


def merge_panes(panes: DataFrame, width_panes: int, pane_seconds: int) -> DataFrame:
    """Sliding windows of ``width_panes`` tumbling panes: each pane joins the windows it is in, then merges."""
    shifts = F.sequence(F.lit(0), F.lit(width_panes - 1))
    spread = panes.withColumn("back", F.explode(shifts)).withColumn("start", F.timestamp_seconds(F.unix_timestamp("start") - F.col("back") * pane_seconds))
    spread = spread.withColumn("end", F.timestamp_seconds(F.unix_timestamp("start") + width_panes * pane_seconds)).drop("back")
    return merge_catalogues(spread.withColumn("len", F.length("gram")))


class CatalogueSink:
    """A stored catalogue that takes in batches once each.

    Versions are folders named by the batch that made them; a batch that is replayed after a failure
    writes the same version again from the same predecessor, so its strings are never counted twice.
    """

    def __init__(self, spark: SparkSession, path: str, depth: int, family: Family = Family()):  # noqa: B008
        self.spark, self.path, self.depth, self.family = spark, path, depth, family

    def _versions(self) -> list[int]:
        jvm = self.spark._jvm
        root = jvm.org.apache.hadoop.fs.Path(self.path)
        fs = root.getFileSystem(self.spark.sparkContext._jsc.hadoopConfiguration())
        if not fs.exists(root):
            return []
        names = [s.getPath().getName() for s in fs.listStatus(root)]
        done = [n for n in names if n.startswith("batch=") and fs.exists(jvm.org.apache.hadoop.fs.Path(root, f"{n}/_SUCCESS"))]
        return sorted(int(n[6:]) for n in done)

    def read(self) -> DataFrame:
        """The catalogue after the last batch."""
        return self.spark.read.parquet(f"{self.path}/batch={self._versions()[-1]}")

    def take(self, batch: DataFrame, batch_id: int) -> None:
        """For foreachBatch: merge the catalogue of a batch (sid, text) into the version before it."""
        fresh = build_catalogue(batch, self.depth, self.family)
        before = [v for v in self._versions() if v < batch_id]
        if before:
            fresh = merge_catalogues(self.spark.read.parquet(f"{self.path}/batch={before[-1]}"), fresh)
        fresh.write.mode("overwrite").parquet(f"{self.path}/batch={batch_id}")

    def start(self, stream: DataFrame, checkpoint: str) -> StreamingQuery:
        """Keep the catalogue of a stream (sid, text, ts); repeated ids within the watermark are dropped."""
        once = stream.withWatermark("ts", "2 hours").dropDuplicatesWithinWatermark(["sid"]).select("sid", "text")
        return once.writeStream.foreachBatch(self.take).option("checkpointLocation", checkpoint).start()
