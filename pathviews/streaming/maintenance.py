"""Graphs and views that follow a stream of events: insert-only, by deltas."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..operators import algebra as alg
from ..sources.shared import settled


def read_events(spark: SparkSession, path: str, per_trigger: int | None = None) -> DataFrame:
    """A stream of event files, event times as timestamps, which watermarks need."""
    schema = spark.read.parquet(path).schema
    reader = spark.readStream.schema(schema)
    reader = reader.option("maxFilesPerTrigger", per_trigger) if per_trigger else reader
    return reader.parquet(path).withColumn("ts", F.col("ts").cast("timestamp"))


def windowed_label_stats(events: DataFrame, width: str = "1 hour", slide: str | None = None, late: str = "10 minutes") -> DataFrame:
    """Events and distinct-user estimates per window and type; events later than the watermark are dropped."""
    window = F.window("ts", width, slide) if slide else F.window("ts", width)
    counted = events.withWatermark("ts", late).groupBy(window.alias("w"), "event_type")
    return counted.agg(F.count("*").alias("n"), F.approx_count_distinct("user_id").alias("users")).select(F.col("w.start").alias("start"), F.col("w.end").alias("stop"), "event_type", "n", "users")


def session_label_stats(events: DataFrame, gap: str = "30 minutes", late: str = "10 minutes") -> DataFrame:
    """Events per user session."""
    session = F.session_window("ts", gap)
    counted = events.withWatermark("ts", late).groupBy(session.alias("w"), "user_id").agg(F.count("*").alias("n"))
    return counted.select("user_id", F.col("w.start").alias("start"), F.col("w.end").alias("stop"), "n")


def unique_events(events: DataFrame, late: str = "10 minutes") -> DataFrame:
    return events.withWatermark("ts", late).dropDuplicatesWithinWatermark(["event_id"])


class ChainMaintainer:
    """The chain graph and one closure on it, kept up with micro-batches through ``foreachBatch``.

    A batch's events must be later than those of the same user before. The last event of each user
    joins the batch's first to one edge; the closure grows by the pairs that a new edge completes.
    State is kept as tables in the shared folder.
    """

    def __init__(self, spark: SparkSession, label: str):
        self.label = label
        self.last = spark.createDataFrame([], "user_id long, event_id long, event_type string")
        self.edges = spark.createDataFrame([], "src long, label string, dst long")
        self.pairs = spark.createDataFrame([], "src long, dst long")

    def add(self, batch: DataFrame, batch_id: int = 0) -> None:
        order = Window.partitionBy("user_id").orderBy("at", "ts", "event_id")
        fresh = batch.select("user_id", "event_id", "event_type", "ts", F.lit(1).alias("at"))
        before = self.last.select("user_id", "event_id", "event_type", F.lit(None).cast("timestamp").alias("ts"), F.lit(0).alias("at"))
        rows = before.unionByName(fresh).withColumn("next", F.lead("event_id").over(order))
        edges = settled(rows.where("next IS NOT NULL").select(F.col("event_id").alias("src"), F.col("event_type").alias("label"), F.col("next").alias("dst")))
        self.last = settled(rows.where("next IS NULL").select("user_id", "event_id", "event_type"))
        self.edges = settled(self.edges.unionByName(edges))
        self.pairs = self._grown(edges.where(F.col("label") == self.label).select("src", "dst"))

    def _grown(self, steps: DataFrame) -> DataFrame:
        """Known pairs and those through at least one new edge: (known or nothing), new path, (known or nothing)."""
        old = alg.PairSet(self.pairs, True)
        step = alg.PairSet(steps)
        # One new edge between old paths, then any number of such steps: paths alternate old and new parts.
        through = alg.concat(alg.concat(old, step), old)
        more = alg.closure(alg.PairSet(settled(through.df))).df
        return settled(self.pairs.unionByName(more).distinct())


def insert_into_concat(known: DataFrame, left: DataFrame, right: DataFrame, more_left: DataFrame, more_right: DataFrame) -> DataFrame:
    """A stored concatenation after inserts: new left with all right, and old left with new right."""
    grown = alg.joined(more_left, right.unionByName(more_right)).unionByName(alg.joined(left, more_right))
    return known.unionByName(grown).distinct()
