"""Trees that grow: path counts, samples and sessions over streams of events.

The sample of a stream keeps the roots with the smallest draw keys, so it equals the sample that a batch over
the same events would draw; nothing depends on the order of arrival."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators.sample import SampleTree, subtree_sample
from ..sources.relational import users_of

EVENTS = "event_id long, ts timestamp, user_id long, event_type string, value double, props string"


def read_events(spark: SparkSession, path: str, files_per_trigger: int = 1) -> DataFrame:
    """A stream over Parquet files of events."""
    return spark.readStream.schema(EVENTS).option("maxFilesPerTrigger", files_per_trigger).parquet(path)


def path_counts(events: DataFrame) -> DataFrame:
    """Running counts of the label paths of event nodes (update or complete mode)."""
    return events.groupBy(F.concat(F.lit("/log/user/"), F.col("event_type")).alias("label_path")).agg(F.count("*").alias("n"))


def tumbling(events: DataFrame, size: str = "1 day", slide: str | None = None, late: str = "1 hour") -> DataFrame:
    """Event nodes by window and type; events later than ``late`` are dropped (Spark counts them in its progress)."""
    w = F.window("ts", size, slide) if slide else F.window("ts", size)
    return events.withWatermark("ts", late).groupBy(w, "event_type").agg(F.count("*").alias("n"), F.sum("value").alias("total"))


def sessions(events: DataFrame, gap: str = "30 minutes", late: str = "1 hour") -> DataFrame:
    """A subtree for each session of a user."""
    return events.withWatermark("ts", late).groupBy(F.session_window("ts", gap), "user_id").agg(F.count("*").alias("n"))


def once(events: DataFrame, late: str = "1 hour") -> DataFrame:
    """Each event id once."""
    return events.withWatermark("ts", late).dropDuplicatesWithinWatermark(["event_id"])


def followed_by(events: DataFrame, first: str, then: str, within: str = "1 hour", late: str = "1 hour") -> DataFrame:
    """Pairs of events of one user: ``first``, and ``then`` at most ``within`` later."""
    a = events.where(F.col("event_type") == first).withWatermark("ts", late).select(F.col("user_id").alias("u1"), F.col("ts").alias("t1"), F.col("event_id").alias("e1"))
    b = events.where(F.col("event_type") == then).withWatermark("ts", late).select(F.col("user_id").alias("u2"), F.col("ts").alias("t2"), F.col("event_id").alias("e2"))
    return a.join(b, F.expr(f"u1 = u2 and t2 > t1 and t2 <= t1 + interval {within}"))


def with_dimension(events: DataFrame, dimension: DataFrame, key: str = "user_id") -> DataFrame:
    """A stream joined with a table at rest."""
    return events.join(dimension, key, "left")


class IncrementalSample:
    """Keeps the events of a stream in a table and redraws the sample on demand: the draw is a linear pass, and a
    larger tree with the same fraction and seed keeps the roots it had as far as they stay among the smallest."""

    def __init__(self, spark: SparkSession, path: str, f, seed: int = 42):
        self.spark, self.path, self.f, self.seed = spark, path, f, seed

    def absorb(self, batch: DataFrame, number: int) -> None:
        """For ``foreachBatch``: each batch is a folder of its own, so a repeated batch is written over."""
        batch.write.mode("overwrite").parquet(f"{self.path}/batch={number}")

    def sample(self) -> SampleTree:
        events = self.spark.read.parquet(self.path).drop("batch")
        return subtree_sample(users_of(events), self.f, self.seed)
