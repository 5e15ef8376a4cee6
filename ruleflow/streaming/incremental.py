"""Fixpoints over streams: each micro-batch is a set of new base facts.

Positive rules are monotone, so late and repeated facts are just later deltas: what is known stays,
and a batch costs the waves that its new facts start. Facts that a failed wave took wait again, so a
batch that is delivered a second time goes on where the first delivery stopped, and one that was
finished adds nothing: foreachBatch's at-least-once delivery is exact. With a state folder, each step
is recorded there by an atomic rename, and a new object over the folder resumes from the last one.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators.fixpoint import Evaluation
from ..operators.relations import bind
from ..plans.lang import Program


class StreamingFixpoint:
    """A program whose table `pred` grows by a stream. Other tables are static. state: a shared folder that survives the driver."""

    def __init__(self, spark: SparkSession, program: Program, pred: str, schema: str, static: dict[str, DataFrame] | None = None, state: str | None = None):
        if any(r.negated for r in program.rules):
            raise ValueError("streams need rules without negation, which never retract")
        self.pred = pred
        empty = bind(spark.createDataFrame([], schema))
        self.evaluation = Evaluation(spark, program, {pred: empty, **(static or {})}, order="any", count_firings=False, growing=frozenset({pred}), state=state).run()

    def batch(self, rows: DataFrame, batch_id: int = 0) -> None:
        self.evaluation.feed(self.pred, bind(rows))

    def start(self, stream: DataFrame, checkpoint: str, **trigger):
        """A streaming query that feeds every micro-batch."""
        return stream.writeStream.foreachBatch(self.batch).option("checkpointLocation", checkpoint).trigger(**(trigger or {"availableNow": True})).start()

    def facts(self, pred: str) -> DataFrame:
        return self.evaluation.relations[pred].facts()


def rate_pairs(spark: SparkSession, rows_per_second: int = 10) -> DataFrame:
    """A stream of edges (value, value + 1) from the built-in rate source, for trials."""
    return spark.readStream.format("rate").option("rowsPerSecond", rows_per_second).load().select(F.col("value").alias("a"), (F.col("value") + 1).alias("b"))


def windowed_counts(events: DataFrame, size: str, slide: str | None = None, late: str = "1 hour") -> DataFrame:
    """Events per type in tumbling or sliding windows; on a stream, events later than `late` are left out."""
    marked = events.withWatermark("ts", late) if events.isStreaming else events
    return marked.groupBy(F.window("ts", size, slide).alias("w"), "event_type").agg(F.count(F.lit(1)).alias("n")).select(F.col("w.start").alias("start"), "event_type", "n")


def sessions(events: DataFrame, gap: str, late: str = "1 hour") -> DataFrame:
    """Events per user and session, which ends when nothing follows for `gap`."""
    marked = events.withWatermark("ts", late) if events.isStreaming else events
    return marked.groupBy("user_id", F.session_window("ts", gap).alias("w")).agg(F.count(F.lit(1)).alias("n")).select("user_id", F.col("w.start").alias("start"), "n")


def first_seen(events: DataFrame, late: str = "1 hour") -> DataFrame:
    """Each event id once, however often a source delivers it."""
    return events.withWatermark("ts", late).dropDuplicatesWithinWatermark(["event_id"]) if events.isStreaming else events.dropDuplicates(["event_id"])
