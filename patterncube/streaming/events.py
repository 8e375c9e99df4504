"""Streams of events: windows, duplicates, a stateful matcher, and a synopsis kept from a stream."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.columns import unit_hash
from ..template import PatternTemplate


def read_files(spark: SparkSession, path: str, schema: str, files_per_trigger: int = 1) -> DataFrame:
    """A folder of Parquet files as a stream."""
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", files_per_trigger).parquet(path)


def watermarked(events: DataFrame, delay: str = "10 minutes") -> DataFrame:
    """Event time as a zoned timestamp with a watermark."""
    return events.withColumn("ts", F.col("ts").cast("timestamp")).withWatermark("ts", delay)


def tumbling(events: DataFrame, width: str = "1 hour") -> DataFrame:
    return events.groupBy(F.window("ts", width).alias("w"), "event_type").agg(F.count("*").alias("n")).select(F.col("w.start").alias("start"), "event_type", "n")


def sliding(events: DataFrame, width: str = "1 hour", every: str = "15 minutes") -> DataFrame:
    return events.groupBy(F.window("ts", width, every).alias("w"), "event_type").agg(F.count("*").alias("n")).select(F.col("w.start").alias("start"), "event_type", "n")


def by_session(events: DataFrame, gap: str = "30 minutes") -> DataFrame:
    return events.groupBy(F.session_window("ts", gap).alias("w"), "user_id").agg(F.count("*").alias("n")).select("user_id", F.col("w.start").alias("start"), F.col("w.end").alias("end"), "n")


def without_repeats(events: DataFrame) -> DataFrame:
    """Each event id once within the watermark."""
    return events.dropDuplicatesWithinWatermark(["event_id"])


def sampled(events: DataFrame, sid: str, x: float, seed: int = 42) -> DataFrame:
    """The events of the synopsis: membership is a hash of the id, so no state is needed."""
    return events.where(unit_hash(F.col(sid), seed) <= x)


def matches(events: DataFrame, template: PatternTemplate, by: str = "user_id") -> DataFrame:
    """(user_id, pattern, position) of each occurrence as events arrive; the state of a user is the last m - 1 symbols and a count.

    Events of a user must arrive in order; inside a batch they are sorted by time and id.
    """
    m = len(template)

    def run(key: tuple, batches: Iterator[pd.DataFrame], state) -> Iterator[pd.DataFrame]:
        seen, tail = state.get if state.exists else (0, "")
        held = tail.split("\x1f") if tail else []
        new = pd.concat(list(batches)).sort_values(["ts", "event_id"])["event_type"].tolist()
        line = held + new
        first = seen - len(held)
        found = [(key[0], ",".join(line[i : i + m]), first + i + 1) for i in range(len(line) - m + 1) if template.admits(line[i : i + m])]
        state.update((seen + len(new), "\x1f".join(line[len(line) - (m - 1) :] if m > 1 else [])))
        yield pd.DataFrame(found, columns=["user_id", "pattern", "position"])

    return events.groupBy(by).applyInPandasWithState(run, "user_id long, pattern string, position long", "seen long, tail string", "append", "NoTimeout")


def with_dictionary(events: DataFrame, codes: DataFrame, column: str = "event_type") -> DataFrame:
    """Events joined to a static dictionary (sym, code), which is read anew for each batch; unknown symbols have a null code."""
    return events.join(codes.withColumnRenamed("sym", column), column, "left")


def followed_by(events: DataFrame, first: str, then: str, within: str = "1 hour") -> DataFrame:
    """(user_id, first_id, then_id): events of one type with those of another of the same user that follow within an interval, as a join of two streams.

    Both sides have watermarks (see ``watermarked``), so that their state is bounded.
    """
    side = lambda kind, p: events.where(F.col("event_type") == kind).select(F.col("user_id").alias(f"{p}_user"), F.col("event_id").alias(f"{p}_id"), F.col("ts").alias(f"{p}_ts"))
    a, b = side(first, "first"), side(then, "then")
    on = (F.col("first_user") == F.col("then_user")) & (F.col("then_ts") > F.col("first_ts")) & (F.col("then_ts") <= F.col("first_ts") + F.expr(f"interval {within}"))
    return a.join(b, on).select(F.col("first_user").alias("user_id"), "first_id", "then_id")


def late_rows(query) -> int:
    """Rows that a running or finished query dropped because they came after the watermark."""
    return sum(op.numRowsDroppedByWatermark for p in query.recentProgress for op in p.stateOperators)


def append_postings(path: str):
    """A foreachBatch sink that appends matches as postings."""

    def write(batch: DataFrame, _: int) -> None:
        batch.write.mode("append").parquet(path)

    return write


def finished(stream: DataFrame, name: str, checkpoint: str, mode: str = "append"):
    """All data at hand through a query into a memory table of that name; the query."""
    q = stream.writeStream.format("memory").queryName(name).outputMode(mode).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()
    q.awaitTermination()
    return q


def run_once(stream: DataFrame, name: str, checkpoint: str, mode: str = "append") -> DataFrame:
    """The table of all data at hand."""
    finished(stream, name, checkpoint, mode)
    return stream.sparkSession.table(name)
