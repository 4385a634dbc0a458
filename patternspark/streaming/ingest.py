"""Keeping a graph current from a stream of events.

The stream is any streaming DataFrame with the columns of ``events``; the batch
functions on the same columns give the same results.
"""

from __future__ import annotations

from collections.abc import Callable

import pandas as pd
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F
from pyspark.sql.streaming import StreamingQuery

EVENTS = "event_id long, ts timestamp_ntz, user_id long, event_type string, value double, props string"
LATE = "10 minutes"


def event_stream(spark: SparkSession, folder: str, files_per_trigger: int = 1) -> DataFrame:
    return spark.readStream.schema(EVENTS).option("maxFilesPerTrigger", files_per_trigger).parquet(folder)


def prepared(events: DataFrame) -> DataFrame:
    """Events with an instant for watermarks, late and repeated ones dropped."""
    stamped = events.withColumn("ts", F.col("ts").cast("timestamp"))
    if events.isStreaming:
        return stamped.withWatermark("ts", LATE).dropDuplicatesWithinWatermark(["event_id"])
    return stamped.dropDuplicates(["event_id"])


def as_triples(events: DataFrame) -> DataFrame:
    """User, event type and event as text triples."""
    return events.select(F.concat(F.lit("user:"), F.col("user_id")).alias("s"), F.col("event_type").alias("p"), F.concat(F.lit("event:"), F.col("event_id")).alias("o"))


def label_counts(events: DataFrame) -> DataFrame:
    return events.groupBy("event_type").agg(F.count(F.lit(1)).alias("n"))


def windowed_counts(events: DataFrame, width: str = "1 hour", slide: str | None = None) -> DataFrame:
    w = F.window("ts", width, slide) if slide else F.window("ts", width)
    return events.groupBy(w.alias("w"), "event_type").agg(F.count(F.lit(1)).alias("n")).select(F.col("w.start").alias("start"), "event_type", "n")


def session_counts(events: DataFrame, gap: str = "30 minutes") -> DataFrame:
    return events.groupBy("user_id", F.session_window("ts", gap).alias("w")).agg(F.count(F.lit(1)).alias("n")).select("user_id", F.col("w.start").alias("start"), "n")


def standing_pattern(events: DataFrame, bound: DataFrame) -> DataFrame:
    """New events whose user is in a frozen binding set (column ``id``, user keys)."""
    return events.join(bound.select(F.col("id").alias("user_id")), "user_id", "left_semi")


def two_steps(events: DataFrame, first: str, second: str, within: str = "10 minutes") -> DataFrame:
    """Pairs of events of a user, ``second`` at most ``within`` after ``first``."""
    a = events.where(F.col("event_type") == first).select(F.col("user_id"), F.col("ts").alias("ts_a"), F.col("event_id").alias("a"))
    b = events.where(F.col("event_type") == second).select(F.col("user_id").alias("user_b"), F.col("ts").alias("ts_b"), F.col("event_id").alias("b"))
    near = (F.col("user_id") == F.col("user_b")) & (F.col("ts_b") > F.col("ts_a")) & (F.col("ts_b") <= F.col("ts_a") + F.expr(f"INTERVAL {within}"))
    return a.join(b, near).select("user_id", "a", "b")


def succession(events: DataFrame, key: str = "user_id") -> DataFrame:
    """From each event type of a key to its next one: ``key``, ``s``, ``o``; state is one row per key."""
    schema = "key long, s string, o string"
    rows = events.select(F.col(key).cast("long").alias("key"), "ts", "event_id", "event_type")

    def pairs(keys: tuple, parts, state) -> pd.DataFrame:
        last = state.get[0] if state.exists else None
        for pdf in parts:
            pdf = pdf.sort_values(["ts", "event_id"])
            types = [*([last] if last is not None else []), *pdf["event_type"]]
            if types:
                last = types[-1]
            if len(types) > 1:
                yield pd.DataFrame({"key": keys[0], "s": types[:-1], "o": types[1:]})
        if last is not None:
            state.update((last,))

    if events.isStreaming:
        return rows.groupBy("key").applyInPandasWithState(pairs, schema, "last string", "append", "NoTimeout")

    before = F.lag("event_type").over(Window.partitionBy("key").orderBy("ts", "event_id"))
    return rows.select("key", before.alias("s"), F.col("event_type").alias("o")).where("s IS NOT NULL")


def append_triples(events: DataFrame, path: str, checkpoint: str) -> StreamingQuery:
    """Write the stream's triples as they come; a batch that is run again replaces its own folder."""

    def sink(batch: DataFrame, number: int) -> None:
        as_triples(batch).write.mode("overwrite").parquet(f"{path}/batch={number}")

    return prepared(events).writeStream.option("checkpointLocation", checkpoint).trigger(availableNow=True).foreachBatch(sink).start()


def run_to_memory(spark: SparkSession, df: DataFrame, name: str, checkpoint: str, mode: str = "append", then: Callable[[DataFrame], DataFrame] | None = None) -> DataFrame:
    """Drive a stream to its end into an in-memory table (tests and small results)."""
    query = df.writeStream.format("memory").queryName(name).outputMode(mode).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()
    query.awaitTermination()
    out = spark.table(name)
    return then(out) if then else out


def keep_statistics(events: DataFrame, path: str, checkpoint: str) -> StreamingQuery:
    """Keep degrees and label counts current: each batch writes what it adds to a folder of its own.

    A batch that is run again replaces its folder, so nothing is counted twice.
    """

    def sink(batch: DataFrame, number: int) -> None:
        triples = as_triples(batch)
        sides = F.array(*[F.struct(F.lit(kind).alias("kind"), F.col(c).alias("term")) for kind, c in (("out", "s"), ("in", "o"), ("label", "p"))])
        added = triples.select(F.inline(sides)).groupBy("kind", "term").agg(F.count(F.lit(1)).alias("n"))
        added.write.mode("overwrite").parquet(f"{path}/batch={number}")

    return prepared(events).writeStream.option("checkpointLocation", checkpoint).trigger(availableNow=True).foreachBatch(sink).start()


def statistics(spark: SparkSession, path: str) -> DataFrame:
    """``kind`` ('out', 'in' or 'label'), ``term``, ``n``: the sums of what all batches added."""
    return spark.read.schema("kind string, term string, n long").parquet(path).groupBy("kind", "term").agg(F.sum("n").alias("n"))


def late_rows(query: StreamingQuery) -> int:
    """Rows that came later than the watermark allows and were dropped, over the query's recent batches."""
    return sum(int(op["numRowsDroppedByWatermark"]) for p in query.recentProgress for op in p["stateOperators"])
