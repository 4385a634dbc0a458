"""As-of, interval and session operators over event tables."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F


def latest_before(events: DataFrame, key: str, order: list[str], matching: Column, value: str, out: str) -> DataFrame:
    """As-of: beside each row the ``value`` of the last earlier row of its key that is ``matching``."""
    w = Window.partitionBy(key).orderBy(*order).rowsBetween(Window.unboundedPreceding, -1)
    return events.withColumn(out, F.last(F.when(matching, F.col(value)), ignorenulls=True).over(w))


def interval_pairs(events: DataFrame, key: str, ts: str, row_id: str, seconds: int) -> DataFrame:
    """Pairs ``a``, ``b`` of rows of a key, the second at most ``seconds`` after the first.

    Time is cut into buckets as wide as the interval; a row meets the rows of its own
    bucket and of the next one, an equality join with a residual condition.
    """
    at = F.unix_micros(F.col(ts).cast("timestamp"))
    rows = events.select(F.col(key).alias("key"), F.col(row_id).alias("id"), at.alias("at"), F.floor(at / (seconds * 1_000_000)).cast("long").alias("bucket"))
    left = rows.select("key", F.col("id").alias("a"), F.col("at").alias("at_a"), F.explode(F.array("bucket", F.col("bucket") + 1)).alias("bucket"))
    right = rows.select("key", F.col("id").alias("b"), F.col("at").alias("at_b"), "bucket")
    later = (F.col("at_b") > F.col("at_a")) | ((F.col("at_b") == F.col("at_a")) & (F.col("b") > F.col("a")))
    return left.join(right, ["key", "bucket"]).where(later & (F.col("at_b") - F.col("at_a") <= seconds * 1_000_000)).select("key", "a", "b")


def sessions(events: DataFrame, key: str, ts: str, gap: str = "30 minutes") -> DataFrame:
    """Sessions of a key with their first time and number of rows."""
    rows = events.select(F.col(key).alias("key"), F.col(ts).cast("timestamp").alias("ts"))
    return rows.groupBy("key", F.session_window("ts", gap).alias("w")).agg(F.count(F.lit(1)).alias("n"), F.min("ts").alias("first"))
