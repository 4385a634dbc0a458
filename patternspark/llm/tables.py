"""Small helpers that the corpus operators share."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

#: A word is a run of characters other than space, tab, LF, VT, FF and CR.
BLANKS = r"[\x20\x09-\x0D]+"


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def text_of(column: str) -> Column:
    """The text, null read as empty."""
    return F.coalesce(F.col(column), F.lit(""))


def spare_name(df: DataFrame, name: str) -> str:
    """``name``, or with further marks in front where ``df`` has a column of that name."""
    taken = {c.lower() for c in df.columns}
    while name.lower() in taken:
        name = "_" + name
    return name


def valid_text_of(column: str) -> Column:
    """The text for Python: null read as empty, bytes that are not UTF-8 as U+FFFD."""
    return F.make_valid_utf8(text_of(column))


def gapless_rank(rows: DataFrame, group: str, order: list[str], out: str, buckets: int) -> DataFrame:
    """Number the rows of every ``group`` from 0 without gaps, however large a group is.

    Rows are dealt to ``buckets`` by a hash of ``order``; a bucket is numbered by
    a window of its own and shifted by the sizes of the buckets before it, so no
    task ever holds more than a bucket.  Only the table of bucket sizes (groups x
    buckets rows) passes through a window over a whole group.
    """
    rows = rows.withColumn("_bucket", F.pmod(F.xxhash64(*order), F.lit(buckets)).cast("int"))
    sizes = rows.groupBy(group, "_bucket").agg(F.count(F.lit(1)).alias("_n"))
    before = Window.partitionBy(group).orderBy("_bucket").rowsBetween(Window.unboundedPreceding, -1)
    shifts = sizes.select(group, "_bucket", F.coalesce(F.sum("_n").over(before), F.lit(0)).alias("_shift"))
    own = Window.partitionBy(group, "_bucket").orderBy(*order)
    return (
        rows.withColumn("_row", F.row_number().over(own) - 1)
        .join(shifts, [group, "_bucket"])
        .withColumn(out, (F.col("_shift") + F.col("_row")).cast("long"))
        .drop("_bucket", "_row", "_shift")
    )


def partition_count(spark: SparkSession) -> int:
    return int(spark.conf.get("spark.sql.shuffle.partitions"))
