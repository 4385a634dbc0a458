"""Set operators and top-k over id tables."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def both(a: DataFrame, b: DataFrame) -> DataFrame:
    return a.intersect(b)


def only_first(a: DataFrame, b: DataFrame) -> DataFrame:
    return a.exceptAll(b)


def top_per_group(df: DataFrame, group: str, by: str, k: int, tie: str) -> DataFrame:
    """The ``k`` rows of each group with the largest ``by``."""
    w = Window.partitionBy(group).orderBy(F.desc(by), tie)
    return df.withColumn("rank", F.row_number().over(w)).where(F.col("rank") <= k)


def hubs(edges: DataFrame, k: int = 10) -> DataFrame:
    """Per label the ``k`` subjects with the most edges."""
    return top_per_group(edges.groupBy("p", "s").agg(F.count(F.lit(1)).alias("n")), "p", "n", k, "s")
