"""Recursive-matrix graphs from hash draws: no shuffle, the same bits on every engine."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..model import SPAN, TAGS, Graph
from ..plans import layout

#: Quadrant probabilities of the public graph benchmark; fixed values.
A, B, C, D = 0.57, 0.19, 0.19, 0.05


def draw(seed: int, what: int | str, number: Column) -> Column:
    """A uniform number in [0, 1): the first 32 bits of an MD5."""
    digest = F.md5(F.concat_ws(":", F.lit(str(seed)), F.lit(str(what)), number.cast("string")))
    return F.conv(F.substring(digest, 1, 8), 16, 10).cast("long") / F.lit(2.0**32)


def edges(spark: SparkSession, scale: int, mean_degree: int = 16, a: float = A, b: float = B, c: float = C, seed: int = 42, ids: DataFrame | None = None) -> DataFrame:
    """``id``, ``src``, ``dst`` of 2^scale * mean_degree edges over 2^scale vertices.

    Every level draws a quadrant: the lower half sets a bit of the source, the right
    half a bit of the target.  A table of ``ids`` makes one edge for each of its rows
    instead.
    """
    rows = spark.range(mean_degree << scale) if ids is None else ids
    draws = rows.select("id", *[draw(seed, level, F.col("id")).alias(f"u{level}") for level in range(scale)])
    src = dst = F.lit(0).cast("long")
    for level in range(scale):
        u, bit = F.col(f"u{level}"), 1 << (scale - 1 - level)
        src = src + F.when(u >= a + b, bit).otherwise(0)
        dst = dst + F.when(((u >= a) & (u < a + b)) | (u >= a + b + c), bit).otherwise(0)
    return draws.select("id", src.alias("src"), dst.alias("dst"))


def with_labels(rows: DataFrame, n_labels: int, seed: int = 42) -> DataFrame:
    """A uniform ``label`` for each edge."""
    return rows.withColumn("label", F.floor(draw(seed, "label", F.col("id")) * n_labels).cast("long"))


def label_id(label: int) -> int:
    return TAGS["predicate"] * SPAN + 5000 + label


def graph(spark: SparkSession, scale: int, n_labels: int, seed: int = 42, mean_degree: int = 16) -> Graph:
    rows = with_labels(edges(spark, scale, mean_degree, seed=seed), n_labels, seed)
    vertex = lambda c: F.lit(TAGS["user"] * SPAN) + F.col(c)
    return layout.stored(rows.select(vertex("src").alias("s"), (F.lit(label_id(0)) + F.col("label")).alias("p"), vertex("dst").alias("o")))
