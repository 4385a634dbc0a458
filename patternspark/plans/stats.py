"""Degrees, label counts and sums over binding lists and sets."""

from __future__ import annotations

from collections.abc import Iterable

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..model import Graph

#: Sums of degrees and of their products outgrow 64 bits at scale.
WIDE = "decimal(38,0)"


def degrees(edges: DataFrame) -> DataFrame:
    """``v``, ``d_in``, ``d_out`` of every vertex: one shuffle of pre-aggregated rows."""
    ends = edges.select(F.explode(F.array(F.struct(F.col("s").alias("v"), F.lit(1).alias("out")), F.struct(F.col("o").alias("v"), F.lit(0).alias("out")))).alias("e"))
    return ends.groupBy("e.v").agg(F.sum(1 - F.col("e.out")).cast("long").alias("d_in"), F.sum("e.out").cast("long").alias("d_out"))


def pred_counts(edges: DataFrame) -> DataFrame:
    return edges.groupBy("p").agg(F.count(F.lit(1)).alias("n"))


def typed_degrees(edges: DataFrame) -> DataFrame:
    """``v``, ``p``, ``side``, ``n``: degrees of a vertex per label."""
    both = edges.select("p", F.explode(F.array(F.struct(F.col("s").alias("v"), F.lit("out").alias("side")), F.struct(F.col("o").alias("v"), F.lit("in").alias("side")))).alias("e"))
    return both.groupBy(F.col("e.v").alias("v"), "p", F.col("e.side").alias("side")).agg(F.count(F.lit(1)).alias("n"))


def profile(g: Graph) -> DataFrame:
    """One row: order, size, labels, largest label class, largest degrees, mean degree."""
    v = g.degrees.agg(F.count(F.lit(1)).alias("n_vertices"), F.max("d_in").alias("max_in"), F.max("d_out").alias("max_out"), F.sum("d_out").alias("n_edges"))
    t = g.labels.agg(F.count(F.lit(1)).alias("n_labels"), F.max("n").alias("max_label"))
    # Both sides are one row.
    return v.join(F.broadcast(t)).select("n_vertices", "n_edges", "n_labels", "max_label", "max_in", "max_out", (F.col("n_edges") / F.col("n_vertices")).alias("mean_degree"))


def delta(df: DataFrame, column: str, g: Graph, side: str, times: str | None = None) -> DataFrame:
    """One row ``total``: the degrees of a column's values summed.

    A list keeps its repetitions, so pass a distinct column for a set.  Values
    that are not vertices count 0.  Values are counted before they are shuffled.
    ``times`` names a column that says how often a row counts.
    """
    counted = df.groupBy(F.col(column).alias("v")).agg((F.sum(F.col(times).cast(WIDE)) if times else F.count(F.lit(1))).alias("times"))
    joined = counted.join(g.degrees, "v", "left")
    return joined.agg(F.coalesce(F.sum(F.col("times").cast(WIDE) * F.coalesce(F.col("d_out" if side == "out" else "d_in"), F.lit(0))), F.lit(0)).cast("long").alias("total"))


def constant_sizes(g: Graph, wanted: Iterable[tuple[str, int]]) -> dict[tuple[str, int], int]:
    """Out-degree, label count or in-degree of every (position, id), in one job for all."""
    wanted = sorted(set(wanted))
    if not wanted:
        return {}
    vertices, labels = sorted({x for pos, x in wanted if pos != "p"}), sorted({x for pos, x in wanted if pos == "p"})
    found = g.degrees.where(F.col("v").isin(vertices)).select(F.lit("v").alias("kind"), "v", "d_in", "d_out")
    found = found.unionByName(g.labels.where(F.col("p").isin(labels)).select(F.lit("p").alias("kind"), F.col("p").alias("v"), F.col("n").alias("d_in"), F.col("n").alias("d_out")))
    rows = {(r["kind"], r["v"]): r for r in found.collect()}  # at most two rows for each constant
    size = {}
    for pos, x in wanted:
        row = rows.get(("p" if pos == "p" else "v", x))
        size[pos, x] = 0 if row is None else int(row["d_out"] if pos == "s" else row["d_in"])
    return size
