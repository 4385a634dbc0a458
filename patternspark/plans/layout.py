"""Three clustered copies of the triples and the walks that read them."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..model import Graph
from ..storage import discard, durable, fresh_path


#: Labels up to which each has a folder of its own; beyond that files are clustered by label.
MAX_FOLDERS = 1000


def stored(edges: DataFrame, terms: DataFrame | None = None, names: dict[str, int] | None = None, partitions: int | None = None) -> Graph:
    """Write the triples (a set) in all three layouts and return the graph over them.

    All are range-clustered and sorted, so that Parquet statistics prune a walk from
    constants; ``by_p`` also has a folder for each label while there are few.
    """
    spark, path = edges.sparkSession, fresh_path(edges.sparkSession, "graph")
    schema = "s long, p long, o long"
    n = partitions or int(spark.conf.get("spark.sql.shuffle.partitions"))
    whole = durable(edges.select("s", "p", "o").dropDuplicates(), "triples")
    whole.repartitionByRange(n, "s", "p", "o").sortWithinPartitions("s", "p").write.parquet(f"{path}/by_s")
    whole.repartitionByRange(n, "o", "p", "s").sortWithinPartitions("o", "p").write.parquet(f"{path}/by_o")
    by_p = whole.repartitionByRange(n, "p", "s", "o").sortWithinPartitions("p", "s").write
    few = whole.select("p").distinct().limit(MAX_FOLDERS + 1).count() <= MAX_FOLDERS
    (by_p.partitionBy("p") if few else by_p).parquet(f"{path}/by_p")
    discard(whole)
    read = lambda name: spark.read.schema(schema).parquet(f"{path}/{name}").select("s", "p", "o")
    return Graph(read("by_s"), read("by_s"), read("by_p"), read("by_o"), terms, names or {})


def _walk(g: Graph, pos: str, values) -> DataFrame:
    edges = g.layout(pos)
    if isinstance(values, DataFrame):
        return edges.join(values.select(F.col(values.columns[0]).alias(pos)), pos, "left_semi").select("s", "p", "o")
    values = [values] if isinstance(values, int) else list(values)
    return edges.where(F.col(pos).isin(values))


def out_edges(g: Graph, values) -> DataFrame:
    """Edges out of an id, a list of ids or the first column of a DataFrame."""
    return _walk(g, "s", values)


def in_edges(g: Graph, values) -> DataFrame:
    return _walk(g, "o", values)


def label_edges(g: Graph, values) -> DataFrame:
    return _walk(g, "p", values)


def adjacency(g: Graph, block: int = 65_536) -> DataFrame:
    """``v``, ``side``, ``part`` and a sorted array ``ends`` of (label, neighbour): a compact export form.

    A vertex of high degree has several parts of about ``block`` ends, so no array
    grows with a hub.
    """
    arms = lambda side, own, other: F.struct(F.lit(side).alias("side"), F.col(own).alias("v"), F.col("p"), F.col(other).alias("nbr"))
    ends = g.edges.select(F.inline(F.array(arms("out", "s", "o"), arms("in", "o", "s"))))
    parts = g.degrees.select("v", F.ceil(F.greatest("d_out", "d_in") / F.lit(block)).alias("parts"))
    part = F.pmod(F.xxhash64("p", "nbr"), F.col("parts")).cast("int").alias("part")
    dealt = ends.join(parts, "v").select("v", "side", part, F.struct("p", "nbr").alias("end"))
    return dealt.groupBy("v", "side", "part").agg(F.sort_array(F.collect_list("end")).alias("ends"))


def save_bucketed(g: Graph, name: str, buckets: int) -> None:
    """Tables ``name_by_s``, ``name_by_o`` and ``name_degrees`` with equal bucket counts.

    Joins between a binding set bucketed by id and these tables need no shuffle of
    the edges; degrees meet either side in place.
    """
    g.edges.write.bucketBy(buckets, "s").sortBy("s", "p").mode("overwrite").saveAsTable(f"{name}_by_s")
    g.edges.write.bucketBy(buckets, "o").sortBy("o", "p").mode("overwrite").saveAsTable(f"{name}_by_o")
    g.degrees.write.bucketBy(buckets, "v").sortBy("v").mode("overwrite").saveAsTable(f"{name}_degrees")
