"""Shards of near-equal bytes by longest-processing-time scheduling.

Equal texts form a group that stays together.  Groups are taken from the largest
to the smallest and each goes to the least-loaded shard, which a heap yields.
The schedule depends on group sizes alone, so the driver does not see groups: it
streams one row for each *distinct size* with the number of groups of that size and
keeps the heap alone; what it decides is written in blocks to the shared folder.
With B bytes in all there are at most sqrt(2B) distinct sizes, 14 million for 100 TB.
A size class is scheduled in one step that gives exactly what taking its groups one
at a time from the heap would give.

Defined results: a null text counts as empty (size 1, CRC 0) and shares the group
of the empty texts; repeated rows are rows of their own with equal group; null
ids are kept; an empty table gives an empty result; other columns are ignored.
"""

from __future__ import annotations

import heapq
from collections.abc import Iterable, Iterator
from itertools import batched

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..storage import durable, fresh_path
from .tables import gapless_rank, partition_count, table, text_of

SHARDS = 16
#: Spans of the schedule that the driver holds at once.
BLOCK = 200_000


def schedule(classes: Iterable[tuple[int, int]], shards: int) -> Iterator[tuple[int, int, int, int]]:
    """Longest-processing-time schedule of size classes.

    ``classes`` holds (size, number of groups) with the sizes in descending
    order.  Yields (size, shard, first, past): the groups of that size numbered
    from ``first`` to ``past`` - 1 go to ``shard``.
    """
    heap = [(0, s) for s in range(shards)]
    for size, count in classes:
        loads = sorted(heap)
        taken = dict.fromkeys(range(shards), 0)
        if count > 4 * shards and size > 0:
            # Every shard takes what lies safely below the final level; the heap deals the rest.
            low, high = loads[0][0], loads[0][0] + size * count
            while low < high:
                level = (low + high + 1) // 2
                if sum((level - load) // size for load, _ in loads if load < level) <= count - shards:
                    low = level
                else:
                    high = level - 1
            taken |= {s: (low - load) // size for load, s in loads if load < low}
        heap = [(load + size * taken[s], s) for load, s in loads]
        heapq.heapify(heap)
        for _ in range(count - sum(taken.values())):
            load, s = heap[0]
            heapq.heapreplace(heap, (load + size, s))
            taken[s] += 1
        first = 0
        for s in range(shards):
            if taken[s]:
                yield size, s, first, first + taken[s]
                first += taken[s]


def shard_groups(groups: DataFrame, shards: int = SHARDS, key: str = "key", size: str = "bytes") -> DataFrame:
    """``groups`` (one row a key) with a column ``shard`` by longest-processing-time."""
    spark = groups.sparkSession
    histogram = groups.groupBy(size).agg(F.count(F.lit(1)).alias("n")).orderBy(F.desc(size))
    path, spans = fresh_path(spark, "shard-spans"), f"{size} long, shard int, first long, past long"
    plan = schedule(((int(r[0]), int(r[1])) for r in histogram.toLocalIterator()), shards)
    for block in batched(plan, BLOCK) if not groups.isEmpty() else [()]:
        spark.createDataFrame(list(block), spans).coalesce(1).write.mode("append").parquet(path)
    # The number of spans is bounded like the histogram; Spark decides how to join them.
    spans = spark.read.schema(spans).parquet(path)
    numbered = gapless_rank(groups, size, [key], "_rank", partition_count(spark))
    within = spans.groupBy(size).agg(F.collect_list(F.struct("past", "shard")).alias("spans"))
    pick = F.expr("filter(spans, s -> s.past > _rank)")
    return numbered.join(within, size).select(key, F.array_min(pick)["shard"].alias("shard"))


def shard_documents(docs: DataFrame, shards: int = SHARDS, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """One row per document: id, ``size``, ``text_crc32``, ``shard`` and ``slot``."""
    text = text_of(text_col)
    rows = durable(
        docs.select(
            F.col(id_col),
            (F.octet_length(text) + 1).cast("long").alias("size"),
            F.crc32(text.cast("binary")).alias("text_crc32"),
            F.unhex(F.md5(text.cast("binary"))).alias("key"),
        ),
        "shard-rows",
    )
    groups = durable(rows.groupBy("key").agg(F.sum("size").cast("long").alias("bytes")), "shard-groups")
    placed = rows.join(shard_groups(groups, shards), "key")
    return gapless_rank(placed, "shard", [id_col, "key"], "slot", 4 * partition_count(docs.sparkSession)).drop("key")


def write_shards(docs: DataFrame, path: str, shards: int = SHARDS, text_col: str = "text") -> None:
    """Write ``docs``, all their columns, as one folder per shard, equal texts together."""
    keyed = docs.withColumn("_key", F.unhex(F.md5(text_of(text_col).cast("binary"))))
    sized = keyed.select(F.col("_key").alias("key"), (F.octet_length(text_of(text_col)) + 1).cast("long").alias("size"))
    groups = durable(sized.groupBy("key").agg(F.sum("size").cast("long").alias("bytes")), "shard-groups")
    place = shard_groups(groups, shards).withColumnRenamed("key", "_key")
    keyed.join(place, "_key").drop("_key").write.partitionBy("shard").parquet(path)


def op10_lpt_shards(spark: SparkSession, sf_dir: str) -> DataFrame:
    placed = shard_documents(table(spark, sf_dir, "documents"))
    return placed.select(
        "doc_id", "size", "text_crc32", F.lit("bytes").alias("law"), "shard", "slot", F.lit(None).cast("int").alias("grown_shard")
    )


QUERIES = {"op10_lpt_shards": op10_lpt_shards}
ORACLES: dict[str, str] = {}
