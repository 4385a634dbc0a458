"""Durable intermediate tables in the folder that driver and executors share.

Loops and tables that are read more than once are written as Parquet below
``spark.checkpoint.dir`` and read back, so that a lost executor costs no more
than the tasks it was running.  Nothing here uses executor-local storage.
"""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import Column, DataFrame, Observation, SparkSession


def shared_root(spark: SparkSession) -> str:
    """The shared folder of the session; a temporary one in local mode only."""
    root = spark.conf.get("spark.checkpoint.dir", None)
    if not root:
        root = spark.sparkContext.getCheckpointDir()
    if not root:
        if not spark.sparkContext.master.startswith("local["):
            raise RuntimeError("spark.checkpoint.dir is not set; executors need a shared folder")
        root = "file://" + tempfile.mkdtemp(prefix="patternspark-")
        spark.sparkContext.setCheckpointDir(root)
    return root.rstrip("/")


def fresh_path(spark: SparkSession, name: str) -> str:
    """A new path below the shared folder, removed when the driver ends."""
    path = f"{shared_root(spark)}/patternspark/{name}-{uuid.uuid4().hex}"
    jvm = spark._jvm
    target = jvm.org.apache.hadoop.fs.Path(path)
    target.getFileSystem(spark._jsc.hadoopConfiguration()).deleteOnExit(target)
    return path


def durable(df: DataFrame, name: str = "table") -> DataFrame:
    """Write ``df`` to the shared folder and return a scan of what was written."""
    spark = df.sparkSession
    path = fresh_path(spark, name)
    df.write.parquet(path)
    back = spark.read.schema(df.schema).parquet(path)
    back._patternspark_path = path
    return back


def discard(df: DataFrame) -> None:
    """Remove the files behind a table made by :func:`durable`."""
    path = getattr(df, "_patternspark_path", None)
    if path:
        spark = df.sparkSession
        target = spark._jvm.org.apache.hadoop.fs.Path(path)
        target.getFileSystem(spark._jsc.hadoopConfiguration()).delete(target, True)


def held(df: DataFrame, *aggregates: Column) -> tuple[DataFrame, list[int]]:
    """A durable copy of ``df`` and integer aggregates over it, in one pass.

    Writing instead of caching also cuts the plan: loops whose tables feed on each
    other would otherwise hand the optimizer a plan that doubles every round.
    """
    names = [f"a{i}" for i in range(len(aggregates))]
    seen = Observation()
    kept = durable(df.observe(seen, *[a.alias(n) for a, n in zip(aggregates, names, strict=True)]), "held")
    return kept, [int(seen.get[n] or 0) for n in names]
