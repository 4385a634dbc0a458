"""Python over Arrow batches of texts, in bounded memory.

Texts are long: the session's usual 10,000 rows a batch are tens of MB in the JVM's
and in Python's buffers, for each task.  ``map_texts`` lowers the rows of a batch for
the session and gives the worker's free memory back when a task ends, so that idle
workers and the JVM's pooled buffers stay small.
"""

from __future__ import annotations

import ctypes
from collections.abc import Callable, Iterator

import pyarrow as pa
from pyspark.sql import DataFrame

ROWS = 512
_SETTING = "spark.sql.execution.arrow.maxRecordsPerBatch"


def map_texts(rows: DataFrame, batches: Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]], schema) -> DataFrame:
    """``rows.mapInArrow(batches, schema)`` over batches of at most ``ROWS`` rows.

    The setting is one that a running session may change, and it stays lowered: the
    result is computed only after this function has returned.
    """
    conf = rows.sparkSession.conf
    if not 0 < int(conf.get(_SETTING)) <= ROWS:
        conf.set(_SETTING, str(ROWS))

    def run(parts: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        try:
            yield from batches(parts)
        finally:
            give_back()

    return rows.mapInArrow(run, schema)


def give_back() -> None:
    """Return free memory of Arrow's pool and of the C library to the system."""
    pa.default_memory_pool().release_unused()
    trim = getattr(ctypes.CDLL(None), "malloc_trim", None)
    if trim is not None:
        trim(0)
