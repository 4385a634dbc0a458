"""Best-fit packing of token pieces into sequences of fixed capacity.

Documents are encoded and ended by an end id.  Only documents longer than the
capacity are cut: the remainder is the first piece, the others fill a sequence
each and need no packing.  The rest is dealt at random into groups of about
``GROUP`` pieces and each group is packed by bounded-space best-fit, the longest
pieces first: at most ``OPEN_BINS`` bins are open; a bitset has a bit for every
free space that some open bin has, so the tightest fitting bin is the lowest set
bit at or above the piece's length; when a bin must be opened beyond the bound,
the fullest open bin closes first.  A group leaves a handful of loose bins, a
constant share of its thousands, whatever the size of the corpus.  ``arrival`` packs
in the order of the table instead: fewer open bins do, and about 1 % more sequences
are made.

Only (position, length) pairs are shuffled; texts and ids stay where they are.

Defined results: a null text counts as empty and packs as the end id alone;
repeated rows and null ids are rows of their own; an empty table gives an empty
result; other columns are ignored.
"""

from __future__ import annotations

import zlib
from collections.abc import Iterator

import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..storage import durable
from .batches import map_texts
from .byte_bpe import VOCABULARY, encoder_of
from .tables import table, valid_text_of

CAPACITY, END_ID = 1024, 2
OPEN_BINS, GROUP = 32_768, 65_536


class OpenBins:
    """Bounded-space best fit over a bitset keyed by free space."""

    def __init__(self, capacity: int, most: int = OPEN_BINS):
        self.capacity, self.most = capacity, most
        self.open = self.made = self.bits = 0
        self.bins: list[list[int]] = [[] for _ in range(capacity + 1)]

    def _take(self, free: int) -> int:
        stack = self.bins[free]
        found = stack.pop()
        if not stack:
            self.bits &= ~(1 << free)
        self.open -= 1
        return found

    def place(self, length: int) -> tuple[int, int]:
        """Bin and offset for a piece of ``length`` tokens."""
        fitting = self.bits >> length
        if fitting:
            free = length + (fitting & -fitting).bit_length() - 1
            chosen = self._take(free)
        else:
            if self.open >= self.most:
                self._take((self.bits & -self.bits).bit_length() - 1)
            free, chosen, self.made = self.capacity, self.made, self.made + 1
        left = free - length
        if left:
            self.bins[left].append(chosen)
            self.bits |= 1 << left
            self.open += 1
        return chosen, self.capacity - free


def pieces(docs: DataFrame, capacity: int = CAPACITY, end_id: int = END_ID, vocabulary: str = VOCABULARY, id_col: str = "doc_id", text_col: str = "text", with_ids: bool = False) -> DataFrame:
    """``id_col``, ``piece``, ``start``, ``length``, ``ids_crc32`` and, if asked for, ``ids`` (packed)."""
    kind = docs.schema[id_col].dataType.simpleString()
    names = ["id", "piece", "start", "length", "ids_crc32"] + ["ids"] * with_ids
    types = [None, pa.int32(), pa.int64(), pa.int64(), pa.int64(), pa.binary()][: len(names)]
    end = end_id.to_bytes(4, "little")

    def batches(parts: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        encoder = encoder_of(vocabulary)
        for part in parts:
            where, out = [], [[] for _ in names[1:]]
            for row, text in enumerate(part.column(1)):
                ids = encoder.encode(text.as_py()) + end
                n = len(ids) // 4
                first = (n - 1) % capacity + 1
                for piece, stop in enumerate(range(first, n + 1, capacity)):
                    start = max(0, stop - capacity)
                    own = ids[4 * start : 4 * stop]
                    where.append(row)
                    for column, value in zip(out, (piece, start, stop - start, zlib.crc32(own), own), strict=False):
                        column.append(value)
            taken = part.column(0).take(pa.array(where, pa.int64()))
            yield pa.RecordBatch.from_arrays([taken, *(pa.array(c, t) for c, t in zip(out, types[1:], strict=True))], names)

    schema = f"id {kind}, piece int, start long, length long, ids_crc32 long" + ", ids binary" * with_ids
    return map_texts(docs.select(F.col(id_col).alias("id"), valid_text_of(text_col).alias("text")), batches, schema).withColumnRenamed("id", id_col)


def pack(cut: DataFrame, capacity: int = CAPACITY, open_bins: int = OPEN_BINS, group: int = GROUP, arrival: bool = False) -> DataFrame:
    """Pieces (a durable table with ``length``) with ``sequence_id`` and ``offset``.

    A group's pieces reach the packer the longest first, or with ``arrival`` in the
    order of the table, for which few open bins do.
    """
    spark = cut.sparkSession
    numbered = durable(cut.withColumn("_at", F.monotonically_increasing_id()), "numbered-pieces")
    full = numbered.where(F.col("length") == capacity).select("*", (-1 - F.col("_at")).alias("sequence_id"), F.lit(0).cast("long").alias("offset"))
    rest = numbered.where(F.col("length") < capacity).select("_at", "length")
    groups = max(1, -(-rest.count() // group))

    def packed(parts: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        bins, now = None, None
        for part in parts:
            placed = []
            for which, length in zip(part["_group"].tolist(), part["length"].tolist(), strict=True):
                if which != now:
                    bins, now = OpenBins(capacity, open_bins), which
                place, offset = bins.place(length)
                placed.append((which << 32 | place, offset))
            yield pd.DataFrame({"_at": part["_at"], "sequence_id": [p for p, _ in placed], "offset": [o for _, o in placed]})

    dealt = (
        rest.withColumn("_group", F.pmod(F.xxhash64("_at"), F.lit(groups)))
        .repartition(min(groups, 20_000), "_group")
        .sortWithinPartitions("_group", *([] if arrival else [F.desc("length")]), "_at")
    )
    places = dealt.select("_at", "length", "_group").mapInPandas(packed, "_at long, sequence_id long, offset long")
    return full.unionByName(numbered.join(places, "_at")).drop("_at")


def pack_documents(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", capacity: int = CAPACITY, with_ids: bool = False) -> DataFrame:
    """One row per piece with its place in a sequence."""
    return pack(pieces(docs, capacity, id_col=id_col, text_col=text_col, with_ids=with_ids), capacity)


def sequences(packed: DataFrame) -> DataFrame:
    """``sequence_id``, ``length`` and ``ids`` (packed 32-bit numbers) from pieces made ``with_ids``."""
    own = packed.groupBy("sequence_id").agg(F.sum("length").alias("length"), F.array_sort(F.collect_list(F.struct("offset", "ids"))).alias("parts"))
    return own.select("sequence_id", "length", F.expr("aggregate(parts, X'', (a, p) -> a || p.ids)").alias("ids"))


def op9_best_fit_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pack_documents(table(spark, sf_dir, "documents"))


QUERIES = {"op9_best_fit_packing": op9_best_fit_packing}
ORACLES: dict[str, str] = {}
