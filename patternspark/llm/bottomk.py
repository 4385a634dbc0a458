"""Document fingerprints: bottom-k sketches of shingle hashes.

The sketch of a text is the ``K`` smallest distinct 64-bit hashes of its shingles
of five words (A-Z lower-cased).  The smallest hashes of a union are among the
smallest of its parts, so sketches merge.  From two sketches follow resemblance
and containment, from one the number of distinct shingles.

``next_pairs`` puts every document beside the one that follows it by id without a
window over the whole table: ids are cut into ranges, the first document of each
range is also sent to the range before it, and each range is read in order as a
stream.  Texts are shuffled once.

Defined results: a null text counts as empty; a text without words has an empty
sketch; fewer than five words are one shingle; two empty sketches have likeness
1, an empty and another 0.  Repeated ids are ordered by the text's hash.  A row
with a null id has no successor and its edited text only loses its last quarter.
Empty tables give empty results; other columns are ignored.
"""

from __future__ import annotations

import base64
import hashlib
from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .batches import map_texts
from .shingles import shingle_hashes, word_hashes
from .tables import partition_count, table, valid_text_of

K, WORDS = 128, 5


class Sketcher:
    """Sketches of texts; hashes of words are cached."""

    def __init__(self, k: int = K, words: int = WORDS):
        self.k, self.words, self.hashes = k, words, word_hashes()

    def sketch(self, text: str | None) -> np.ndarray:
        return shingle_hashes((text or "").encode("utf-8", "surrogatepass").lower().split(), self.words, self.hashes)[: self.k]


def merge(sketches: list[np.ndarray], k: int = K) -> np.ndarray:
    """Sketch of the union of what the sketches stand for."""
    return np.unique(np.concatenate([*sketches, np.zeros(0, np.uint64)]))[:k]


def distinct_shingles(sketch: np.ndarray, k: int = K) -> float:
    """Exact below ``k`` shingles, else estimated from the k-th smallest hash."""
    return float(len(sketch)) if len(sketch) < k else (k - 1) / (float(sketch[k - 1]) / 2.0**64)


def resemblance(a: np.ndarray, b: np.ndarray, k: int = K) -> float:
    """Estimated share of common shingles in the union."""
    union = merge([a, b], k)
    if not len(union):
        return 1.0
    both = np.intersect1d(a, b, assume_unique=True)
    return float(np.isin(union, both, assume_unique=True).sum()) / len(union)


def containment(a: np.ndarray, b: np.ndarray, k: int = K) -> float:
    """Estimated share of the shingles of ``a`` that ``b`` has."""
    if not len(a):
        return 1.0
    shared = resemblance(a, b, k) * distinct_shingles(merge([a, b], k), k)
    return min(1.0, shared / distinct_shingles(a, k))


def to_text(sketch: np.ndarray) -> str:
    return base64.b64encode(sketch.astype("<u8").tobytes()).decode()


def from_text(text: str) -> np.ndarray:
    return np.frombuffer(base64.b64decode(text), "<u8").astype(np.uint64)


def fingerprint_documents(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", k: int = K, words: int = WORDS) -> DataFrame:
    """``id_col``, ``fingerprint`` and ``n_shingles`` (distinct, estimated)."""
    kind = docs.schema[id_col].dataType.simpleString()

    def batches(parts: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        sketcher = Sketcher(k, words)
        for part in parts:
            made = [sketcher.sketch(x.as_py()) for x in part.column(1)]
            columns = [part.column(0), pa.array(map(to_text, made), pa.string()), pa.array([distinct_shingles(s, k) for s in made], pa.float64())]
            yield pa.RecordBatch.from_arrays(columns, ["id", "fingerprint", "n_shingles"])

    rows = docs.select(F.col(id_col).alias("id"), valid_text_of(text_col).alias("text"))
    return map_texts(rows, batches, f"id {kind}, fingerprint string, n_shingles double").withColumnRenamed("id", id_col)


def merge_by(prints: DataFrame, group: str, k: int = K) -> DataFrame:
    """Merged ``fingerprint`` of each ``group``: first inside partitions, then across them."""
    kind = prints.schema[group].dataType.simpleString()

    def partial(parts: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for part in parts:
            merged = part.groupby("g", dropna=False)["fingerprint"].agg(lambda x: to_text(merge([from_text(t) for t in x], k)))
            yield merged.reset_index()

    rows, schema = prints.select(F.col(group).alias("g"), "fingerprint"), f"g {kind}, fingerprint string"
    once = rows.mapInPandas(partial, schema)
    salted = once.withColumn("s", F.pmod(F.xxhash64("fingerprint"), F.lit(32)))
    fold = lambda pdf: pd.DataFrame({"g": pdf["g"][:1], "fingerprint": [to_text(merge([from_text(t) for t in pdf["fingerprint"]], k))]})
    twice = salted.groupBy("g", "s").applyInPandas(fold, schema)
    return twice.groupBy("g").applyInPandas(fold, schema).withColumnRenamed("g", group)


def in_id_ranges(docs: DataFrame, id_col: str, text_col: str, ranges: int) -> DataFrame:
    """``range``, ``ahead``, ``id``, ``text``: rows by id range, each with the first row of the next range."""
    ids = docs.select(F.col(id_col).cast("long").alias("id")).where("id IS NOT NULL")
    shares = [i / ranges for i in range(1, ranges)] or [0.5]
    cuts = np.array(sorted(set(ids.agg(F.percentile_approx("id", shares, 100 * ranges)).first()[0] or [])), np.int64)

    @F.pandas_udf("int")
    def range_of(ids: pd.Series) -> pd.Series:
        places = np.searchsorted(cuts, ids.fillna(0).to_numpy(np.int64), side="right")
        return pd.Series(np.where(ids.isna(), len(cuts) + 1, places).astype(np.int32))

    # One number for each range comes to the driver.
    firsts = sorted(ids.groupBy(range_of("id").alias("range")).agg(F.min("id")).collect())
    ahead = {low: firsts[i - 1][0] for i, (_, low) in enumerate(firsts)}
    lows = np.array([low for _, low in firsts], np.int64)
    befores = np.array([ahead[low] for _, low in firsts], np.int32)

    @F.pandas_udf("int")
    def range_before(ids: pd.Series) -> pd.Series:
        if not len(lows):
            return pd.Series(np.full(len(ids), -1, np.int32))
        values = ids.fillna(0).to_numpy(np.int64)
        at = np.searchsorted(lows, values).clip(0, len(lows) - 1)
        return pd.Series(np.where((lows[at] == values) & ~ids.isna().to_numpy(), befores[at], -1).astype(np.int32))

    rows = docs.select(F.col(id_col).cast("long").alias("id"), valid_text_of(text_col).alias("text"))
    places = rows.select("*", range_of("id").alias("own"), range_before("id").alias("before"))
    spread = places.select(
        "id",
        "text",
        F.inline(
            F.array_compact(
                F.array(
                    F.struct(F.col("own").alias("range"), F.lit(False).alias("ahead")),
                    F.when(F.col("before") >= 0, F.struct(F.col("before").alias("range"), F.lit(True).alias("ahead"))),
                )
            )
        ),
    )
    return spread.repartitionById(len(cuts) + 2, "range").sortWithinPartitions("range", "ahead", "id", F.xxhash64("text"))


def next_pairs(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", k: int = K, words: int = WORDS) -> DataFrame:
    """Every document with its edited text's hash, both fingerprints and both likenesses."""
    ordered = in_id_ranges(docs, id_col, text_col, partition_count(docs.sparkSession))
    names = ["id", "n_chars", "edited_sha256", "fingerprint", "edited_fingerprint", "near_edited", "near_next"]
    types = [pa.int64(), pa.int64(), pa.string(), pa.string(), pa.string(), pa.float64(), pa.float64()]

    def batches(parts: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        sketcher, held, done = Sketcher(k, words), None, -1

        def row(now, after):
            (i, text, own), (following, theirs) = now, after
            quarter = len(text) // 4
            edited = text[: len(text) - quarter] + following[:quarter]
            sketch = sketcher.sketch(edited)
            digest = hashlib.sha256(edited.encode()).hexdigest()
            return i, len(text), digest, to_text(own), to_text(sketch), resemblance(own, sketch, k), resemblance(own, theirs, k)

        for part in parts:
            out = []
            for which, ahead, i, text in zip(*(part.column(c).to_pylist() for c in range(4)), strict=True):
                if i is None:
                    out.append(row((i, text, sketcher.sketch(text)), ("", sketcher.sketch(""))))
                    continue
                if which == done:  # another row with the id of the one that closed the range
                    continue
                own = sketcher.sketch(text)
                if held is not None:
                    out.append(row(held, (text, own)))
                held = None if ahead else (i, text, own)
                done = which if ahead else -1
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*out, strict=True) if out else [[]] * 7, types, strict=True)], names)

    made = map_texts(
        ordered.select("range", "ahead", "id", "text"), batches, "id long, n_chars long, edited_sha256 string, fingerprint string, edited_fingerprint string, near_edited double, near_next double"
    )
    return made.withColumnRenamed("id", id_col)


def op5_bottom_k(spark: SparkSession, sf_dir: str) -> DataFrame:
    return next_pairs(table(spark, sf_dir, "documents"))


def edited_texts(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The part of the pairs that SQL can say: sizes and the hash of the edited text."""
    return op5_bottom_k(spark, sf_dir).select("doc_id", "n_chars", "edited_sha256")


EDITED_SQL = """
WITH d AS (SELECT doc_id, coalesce(text, '') AS t FROM documents),
p AS (SELECT doc_id, t, coalesce(lead(t) OVER (ORDER BY doc_id), first_value(t) OVER (ORDER BY doc_id)) AS u, length(t) // 4 AS q FROM d)
SELECT doc_id, length(t) AS n_chars, sha256(t[1:length(t) - q] || u[1:q]) AS edited_sha256 FROM p
"""

QUERIES = {"op5_bottom_k": op5_bottom_k, "edited_texts": edited_texts}
ORACLES: dict[str, str] = {"edited_texts": EDITED_SQL}
