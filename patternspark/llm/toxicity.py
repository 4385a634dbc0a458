"""Toxicity by cumulative-link ordinal regression on sparse text features.

Features are the distinct words of a text (A-Z lower-cased, ASCII marks removed)
and their first 4 to 8 characters.  The labels say only whether a document is
toxic, so severity grades are set up from them: among the toxic training texts
the words found almost only in toxic texts are counted, and the counts are cut at
their terciles into grades 1 (mild) to 3 (severe); clean texts have grade 0.  These
grades rank texts by how many telling words they hold; that is all they mean.

The model is proportional odds: P(grade <= k) = logistic(t_k - w.x) with one
weight vector shared by all thresholds t_1 < t_2 < t_3.  It outputs the expected
severity, the sum of P(grade >= k), and calls a text toxic when P(grade >= 1) is
at least one half.  Training takes at most ``MAX_ROWS`` labelled texts, those with
the smallest hashes of their ids; that bound and ``MAX_FEATURES`` bound the
driver's work.  Every text is scored, whole, in Arrow batches.

Defined results: a null or empty text has no features and gets the score of the
thresholds alone; without toxic labels nothing is toxic (severity 0); null ids
and repeated rows are rows of their own; documents labelled twice are toxic if
any label says so; empty tables give empty results; ``drop_toxic`` passes every
other column.
"""

from __future__ import annotations

import math
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..storage import durable
from .batches import map_texts
from .shingles import Bounded
from .tables import table

MAX_ROWS, MAX_FEATURES, MIN_DOCS = 20_000, 4096, 4
#: Standard deviations that a feature's toxic share must lie from the mean.
MIN_STRENGTH = 4.5
#: How much more a toxic training text weighs than a clean one: a text with a single
#: telling word must count against many that have several.
TOXIC_WEIGHT = 2.0
GRADES = 3
L2 = 1e-4
PREFIXES = (4, 5, 6, 7, 8)
_MARKS = bytes(c for c in range(128) if not chr(c).isalnum())
_TO_BLANK = bytes.maketrans(_MARKS, b" " * len(_MARKS))


def words(raw: bytes | None) -> set[bytes]:
    return set((raw or b"").lower().translate(_TO_BLANK).split())


def features_of(word: bytes) -> list[str]:
    text = word.decode("utf-8", "replace")
    return [text] + [f"{text[:n]}~" for n in PREFIXES if len(text) >= n]


@dataclass
class OrdinalModel:
    """Features with shared weights and the ordered thresholds."""

    weights: dict[str, float]
    thresholds: list[float]

    def at_least(self, score: float) -> list[float]:
        """P(grade >= k) for k = 1.. at a linear score."""
        return [1 / (1 + math.exp(min(700.0, max(-700.0, t - score)))) for t in self.thresholds]


class Scorer:
    """Linear score of a text; what each word contributes is cached."""

    def __init__(self, model: OrdinalModel):
        self.model, places = model, {f: i for i, f in enumerate(model.weights)}
        self.weights = list(model.weights.values())
        #: Places of the features of a word that the model knows.
        self.cache = Bounded(lambda word: tuple(places[f] for f in features_of(word) if f in places))

    def score(self, raw: bytes | None) -> float:
        known, hit = self.cache.__getitem__, set()
        for found in map(known, words(raw)):
            if found:
                hit.update(found)
        return math.fsum(self.weights[i] for i in hit)


def fit_ordinal(rows: list[np.ndarray], grades: np.ndarray, n_features: int, n_grades: int = GRADES, l2: float = L2, rounds: int = 400, rate: float = 0.1, mass_of: np.ndarray | None = None) -> tuple[np.ndarray, np.ndarray]:
    """Weights and thresholds of the proportional-odds model by full-batch Adam; ``mass_of`` weighs the rows."""
    n = len(rows)
    mass_of = np.full(n, 1 / n) if mass_of is None else mass_of / mass_of.sum()
    lengths = np.array([len(r) for r in rows])
    row, col = np.repeat(np.arange(n), lengths), np.concatenate([*rows, np.zeros(0, np.int64)]).astype(np.int64)
    p = np.concatenate([np.zeros(n_features), np.ones(1), np.zeros(n_grades - 1)])
    first, second = np.zeros_like(p), np.zeros_like(p)
    sigmoid = lambda x: 1 / (1 + np.exp(-np.clip(x, -60, 60)))
    for step in range(1, rounds + 1):
        w, cuts = p[:n_features], np.concatenate([p[n_features : n_features + 1], np.exp(p[n_features + 1 :])]).cumsum()
        eta = np.bincount(row, w[col], n)
        edges = np.concatenate([[-np.inf], cuts, [np.inf]])
        upper, lower = edges[grades + 1] - eta, edges[grades] - eta
        cu, cl = np.where(np.isinf(upper), 1.0, sigmoid(upper)), np.where(np.isinf(lower), 0.0, sigmoid(lower))
        chance, du, dl = np.maximum(cu - cl, 1e-12), cu * (1 - cu), cl * (1 - cl)
        du, dl = du / chance * mass_of, dl / chance * mass_of
        g_eta = du - dl
        g_cut = np.array([dl[grades == k + 1].sum() - du[grades == k].sum() for k in range(n_grades)])
        tail = g_cut[::-1].cumsum()[::-1]
        g = np.concatenate([np.bincount(col, g_eta[row], n_features) + l2 * w, tail[:1], tail[1:] * np.exp(p[n_features + 1 :])])
        first, second = 0.9 * first + 0.1 * g, 0.999 * second + 0.001 * g * g
        p = p - rate * (first / (1 - 0.9**step)) / (np.sqrt(second / (1 - 0.999**step)) + 1e-9)
    return p[:n_features], np.concatenate([p[n_features : n_features + 1], np.exp(p[n_features + 1 :])]).cumsum()


def train(docs: DataFrame, labels: DataFrame, id_col: str = "doc_id", text_col: str = "text", max_rows: int = MAX_ROWS, max_features: int = MAX_FEATURES) -> OrdinalModel:
    """Fit the model on a bounded sample of the labelled documents."""
    spark = docs.sparkSession
    known = labels.where(F.col("doc_id").isNotNull() & F.col("toxic").isNotNull()).groupBy("doc_id").agg(F.max("toxic").alias("_toxic"))
    sample = known.orderBy(F.xxhash64("doc_id"), "doc_id").limit(max_rows).withColumnRenamed("doc_id", "_id")
    # At most max_rows (id, label) pairs: a proven bound.
    text = docs.join(F.broadcast(sample), F.col(id_col) == F.col("_id")).select(F.col("_toxic"), F.col(text_col).cast("binary").alias("raw"))

    def extract(parts: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part in parts:
            found = [sorted({f for w in words(x.as_py()) for f in features_of(w)}) for x in part.column(1)]
            yield pa.RecordBatch.from_arrays([part.column(0).cast(pa.int32()), pa.array(found, pa.list_(pa.string()))], ["toxic", "features"])

    rows = durable(map_texts(text, extract, "toxic int, features array<string>"), "toxicity-features")
    totals = rows.agg(F.count(F.lit(1)).alias("n"), F.sum("toxic").alias("t")).first()
    n, toxic = int(totals["n"]), int(totals["t"] or 0)
    if not toxic or toxic == n:
        return OrdinalModel({}, [math.inf if not toxic else -math.inf] * GRADES)
    share = toxic / n
    counts = rows.select("toxic", F.explode("features").alias("f")).groupBy("f").agg(F.count(F.lit(1)).alias("n"), F.sum("toxic").alias("t")).where(F.col("n") >= MIN_DOCS)
    strength = F.abs(F.col("t") - F.col("n") * share) / F.sqrt(F.col("n") * (share * (1 - share)))
    best = counts.where(strength >= MIN_STRENGTH).orderBy(strength.desc(), "f").limit(max_features).collect()
    index = {r["f"]: i for i, r in enumerate(best)}
    telling = {r["f"] for r in best if r["t"] >= 0.9 * r["n"] and not r["f"].endswith("~")}

    def encode(parts: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part in parts:
            lists = part.column(1).to_pylist()
            ids = [[index[f] for f in x if f in index] for x in lists]
            hits = [sum(f in telling for f in x) for x in lists]
            yield pa.RecordBatch.from_arrays([part.column(0), pa.array(ids, pa.list_(pa.int32())), pa.array(hits, pa.int32())], ["toxic", "ids", "hits"])

    # At most max_rows short lists over max_features numbers.
    data = sorted(map(tuple, rows.mapInArrow(encode, "toxic int, ids array<int>, hits int").collect()), key=str)
    labelled, hits = np.array([r[0] for r in data]) > 0, np.array([r[2] for r in data])
    cuts = np.quantile(hits[labelled], [k / GRADES for k in range(1, GRADES)])
    grades = np.where(labelled, 1 + (hits[:, None] > cuts).sum(axis=1), 0)
    weights, thresholds = fit_ordinal([np.array(r[1], np.int64) for r in data], grades, len(index), mass_of=np.where(labelled, TOXIC_WEIGHT, 1.0))
    return OrdinalModel({f: float(weights[i]) for f, i in index.items() if abs(weights[i]) > 1e-9}, [float(x) for x in thresholds])


def score(docs: DataFrame, model: OrdinalModel, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """``id_col``, ``expected_severity``, ``p_toxic``, ``grade`` (most likely) and ``toxic``."""
    kind = docs.schema[id_col].dataType.simpleString()

    def batches(parts: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        scorer = Scorer(model)
        for part in parts:
            tails = [model.at_least(scorer.score(x.as_py())) for x in part.column(1)]
            grades = [max(range(GRADES + 1), key=lambda k, c=[1.0, *t, 0.0]: c[k] - c[k + 1]) for t in tails]
            columns = [part.column(0), pa.array([sum(t) for t in tails], pa.float64()), pa.array([t[0] for t in tails], pa.float64()), pa.array(grades, pa.int32())]
            yield pa.RecordBatch.from_arrays(columns, ["id", "expected_severity", "p_toxic", "grade"])

    raw = docs.select(F.col(id_col).alias("id"), F.col(text_col).cast("binary").alias("raw"))
    scored = map_texts(raw, batches, f"id {kind}, expected_severity double, p_toxic double, grade int")
    return scored.withColumnRenamed("id", id_col).withColumn("toxic", F.col("p_toxic") >= 0.5)


def drop_toxic(docs: DataFrame, model: OrdinalModel, text_col: str = "text") -> DataFrame:
    """``docs``, all columns, without the texts that the model calls toxic."""

    def batches(parts: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        scorer = Scorer(model)
        for part in parts:
            texts = part.column(part.schema.get_field_index(text_col)).cast(pa.binary())
            clean = [model.at_least(scorer.score(x.as_py()))[0] < 0.5 for x in texts]
            yield part.filter(pa.array(clean, pa.bool_()))

    return map_texts(docs, batches, docs.schema)


def op8_ordinal_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    return score(docs, train(docs, table(spark, sf_dir, "labels")))


QUERIES = {"op8_ordinal_toxicity": op8_ordinal_toxicity}
ORACLES: dict[str, str] = {}
