"""The analytical model of path queries over graphs with uniform labels.

A two-variable step (?s p ?o) matches E/T edges.  The ends of random edges are
weighted by in-degree, so the edges after one step number sum(d_in * d_out) / T.
Path results neither grow nor shrink when that equals E / T times the mean, that
is at T* = sum(d_in * d_out) / E labels.
"""

from __future__ import annotations

import math
from collections.abc import Sequence

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..model import Graph
from ..plans.stats import WIDE
from ..storage import discard, durable

SHAPES = ("?s p o", "s ?p o", "s p ?o", "?s ?p o", "?s p ?o", "s ?p ?o")


def expected_matches(prof: DataFrame) -> DataFrame:
    """``shape``, ``expected``: mean matches of the one- and two-variable patterns.

    ``s ?p o`` uses E / V^2, which independence gives; see README on the printed form.
    """
    d, t, v, e = F.col("mean_degree"), F.col("n_labels"), F.col("n_vertices"), F.col("n_edges")
    forms = [d / t, d / v, d / t, d, e / t, d]
    return prof.select(F.inline(F.array(*[F.struct(F.lit(s).alias("shape"), x.cast("double").alias("expected")) for s, x in zip(SHAPES, forms, strict=True)])))


def v1(n_edges: float, n_labels: float) -> float:
    """Expected ends after the first step."""
    return n_edges / n_labels


def endpoint_prob(g: Graph) -> DataFrame:
    """``v``, ``prob``: chance that a random edge ends at the vertex."""
    return g.degrees.where("d_in > 0").select("v", (F.col("d_in") / F.lit(g.size)).alias("prob"))


def degree_product(g: Graph) -> float:
    """Sum of in-degree times out-degree."""
    return float(g.degrees.agg(F.coalesce(F.sum(F.col("d_in").cast(WIDE) * F.col("d_out")), F.lit(0)).cast("double")).first()[0])


def e1(g: Graph, n_labels: float) -> float:
    """Expected edges that leave the ends of the first step."""
    return degree_product(g) / n_labels


def inflection(g: Graph) -> float:
    """The number of labels at which path results neither grow nor shrink."""
    return degree_product(g) / max(1, g.size)


def missing_label_prob(n_labels: float, n_edges: float) -> float:
    """Chance that a label is on none of ``n_edges`` random edges; small once these far outnumber the labels."""
    return (1 - 1 / n_labels) ** n_edges


def multinomial_log(counts: Sequence[int], n_labels: int) -> float:
    """Log chance of exact label counts among uniformly labelled edges."""
    n = sum(counts)
    return math.lgamma(n + 1) - sum(math.lgamma(c + 1) for c in counts) - n * math.log(n_labels)


def binomial(d_out: int, n_labels: int, n: int) -> float:
    """Chance that ``n`` of a vertex's out-edges carry a given label."""
    if n > d_out:
        return 0.0
    log = math.lgamma(d_out + 1) - math.lgamma(n + 1) - math.lgamma(d_out - n + 1)
    if n_labels == 1:
        return float(n == d_out)
    return math.exp(log - n * math.log(n_labels) + (d_out - n) * math.log1p(-1 / n_labels))


def nbar(d_out: float, n_labels: float) -> float:
    """Mean number of a vertex's out-edges with a given label."""
    return d_out / n_labels


def v_next(e_before: float, n_labels: float) -> float:
    """Expected ends after a step from the edges that were available."""
    return e_before / n_labels


def frontier(g: Graph, labels: Sequence[int]) -> DataFrame:
    """``k``, ``v_size``, ``e_size``, ``t_size``, ``e_distinct``, ``v_predicted``, ``rel_error`` along a path query.

    ``v_size`` and ``e_size`` count ends and the edges that leave them as lists;
    ``t_size`` labels and ``e_distinct`` edges of the distinct ends.

    Ends are kept with multiplicities, one row per vertex, so the state is bounded
    by the vertices however many paths there are.
    """
    spark, n_labels, e_before, rows, state = g.spark, g.labels.count(), float(g.size), [], None
    for k, label in enumerate(labels, 1):
        step = g.layout("p").where(F.col("p") == label).select("s", "o")
        if state is None:
            grown = step.groupBy("o").agg(F.count(F.lit(1)).cast(WIDE).alias("n"))
        else:
            grown = step.join(state.withColumnRenamed("v", "s"), "s").groupBy("o").agg(F.sum("n").cast(WIDE).alias("n"))
        fresh = durable(grown.withColumnRenamed("o", "v"), "frontier")
        if state is not None:
            discard(state)
        state = fresh
        sums = state.join(g.degrees, "v", "left").agg(F.coalesce(F.sum("n"), F.lit(0)).cast("double"), F.coalesce(F.sum(F.col("n") * F.col("d_out")), F.lit(0)).cast("double")).first()
        out = g.typed_degrees.where(F.col("side") == "out").join(state.select("v"), "v", "left_semi")
        seen, distinct = out.agg(F.count_distinct("p"), F.coalesce(F.sum("n"), F.lit(0))).first()
        predicted = v_next(e_before, n_labels)
        rows.append((k, sums[0], sums[1], seen, distinct, predicted, abs(predicted - sums[0]) / sums[0] if sums[0] else None))
        e_before = sums[1]
    return spark.createDataFrame(rows, "k int, v_size double, e_size double, t_size long, e_distinct long, v_predicted double, rel_error double")


def measured_matches(g: Graph, n: int = 100, seed: int = 0) -> DataFrame:
    """``shape``, ``measured``: mean matches over ``n`` constants drawn uniformly for each shape.

    Subjects and objects are drawn from the vertices, labels from the labels, those
    with the smallest MD5 of seed, salt and id; fewer than ``n`` are taken in turn.
    """
    pick = lambda df, c, salt: [r[0] for r in df.orderBy(F.md5(F.concat_ws(":", F.lit(str(seed)), F.lit(str(salt)), F.col(c).cast("string")).cast("binary")), c).limit(n).select(c).collect()]
    ss, oo, pp = pick(g.degrees, "v", 1), pick(g.degrees, "v", 2), pick(g.labels, "p", 3)
    pad = lambda xs: [xs[i % len(xs)] for i in range(n)] if xs else []
    trio = g.spark.createDataFrame(list(zip(range(n), pad(ss), pad(pp), pad(oo), strict=False)), "i int, cs long, cp long, co long")
    conditions = {"?s p o": ("p", "o"), "s ?p o": ("s", "o"), "s p ?o": ("s", "p"), "?s ?p o": ("o",), "?s p ?o": ("p",), "s ?p ?o": ("s",)}
    means = []
    for shape, keys in conditions.items():
        found = g.edges.join(F.broadcast(trio.select("i", *[F.col(f"c{k}").alias(k) for k in keys])), list(keys)).count()
        means.append((shape, found / n))
    return g.spark.createDataFrame(means, "shape string, measured double")


def label_hits(g: Graph, label: int) -> DataFrame:
    """``hits``, ``measured``, ``predicted``: vertices by their out-edges of a label, as counted and as the binomial expects.

    The prediction sums the binomial over the out-degrees of all vertices, one row for
    each distinct degree, at the number of labels of the graph.
    """
    n_labels = g.labels.count()
    own = g.typed_degrees.where((F.col("p") == label) & (F.col("side") == "out")).groupBy(F.col("n").cast("int").alias("hits")).agg(F.count(F.lit(1)).alias("measured"))
    degrees = g.degrees.groupBy("d_out").agg(F.count(F.lit(1)).alias("vertices"))
    top = int(own.agg(F.coalesce(F.max("hits"), F.lit(0))).first()[0])
    # One row for each distinct out-degree, at most 2 sqrt(edges).
    predicted = [0.0] * (top + 1)
    for d, vertices in degrees.toLocalIterator():
        for k in range(min(top, d) + 1):
            predicted[k] += vertices * binomial(int(d), n_labels, k)
    table = g.spark.createDataFrame(list(enumerate(predicted)), "hits int, predicted double")
    untouched = F.lit(g.degrees.count()) - F.coalesce(F.sum("measured"), F.lit(0))
    measured = own.unionByName(own.agg(untouched.alias("measured")).select(F.lit(0).alias("hits"), "measured"))
    return table.join(measured, "hits", "left").select("hits", F.coalesce("measured", F.lit(0)).alias("measured"), "predicted")


def label_survival(g: Graph, labels: Sequence[int]) -> DataFrame:
    """``k``, ``edges``, ``measured``, ``predicted``: labels on the edges that leave each step's ends, as counted and as expected."""
    n_labels, rows = g.labels.count(), []
    for r in frontier(g, labels).collect():
        distinct = r["e_distinct"]
        rows.append((r["k"], int(distinct), r["t_size"], n_labels * (1 - missing_label_prob(n_labels, distinct))))
    return g.spark.createDataFrame(rows, "k int, edges long, measured long, predicted double")
