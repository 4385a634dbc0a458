"""Cost and accuracy measures over traces, sweeps and graphs."""

from __future__ import annotations

import time
from collections.abc import Callable, Iterable

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..model import Bgp, Graph
from ..plans import engine, naive
from ..plans.trace import Trace

WORD_BYTES = 8


def timed(build: Callable[[], DataFrame]) -> float:
    """Seconds to build a query and run it into the ``noop`` sink: computation without output."""
    began = time.perf_counter()
    build().write.format("noop").mode("overwrite").save()
    return time.perf_counter() - began


def cell_sum(steps: DataFrame) -> DataFrame:
    """``method``, ``order_id``, ``cell_sum``: columns times rows over join and naive steps."""
    return steps.where(F.col("phase").isin("join", "naive")).groupBy("method", "order_id").agg(F.sum("cells").alias("cell_sum"))


def walked(steps: DataFrame) -> DataFrame:
    return steps.groupBy("method", "order_id").agg(F.sum("walked").alias("walked"))


def percent_change(ours, base):
    """(base - ours) / ours * 100, of numbers or columns."""
    return (base - ours) / ours * 100


def mean_std(swept: DataFrame, by: str = "seconds", keys: Iterable[str] = ()) -> DataFrame:
    """Mean and sample standard deviation over queries and orders."""
    return swept.groupBy(*keys).agg(F.avg(by).alias("mean"), F.stddev_samp(by).alias("sd"), F.count(F.lit(1)).alias("n"))


def ranked(swept: DataFrame, by: str = "seconds") -> DataFrame:
    """Orders from the best to the worst, for distribution plots; a sweep is at most a few thousand rows."""
    w = Window.orderBy(by, "order_id")
    return swept.withColumn("rank", F.row_number().over(w)).withColumn("share", F.percent_rank().over(w))


def order_rank(swept: DataFrame, order: Iterable[int], by: str = "cell_sum") -> DataFrame:
    """How many orders of a sweep are better than the given one, and of how many."""
    text = ",".join(map(str, order))
    own = F.max(F.when(F.col("order_text") == text, F.col(by)))
    return swept.agg(own.alias("own"), F.min(by).alias("best"), F.count(F.lit(1)).alias("orders"), F.collect_list(by).alias("all")).select("own", "best", "orders", F.size(F.filter("all", lambda x: x < F.col("own"))).alias("better"))


def wasted_share(g: Graph, bgp: Bgp, order: Iterable[int]) -> DataFrame:
    """``step``, ``rows``, ``wasted``, ``share``: intermediate rows that reach no answer."""
    order = tuple(order)
    answer = naive.evaluate(g, bgp, order)
    table = []
    for n in range(len(order)):
        rows = naive.evaluate(g, bgp, order[: n + 1])
        total, useful = rows.count(), rows.join(answer.select(*rows.columns).distinct(), rows.columns, "left_semi").count()
        table.append((n, total, total - useful, (total - useful) / total if total else 0.0))
    return g.spark.createDataFrame(table, "step int, rows long, wasted long, share double")


def growth(sizes: DataFrame, keys: Iterable[str] = ("n_labels",)) -> DataFrame:
    """``k``, ``rows`` with ``ratio`` to the rows of k - 1; a few rows per key."""
    before = F.lag("rows").over(Window.partitionBy(*keys).orderBy("k"))
    return sizes.withColumn("ratio", F.col("rows") / F.when(before > 0, before))


def empirical_inflection(sizes: DataFrame) -> DataFrame:
    """The number of labels at which the mean growth ratio crosses 1, by interpolating between measured counts."""
    means = growth(sizes).where("ratio > 0").groupBy("n_labels").agg(F.exp(F.avg(F.log("ratio"))).alias("ratio"))
    w = Window.orderBy("n_labels")
    pairs = means.select("n_labels", "ratio", F.lead("n_labels").over(w).alias("t2"), F.lead("ratio").over(w).alias("r2"))
    cross = pairs.where("ratio >= 1 AND r2 < 1")
    return cross.select((F.col("n_labels") + (F.col("t2") - F.col("n_labels")) * (F.col("ratio") - 1) / (F.col("ratio") - F.col("r2"))).alias("inflection")).orderBy("inflection").limit(1)


def path_costs(g: Graph, bgp: Bgp) -> tuple[int, float, int, float]:
    """Cells and seconds of reduce-then-join and of the baseline in the written order."""
    ours, base = Trace(), Trace()
    engine.answer(g, bgp, trace=ours, shortcut=False)
    naive.evaluate(g, bgp, tuple(range(len(bgp))), base)
    return ours.cell_sum(), timed(lambda: engine.answer(g, bgp)), base.cell_sum(), timed(lambda: naive.evaluate(g, bgp, tuple(range(len(bgp)))))


def percent_surface(graphs: dict[int, Graph], paths: Callable[[int, int], list[Bgp]], lengths: Iterable[int], seconds: bool = True) -> DataFrame:
    """``n_labels``, ``k`` and the percent change of cells, and of seconds if asked for, from ours to the baseline.

    ``graphs`` has a graph for each number of labels; ``paths`` gives the path queries
    of a number of labels and a length.  Sums are taken over the queries of a point.
    """
    rows, spark = [], next(iter(graphs.values())).spark
    for n_labels, g in graphs.items():
        for k in lengths:
            costs = [path_costs(g, bgp) for bgp in paths(n_labels, k)]
            ours, ours_s, base, base_s = (sum(x) for x in zip(*costs, strict=True))
            rows.append((n_labels, k, ours, base, float(percent_change(ours, base)) if ours else None, float(percent_change(ours_s, base_s)) if seconds else None))
    return spark.createDataFrame(rows, "n_labels int, k int, ours_cells long, base_cells long, pct_cells double, pct_seconds double")


def relative_error(estimate, actual):
    return F.abs(estimate - actual) / actual


def csr_words(n_edges: int, n_vertices: int) -> int:
    """Words of 8 bytes of the two-way sparse-row structure."""
    return 7 * n_edges + 2 * n_vertices + 5


def multimap_words(n_edges: int, f: float = 2.0) -> float:
    """Words of 8 bytes of the label index at the load multiplier 1 < f <= 2."""
    if not 1 < f <= 2:
        raise ValueError("f must lie in (1, 2]")
    return 4.5 * f * n_edges


def reduction(trace: Trace, g: Graph) -> DataFrame:
    """``step``, ``var``, ``n``: the binding sets after each reduce step."""
    rows = [(i, v, n) for i, sizes in enumerate(trace.bindings) for v, n in sorted(sizes.items())]
    return g.spark.createDataFrame(rows, "step int, var string, n long")


def seconds_against_walked(swept: DataFrame) -> DataFrame:
    """Correlation of time with walked edges and with cells over the orders of a sweep."""
    return swept.agg(F.corr("seconds", "walked").alias("with_walked"), F.corr("seconds", "cell_sum").alias("with_cells"))
