"""Sizes of answers before they are joined, from binding sets and degree distributions."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..model import Graph, is_var
from . import join, step
from .reduce import ReduceState


def bounds(state: ReduceState) -> tuple[int, int]:
    """Lower and upper bound of the answer's rows from bindings and largest typed degrees.

    The upper bound grows a tree over the variables: it starts from the smallest
    set and multiplies by the largest fan-out of one pattern per further variable.
    The lower bound is 0 unless a single variable is left.
    """
    bgp, sizes = state.bgp, {v: b.n for v, b in state.bindings.items()}
    if state.empty or not sizes:
        return 0, 0
    first = min(sizes, key=lambda v: (sizes[v], v))
    upper, seen = sizes[first], {first}
    tops = {(r[0], r[1]): r[2] for r in _top_degrees(state).collect()}
    while grown := [(tp, v) for tp in bgp for v in tp.variables if v not in seen and set(tp.variables) & seen]:
        options = []
        for tp, v in grown:
            side = "in" if tp.where(v) == "s" else "out"
            fan = tops.get((tp.p, side)) if not is_var(tp.p) else None
            options.append((min(sizes.get(v, state.g.size), fan if fan is not None else state.g.size), v))
        fan, v = min(options)
        upper *= max(fan, 0)
        seen.add(v)
    return (upper if len(sizes) == 1 else 0), upper


def _top_degrees(state: ReduceState) -> DataFrame:
    """Per label and side the largest degree; one row for each label of the query."""
    labels = [tp.p for tp in state.bgp if not is_var(tp.p)]
    edges = state.g.layout("p").where(F.col("p").isin(labels))
    out = edges.groupBy("p", "s").count().groupBy("p").agg(F.max("count").alias("top")).select("p", F.lit("out").alias("side"), "top")
    inn = edges.groupBy("p", "o").count().groupBy("p").agg(F.max("count").alias("top")).select("p", F.lit("in").alias("side"), "top")
    return out.unionAll(inn)


def rows(state: ReduceState) -> float:
    """Expected rows of the answer: patterns joined in fan-out order with independence."""
    left, columns, count = join.relevant(state.bgp), (), None
    if state.empty:
        return 0.0
    if not left:
        return float(min((b.n for b in state.bindings.values()), default=0))
    while left:
        able = [i for i in left if not columns or set(state.bgp[i].variables) & set(columns)] or left
        i = min(able, key=lambda k: (join.estimated_rows(state, k, columns, count), k))
        count = join.estimated_rows(state, i, columns, count)
        columns = tuple(dict.fromkeys([*columns, *state.bgp[i].variables]))
        left.remove(i)
    return float(count)


def rows_by_degree(state: ReduceState) -> float:
    """Expected rows of the answer from degree distributions.

    Each pattern's edges are cut to the binding sets, and the degrees of their ends
    counted.  The rows of the intermediate are kept as a distribution of each column
    over bins of total degree (powers of two, at most 64).  A pattern multiplies a
    bin by its mean fan-out there, weighted by how often the pattern that brought the
    column reaches each vertex: ends of edges are hubs more often than vertices are.
    Only sums per bin reach the driver.
    """
    left, g = join.relevant(state.bgp), state.g
    if state.empty or not left:
        return rows(state)
    bins = g.degrees.select("v", F.floor(F.log2(F.col("d_in") + F.col("d_out"))).cast("int").alias("bin"))
    ends, edges = {}, {}
    for i in left:
        tp = state.bgp[i]
        found = step.matches(g, tp, "p", state.allowed(tp.variables))
        edges[i] = found.count()
        for v in tp.variables:
            ends[i, v] = found.groupBy(F.col(v).alias("v")).agg(F.count(F.lit(1)).cast("double").alias("d"))

    def by_bin(df: DataFrame, value) -> dict[int, float]:
        return {r[0]: float(r[1]) for r in df.join(bins, "v").groupBy("bin").agg(F.sum(value)).collect()}

    first = min(left, key=lambda i: (edges[i], i))
    count = float(edges[first])
    spread = {v: by_bin(ends[first, v], "d") for v in state.bgp[first].variables}
    source = dict.fromkeys(spread, first)
    left.remove(first)
    while left:
        able = [i for i in left if set(state.bgp[i].variables) & set(spread)]
        if not able:  # another part of the query: a product
            i = min(left, key=lambda i: (edges[i], i))
            spread = {c: {b: w * edges[i] for b, w in bins_of.items()} for c, bins_of in spread.items()}
            count *= edges[i]
            spread |= {v: _scaled(by_bin(ends[i, v], "d"), count) for v in state.bgp[i].variables}
            source |= dict.fromkeys(state.bgp[i].variables, i)
            left.remove(i)
            continue
        grown_by = {}
        for i in able:
            x = next(v for v in state.bgp[i].variables if v in spread)
            ours, theirs = ends[source[x], x], ends[i, x].withColumnRenamed("d", "e")
            met, all_of = by_bin(ours.join(theirs, "v"), F.col("d") * F.col("e")), by_bin(ours, "d")
            grown = {b: w * met.get(b, 0.0) / all_of[b] for b, w in spread[x].items() if all_of.get(b)}
            for y in state.bgp[i].variables:  # a second end that is there already must be the right one
                if y != x and y in spread:
                    grown = {b: w / max(1, ends[i, y].count()) for b, w in grown.items()}
            grown_by[i] = (x, grown)
        i = min(able, key=lambda i: (sum(grown_by[i][1].values()), i))
        x, grown = grown_by[i]
        before, count = count, sum(grown.values())
        spread = {c: grown if c == x else {b: w * count / before for b, w in own.items()} if before else {} for c, own in spread.items()}
        for y in state.bgp[i].variables:
            if y not in spread:
                spread[y], source[y] = _scaled(by_bin(ends[i, y], "d"), count), i
        left.remove(i)
    return count


def _scaled(weights: dict[int, float], total: float) -> dict[int, float]:
    whole = sum(weights.values())
    return {b: w * total / whole for b, w in weights.items()} if whole else {}


def degree_histogram(g: Graph, side: str = "out") -> DataFrame:
    """Vertices per power-of-two bin of their degree; at most 64 bins."""
    d = F.col("d_out" if side == "out" else "d_in")
    return g.degrees.where(d > 0).groupBy(F.floor(F.log2(d)).cast("long").alias("bin")).agg(F.count(F.lit(1)).alias("n_vertices"), F.sum(d).alias("n_edges"))


def q_error(estimate: float, actual: float) -> float:
    a, b = max(estimate, 1.0), max(actual, 1.0)
    return max(a / b, b / a)
