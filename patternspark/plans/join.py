"""The join phase: greedy joins of the patterns with two or three variables.

One-variable patterns are already inside the binding sets.  The next pattern is
the one with the smallest element statistic; a variable that is a column of the
intermediate counts with its list, repetitions included, others with their set.
Edges are restricted by the binding sets of new variables before they are joined.
"""

from __future__ import annotations

import math
import time
import warnings
from functools import reduce as fold

import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..model import POSITIONS, Bgp, Graph, is_var, motif
from ..storage import discard, held
from . import step
from .reduce import LOCAL_ROWS, SIDE, Choice, ReduceState
from .stats import WIDE


def relevant(bgp: Bgp) -> list[int]:
    return [i for i, tp in enumerate(bgp) if len(tp.variables) > 1]


def list_sums(g: Graph, rows: DataFrame, variables: list[str]) -> dict[str, dict[str, int]]:
    """Degree sums over the lists of some columns, in one job with values counted first."""
    if not variables:
        return {}
    entries = F.explode(F.array(*[F.struct(F.lit(v).alias("var"), F.col(v).alias("v")) for v in variables]))
    counted = rows.select(entries.alias("e")).groupBy("e.var", "e.v").agg(F.count(F.lit(1)).cast(WIDE).alias("times"))
    joined = counted.join(g.degrees, "v", "left").join(g.labels.withColumnRenamed("p", "v"), "v", "left")
    total = lambda c: F.coalesce(F.sum(F.col("times") * F.coalesce(c, F.lit(0))), F.lit(0))
    sums = joined.groupBy("var").agg(total("d_out").alias("sum_out"), total("d_in").alias("sum_in"), total("n").alias("sum_pred"))
    return {r["var"]: {k: int(r[k]) for k in ("sum_out", "sum_in", "sum_pred")} for r in sums.collect()}


def held_locally(state: ReduceState, rows: DataFrame) -> tuple[DataFrame, int, dict[str, dict[str, int]] | None]:
    """The few matches of a first pattern as a local table, their number and the degree sums of their lists.

    The degrees are those of the local binding sets; without one of them the sums are
    left out, and the sets' own count.
    """
    table, sums = rows.toArrow(), {}
    for v in rows.columns:
        own = state.bindings[v].local if v in state.bindings else None
        if own is None:
            sums = None
            break
        at = pc.index_in(table[v], value_set=own["id"])
        total = lambda d, at=at, own=own: int(pc.sum(own[d].take(at)).as_py() or 0)
        sums[v] = {"sum_out": total("d_out"), "sum_in": total("d_in"), "sum_pred": total("d_lab")}
    df = state.g.spark.createDataFrame(table) if table.num_rows else rows.limit(0)
    return df, table.num_rows, sums


def label_shapes(g: Graph) -> dict[int, tuple[int, int, int]]:
    """Edges, distinct subjects and distinct objects of every label, exactly: labels of like size must not change places."""
    if not hasattr(g, "_shapes"):
        ends = lambda layout, at: layout.groupBy("p", at).agg(F.count(F.lit(1)).alias("n")).groupBy("p").agg(F.sum("n").alias("n"), F.count(F.lit(1)).alias(at))
        rows = ends(g.layout("s"), "s").join(ends(g.layout("o"), "o").drop("n"), "p").select("p", "n", "s", "o").collect()
        g._shapes = {r[0]: (r[1], max(1, r[2]), max(1, r[3])) for r in rows}
    return g._shapes


def estimated_rows(state: ReduceState, i: int, columns, count: int | None) -> float:
    """Rows after the pattern, from mean fan-outs of its label and the sizes of the binding sets."""
    tp = state.bgp[i]
    if is_var(tp.p):
        n, ns, no = state.g.size, 1, 1
    else:
        n, ns, no = label_shapes(state.g).get(tp.p, (0, 1, 1))
    rows = float(n if count is None else n * count)
    for x, distinct in ((tp.s, ns), (tp.o, no)):
        if not is_var(x) or x in columns:
            rows /= distinct
        elif x in state.bindings:
            rows *= min(1.0, state.bindings[x].n / distinct)
    return rows


def select_next(state: ReduceState, remaining: list[int], columns=(), sums=None, count: int | None = None, policy: str = "smallest") -> Choice | None:
    """The next pattern: smallest element statistic, or fewest estimated rows ('fanout')."""
    found = []
    for i in remaining:
        tp = state.bgp[i]
        if columns and not set(tp.variables) & set(columns):
            continue
        product = 1
        for v in tp.variables:
            product *= state.bindings[v].n if v in state.bindings else 1
        for place, pos in enumerate(POSITIONS):
            x = tp.at(pos)
            if not is_var(x):
                cost = state.sizes[pos, x]
            elif x in columns and sums is not None and x in sums:
                cost = sums[x][SIDE[pos]]
            elif x in state.bindings:
                cost = getattr(state.bindings[x], SIDE[pos])
            else:
                cost = state.g.size if not (set(tp.variables) - {x}) & set(state.bindings) and is_var(tp.p) else None
            if cost is not None:
                found.append(Choice(cost, product, i, place, pos, motif(tp, columns)))
    if policy == "fanout" and found:
        by = {c.pattern: estimated_rows(state, c.pattern, columns, count) for c in found}
        best = min(by, key=lambda i: (by[i], i))
        return min(c for c in found if c.pattern == best)
    return min(found, default=None)


def extract(state: ReduceState, v: str) -> DataFrame:
    """The answer of patterns over one variable: its binding set."""
    return state.bindings[v].df.select(F.col("id").alias(v))


def single_sets(state: ReduceState, variables) -> dict[str, tuple[DataFrame, int | None]]:
    """The ids that the patterns over one variable alone allow, with a bound of their number."""
    sets: dict[str, tuple[DataFrame, int | None]] = {}
    for tp in state.bgp:
        if len(tp.variables) == 1 and tp.variables[0] in variables:
            v = tp.variables[0]
            known = {pos: state.sizes[pos, tp.at(pos)] for pos in POSITIONS if not is_var(tp.at(pos))}
            ids, bound = step.matches(state.g, tp, step.pick_side(tp, known)).select(F.col(v).alias("id")).distinct(), min(known.values(), default=None)
            sets[v] = (sets[v][0].join(step.small(ids, bound), "id", "left_semi"), sets[v][1]) if v in sets else (ids, bound)
    return sets


def run_component(state: ReduceState, patterns: list[int], mode: str = "adaptive", policy: str = "smallest", restrict: bool | str = True, traced: bool = False) -> DataFrame:
    """The joined intermediate of one connected part.

    Intermediates are held and measured only where a choice is left to make, or where
    the trace is wanted.  The rows between the last two patterns, if the second closes a
    cycle, are counted but not made.
    """
    remaining = [i for i in patterns if len(state.bgp[i].variables) > 1]
    variables = list(dict.fromkeys(v for i in patterns for v in state.bgp[i].variables))
    if not remaining:
        return extract(state, variables[0])
    rows, count, sums, n = None, None, None, 0
    while remaining:
        columns = tuple(rows.columns) if rows is not None else ()
        choice = select_next(state, remaining, columns, sums, count, policy)
        began, tp = time.perf_counter(), state.bgp[choice.pattern]
        fresh = [v for v in tp.variables if v not in columns]
        allowed = single_sets(state, fresh) if restrict == "single" else state.allowed(fresh) if restrict else None
        before = rows
        remaining = [i for i in remaining if i != choice.pattern]
        ends = step.closing(tp, state.bgp[remaining[0]], columns) if rows is not None and len(remaining) == 1 and (traced or mode == "adaptive") else None
        if ends is not None:
            v, x, y = ends
            # The rows are read several times, and of a list that was measured only the count is known.
            one = step.matches(state.g, tp, choice.pos, allowed)
            met = step.meeting(rows, one, [x])
            last = select_next(state, remaining, (*columns, v), None, met[0], policy)
            two = step.matches(state.g, state.bgp[last.pattern], last.pos, allowed)
            if traced:
                state.trace.add("rtj", "join", n, choice.pattern, choice.pos, choice.motif, choice.cost, len(columns) + 1, met[0], time.perf_counter() - began)
                began = time.perf_counter()
            rows = step.close_pair(rows, [(one, x, met), (two, y, step.meeting(rows, two, [y]))], v, count)
            if traced:
                rows, (count,) = held(rows, F.count(F.lit(1)))
                discard(before)
                state.trace.add("rtj", "join", n + 1, last.pattern, last.pos, last.motif, last.cost, len(rows.columns), count, time.perf_counter() - began)
            break
        rows = step.apply(state.g, tp, rows, choice.pos, allowed, count)
        sums = None
        if before is None and not traced and mode == "adaptive" and len(remaining) > 1 and choice.cost <= LOCAL_ROWS and restrict is True:
            rows, count, sums = held_locally(state, rows)
        elif traced or (mode == "adaptive" and len(remaining) > 1):
            rows, (count,) = held(rows, F.count(F.lit(1)))
            if before is not None:
                discard(before)
            if len(remaining) > 1:
                sums = list_sums(state.g, rows, sorted({v for i in remaining for v in state.bgp[i].variables if v in rows.columns}))
        else:
            count = None
        if traced:
            state.trace.add("rtj", "join", n, choice.pattern, choice.pos, choice.motif, choice.cost, len(rows.columns), count, time.perf_counter() - began)
        n += 1
    if not restrict:  # one-variable patterns are only in the binding sets
        for v in variables:
            if any(state.bgp[i].variables == (v,) for i in patterns) and v in state.bindings:
                rows = rows.join(state.bindings[v].df.select(F.col("id").alias(v)), v, "left_semi").select(*rows.columns)
    return rows


def run(state: ReduceState, parts: list[list[int]], mode: str = "adaptive", policy: str = "smallest", restrict: bool | str = True, traced: bool = False) -> DataFrame:
    """The answers of all parts; separate parts are combined by a product, with a warning of its size."""
    made = [run_component(state, p, mode, policy, restrict, traced) for p in parts]
    if len(made) > 1:
        sizes = [max((state.bindings[v].n for i in p for v in state.bgp[i].variables if v in state.bindings), default=state.g.size) for p in parts]
        warnings.warn(f"{len(parts)} parts without a common variable: their product may have {math.prod(sizes):,} rows or more", stacklevel=2)
    return fold(lambda a, b: a.crossJoin(b), made)
