"""The baseline: pattern steps in a given order, and sweeps over legal orders."""

from __future__ import annotations

import time
from collections.abc import Iterable

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..model import POSITIONS, Bgp, Graph, is_var, motif
from ..storage import discard, held
from . import orders, stats, step
from .trace import Trace

SWEEP = "order_id int, order_text string, cell_sum long, walked long, seconds double, capped boolean"


def evaluate(g: Graph, bgp: Bgp, order: Iterable[int] | None = None, trace: Trace | None = None, max_cells: int | None = None) -> DataFrame:
    """The answer of ``bgp`` with its patterns applied in ``order``.

    Without a trace this is one lazy plan.  With a trace every step is held and
    counted, and its walked edges are the cheapest known side.  Steps that bring a
    variable and then tie it to a second column are made as one, from lists, and those
    before the last are counted without being made.  With a cap every step is made; one that would bring
    the cells beyond ``max_cells`` raises ``OverflowError`` before it is run.
    """
    order = tuple(order) if order is not None else next(orders.enumerate_orders(bgp), tuple(range(len(bgp))))
    sizes = stats.constant_sizes(g, {(pos, tp.at(pos)) for tp in bgp for pos in POSITIONS if not is_var(tp.at(pos))}) if trace is not None else {}
    rows, count, cells, done = None, None, 0, 0
    for n, i in enumerate(order):
        if n < done:
            continue
        tp = bgp[i]
        ahead = closing_run(bgp, order[n:], rows.columns) if rows is not None and max_cells is None else None
        if ahead is not None:
            rows, count, done = *_close(g, bgp, order[n : n + ahead], rows, count, trace, n, sizes), n + ahead
            continue
        known = {pos: sizes[pos, tp.at(pos)] for pos in POSITIONS if (pos, tp.at(pos)) in sizes}
        began = time.perf_counter()
        if trace is not None and rows is not None:
            for v in tp.variables:
                if v in rows.columns and tp.where(v) in "so":
                    side = "out" if tp.where(v) == "s" else "in"
                    known[tp.where(v)] = int(stats.delta(rows, v, g, side).first()[0])
        pos = step.pick_side(tp, known)
        letters = motif(tp, rows.columns if rows is not None else ())
        if max_cells is not None:
            cols = len({*(rows.columns if rows is not None else ()), *tp.variables} - {"_one"})
            if cells + cols * step.size(g, tp, rows, pos, count) > max_cells:
                if rows is not None:
                    discard(rows)
                raise OverflowError(f"more than {max_cells} cells after {n + 1} steps")
        made = step.apply(g, tp, rows, pos, count=count)
        if trace is None:
            rows = made
        if trace is not None:
            before = rows
            rows, (count,) = held(made, F.count(F.lit(1)))
            if before is not None:
                discard(before)
            cols = len([c for c in rows.columns if c != "_one"])
            trace.add("naive", "naive", n, i, pos, letters, known.get(pos, g.size), cols, count, time.perf_counter() - began)
            cells += cols * count
    if trace is not None:
        trace.result_rows, trace.result_cols = count, len(rows.columns)
    return rows


def closing_run(bgp: Bgp, order: tuple[int, ...], columns) -> int | None:
    """How many steps from here bring one new variable, cut it by patterns of its own and tie it to a second column."""
    for n, i in enumerate(order[1:], 2):
        if step.closing(bgp[order[0]], bgp[i], columns) is not None:
            return n
        if len(bgp[i].variables) != 1 or bgp[i].variables[0] in columns or bgp[i].variables[0] not in bgp[order[0]].variables:
            return None
    return None


def _close(g: Graph, bgp: Bgp, order: tuple[int, ...], rows: DataFrame, count: int | None, trace: Trace | None, n: int, sizes: dict) -> tuple[DataFrame, int | None]:
    """``rows`` after the steps of a :func:`closing_run`; those before the last are counted, not made."""
    first, last = bgp[order[0]], bgp[order[-1]]
    v, x, y = step.closing(first, last, rows.columns)
    found, before, columns, met = step.matches(g, first), rows, rows.columns, None
    for k, i in enumerate(order):
        began, tp = time.perf_counter(), bgp[i]
        if trace is not None:
            known = {pos: sizes[pos, tp.at(pos)] for pos in POSITIONS if (pos, tp.at(pos)) in sizes}
            for u in set(tp.variables) & {x, y, v}:
                if tp.where(u) in "so" and (k or u != v):
                    side = "out" if tp.where(u) == "s" else "in"
                    known[tp.where(u)] = int(_listed(rows, found if k else None, x, u, v, g, side))
            pos, letters = step.pick_side(tp, known), motif(tp, (*columns, v) if k else columns)
        if 0 < k < len(order) - 1:
            found = found.join(step.matches(g, tp), v, "left_semi")
        if k < len(order) - 1:
            if trace is not None or k == len(order) - 2:
                met = step.meeting(rows, found, [x])
            made = met
        else:
            two = step.matches(g, last)
            rows = step.close_pair(rows, [(found, x, met), (two, y, step.meeting(rows, two, [y]))], v, count)
            if trace is not None:
                rows, made = held(rows, F.count(F.lit(1)))
                discard(before)
                count = made[0]
        if trace is not None:
            trace.add("naive", "naive", n + k, i, pos, letters, known.get(pos, g.size), len([c for c in columns if c != "_one"]) + 1, made[0], time.perf_counter() - began)
    return rows, count if trace is not None else None


def _listed(rows: DataFrame, found: DataFrame | None, x: str, u: str, v: str, g: Graph, side: str) -> int:
    """Degrees summed over the list of ``u`` in ``rows``, joined with ``found`` on ``x`` if that is given; no join is made."""
    if found is None:
        return stats.delta(rows, u, g, side).first()[0]
    if u == v:
        listed = step.merged(found).join(rows.groupBy(x).agg(F.count(F.lit(1)).alias("times")), x)
    else:
        listed = step.merged(rows).join(found.groupBy(x).agg(F.count(F.lit(1)).alias("times")), x)
    return stats.delta(listed, u, g, side, "times").first()[0]


def subset_rows(g: Graph, bgp: Bgp, subsets: Iterable[frozenset[int]]) -> dict[frozenset[int], tuple[int, int]]:
    """(columns, rows) of the intermediate of each set of patterns; it depends on the set alone."""
    found = {}
    for part in subsets:
        own = sorted(part)
        order = next(o for o in orders.enumerate_orders([bgp[i] for i in own]))
        rows = evaluate(g, [bgp[i] for i in own], order)
        found[part] = (len(rows.columns), rows.count())
    return found


def sweep(g: Graph, bgp: Bgp, which: Iterable[tuple[int, ...]] | None = None, mode: str = "cells", max_cells: int | None = None) -> DataFrame:
    """One row per order: its cell sum, walked edges and seconds.

    ``mode='cells'`` counts every set of patterns once, since a prefix's rows do not
    depend on its order; ``mode='time'`` runs every order step by step.  An order
    beyond the cap of cells is marked and keeps what it had: a lower bound.
    """
    which = list(which if which is not None else orders.enumerate_orders(bgp))
    table = []
    if mode == "cells":
        sizes = subset_rows(g, bgp, dict.fromkeys(frozenset(o[: n + 1]) for o in which for n in range(len(o))))
        for i, o in enumerate(which):
            cells = sum(a * b for a, b in (sizes[frozenset(o[: n + 1])] for n in range(len(o))))
            table.append((i, ",".join(map(str, o)), cells, None, None, False))
    else:
        for i, o in enumerate(which):
            trace, capped, began = Trace(), False, time.perf_counter()
            try:
                discard(evaluate(g, bgp, o, trace, max_cells))
            except OverflowError:
                capped = True
            seconds = time.perf_counter() - began
            table.append((i, ",".join(map(str, o)), trace.cell_sum(), trace.walked(), seconds, capped))
    return g.spark.createDataFrame(table, SWEEP)


def best_and_worst(swept: DataFrame, by: str = "cell_sum") -> DataFrame:
    """The orders with the smallest and the largest measure."""
    return swept.agg(
        F.min(by).alias("best"), F.min_by("order_text", by).alias("best_order"), F.max(by).alias("worst"), F.max_by("order_text", by).alias("worst_order"), F.percentile(by, 0.5).alias("median")
    )
