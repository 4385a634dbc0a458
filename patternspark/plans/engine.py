"""Reduce-then-join: answers of basic graph patterns."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..model import Bgp, Graph, variables_of
from . import fixpoint, join, naive, orders, reduce
from .trace import Trace


def nothing(g: Graph, variables) -> DataFrame:
    return g.spark.createDataFrame([], ", ".join(f"`{v}` long" for v in variables))


def ground_check(g: Graph, bgp: Bgp) -> bool:
    """Whether every pattern without variables is a triple of the graph."""
    for tp in bgp:
        if not tp.variables and g.layout("s").where((F.col("s") == tp.s) & (F.col("p") == tp.p) & (F.col("o") == tp.o)).limit(1).isEmpty():
            return False
    return True


def answer(
    g: Graph,
    bgp: Bgp,
    select=None,
    mode: str = "adaptive",
    policy: str = "smallest",
    shortcut: bool = True,
    rounds: int = 0,
    min_gain: float = 0.0,
    restrict: bool | str = True,
    reduce_order=None,
    typed: bool = False,
    seeds: dict[str, DataFrame] | None = None,
    trace: Trace | None = None,
) -> DataFrame:
    """The bag of answers, one id column per selected variable.

    ``mode='adaptive'`` measures a join step wherever it leaves a choice of the next;
    ``'static'`` fixes the order from the binding sets and leaves one lazy plan.
    ``shortcut`` answers a single pattern directly.  ``rounds`` adds reduce rounds.
    ``restrict='single'`` joins edges that the patterns over one variable allow, not
    those of the binding sets; the answer is the same.
    """
    wanted = list(select or variables_of(bgp))
    traced, trace = trace is not None, trace if trace is not None else Trace()
    if not ground_check(g, bgp):
        trace.result_rows, trace.result_cols = 0, len(wanted)
        return nothing(g, wanted)
    bgp = [tp for tp in bgp if tp.variables]
    if shortcut and len(bgp) == 1 and not seeds:
        own = naive.evaluate(g, bgp)
        trace.result_cols = len(bgp[0].variables)
        return own.select(*wanted)
    state = reduce.run(g, bgp, seeds, typed, reduce_order)
    if rounds:
        fixpoint.run(g, bgp, state, rounds, min_gain)
    trace.steps, trace.bindings = state.trace.steps, state.trace.bindings
    if state.empty:
        trace.result_rows, trace.result_cols = 0, len(variables_of(bgp))
        return nothing(g, wanted)
    rows = join.run(state, orders.components(bgp), mode, policy, restrict, traced)
    if not join.relevant(bgp):
        trace.result_rows, trace.result_cols = 1, len(rows.columns)
        for v in rows.columns:
            trace.result_rows *= state.bindings[v].n
    return rows.select(*wanted)


def explain_order(g: Graph, bgp: Bgp, **options) -> DataFrame:
    """The chosen reduce and join steps with their statistics."""
    trace = Trace()
    answer(g, bgp, trace=trace, **options)
    return trace.table(g.spark)
