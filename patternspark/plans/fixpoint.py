"""Reducing until nothing changes, or until a round gains too little.

A pattern is looked at again when a variable of it has shrunk since it was last
seen.  On patterns without cycles every id that is left takes part in an answer;
on cyclic ones ids without an answer may stay.
"""

from __future__ import annotations

from pyspark.sql import DataFrame

from ..model import Bgp, Graph
from . import join, reduce


def run(g: Graph, bgp: Bgp, state: reduce.ReduceState | None = None, max_rounds: int = 20, min_gain: float = 0.0) -> reduce.ReduceState:
    """The reduce phase and further rounds; ``min_gain`` is the least share of ids a round must remove."""
    state = state or reduce.run(g, bgp)
    state.rounds = [dict((v, b.n) for v, b in state.bindings.items())]
    last = _last_sizes(state)
    for _ in range(max_rounds):
        before, done = sum(b.n for b in state.bindings.values()), set()
        while not state.empty:
            stale = {i for i in set(join.relevant(bgp)) - done if any(state.bindings[v].n < last.get((i, v), 1 << 62) for v in bgp[i].variables if v in state.bindings)}
            choice = reduce.select_next(state, stale)
            if choice is None:
                break
            reduce.reduce_step(state, choice)
            done.add(choice.pattern)
            last |= {(choice.pattern, v): state.bindings[v].n for v in bgp[choice.pattern].variables}
        state.rounds.append({v: b.n for v, b in state.bindings.items()})
        removed = before - sum(b.n for b in state.bindings.values())
        if state.empty or removed == 0 or (min_gain and removed < min_gain * before):
            break
    return state


def _last_sizes(state: reduce.ReduceState) -> dict[tuple[int, str], int]:
    """Sizes of the sets of each pattern's variables when the pattern was last looked at."""
    return {(s.pattern, v): sizes[v] for s, sizes in zip(state.trace.of("reduce"), state.trace.bindings, strict=True) for v in state.bgp[s.pattern].variables}


def rounds_table(state: reduce.ReduceState) -> DataFrame:
    rows = [(r, v, n) for r, sizes in enumerate(state.rounds) for v, n in sorted(sizes.items())]
    return state.g.spark.createDataFrame(rows, "round int, var string, n long")
