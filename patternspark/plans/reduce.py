"""The reduce phase: each pattern is looked at once, alone, in greedy order.

Every variable has a binding set, the ids still allowed for it.  A step walks the
edges of one pattern from its cheapest element, keeps those that agree with the
constants and the binding sets, and shrinks or creates the sets of the pattern's
variables.  One relational step serves all 26 motifs.  Only numbers come back to
the driver: the size of each set and the degree sums of its ids.
"""

from __future__ import annotations

import random
import time
from concurrent.futures import Future, ThreadPoolExecutor
from dataclasses import dataclass, field

import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, Observation
from pyspark.sql import functions as F

from ..model import POSITIONS, Bgp, Graph, is_var, motif
from ..storage import discard, held
from . import stats, step
from .trace import Trace

#: A step that walks at most so many edges brings its rows to the driver, a bound of a few
#: megabytes that the statistic proves; its binding sets are then local tables.  Larger
#: steps keep everything on the executors and write to the shared folder.
LOCAL_ROWS = 65_536
SIDE = {"s": "sum_out", "p": "sum_pred", "o": "sum_in"}


@dataclass
class Binding:
    """Live ids of a variable with their degrees, and what the driver knows of them."""

    df: DataFrame
    n: int
    sum_out: int
    sum_in: int
    sum_pred: int
    occurs: int = 1
    #: The same rows on the driver, if they are few.
    local: pa.Table | None = None


@dataclass
class ReduceState:
    g: Graph
    bgp: Bgp
    sizes: dict[tuple[str, int], int]
    bindings: dict[str, Binding] = field(default_factory=dict)
    remaining: set[int] = field(default_factory=set)
    trace: Trace = field(default_factory=Trace)
    typed: DataFrame | None = None
    empty: bool = False
    _typed_sums: dict = field(default_factory=dict)
    #: Matches, with degrees, of small patterns over one variable, fetched side by side.
    _ahead: dict[int, Future] = field(default_factory=dict)

    def allowed(self, variables) -> dict[str, tuple[DataFrame, int]]:
        return {v: (self.bindings[v].df, self.bindings[v].n) for v in variables if v in self.bindings}


@dataclass(frozen=True, order=True)
class Choice:
    cost: int
    product: int
    pattern: int
    place: int
    pos: str = field(compare=False)
    motif: str = field(compare=False)


def with_degrees(g: Graph, ids: DataFrame, labels: bool) -> DataFrame:
    """``id``, and whatever stands beside it, with ``d_out``, ``d_in`` and, where ids may be labels, ``d_lab``; strangers count 0."""
    rows = ids.join(g.degrees.withColumnRenamed("v", "id"), "id", "left")
    if labels:
        rows = rows.join(g.labels.select(F.col("p").alias("id"), F.col("n").alias("d_lab")), "id", "left")
    else:
        rows = rows.withColumn("d_lab", F.lit(0).cast("long"))
    return rows.select(*ids.columns, *[F.coalesce(c, F.lit(0)).cast("long").alias(c) for c in ("d_out", "d_in", "d_lab")])


def bind(g: Graph, df: DataFrame, occurs: int = 1) -> Binding:
    """The binding of a table with degrees, held and measured."""
    total = lambda c: F.sum(F.col(c).cast(stats.WIDE))
    kept, (n, out, inn, lab) = held(df, F.count(F.lit(1)), total("d_out"), total("d_in"), total("d_lab"))
    return Binding(kept, n, out, inn, lab, occurs)


def as_label(bgp: Bgp, v: str) -> bool:
    return any(tp.p == v for tp in bgp)


def start(g: Graph, bgp: Bgp, seeds: dict[str, DataFrame] | None = None, typed: bool = False) -> ReduceState:
    """A state in which nothing is bound but the ``seeds`` (tables with a column ``id``)."""
    constants = {(pos, tp.at(pos)) for tp in bgp for pos in POSITIONS if not is_var(tp.at(pos))}
    state = ReduceState(g, bgp, stats.constant_sizes(g, constants), remaining={i for i, tp in enumerate(bgp) if tp.variables})
    if typed:
        state.typed = g.typed_degrees
    for v, ids in (seeds or {}).items():
        state.bindings[v] = bind(g, with_degrees(g, ids.select("id").distinct(), as_label(bgp, v)), 0)
        state.empty = state.empty or not state.bindings[v].n
    fetch_ahead(state)
    return state


def fetch_ahead(state: ReduceState) -> None:
    """Fetch the matches of small patterns over one variable: they do not depend on each other or on any set."""
    small = {}
    for i in state.remaining:
        tp = state.bgp[i]
        known = {pos: state.sizes[pos, tp.at(pos)] for pos in POSITIONS if not is_var(tp.at(pos))}
        if len(tp.variables) == 1 and known and min(known.values()) <= LOCAL_ROWS:
            small[i] = step.matches(state.g, tp, step.pick_side(tp, known))
    if len(small) > 1:
        with_all = {i: _wide(state, found, ()) for i, found in small.items()}
        pool = ThreadPoolExecutor(len(small))
        state._ahead = {i: pool.submit(wide.toArrow) for i, wide in with_all.items()}
        pool.shutdown(wait=False)


def _typed_sum(state: ReduceState, v: str, pos: str, label: int) -> int:
    """Edges of ``label`` at the bindings of ``v``."""
    key = (v, pos, label, id(state.bindings[v].df))
    if key not in state._typed_sums:
        side = "out" if pos == "s" else "in"
        own = state.typed.where((F.col("p") == label) & (F.col("side") == side)).select(F.col("v").alias("id"), "n")
        state._typed_sums[key] = int(own.join(state.bindings[v].df, "id", "left_semi").agg(F.sum("n")).first()[0] or 0)
    return state._typed_sums[key]


def candidate_costs(state: ReduceState, patterns=None) -> list[Choice]:
    """The known statistic of each element of the patterns not seen yet."""
    found = []
    for i in sorted(state.remaining if patterns is None else patterns):
        tp, seen = state.bgp[i], state.bindings
        product = 1
        for v in tp.variables:
            product *= seen[v].n if v in seen else 1
        for place, pos in enumerate(POSITIONS):
            x = tp.at(pos)
            if is_var(x) and x not in seen:
                continue
            if not is_var(x):
                cost = state.sizes[pos, x]
            elif state.typed is not None and pos != "p" and not is_var(tp.p):
                cost = _typed_sum(state, x, pos, tp.p)
            else:
                cost = getattr(seen[x], SIDE[pos])
            found.append(Choice(cost, product, i, place, pos, motif(tp, seen)))
    return found


def select_next(state: ReduceState, patterns=None) -> Choice | None:
    """The smallest statistic; ties by smaller product of binding sets, pattern, position."""
    return min(candidate_costs(state, patterns), default=None)


def reduce_step(state: ReduceState, choice: Choice) -> None:
    """Walk one pattern from the chosen element and update the binding sets of its variables."""
    began = time.perf_counter()
    tp = state.bgp[choice.pattern]
    ahead = state._ahead.pop(choice.pattern, None)
    if ahead is not None and all(state.bindings[v].local is not None for v in tp.variables if v in state.bindings):
        rows = _apply_locally(state, tp.variables, ahead.result())
    elif choice.cost > LOCAL_ROWS and (kept := _bind_by_ends(state, tp)) is not None:
        rows = kept
    elif choice.cost <= LOCAL_ROWS:
        found = step.matches(state.g, tp, choice.pos, state.allowed(tp.variables))
        rows = _apply_locally(state, tp.variables, _wide(state, found, _local(state, tp.variables)).toArrow())
    elif len(tp.variables) > 1:
        rows = _bind_together(state, step.matches(state.g, tp, choice.pos, state.allowed(tp.variables)), tp.variables)
    else:
        v, found = tp.variables[0], step.matches(state.g, tp, choice.pos, state.allowed(tp.variables))
        state.bindings[v] = intersect(state, v, found.select(F.col(v).alias("id")).distinct(), choice.cost)
        rows = state.bindings[v].n
    state.remaining.discard(choice.pattern)
    state.empty = state.empty or any(not state.bindings[v].n for v in tp.variables)
    state.trace.add("rtj", "reduce", len(state.trace.steps), choice.pattern, choice.pos, choice.motif, choice.cost, len(tp.variables), rows, time.perf_counter() - began)
    state.trace.bindings.append({v: b.n for v, b in state.bindings.items()})


def _bind_together(state: ReduceState, found: DataFrame, variables: tuple[str, ...]) -> int:
    """Binding sets of a pattern's many matches in one job; returns the number of matches.

    The ids of all variables are made distinct, joined with their degrees and written
    by one plan; ``found`` is already restricted to the sets that there were.
    """
    seen = Observation()
    entries = F.array(*[F.struct(F.lit(i).alias("slot"), F.col(v).alias("id")) for i, v in enumerate(variables)])
    ids = found.observe(seen, F.count(F.lit(1)).alias("rows")).select(F.inline(entries)).distinct()
    made = with_degrees(state.g, ids, any(as_label(state.bgp, v) for v in variables))
    sums = [F.sum(F.when(F.col("slot") == i, F.col(c).cast(stats.WIDE))) for i in range(len(variables)) for c in ("d_out", "d_in", "d_lab")]
    counts = [F.count(F.when(F.col("slot") == i, 1)) for i in range(len(variables))]
    kept, found_sums = held(made.sortWithinPartitions("slot"), *counts, *sums)
    for i, v in enumerate(variables):
        old, at = state.bindings.get(v), len(variables) + 3 * i
        df = kept.where(F.col("slot") == i).drop("slot")
        labels = found_sums[at + 2] if as_label(state.bgp, v) else 0
        state.bindings[v] = Binding(df, found_sums[i], found_sums[at], found_sums[at + 1], labels, 1 if old is None else old.occurs + 1)
        if old is not None:
            discard(old.df)
    return int(seen.get["rows"])


def _bind_by_ends(state: ReduceState, tp) -> int | None:
    """Binding sets of a pattern whose sets cut no edge, without walking the edges; None if that is not so.

    If every subject and every object of the label is allowed, all its edges match,
    and the new sets are the old ones cut to the label's ends.  The ends are taken
    from the degrees per label, where those are written and few.
    """
    if is_var(tp.p) or len(tp.variables) < 2 or any(state.bindings.get(v) is None or state.bindings[v].local is None for v in tp.variables):
        return None
    ends = label_ends(state.g, tp.p)
    if ends is None:
        return None
    sides = {tp.s: ends.filter(pc.equal(ends["side"], "out"))["v"], tp.o: ends.filter(pc.equal(ends["side"], "in"))["v"]}
    if not all(pc.all(pc.is_in(ids, value_set=state.bindings[v].local["id"])).as_py() for v, ids in sides.items() if len(ids)):
        return None
    for v, ids in sides.items():
        _keep_local(state, v, state.bindings[v].local.filter(pc.is_in(state.bindings[v].local["id"], value_set=ids)))
    return int(pc.sum(ends.filter(pc.equal(ends["side"], "out"))["n"]).as_py() or 0)


def label_ends(g: Graph, label: int) -> pa.Table | None:
    """``v``, ``side``, ``n`` of a label's ends if they are few and the degrees per label are already written."""
    if "typed_degrees" not in vars(g):
        return None
    known = vars(g).setdefault("_ends", {})
    if label not in known:
        found = g.typed_degrees.where(F.col("p") == label).select("v", "side", "n").limit(LOCAL_ROWS + 1).toArrow()
        known[label] = found if found.num_rows <= LOCAL_ROWS else None
    return known[label]


DEGREES = ("d_out", "d_in", "d_lab")


def _local(state: ReduceState, variables) -> list[str]:
    return [v for v in variables if v in state.bindings and state.bindings[v].local is not None]


def _wide(state: ReduceState, found: DataFrame, known) -> DataFrame:
    """Matches with the degrees of each variable but the ``known`` ones."""
    wide = found
    for v in found.columns:
        if v in known:
            continue
        wide = wide.join(state.g.degrees.select(F.col("v").alias(v), F.col("d_out").alias(f"{v}.d_out"), F.col("d_in").alias(f"{v}.d_in")), v, "left")
        if as_label(state.bgp, v):
            wide = wide.join(state.g.labels.select(F.col("p").alias(v), F.col("n").alias(f"{v}.d_lab")), v, "left")
        else:
            wide = wide.withColumn(f"{v}.d_lab", F.lit(0).cast("long"))
    return wide


def _apply_locally(state: ReduceState, variables, table: pa.Table) -> int:
    """Binding sets of a pattern's few matches; returns their number.

    Variables that are local already keep the degrees they have; new ones take those
    that came with the matches.
    """
    for v in variables:
        old = state.bindings.get(v)
        if old is not None and old.local is not None:
            own = old.local.filter(pc.is_in(old.local["id"], value_set=pc.unique(table[v])))
        else:
            own = pa.table({"id": table[v], **{d: pc.fill_null(table[f"{v}.{d}"], 0) for d in DEGREES}})
            own = own.group_by("id").aggregate([(d, "max") for d in DEGREES]).rename_columns(["id", *DEGREES])
        _keep_local(state, v, own)
    return table.num_rows


def _keep_local(state: ReduceState, v: str, own: pa.Table) -> None:
    old, sums = state.bindings.get(v), [int(pc.sum(own[d]).as_py() or 0) for d in DEGREES]
    df = state.g.spark.createDataFrame(own) if own.num_rows else state.g.spark.createDataFrame([], "id long, d_out long, d_in long, d_lab long")
    state.bindings[v] = Binding(df, own.num_rows, *sums, 1 if old is None else old.occurs + 1, own)
    if old is not None:
        discard(old.df)


def intersect(state: ReduceState, v: str, hits: DataFrame, bound: int | None) -> Binding:
    """The binding of ``v`` restricted to ``hits``, or made from them."""
    old = state.bindings.get(v)
    if old is None:
        return bind(state.g, with_degrees(state.g, hits, as_label(state.bgp, v)))
    made = bind(state.g, old.df.join(step.small(hits, bound), "id", "left_semi"), old.occurs + 1)
    discard(old.df)
    return made


def intersect_counted(hit_sets: list[DataFrame]) -> DataFrame:
    """Ids that all of the hit sets hold, by counting in a single shuffle."""
    union = hit_sets[0].select("id").distinct()
    for hits in hit_sets[1:]:
        union = union.unionAll(hits.select("id").distinct())
    return union.groupBy("id").agg(F.count(F.lit(1)).alias("seen")).where(F.col("seen") == len(hit_sets)).select("id")


def run(g: Graph, bgp: Bgp, seeds: dict[str, DataFrame] | None = None, typed: bool = False, order: list[int] | str | None = None, seed: int = 0) -> ReduceState:
    """The whole phase.  ``order`` replaces the greedy choice of the pattern: indices or 'random'."""
    state = start(g, bgp, seeds, typed)
    fixed = list(order) if isinstance(order, list | tuple) else None
    rng = random.Random(seed)
    try:
        while state.remaining and not state.empty:
            pool = None
            if fixed is not None:
                pool = [next(i for i in fixed if i in state.remaining)]
            elif order == "random":
                pool = [rng.choice(sorted(state.remaining))]
            choice = select_next(state, pool)
            if choice is None:
                if pool is None:
                    break  # only patterns without a constant or a seen variable are left; they prune nothing
                state.remaining.discard(pool[0])
                continue
            reduce_step(state, choice)
    finally:
        for ahead in state._ahead.values():
            ahead.cancel()
    return state


def sets(state: ReduceState) -> DataFrame:
    """``var``, ``n``, ``sum_out``, ``sum_in`` of every variable."""
    rows = [(v, b.n, b.sum_out, b.sum_in) for v, b in state.bindings.items()]
    return state.g.spark.createDataFrame(rows, "var string, n long, sum_out long, sum_in long")


def release(state: ReduceState) -> None:
    for b in state.bindings.values():
        discard(b.df)
