from __future__ import annotations

import random

import brute
import pytest

from patternspark.functions import measures
from patternspark.model import MOTIFS, TriplePattern, motif, variables_of
from patternspark.plans import engine, estimator, fixpoint, join, naive, orders, reduce, step
from patternspark.plans.trace import Trace

T = TriplePattern


def random_graph(seed: int, vertices: int = 8, labels: int = 4, edges: int = 40) -> set:
    """Labels 0..3 are vertices as well, so label variables can meet vertex positions."""
    rng = random.Random(seed)
    return {(rng.randrange(vertices), rng.randrange(labels), rng.randrange(vertices)) for _ in range(edges)}


BGPS = [
    [T("x", 1, "y"), T("y", 2, "z")],
    [T("x", 1, "y"), T("x", 2, "y")],
    [T("x", "p", "y"), T("y", "p", "x")],
    [T("x", "p", 3), T("p", "q", "y")],
    [T("x", 1, "x"), T("x", "p", "y")],
    [T(2, 1, "y"), T("y", "p", "z"), T("z", 3, "w")],
    [T("x", "p", "y"), T("y", 1, "z"), T("z", 2, "x")],
    [T("x", 1, "y"), T("x", 1, "y")],
    [T("x", 0, 5)],
    [T("a", 1, "b"), T("c", 2, 3)],
    [T("x", "x", "y")],
]


@pytest.mark.parametrize("i", range(len(BGPS)))
def test_all_methods_give_the_brute_force_bag(spark, i):
    triples, bgp = random_graph(i), BGPS[i]
    g, names = brute.graph(spark, triples), variables_of(BGPS[i])
    want = brute.bag(brute.answers(triples, bgp), names)
    for options in ({}, {"mode": "adaptive"}, {"mode": "static"}, {"rounds": 3, "policy": "fanout"}, {"shortcut": False, "restrict": False}):
        assert brute.got(engine.answer(g, bgp, **options), names) == want, options
    for order in orders.enumerate_orders(bgp):
        assert brute.got(naive.evaluate(g, bgp, order), names) == want


def test_reduce_is_sound_and_never_grows(spark):
    for i, bgp in enumerate(BGPS[:7]):
        triples = random_graph(i)
        state = reduce.run(brute.graph(spark, triples), bgp)
        answers = brute.answers(triples, bgp)
        for v, b in state.bindings.items():
            ids = [r.id for r in b.df.select("id").collect()]
            assert len(ids) == len(set(ids)) == b.n
            if not state.empty:
                assert {a[v] for a in answers} <= set(ids)
        for before, after in zip(state.trace.bindings, state.trace.bindings[1:], strict=False):
            assert all(after[v] <= n for v, n in before.items())


def test_local_and_shared_reduce_steps_agree(spark, monkeypatch):
    g, bgp = brute.graph(spark, random_graph(3)), BGPS[6]
    a = sorted(reduce.sets(reduce.run(g, bgp)).collect())
    monkeypatch.setattr(reduce, "LOCAL_ROWS", -1)
    assert sorted(reduce.sets(reduce.run(g, bgp)).collect()) == a
    assert brute.got(engine.answer(g, bgp), "xyz") == brute.bag(brute.answers(random_graph(3), bgp), "xyz")


@pytest.mark.parametrize("shape", MOTIFS)
def test_reduce_step_of_each_motif(spark, shape):
    triples = random_graph(11)
    g, names = brute.graph(spark, triples), dict(zip("spo", ("x", "y", "z"), strict=True))
    tp = T(*[{"C": c, "V": names[pos], "M": names[pos]}[k] for k, pos, c in zip(shape, "spo", (2, 1, 3), strict=True)])
    seen = {names[pos]: {0, 1, 2, 3, 5} for k, pos in zip(shape, "spo", strict=True) if k == "M"}
    seeds = {v: spark.createDataFrame([(x,) for x in xs], "id long") for v, xs in seen.items()}
    state = reduce.start(g, [tp], seeds)
    assert motif(tp, state.bindings) == shape
    choice = reduce.select_next(state)
    if shape == "VVV":
        assert choice is None
        return
    costs = {c.pos: c.cost for c in reduce.candidate_costs(state)}
    for pos, cost in costs.items():
        allowed = {tp.at(pos)} if not isinstance(tp.at(pos), str) else seen[tp.at(pos)]
        assert cost == sum(t["spo".index(pos)] in allowed for t in triples)
    reduce.reduce_step(state, choice)
    matches = [a for a in brute.answers(triples, [tp]) if all(a[v] in xs for v, xs in seen.items())]
    for v in tp.variables:
        assert {r.id for r in state.bindings[v].df.collect()} == {a[v] for a in matches}
    assert state.trace.walked() == min(costs.values())


def test_orders():
    for k in range(1, 7):
        path = [T(f"v{i}", 1, f"v{i + 1}") for i in range(k)]
        assert len(list(orders.enumerate_orders(path))) == 2 ** (k - 1)
    friends = [T("x", 1, 9), T("y", 1, 9), T("x", 2, "y"), T("x", 3, "y")]
    assert not orders.is_legal(friends, (0, 1, 2, 3)) and orders.is_legal(friends, (0, 2, 3, 1))
    assert len(orders.sample(friends, 5, 1)) == 5 == len(set(orders.sample(friends, 5, 1)))
    assert orders.components([T("a", 1, "b"), T("c", 1, "d"), T("b", 2, "e")]) == [[0, 2], [1]]


def test_introductory_example(spark):
    """Four edges of the first label, seven of the second, one path: 5 or 8 edges are walked, 3 of 4 rows wasted."""
    triples = {(0, 100, i) for i in range(1, 5)} | {(4, 101, 9)} | {(20 + i, 101, 30 + i) for i in range(6)}
    g, bgp = brute.graph(spark, triples), [T("a", 100, "b"), T("b", 101, "c")]
    walked = []
    for order in ((0, 1), (1, 0)):
        trace = Trace()
        naive.evaluate(g, bgp, order, trace)
        walked.append(trace.walked())
    assert walked == [5, 8]
    assert measures.wasted_share(g, bgp, (0, 1)).collect()[0].share == 0.75
    trace = Trace()
    assert brute.got(engine.answer(g, bgp, trace=trace), "abc") == [(0, 4, 9)]
    assert trace.order() in ([0, 1], [1, 0]) and trace.cell_sum() == 2 + 3


def test_fixpoint(spark):
    cycle = {(i, 1, (i + 1) % 6) for i in range(6)}
    triangle = [T("a", 1, "b"), T("b", 1, "c"), T("c", 1, "a")]
    state = fixpoint.run(brute.graph(spark, cycle), triangle)
    assert all(b.n == 6 for b in state.bindings.values())
    assert engine.answer(brute.graph(spark, cycle), triangle, rounds=5).count() == 0
    ends = {(1, 1, 2), (2, 2, 3), (3, 3, 4), (5, 1, 6), (7, 2, 8), (8, 3, 9), (10, 3, 11), (12, 2, 10)}
    bgp = [T("a", 1, "b"), T("b", 2, "c"), T("c", 3, "d")]
    g = brute.graph(spark, ends)
    once = reduce.run(g, bgp, order=[0, 1, 2])
    assert once.bindings["a"].n > 1
    done = fixpoint.run(g, bgp, once)
    assert {v: b.n for v, b in done.bindings.items()} == dict.fromkeys("abcd", 1)
    assert len(done.rounds) >= 2 and fixpoint.rounds_table(done).count() == 4 * len(done.rounds)
    assert len(fixpoint.run(g, bgp, min_gain=0.99).rounds) <= 2


def test_ground_and_empty(spark):
    triples = random_graph(1)
    g, known = brute.graph(spark, triples), sorted(triples)[0]
    assert engine.answer(g, [T(*known), T("x", 1, "y")]).count() == sum(t[1] == 1 for t in triples)
    assert engine.answer(g, [T(99, 99, 99), T("x", 1, "y")]).columns == ["x", "y"]
    assert engine.answer(g, [T(99, 99, 99), T("x", 1, "y")]).count() == 0
    assert engine.answer(g, [T("x", 77, "y"), T("y", 1, "z")]).count() == 0
    empty = brute.graph(spark, [])
    assert engine.answer(empty, [T("x", 1, "y"), T("y", 1, "z")]).count() == 0


def test_cell_sums_and_shortcut(spark):
    triples = random_graph(5, edges=60)
    g = brute.graph(spark, triples)
    for bgp in ([T("x", 1, "y")], [T("x", 1, "y"), T("y", 2, "z")]):
        ours, base = Trace(), Trace()
        engine.answer(g, bgp, trace=ours, shortcut=False)
        naive.evaluate(g, bgp, ours.order(), base)
        assert ours.cell_sum() <= base.cell_sum()
        if len(bgp) == 1:
            assert ours.cell_sum() == base.cell_sum()
    one = Trace()
    engine.answer(g, [T("x", 1, "y")], trace=one)
    assert not one.of("reduce")
    assert measures.percent_change(306, 381) == pytest.approx(24.51, abs=0.01)


def test_sweep_and_ranks(spark):
    g, bgp = brute.graph(spark, random_graph(6)), [T("x", 1, "y"), T("y", 2, "z"), T("z", 3, "w")]
    cells = {r.order_text: r.cell_sum for r in naive.sweep(g, bgp).collect()}
    timed = {r.order_text: r for r in naive.sweep(g, bgp, mode="time").collect()}
    assert len(cells) == 4 and cells == {k: r.cell_sum for k, r in timed.items()}
    worst = max(cells.values())
    assert any(r.capped for r in naive.sweep(g, bgp, mode="time", max_cells=worst - 1).collect())
    row = naive.best_and_worst(naive.sweep(g, bgp)).first()
    assert row.best == min(cells.values()) and row.worst == worst
    best = measures.order_rank(naive.sweep(g, bgp), map(int, row.best_order.split(","))).first()
    assert best.better == 0 and best.orders == 4
    assert measures.mean_std(naive.sweep(g, bgp), "cell_sum").first().n == 4


def test_typed_statistics_and_ablations(spark):
    triples, bgp = random_graph(8), [T("x", 1, "y"), T("y", 2, "z"), T("z", 3, 4)]
    g, want = brute.graph(spark, triples), brute.bag(brute.answers(random_graph(8), bgp), "xyz")
    for options in ({"typed": True}, {"reduce_order": "random"}, {"reduce_order": [0, 1, 2]}):
        assert brute.got(engine.answer(g, bgp, **options), "xyz") == want
    assert {r.phase for r in engine.explain_order(g, bgp).collect()} <= {"reduce", "join"}


def test_estimator_bounds_hold(spark):
    for i in (0, 5, 6):
        triples, bgp = random_graph(i), BGPS[i]
        state = reduce.run(brute.graph(spark, triples), bgp)
        low, high = estimator.bounds(state)
        assert low <= len(brute.answers(triples, bgp)) <= high
        assert estimator.rows(state) >= 0
    assert estimator.q_error(2, 8) == 4


def test_degree_estimate_sees_hubs(spark):
    """Ends of edges are hubs more often than vertices are: the mean fan-out misses that, the distribution does not."""
    rng = random.Random(4)
    hubs = [h for h in range(40) for _ in range(1 + 400 // (h + 1))]
    triples = {(rng.choice(hubs), p, rng.choice(hubs)) for p in (100, 101, 102) for _ in range(600)}
    g, bgp = brute.graph(spark, triples), [T("a", 100, "b"), T("b", 101, "c"), T("c", 102, "d")]
    state, actual = reduce.run(g, bgp), len(brute.answers(triples, bgp))
    mean, spread = (estimator.q_error(f(state), actual) for f in (estimator.rows, estimator.rows_by_degree))
    assert spread < mean and spread < 1.6
    single = [T("a", 100, "b")]
    assert estimator.rows_by_degree(reduce.run(g, single)) == pytest.approx(len(brute.answers(triples, single)), rel=0.01)


def test_capped_orders_stop_before_the_step(spark, monkeypatch):
    """The size of a step is known before it is run: an order beyond the cap never makes the rows."""
    triples = {(i, 100, 0) for i in range(300)} | {(0, 101, i) for i in range(300)}
    g, bgp = brute.graph(spark, triples), [T("a", 100, "b"), T("b", 101, "c")]
    made = []
    monkeypatch.setattr(naive, "held", lambda df, *a, f=naive.held: made.append(f(df, *a)) or made[-1])
    with pytest.raises(OverflowError):
        naive.evaluate(g, bgp, (0, 1), Trace(), max_cells=10_000)
    assert len(made) == 1 and made[0][1] == [300]
    assert naive.step.size(g, bgp[1], naive.evaluate(g, bgp[:1], (0,))) == 90_000


def test_counted_intersection(spark):
    sets = [spark.createDataFrame([(i,) for i in xs], "id long") for xs in ([1, 2, 3, 3], [2, 3, 4], [3, 2, 9])]
    assert sorted(r.id for r in reduce.intersect_counted(sets).collect()) == [2, 3]


def test_hub(spark):
    triples = {(0, 1, i) for i in range(1, 3000)} | {(i, 2, 0) for i in range(1, 50)}
    trace = Trace()
    rows = engine.answer(brute.brute.graph(spark, triples), [T("a", 2, "b"), T("b", 1, "c")], trace=trace)
    assert rows.count() == 49 * 2999 and join.relevant([T("a", 2, "b")]) == [0]


@pytest.mark.parametrize("ratio,block", [(32, 2), (0, 65_536)])
def test_closing_pairs_give_the_brute_force_bag(spark, monkeypatch, ratio, block):
    """Lists in several parts, and rows: the rows between two patterns are counted, and not made."""
    monkeypatch.setattr(step, "LIST_RATIO", ratio)
    monkeypatch.setattr(step, "LIST_BLOCK", block)
    rng = random.Random(5)
    triples = {(rng.randrange(8), p, rng.randrange(8)) for p in (1, 2, 3) for _ in range(30)} | {(i, 4, 100) for i in range(6)}
    g = brute.graph(spark, triples)
    bgp = [T("a", 1, "b"), T("b", 4, 100), T("b", 2, "c"), T("c", 4, 100), T("a", 3, "c")]
    made = []
    monkeypatch.setattr(step, "close_pair", lambda *args, run=step.close_pair: made.append(1) or run(*args))
    want = brute.bag(brute.answers(triples, bgp), "abc")
    trace, held = Trace(), Trace()
    assert brute.got(naive.evaluate(g, bgp, range(5), trace), "abc") == want
    assert [s.rows for s in trace.steps] == [len(brute.answers(triples, bgp[: n + 1])) for n in range(5)]
    if ratio:
        naive.evaluate(g, bgp, range(5), held, max_cells=10**9)
        assert [(s.pos, s.m, s.motif, s.cols, s.rows) for s in trace.steps] == [(s.pos, s.m, s.motif, s.cols, s.rows) for s in held.steps]
    assert brute.got(engine.answer(g, bgp, policy="fanout"), "abc") == want
    assert len(made) == 2


def test_single_sets_leave_dead_ends_in(spark):
    """A customer that bought nothing is counted where only classes restrict, as in the SQL of the traces."""
    triples = {(1, 1, 50), (2, 1, 50), (9, 1, 50), (1, 5, 60), (2, 5, 60), (9, 5, 61), (1, 2, 9)} | {(70 + i, 2, 9) for i in range(10)}
    bgp = [T("c", 5, 60), T("s", 5, 61), T("c", 1, "n"), T("s", 1, "n"), T("c", 2, "s")]
    g, rows = brute.graph(spark, triples), {}
    for restrict in (True, "single"):
        trace = Trace()
        assert brute.got(engine.answer(g, bgp, restrict=restrict, trace=trace), "cns") == [(1, 50, 9)]
        rows[restrict] = {s.pattern: s.rows for s in trace.of("join")}
    assert sum(rows["single"].values()) > sum(rows[True].values())


def test_label_shapes_are_exact(spark):
    """Estimates of labels of nearly the same size must not depend on sketches."""
    triples = {(s, p, 10_000 + s % (1500 + p)) for p in (1, 2) for s in range(3000 + p)}
    assert join.label_shapes(brute.graph(spark, triples)) == {p: (3000 + p, 3000 + p, 1500 + p) for p in (1, 2)}
