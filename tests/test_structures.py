from datetime import date
from fractions import Fraction
from itertools import product

import numpy as np
import pytest

from grainmine.functions.calendar import Calendar
from grainmine.plans.automaton import Event, chain_automaton, of_skeleton, relabel, run
from grainmine.plans.propagate import convert_fixed, propagate, subchains, tighten
from grainmine.plans.skeleton import Bound, MiningTask, Skeleton, random_skeleton
from grainmine.registry.core import ALLOWED_CONVERSION, IMPOSSIBLE, NO_INSTANT, PANEL, QUARTER, RISE_REPORT


def test_bounds():
    assert Bound(0, 0, "day").implies(Bound(0, 2, "day")) and not Bound(0, 3, "day").implies(Bound(0, 2, "day"))
    assert Bound(0, 4, "day").meet(Bound(3, 9, "day")) == Bound(3, 4, "day") and Bound(0, 1, "day").meet(Bound(2, 3, "day")) is None
    assert Bound(1, 2, "day").then(Bound(0, 5, "day")) == Bound(1, 7, "day")
    with pytest.raises(ValueError):
        Bound(3, 2, "day")


def test_skeleton_validation_and_specs():
    with pytest.raises(ValueError):
        Skeleton(("A", "B", "C"), {("A", "B"): frozenset(), ("B", "C"): frozenset(), ("C", "B"): frozenset()})
    with pytest.raises(ValueError):
        Skeleton(("A", "B", "C"), {("A", "B"): frozenset()})
    assert Skeleton.from_json(RISE_REPORT.to_json()).arcs == RISE_REPORT.arcs
    task = MiningTask(PANEL, "x", Fraction(2, 5), {"X1": ("a", "b")})
    assert MiningTask.from_json(task.to_json()).allowed == task.allowed


def test_chain_cover_holds_every_arc_with_fewest_chains():
    assert sorted(RISE_REPORT.chain_cover()) == [["X0", "X1", "X3"], ["X0", "X2", "X3"]]
    for seed in range(40):
        s = random_skeleton(seed, 2 + seed % 9, ["day"])
        chains = s.chain_cover()
        arcs = {pair for c in chains for pair in zip(c, c[1:], strict=False)}
        assert arcs == set(s.arcs)
        sinks = {x for x in s.slots if not any(a == x for a, _ in s.arcs)}
        assert all(c[0] == s.root and c[-1] in sinks for c in chains)
        assert len(chains) >= len(sinks)


def test_golden_networks():
    bounds = lambda net, a, b: {(x.gran, x.lo, x.hi) for x in net.bounds(a, b)}
    net = propagate(PANEL, QUARTER)
    assert net.rounds == 2 and bounds(net, "X0", "X3") == {("b-day", 1, 8), ("b-week", 0, 1)}
    assert bounds(net, "X1", "X3") == {("b-day", 1, 6), ("b-week", 0, 1)}
    net = propagate(RISE_REPORT, QUARTER)
    assert bounds(net, "X0", "X3") == {("week", 0, 2), ("hour", 1, 199)}
    assert bounds(net, "X0", "X1") == {("b-day", 1, 1), ("week", 0, 1), ("hour", 1, 95)}
    assert ("b-day", 0, 0) in bounds(propagate(ALLOWED_CONVERSION, QUARTER), "X", "Z")
    assert propagate(IMPOSSIBLE, QUARTER).inconsistent and propagate(NO_INSTANT, QUARTER).inconsistent
    assert subchains(propagate(RISE_REPORT, QUARTER), 2) == [("X0", "X1", "X3"), ("X0", "X2", "X3")]


def test_tightening_is_the_minimal_network():
    """Against all feasible assignments of a small single-granularity network."""
    s = Skeleton.parse("A->B: [0,3] day; B->C: [1,2] day; A->C: [0,3] day; C->D: [0,0] day")
    net = propagate(s, QUARTER)
    points = [p for p in product(range(7), repeat=3) if 0 <= p[0] <= 3 and 1 <= p[1] - p[0] <= 2 and 0 <= p[1] <= 3 and p[2] == p[1]]
    for i, a in enumerate("ABCD"):
        for b in "ABCD"[i + 1 :]:
            value = lambda p, x: 0 if x == "A" else p["BCD".index(x)]
            gaps = [value(p, b) - value(p, a) for p in points]
            assert [(x.lo, x.hi) for x in net.bounds(a, b)] == [(max(0, min(gaps)), max(gaps))]
    m = np.array([[0, 3], [-1, 0]])
    assert (tighten(tighten(m)) == tighten(m)).all()


def test_propagation_is_sound_on_a_small_calendar():
    """No feasible assignment of days breaks a derived bound."""
    cal = Calendar(date(2024, 1, 1), date(2024, 2, 29))
    s = Skeleton.parse("A->B: [0,2] b-day; B->C: [0,1] week; A->C: [0,3] b-day")
    net = propagate(s, cal)
    ticks = {}
    for g in ("b-day", "week"):
        for k, a, b in zip(*cal.spans(g), strict=True):
            for d in range(a // 86400, b // 86400):
                ticks[g, d] = int(k)
    days = range(cal.lo // 86400, cal.hi // 86400)
    ok = lambda x, y, b: (b.gran, x) in ticks and (b.gran, y) in ticks and b.lo <= ticks[b.gran, y] - ticks[b.gran, x] <= b.hi
    seen = 0
    for a in days:
        for b in range(a, min(a + 8, days.stop)):
            if not all(ok(a, b, x) for x in s.arcs["A", "B"]):
                continue
            for c in range(b, min(b + 14, days.stop)):
                if all(ok(b, c, x) for x in s.arcs["B", "C"]) and all(ok(a, c, x) for x in s.arcs["A", "C"]):
                    seen += 1
                    at = {"A": a, "B": b, "C": c}
                    assert all(ok(at[p], at[q], x) for p, q in net.pairs() for x in net.bounds(p, q))
    assert seen > 100


def test_fixed_conversions():
    assert convert_fixed(0, 0, 86400, 3600) == (0, 23) and convert_fixed(1, 1, 86400, 3600) == (1, 47)
    assert convert_fixed(0, 23, 3600, 86400) == (0, 1) and convert_fixed(25, 30, 3600, 86400) == (1, 2)


def test_product_of_the_two_branches_has_six_states():
    aut = of_skeleton(RISE_REPORT)
    assert len(aut.states) == 6 and len(aut.clocks) == 4 and len(aut.transitions) == 6
    assert len(chain_automaton(["X0", "X1"], PANEL.arcs).states) == 3


def ev(i, ts, etype, **ticks):
    return Event(i, ts, etype, tuple(ticks.items()))


DAY_PAIR = Skeleton.parse("X0->X1: [0,1] day")


def test_anchored_runs_do_not_skip_their_anchor():
    """Two roots, one follower in reach of the second only: half of the roots match, though the pattern occurs."""
    rows = [ev(1, 0, "A", day=1), ev(2, 5, "A", day=5), ev(3, 6, "B", day=6)]
    aut = relabel(of_skeleton(DAY_PAIR), {"X0": "A", "X1": "B"})
    assert run(aut, rows)
    assert [run(aut, rows, e) for e in rows[:2]] == [False, True]


def test_gaps_ties_and_shared_types():
    aut = relabel(of_skeleton(DAY_PAIR), {"X0": "A", "X1": "B"})
    assert not run(aut, [ev(1, 0, "A", day=1), ev(2, 1, "B", day=None)])
    assert run(aut, [ev(1, 0, "A", day=1), ev(2, 1, "C", day=None), ev(3, 2, "B", day=2)])
    assert run(aut, [ev(1, 0, "B", day=1), ev(2, 0, "A", day=1)])  # simultaneous, listed the other way round
    one = relabel(of_skeleton(DAY_PAIR), {"X0": "A", "X1": "A"})
    assert not run(one, [ev(1, 0, "A", day=1)]) and run(one, [ev(1, 0, "A", day=1), ev(2, 0, "A", day=1)])


def test_branches_meet_in_one_event():
    s = Skeleton.parse("X0->X1: [0,1] day; X0->X2: [0,1] day; X1->X3: [0,0] day; X2->X3: [1,1] day")
    aut = relabel(of_skeleton(s), {"X0": "A", "X1": "B", "X2": "C", "X3": "D"})
    base = [ev(1, 0, "A", day=1), ev(2, 1, "C", day=1), ev(3, 10, "B", day=2)]
    assert run(aut, [*base, ev(4, 11, "D", day=2)])
    assert not run(aut, [*base, ev(4, 20, "D", day=3)])


def test_a_run_ends_when_any_chain_is_too_late():
    """One branch may still wait for weeks, but the other's day has passed: no configuration is left."""
    skeleton = Skeleton.parse("X0->X1: [0,0] day; X0->X2: [0,9] week")
    aut = relabel(of_skeleton(skeleton), {"X0": "A", "X1": "B", "X2": "C"})
    rows = [Event(i, i, t, (("day", d), ("week", 1))) for i, (t, d) in enumerate([("A", 1), ("D", 2), ("C", 2), ("B", 2)])]
    stats: dict = {}
    late = {s: n for s, n in aut.needed.items() if any(g == "day" and k == 0 for _, g, k in n)}
    assert not run(aut, rows, rows[0], stats) and stats["most"] == 1 and aut.start not in late and late
    assert run(aut, [*rows[:1], Event(9, 1, "B", (("day", 1), ("week", 1))), *rows[2:3]], rows[0])
