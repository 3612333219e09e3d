from datetime import datetime, timedelta
from fractions import Fraction

import pytest

from grainmine.functions.calendar import Calendar, with_ticks
from grainmine.operators import baselines, extensions, measures, nfa
from grainmine.operators.match import Plan, anchors_of, match_types, only, prepare, supports, width_of
from grainmine.operators.mine import adjusted_threshold, evaluate, gen_candidates, mine, plan_stages
from grainmine.plans.propagate import propagate
from grainmine.plans.skeleton import MiningTask, Skeleton, random_skeleton
from grainmine.registry.core import CAL, IMPOSSIBLE, PANEL, QUARTER, RISE_REPORT, TWO_BDAYS
from grainmine.sources.events import normalize_events, order_events, user_events

START = datetime(2024, 1, 2)


def events_of(spark, rows):
    return spark.createDataFrame([(0, i, START + timedelta(hours=h), t) for i, (h, t) in enumerate(rows)], "seq_id bigint, event_id bigint, ts timestamp_ntz, etype string")


def rows_of(df):
    return {tuple(r) for r in df.collect()} if df is not None else set()


def test_duplicates_are_one_event(spark):
    from pyspark.sql import functions as F

    df = spark.createDataFrame([(1, START, "a", 5), (1, START, "a", 3), (1, None, "a", 4), (1, START, None, 6)], "u bigint, t timestamp_ntz, e string, i bigint")
    assert [tuple(r) for r in normalize_events(df, F.col("u"), F.col("t"), F.col("e"), F.col("i")).select("seq_id", "event_id").collect()] == [(1, 3)]


@pytest.mark.parametrize("seed", range(6))
def test_engines_agree_on_random_structures(spark, sf, seed):
    """Joins, automata and brute force give the same supports on the same sequences."""
    skeleton = random_skeleton(seed, 3 + seed % 2, ["day", "b-day", "hour"], 6)
    net = propagate(skeleton, CAL)
    if net.inconsistent:
        pytest.skip("no instant suits")
    events = user_events(spark, sf).where("seq_id < 4")
    task = MiningTask(skeleton, "view", Fraction(0))
    plan, width, slots = Plan.of(skeleton, net), width_of(net), list(skeleton.free)
    ready = prepare(events, CAL, plan)
    joined = rows_of(supports(match_types(anchors_of(ready, "view", width), ready, plan, width), slots))
    naive = rows_of(baselines.mine_naive(events, task, CAL)) if len(slots) < 3 else None
    sample = spark.createDataFrame([tuple(r[:-1]) for r in sorted(joined)[:6]] or [("click",) * len(slots)], ", ".join(f"{s} string" for s in slots))
    automata = rows_of(evaluate(events, task, CAL, sample, "nfa"))
    assert automata <= joined and len(automata) == min(6, len(joined))
    assert naive is None or naive == joined


def test_ties_and_repeated_types(spark, sf):
    """Many simultaneous events and one type in two slots: automata and joins count the same anchors."""
    skeleton = Skeleton.parse("X0->X1: [0,400] b-day; X1->X2: [0,400] b-day; X0->X2: [0,600] b-day")
    events = order_events(spark, sf)
    task = MiningTask(skeleton, "1-URGENT", Fraction(0))
    cands = spark.createDataFrame([("1-URGENT", "1-URGENT"), ("2-HIGH", "2-HIGH"), ("2-HIGH", "1-URGENT")], "X1 string, X2 string")
    assert rows_of(evaluate(events, task, CAL, cands, "nfa")) == rows_of(evaluate(events, task, CAL, cands, "join")) != set()


def test_steps_do_not_change_solutions(spark, sf):
    events = user_events(spark, sf)
    task = MiningTask(RISE_REPORT, "signup", Fraction(1, 50), {"X3": ("purchase",)})
    whole, report = mine(events, task, CAL)
    expected = rows_of(whole)
    assert expected
    for steps in ({1, 5}, {1, 3, 4, 5}, {1, 2, 4, 5}):
        assert rows_of(mine(events, task, CAL, steps=steps)[0]) == expected
    assert rows_of(mine(events, task, CAL, combos=False)[0]) == expected
    assert rows_of(mine(events, task, CAL, max_k=1, typed_witness=True, thin_mode="slot")[0]) == expected
    assert report.n_dropped <= report.n_anchor and report.n_kept <= report.n_events
    assert all(frequent <= candidates for *_, candidates, frequent, _ in report.stages)
    assert report.stages[-1][4] == len(expected)


def test_threshold_is_strict_and_exact(spark):
    events = events_of(spark, [(0, "A"), (1, "B"), (480, "A"), (960, "A"), (961, "B"), (1440, "A")])
    task = lambda c: MiningTask(Skeleton.parse("X0->X1: [0,0] day"), "A", c, {"X1": ("B",)})
    assert rows_of(mine(events, task("1/2"), CAL)[0]) == set()
    assert rows_of(mine(events, task("49/100"), CAL)[0]) == {("B", 2)}
    assert adjusted_threshold(Fraction(1, 2), 4, 2) is None and adjusted_threshold(Fraction(2, 5), 4, 2) == Fraction(4, 5)
    assert adjusted_threshold(Fraction(0), 3, 3) is None


def test_screening_counts_every_root_occurrence(spark):
    """The second A has a B and nothing after: step 3 drops it, but the stage of X1 alone counts it (2 of 2, above one half)."""
    events = events_of(spark, [(0, "A"), (1, "B"), (24, "C"), (480, "A"), (481, "B")])
    task = MiningTask(Skeleton.parse("X0->X1: [0,0] day; X1->X2: [1,1] day"), "A", Fraction(1, 2))
    reports = [mine(events, task, CAL, steps=s)[1] for s in ({1, 2, 3, 4, 5}, {1, 2, 4, 5})]
    assert [r.n_dropped for r in reports] == [1, 0]
    assert [[s[:1] + s[3:5] for s in r.stages] for r in reports] == [[(1, 3, 1), (2, 3, 0)]] * 2
    none = mine(events, MiningTask(task.skeleton, "Z", Fraction(1, 2)), CAL)[1]
    assert [s[3:5] for s in none.stages] == [(3, 0)]


def test_edges(spark):
    events = events_of(spark, [(0, "A"), (1, "A"), (2, "B")])
    day = Skeleton.parse("X0->X1: [0,0] day")
    assert rows_of(mine(events, MiningTask(day, "Z", "1/2"), CAL)[0]) == set()
    assert mine(events, MiningTask(IMPOSSIBLE, "A", "1/2"), CAL)[0] is None
    assert rows_of(mine(events, MiningTask(day, "A", "0", {"X1": ()}), CAL)[0]) == set()
    assert rows_of(mine(events, MiningTask(day, "A", "0"), CAL)[0]) == {("A", 1), ("B", 2)}
    assert rows_of(mine(events.limit(0), MiningTask(day, "A", "0"), CAL)[0]) == set()


def test_calendar_must_outreach_the_events(spark, sf):
    from datetime import date

    short = Calendar(date(2024, 1, 1), date(2024, 1, 31))
    with pytest.raises(ValueError, match="calendar holds"):
        mine(user_events(spark, sf), MiningTask(TWO_BDAYS, "signup", "0"), short)


def test_buckets_and_partitions_do_not_matter(spark, sf):
    net = propagate(RISE_REPORT, CAL)
    plan = Plan.of(RISE_REPORT, net)
    ready = prepare(user_events(spark, sf), CAL, plan)
    sets = [rows_of(supports(match_types(anchors_of(e, "signup", w), e, plan, w), ["X1", "X2", "X3"])) for w, e in ((width_of(net), ready), (5 * width_of(net), ready.repartition(7)))]
    assert sets[0] == sets[1] != set()


def test_plans_have_no_nested_loop_and_no_global_window(spark, sf):
    net = propagate(PANEL, CAL)
    plan = Plan.of(PANEL, net)
    ready = prepare(user_events(spark, sf), CAL, plan)
    found = supports(match_types(anchors_of(ready, "signup", width_of(net)), ready, plan, width_of(net)), ["X1", "X2", "X3"])
    text = found._jdf.queryExecution().executedPlan().toString()
    assert "NestedLoop" not in text and "Cartesian" not in text and "SinglePartition" not in text and "Python" not in text


def test_configurations_stay_few(spark, sf):
    task = MiningTask(RISE_REPORT, "signup", Fraction(0))
    ready = with_ticks(user_events(spark, sf), CAL, RISE_REPORT.grans())
    r = nfa.configurations(ready, task, {"X1": "view", "X2": "click", "X3": "purchase"}, width_of(propagate(RISE_REPORT, CAL))).agg({"runs": "sum", "most": "max"}).first()
    assert r["sum(runs)"] == user_events(spark, sf).where("etype = 'signup'").count() and 1 <= r["max(most)"] < 1000


def test_stage_plan_of_the_panel():
    net = propagate(PANEL, QUARTER)
    assert plan_stages(net) == [("X1",), ("X2",), ("X3",), ("X1", "X2"), ("X1", "X3"), ("X2", "X3")]
    assert plan_stages(net, 1) == [("X1",), ("X2",), ("X3",)]


def test_replay_of_the_published_arithmetic():
    assert baselines.naive_candidates(MiningTask(Skeleton.parse("A->B: [0,1] day; A->C: [0,1] day"), 0, "0"), 2978) == 8_868_484
    assert 323 * 472 == 152_456 and 59 * 720 == 42_480
    assert 3 * 2978 + 152_456 + 42_480 + 39_258 + 82_088 == 325_216
    assert round(measures.extrapolated_seconds(2978**3, 82_088 / 1104.5) / 86400 / 365.25, 1) == 11.3


def test_fits_and_accuracy(spark):
    points = spark.createDataFrame([(float(x), 3.0 * x + 1) for x in range(5)], "x double, y double")
    r = measures.linear_fit(points, "x", "y").first()
    assert abs(r["slope"] - 3) < 1e-9 and abs(r["r2"] - 1) < 1e-9
    assert [round(c, 6) for c in measures.polynomial_fit([(x, 2 * x * x - x + 4) for x in range(6)])] == [2, -1, 4]


def test_sessions_reuse_earlier_solutions(spark, sf):
    session = extensions.Session(user_events(spark, sf), CAL)
    session.refine(MiningTask(TWO_BDAYS, "signup", "1/10"))
    longer = MiningTask(Skeleton.parse("X0->X1: [0,1] b-day; X1->X2: [0,0] b-week"), "signup", "1/10")
    found = session.refine(longer)
    assert session.reused == 1 and rows_of(found) == rows_of(mine(session.events, longer, CAL)[0])


def test_results_that_share_a_slot_outside_narrow_a_stage(spark):
    """(X2, X3) needs an X1 that both earlier results hold; the survivors alone would make four pairs."""
    first = spark.createDataFrame([("a", "p"), ("b", "q")], "X1 string, X2 string")
    second = spark.createDataFrame([("a", "r"), ("b", "s")], "X1 string, X3 string")
    types = spark.createDataFrame([(t,) for t in "abpqrs"], "etype string")
    task, results = MiningTask(PANEL, "a", Fraction(1, 2)), {("X1", "X2"): first, ("X1", "X3"): second}
    assert rows_of(gen_candidates(("X2", "X3"), results, True, types, task)) == {("p", "r"), ("q", "s")}
    assert len(rows_of(gen_candidates(("X2", "X3"), results, False, types, task))) == 4
    whole = {**results, ("X2", "X3"): spark.createDataFrame([("p", "r"), ("q", "r")], "X2 string, X3 string")}
    assert rows_of(gen_candidates(("X1", "X2", "X3"), whole, True, types, task)) == {("a", "p", "r")}


def test_a_product_beyond_its_bound_is_refused(spark, monkeypatch):
    monkeypatch.setattr("grainmine.operators.mine.MAX_PRODUCT", 10)
    types = spark.createDataFrame([(t,) for t in "abcd"], "etype string")
    with pytest.raises(ValueError, match="16 candidate typings"):
        gen_candidates(("X1", "X2"), {}, False, types, MiningTask(PANEL, "a", Fraction(1, 2)))


def test_calendar_roots_of_long_ticks(spark):
    """A quarter that began long before the only event is a root; sequences share ids of pseudo-events, not anchors."""
    rows = [(1, 1, datetime(2024, 3, 20), "a"), (2, 2, datetime(2024, 3, 21), "a"), (2, 3, datetime(2024, 5, 2), "b")]
    events = spark.createDataFrame(rows, "seq_id bigint, event_id bigint, ts timestamp_ntz, etype string")
    rooted = extensions.with_calendar_root(events, CAL, "quarter", "q")
    starts = {(r["seq_id"], r["ts"]) for r in rooted.where("etype = 'q'").collect()}
    assert starts == {(1, datetime(2024, 1, 1)), (2, datetime(2024, 1, 1)), (2, datetime(2024, 4, 1))}
    found, report = mine(rooted, MiningTask(Skeleton.parse("X0->X1: [0,0] quarter"), "q", Fraction(0)), CAL)
    assert report.n_anchor == 3 and rows_of(found.where("X1 <> 'q'")) == {("a", 2), ("b", 1)}


def test_shuffled_where_a_table_is_long(spark, monkeypatch):
    monkeypatch.setattr("grainmine.operators.match.BROADCAST_ROWS", 3)
    rows, table = spark.range(10).withColumnRenamed("id", "a"), spark.range(5).withColumnRenamed("id", "a")
    joined = only(rows, table, ["a"])
    assert "ResolvedHint" not in joined._jdf.queryExecution().analyzed().toString() and joined.count() == 5


def test_sweep_of_alphabets_is_one_search(spark, sf):
    """Each smaller alphabet's candidates, derived from the widest search, are those of its own search."""
    from grainmine.sources.events import detailed_user_events, with_type_ids

    events, types = with_type_ids(detailed_user_events(spark, sf).where("seq_id < 8"))
    root = types.where("type_name = 'signup:1'").first()["type_id"]
    task = MiningTask(Skeleton.parse("X0->X1: [0,9] b-day; X0->X2: [0,9] b-day"), root, Fraction(2, 5))
    tops = [root, root + 1, types.count()]
    own = [sum(s[3] for s in mine(events.where(f"etype < {t}"), task, CAL)[1].stages) for t in tops]
    assert baselines.sweep_alphabet(events, types, task, CAL, tops) == list(zip(tops, own)) and own[0] == tops[0] < own[2]


def test_sweep_makes_each_list_once(spark, sf, monkeypatch):
    """A chain of three slots, whose pairs are linked through a slot outside: the same counts as separate searches, and no list beside the one search's."""
    from grainmine.operators import mine as search
    from grainmine.sources.events import detailed_user_events, with_type_ids

    events, types = with_type_ids(detailed_user_events(spark, sf).where("seq_id < 6"))
    root = types.where("type_name = 'signup:1'").first()["type_id"]
    task = MiningTask(Skeleton.parse("X0->X1: [0,6] b-day; X1->X2: [0,6] b-day; X2->X3: [0,1] b-week"), root, Fraction(1, 5))
    tops = [root + 1, types.count()]
    own = [mine(events.where(f"etype < {t}"), task, CAL, steps={1, 2, 4})[1].stages for t in tops]
    written = []
    for module in (search, baselines):
        if hasattr(module, "materialise"):
            monkeypatch.setattr(module, "materialise", lambda df, f=module.materialise: written.append(df) or f(df))
    assert baselines.sweep_alphabet(events, types, task, CAL, tops) == [(t, sum(s[3] for s in stages)) for t, stages in zip(tops, own)]
    assert len(own[1]) == 7 and own[0] != own[1]
    assert len(written) == 3 + 7 + 6  # events, types and anchors, candidates, frequent ones


def test_supports_by_places_merge_repeats(spark):
    """Bits of 64 anchors a number: any number of anchors, equal ids of two sequences, rows that repeat."""
    from grainmine.operators import match

    anchors = spark.range(200).selectExpr("id % 2 AS seq_id", "id div 2 AS event_id")
    places = [r["place"] for r in match.with_places(anchors.union(anchors), 200).distinct().collect()]
    assert len(places) == len(set(places)) == 200
    rows = match.with_places(anchors, 200).selectExpr("place", "explode(IF(seq_id = 0, array('a', 'b', 'a'), array('b'))) AS X1")
    assert {(r["X1"], r["n_match"]) for r in match.supports_of_places(rows, ["X1"]).collect()} == {("a", 100), ("b", 200)}


def test_wide_panel_is_its_three_panels(spark, sf):
    """One pass over the prices of all panels gives the rows of the three."""
    from grainmine.sources import panels

    wide = panels.wide_panel(spark, sf, CAL)
    parts = [f(spark, sf, CAL) for f in (panels.brand_panel, panels.nation_segment_panel, panels.priority_panel)]
    assert sorted(wide.collect()) == sorted(r for p in parts for r in p.collect())
    assert wide._jdf.queryExecution().optimizedPlan().toString().count("Window [") == 1
