"""Queries over the experiment workloads: panels, whole searches, baselines, sweeps, extensions, streams."""

from __future__ import annotations

from datetime import date
from fractions import Fraction

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from grainmine.functions.calendar import Calendar, Granularity, with_ticks
from grainmine.operators import baselines, extensions, measures, nfa
from grainmine.operators.asof import next_after
from grainmine.operators.bitmap import shared_anchors, slot_bitmaps
from grainmine.operators.match import Plan, anchors_of, match_types, prepare, width_of
from grainmine.operators.mine import evaluate, gen_candidates, mine
from grainmine.plans.propagate import propagate
from grainmine.plans.skeleton import MiningTask, Skeleton
from grainmine.registry import sqltext as Q
from grainmine.registry.core import CAL, DAY_WEEKS, EV, FOUR_SIX, IMPOSSIBLE, PANEL, REPORT_ALLOWED, RISE_REPORT, TWO_BDAYS, matched_roots, task_of, witness_sql
from grainmine.sources import panels
from grainmine.sources.events import detailed_user_events, turn_events, user_events, with_type_ids
from grainmine.sources.storage import discard, materialise
from grainmine.streaming import stream

QUERIES: dict = {}
ORACLE: dict = {}
BRAND_ROOT = "Brand#1:7"
#: The published search starts from a small drop: few anchors on the given panel.
SMALL_DROP = "Brand#1:3"
#: Least confidence of the panel search: at the small scale no pair of slots passes a higher one.
PANEL_CONF = "2/5"


def query(name: str, sql: str | None = None):
    def register(f):
        QUERIES[name] = f
        if sql:
            ORACLE[name] = sql
        return f

    return register


def no_rows(spark, skeleton: Skeleton) -> DataFrame:
    return spark.createDataFrame([], ", ".join([*(f"{s} string" for s in skeleton.free), "n_match bigint"]))


def solved(spark, events: DataFrame, task: MiningTask, **options) -> DataFrame:
    found, _ = mine(events, task, CAL, **options)
    return found if found is not None else no_rows(spark, task.skeleton)


# -- panels ---------------------------------------------------------------------------------------------------------------


def panel_sql(name: str, prices: str) -> str:
    return f"WITH {Q.calendar_ctes()}, {Q.panel_ctes(name, prices)} SELECT ts, etype FROM {name}"


@query("panel_brand", panel_sql("panel", Q.BRAND_PRICES))
def panel_brand(spark, sf_dir):
    return panels.brand_panel(spark, sf_dir, CAL).select("ts", "etype")


@query("panel_nation_segment", panel_sql("panel", Q.NATION_PRICES))
def panel_nation_segment(spark, sf_dir):
    return panels.nation_segment_panel(spark, sf_dir, CAL).select("ts", "etype")


@query("panel_priority", panel_sql("panel", Q.PRIORITY_PRICES))
def panel_priority(spark, sf_dir):
    return panels.priority_panel(spark, sf_dir, CAL).select("ts", "etype")


# -- searches ---------------------------------------------------------------------------------------------------------------


@query("mine_two_bdays", Q.mined_sql(EV, TWO_BDAYS, "signup", 1, 4))
def mine_two_bdays(spark, sf_dir):
    return solved(spark, user_events(spark, sf_dir), task_of(TWO_BDAYS, "1/4"))


@query("mine_four_six_hours", Q.mined_sql(EV, FOUR_SIX, "signup", 1, 100))
def mine_four_six_hours(spark, sf_dir):
    return solved(spark, user_events(spark, sf_dir), task_of(FOUR_SIX, "1/100"))


@query("mine_same_day_k_weeks", Q.mined_sql(EV, DAY_WEEKS, "signup", 1, 8))
def mine_same_day_k_weeks(spark, sf_dir):
    return solved(spark, user_events(spark, sf_dir), task_of(DAY_WEEKS, "1/8"))


@query("mine_events_fig2", Q.mined_sql(EV, RISE_REPORT, "signup", 1, 20, REPORT_ALLOWED))
def mine_events_fig2(spark, sf_dir):
    return solved(spark, user_events(spark, sf_dir), task_of(RISE_REPORT, "1/20", REPORT_ALLOWED))


@query("mine_inconsistent", f"WITH {EV} SELECT etype AS root, count(*) AS n_anchor, false AS consistent, (SELECT count(*) {Q.pattern_joins(IMPOSSIBLE, 'signup')}) AS n_match FROM ev GROUP BY etype")
def mine_inconsistent(spark, sf_dir):
    """A task that the gate refuses without reading an event, beside the root occurrences it spares and the matches that the joins find for it: none."""
    events = user_events(spark, sf_dir)
    found, report = mine(events, task_of(IMPOSSIBLE), CAL)
    matched = matched_roots(with_ticks(events, CAL, IMPOSSIBLE.grans()), IMPOSSIBLE, {})
    spared = events.groupBy(F.col("etype").alias("root")).agg(F.count("*").alias("n_anchor"))
    return spared.select("root", "n_anchor", F.lit(found is not None).alias("consistent")).crossJoin(F.broadcast(matched))


@query("mine_naive", Q.mined_sql(EV, TWO_BDAYS, "signup", 1, 4))
def mine_naive(spark, sf_dir):
    """Brute force: one automaton for every type at every root occurrence."""
    return baselines.mine_naive(user_events(spark, sf_dir), task_of(TWO_BDAYS, "1/4"), CAL)


PANEL_EV = f"{Q.calendar_ctes()}, {Q.panel_ctes('panel', Q.BRAND_PRICES)}"
#: Supports of the panel structure with the frontier kept small: the week and earliest instant of X2 are all that X3 reads.
def panel_supports(root: str) -> str:
    return f"""{PANEL_EV}, ev AS (SELECT row_number() OVER (ORDER BY ts, etype) AS event_id, ts, etype, p.k_bday, cal.k_bweek FROM panel p JOIN cal ON cal_day = CAST(ts AS DATE)),
anchors AS (SELECT event_id, ts, k_bday FROM ev WHERE etype = '{root}'),
s12 AS (SELECT DISTINCT a.event_id AS anchor, x1.etype AS X1, x2.etype AS X2, x2.event_id AS id2, x2.ts AS ts2, x2.k_bweek AS week2
  FROM anchors a JOIN ev x1 ON x1.k_bday BETWEEN a.k_bday AND a.k_bday + 2 AND x1.event_id <> a.event_id AND x1.ts >= a.ts
  JOIN ev x2 ON x2.k_bday BETWEEN x1.k_bday + 1 AND x1.k_bday + 2),
f12 AS (SELECT anchor, X1, X2, week2, min(ts2) AS ts2, arg_min(id2, ts2) AS id2 FROM s12 GROUP BY ALL),
sup AS (SELECT X1, X2, X3, count(*) AS n_match FROM (SELECT DISTINCT anchor, X1, X2, x3.etype AS X3 FROM f12 JOIN ev x3 ON x3.k_bweek = week2 AND x3.ts >= ts2 AND x3.event_id <> id2) GROUP BY ALL)"""


PANEL_SUPPORTS = panel_supports(BRAND_ROOT)
PANEL_ANCHORS = "(SELECT count(*) FROM anchors)"


def brand_search(spark, sf_dir, conf: str, root_name: str = BRAND_ROOT, **options):
    """The panel search over coded types; names return at the end."""
    events, types = with_type_ids(panels.brand_panel(spark, sf_dir, CAL))
    events, types = materialise(events), materialise(types)
    root = types.where(F.col("type_name") == root_name).first()
    # a root that never occurs is a type beside the dictionary: its first stage has candidates and finds none
    found, report = mine(events, MiningTask(PANEL, root["type_id"] if root else -1, Fraction(conf)), CAL, **options)
    discard(events)
    for s in PANEL.free:
        names = types.select(F.col("type_id").alias(s), F.col("type_name").alias(f"{s}_name"))
        found = found.join(F.broadcast(names), s).drop(s).withColumnRenamed(f"{s}_name", s)
    return found.select(*PANEL.free, "n_match"), report


@query("mine_brand_fig4", f"WITH {PANEL_SUPPORTS} SELECT X1, X2, X3, n_match FROM sup WHERE n_match * 5 > 2 * {PANEL_ANCHORS}")
def mine_brand_fig4(spark, sf_dir):
    return brand_search(spark, sf_dir, PANEL_CONF)[0]


@query("top_patterns", f"WITH {PANEL_SUPPORTS}, r AS (SELECT *, row_number() OVER (ORDER BY n_match DESC, X1, X2, X3) AS rank FROM sup WHERE n_match * 5 > 2 * {PANEL_ANCHORS}) SELECT rank, X1, X2, X3, n_match FROM r WHERE rank <= 10")
def top_patterns(spark, sf_dir):
    """The ten most frequent combinations (a top-k report), ties by name."""
    found, _ = brand_search(spark, sf_dir, PANEL_CONF)
    top = found.orderBy(F.desc("n_match"), "X1", "X2", "X3").limit(10)
    return top.select(F.row_number().over(Window.partitionBy(F.lit(0)).orderBy(F.desc("n_match"), "X1", "X2", "X3")).cast("bigint").alias("rank"), "X1", "X2", "X3", "n_match")


def stage_ctes(root: str, tenths: int, tag: str = "") -> str:
    """Candidates c1..c7 and frequent typings f1..f7 of the seven stages, with every earlier result as a filter."""
    net = propagate(PANEL, CAL)
    parts, frequent = [], {}
    chains = [("X1",), ("X2",), ("X3",), ("X1", "X2"), ("X1", "X3"), ("X2", "X3"), ("X1", "X2", "X3")]
    whole = ("X1", "X2", "X3")
    for n, own in enumerate(chains, 1):
        if own == whole:
            sup = "SELECT X1, X2, X3, n_match FROM sup"
        else:
            sup = Q.supports_sql(net.project(("X0", *own)), root).replace("X0.seq_id = X", "0 = 0 * X").replace(".seq_id", ".event_id")
        if len(own) == 1:
            cand = f"SELECT DISTINCT etype AS {own[0]} FROM ev"
        else:
            singles = []
            for s in own:
                tests = [f"SELECT DISTINCT {s} FROM f{tag}{i}" for i, c in enumerate(chains[: n - 1], 1) if s in c]
                singles.append(f"(SELECT DISTINCT etype AS {s} FROM ev WHERE " + " AND ".join(f"etype IN ({t})" for t in tests) + ")")
            cand = f"SELECT {', '.join(own)} FROM {' CROSS JOIN '.join(f'{x} q{i}' for i, x in enumerate(singles))}"
            pairs = [(i, c) for i, c in enumerate(chains[: n - 1], 1) if len(c) > 1 and set(c) <= set(own)]
            if pairs:
                cand += " WHERE " + " AND ".join(f"({', '.join(c)}) IN (SELECT ({', '.join(c)}) FROM f{tag}{i})" for i, c in pairs)
        # one earlier pair joined with another over a shared slot narrows the stage of the third pair
        if own == ("X2", "X3"):
            cand += f" WHERE (X2, X3) IN (SELECT (p.X2, q.X3) FROM f{tag}4 p JOIN f{tag}5 q ON p.X1 = q.X1)"
        parts.append(f"c{tag}{n} AS ({cand})")
        parts.append(f"f{tag}{n} AS (SELECT s.* FROM ({sup}) s SEMI JOIN c{tag}{n} USING ({', '.join(own)}) WHERE s.n_match * 10 > {tenths} * {PANEL_ANCHORS})")
    return ", ".join(parts)


def ran(stage: int, tag: str = "") -> str:
    """A stage runs when every earlier one found something."""
    return " AND ".join(["true", *(f"EXISTS (FROM f{tag}{i})" for i in range(1, stage))])


def stages_sql(root: str) -> str:
    reports = [f"SELECT CAST({n} AS BIGINT) AS stage, (SELECT count(*) FROM c{n}) AS n_candidates, (SELECT count(*) FROM f{n}) AS n_frequent WHERE {ran(n)}" for n in range(1, 8)]
    return f"WITH {panel_supports(root)}, {stage_ctes(root, 4)} {' UNION ALL '.join(reports)}"


def stage_rows(spark, report) -> DataFrame:
    rows = [(s[0], s[3], s[4]) for s in report.stages] if report else []
    return spark.createDataFrame(rows, "stage bigint, n_candidates bigint, n_frequent bigint")


@query("stage_report", stages_sql(BRAND_ROOT))
def stage_report(spark, sf_dir):
    """Candidates and frequent typings by stage."""
    return stage_rows(spark, brand_search(spark, sf_dir, PANEL_CONF)[1])


@query("stage_report_small_drop", stages_sql(SMALL_DROP))
def stage_report_small_drop(spark, sf_dir):
    """The same stages from the published class of root, a small drop."""
    return stage_rows(spark, brand_search(spark, sf_dir, PANEL_CONF, SMALL_DROP)[1])


CONFIDENCES = range(3, 10)


def confidence_sql() -> str:
    ctes = ", ".join(stage_ctes(SMALL_DROP, c, f"{c}_") for c in CONFIDENCES)
    total = lambda c: " + ".join(f"CASE WHEN {ran(n, f'{c}_')} THEN (SELECT count(*) FROM c{c}_{n}) ELSE 0 END" for n in range(1, 8))
    rows = [f"SELECT '{c}/10' AS conf, CAST({total(c)} AS BIGINT) AS n_candidates, CASE WHEN {ran(7, f'{c}_')} THEN (SELECT count(*) FROM f{c}_7) ELSE 0 END AS n_solutions" for c in CONFIDENCES]
    return f"WITH {panel_supports(SMALL_DROP)}, {ctes} {' UNION ALL '.join(rows)}"


@query("sweep_confidence_stages", confidence_sql())
def sweep_confidence_stages(spark, sf_dir):
    """Candidates that the steps leave, over all stages, and solutions, by least confidence: one whole search each."""
    rows = []
    for c in CONFIDENCES:
        found, report = brand_search(spark, sf_dir, f"{c}/10", SMALL_DROP)
        rows.append((f"{c}/10", sum(s[3] for s in report.stages) if report else 0, found.count()))
    return spark.createDataFrame(rows, "conf string, n_candidates bigint, n_solutions bigint")


@query("stage_through_shared_slot", Q.values_sql(["X2", "X3"], [("p", "r"), ("q", "s")]))
def stage_through_shared_slot(spark, sf_dir):
    """Pairs (X2, X3) that some X1 links: two of the four that the survivors of each slot would make."""
    first = spark.createDataFrame([("a", "p"), ("b", "q")], "X1 string, X2 string")
    second = spark.createDataFrame([("a", "r"), ("b", "s")], "X1 string, X3 string")
    types = spark.createDataFrame([(t,) for t in "abpqrs"], "etype string")
    return gen_candidates(("X2", "X3"), {("X1", "X2"): first, ("X1", "X3"): second}, True, types, MiningTask(PANEL, "a", Fraction(1, 2)))


REPORT_KEPT = "(k_bday IS NOT NULL OR k_week IS NOT NULL OR k_hour IS NOT NULL)"


@query("search_report", f"WITH {EV}, n AS (SELECT count(*) AS roots FROM ev WHERE etype = 'signup'), left_over AS (SELECT count(*) AS n FROM ev a WHERE a.etype = 'signup' AND {REPORT_KEPT} AND {witness_sql(RISE_REPORT)}) SELECT (SELECT count(*) FROM ev) AS n_events, (SELECT count(*) FROM ev WHERE {REPORT_KEPT}) AS n_kept, roots AS n_anchor, roots - left_over.n AS n_dropped, CAST(roots AS DOUBLE) / 20 / left_over.n AS adjusted, CAST((SELECT count(DISTINCT etype) ** 2 * 1 FROM ev) AS BIGINT) AS n_naive, (SELECT count(*) FROM ({Q.mined_sql(EV, RISE_REPORT, 'signup', 1, 20, REPORT_ALLOWED)})) AS n_solutions FROM n, left_over")
def search_report(spark, sf_dir):
    """What each step of one search leaves: events, root occurrences and the threshold among them, against the naive number of typings."""
    found, report = mine(user_events(spark, sf_dir), task_of(RISE_REPORT, "1/20", REPORT_ALLOWED), CAL)
    row = (report.n_events, report.n_kept, report.n_anchor, report.n_dropped, float(report.adjusted or 0), int(report.stages[-1][2]) if report.stages else 0, found.count())
    return spark.createDataFrame([row], "n_events bigint, n_kept bigint, n_anchor bigint, n_dropped bigint, adjusted double, n_naive bigint, n_solutions bigint")


# -- ablations and sweeps ---------------------------------------------------------------------------------------------------


def ablation_sql() -> str:
    one = f"(SELECT count(*) FROM ({Q.mined_sql(EV, RISE_REPORT, 'signup', 1, 20, REPORT_ALLOWED)}))"
    return " UNION ALL ".join(f"SELECT '{k}' AS steps, {one} AS n_solutions" for k in ("12345", "1345", "1245", "1235", "15"))


STEP_SETS = ("12345", "1345", "1245", "1235", "15")


def panel_ablation_sql() -> str:
    """Every panel event lies in a working day, so step 2 keeps them all; step 3 needs a witness for each slot's root bound."""
    staged = " + ".join(f"CASE WHEN {ran(n)} THEN (SELECT count(*) FROM c{n}) ELSE 0 END" for n in range(1, 8))
    left = f"(SELECT count(*) FROM ev a WHERE a.etype = '{BRAND_ROOT}' AND {witness_sql(PANEL).replace('w.seq_id = a.seq_id AND ', '')})"
    rows = [f"SELECT '{k}' AS steps, (SELECT count(*) FROM ev) AS n_kept, {left if '3' in k else PANEL_ANCHORS} AS n_left, CAST({staged if '4' in k else '(SELECT count(DISTINCT etype) FROM ev) ** 3'} AS BIGINT) AS n_candidates, (SELECT count(*) FROM sup WHERE n_match * 10 > 4 * {PANEL_ANCHORS}) AS n_solutions" for k in STEP_SETS]
    return f"WITH {panel_supports(BRAND_ROOT)}, {stage_ctes(BRAND_ROOT, 4)} {' UNION ALL '.join(rows)}"


@query("ablation_panel", panel_ablation_sql())
def ablation_panel(spark, sf_dir):
    """What the panel search leaves of events, root occurrences and typings with any of the steps left out, and the solutions, always the same."""
    rows = []
    for steps in STEP_SETS:
        found, report = brand_search(spark, sf_dir, PANEL_CONF, steps={int(c) for c in steps})
        if report is not None:
            rows.append((steps, report.n_kept, report.n_anchor - report.n_dropped, sum(s[3] for s in report.stages), found.count()))
    return spark.createDataFrame(rows, "steps string, n_kept bigint, n_left bigint, n_candidates bigint, n_solutions bigint")


@query("ablation_steps", ablation_sql())
def ablation_steps(spark, sf_dir):
    """The same solutions with any of the reductions left out."""
    events = materialise(user_events(spark, sf_dir))
    rows = [(k, solved(spark, events, task_of(RISE_REPORT, "1/20", REPORT_ALLOWED), steps={int(c) for c in k}).count()) for k in STEP_SETS]
    return spark.createDataFrame(rows, "steps string, n_solutions bigint")


SWEEP = [f"{k}/10" for k in range(4, 10)]


@query("sweep_confidence", f"WITH {PANEL_SUPPORTS} " + " UNION ALL ".join(f"SELECT '{c}' AS conf, (SELECT count(*) FROM sup WHERE n_match * 10 > {c.split('/')[0]} * {PANEL_ANCHORS}) AS n_solutions" for c in SWEEP))
def sweep_confidence(spark, sf_dir):
    """Final combinations by least confidence; solutions are nested, so the loosest search holds them all."""
    found, report = brand_search(spark, sf_dir, SWEEP[0])
    total = report.n_anchor if report else 0
    counts = [F.count(F.when(F.col("n_match") * 10 > int(c.split("/")[0]) * total, 1)).alias(c) for c in SWEEP]
    wide = found.agg(*counts)
    return wide.select(F.explode(F.map_from_arrays(F.array(*map(F.lit, SWEEP)), F.array(*(F.col(f"`{c}`") for c in SWEEP)))).alias("conf", "n_solutions"))


#: Points of the alphabet sweep by table folder: the fit reads the sweep's, a search a hundred types.
_SWEPT: dict[str, list[tuple[int, int, int]]] = {}


def swept(spark, sf_dir) -> list[tuple[int, int, int]]:
    """(types, naive candidates, candidates over all stages) of the three-slot search at the published confidence, for 100, 200 ... types: one search, and each smaller alphabet's share of its stages."""
    if sf_dir not in _SWEPT:
        panel = materialise(panels.wide_panel(spark, sf_dir, CAL))
        events, types = with_type_ids(panel)
        types = materialise(types)
        root = types.where(F.col("type_name") == BRAND_ROOT).first()
        tops = list(range(100, types.count() + 1, 100)) if root is not None else []
        task = MiningTask(PANEL, root["type_id"] if root else -1, Fraction(7, 10))
        rows = [(top, baselines.naive_candidates(task, top), n) for top, n in baselines.sweep_alphabet(events, types, task, CAL, tops)]
        discard(panel, types)
        _SWEPT[sf_dir] = rows
    return _SWEPT[sf_dir]


@query("sweep_types")
def sweep_types(spark, sf_dir):
    """Candidates left against the size of the alphabet, beside the naive number."""
    return spark.createDataFrame(swept(spark, sf_dir), "n_types bigint, n_naive bigint, n_candidates bigint")


PARTS = 8
#: A combination's part by the first digits of a hash of its names, so that both engines deal alike.
PART_SQL = "CAST('0x' || substr(md5(X1 || '|' || X2 || '|' || X3), 1, 4) AS INT) % 8"


@query("sweep_candidates", f"WITH {panel_supports(SMALL_DROP)}, {stage_ctes(SMALL_DROP, 4)}, part AS (SELECT *, {PART_SQL} AS place FROM c7), hit AS (SELECT part.place FROM part JOIN sup USING (X1, X2, X3) WHERE n_match * 10 > 4 * {PANEL_ANCHORS}) SELECT CAST(k AS BIGINT) AS part, (SELECT count(*) FROM part WHERE place < k) AS n_candidates, (SELECT count(*) FROM hit WHERE place < k) AS n_frequent FROM range(1, 9) r(k) WHERE {ran(7)}")
def sweep_candidates(spark, sf_dir):
    """Frequent typings in 1/8 ... 8/8 of the last stage's candidate list, by the joins."""
    return spark.createDataFrame([(k, n, f) for k, (n, f, _) in enumerate(candidate_runs(spark, sf_dir), 1)], "part bigint, n_candidates bigint, n_frequent bigint")


def candidate_runs(spark, sf_dir) -> list[tuple[int, int, float]]:
    """(candidates, frequent, seconds) of each part of the panel search's last list."""
    events = materialise(panels.brand_panel(spark, sf_dir, CAL))
    task = MiningTask(PANEL, SMALL_DROP, Fraction(PANEL_CONF))
    _, report = mine(events, task, CAL)
    if not report.stages or report.stages[-1][0] < 7:
        return []
    runs = baselines.run_parts(events, task, CAL, report.last_candidates, PARTS)
    discard(events, report.last_candidates)
    return runs


@query("fit_candidates_growth")
def fit_candidates_growth(spark, sf_dir):
    """Quadratic fit of the candidates left against the size of the alphabet, the cubic fit's first term, and the naive count at its end."""
    points = [(float(n), float(c)) for n, _, c in swept(spark, sf_dir)]
    fit = measures.polynomial_fit(points) if len(points) > 2 else [0.0, 0.0, 0.0]
    cubic = measures.polynomial_fit(points, 3)[0] if len(points) > 3 else 0.0
    return spark.createDataFrame([(*map(float, fit[-3:]), float(cubic), int(max((x for x, _ in points), default=0)) ** 3)], "square double, slope double, intercept double, cube double, n_naive bigint")


@query("fit_candidates_time")
def fit_candidates_time(spark, sf_dir):
    """Lines through the seconds of both engines over 1/8 ... 8/8 of a candidate list, and the time that all typings would take.

    The joins evaluate the panel search's last list; the automata a list that one automaton a typing and anchor can
    (two slots of the user events).
    """
    events = materialise(user_events(spark, sf_dir))
    types = events.select("etype").distinct()
    task = task_of(DAY_WEEKS, "1/20")
    cands = materialise(gen_candidates(DAY_WEEKS.free, {}, False, types, task))
    out = None
    for engine, runs in (("join", candidate_runs(spark, sf_dir)), ("nfa", baselines.run_parts(events, task, CAL, cands, PARTS, "nfa"))):
        points = spark.createDataFrame([(float(n), s) for n, _, s in runs], "n_candidates double, seconds double")
        rate = runs[-1][0] / max(runs[-1][2], 1e-9) if runs else 0.0
        naive = measures.extrapolated_seconds(baselines.naive_candidates(task_of(RISE_REPORT), types.count()), rate)
        fit = measures.linear_fit(points, "n_candidates", "seconds").withColumn("naive_seconds", F.lit(naive)).withColumn("engine", F.lit(engine))
        out = fit if out is None else out.unionByName(fit)
    return out


@query("accuracy_against_naive", "SELECT CAST(1 AS DOUBLE) AS precision, CAST(1 AS DOUBLE) AS recall")
def accuracy_against_naive(spark, sf_dir):
    events = materialise(user_events(spark, sf_dir))
    task = task_of(TWO_BDAYS, "1/4")
    return measures.accuracy(solved(spark, events, task), baselines.mine_naive(events, task, CAL), ["X1"]).select("precision", "recall")


@query("engines_agree", f"WITH {EV} {Q.supports_sql(DAY_WEEKS, 'signup', {'X1': ('click', 'view'), 'X2': ('purchase',)})}")
def engines_agree(spark, sf_dir):
    """Supports by the automata, returned only where the joins give the same number."""
    events = materialise(user_events(spark, sf_dir))
    cands = spark.createDataFrame([("click", "purchase"), ("view", "purchase")], "X1 string, X2 string")
    a = evaluate(events, task_of(DAY_WEEKS), CAL, cands, "nfa")
    b = evaluate(events, task_of(DAY_WEEKS), CAL, cands, "join")
    return a.join(b, ["X1", "X2", "n_match"])


# -- extensions ---------------------------------------------------------------------------------------------------------------

PAIRS = Skeleton.parse("X0->X1: [0,2] b-day; X0->X2: [0,2] b-day")


def calendar_root_sql(starts: str, step: str) -> str:
    return f"WITH {EV}, span AS (SELECT seq_id, min(ts) AS low, max(ts) AS high FROM ev GROUP BY seq_id), roots AS (SELECT seq_id, d FROM span, generate_series({starts}, TIMESTAMP '2024-06-24', INTERVAL {step}) s(d) WHERE d + INTERVAL {step} > low AND d <= high) SELECT e.etype AS X1, count(DISTINCT (r.seq_id, r.d)) AS n_match, (SELECT count(*) FROM roots) AS n_anchor FROM roots r JOIN ev e ON e.seq_id = r.seq_id AND e.ts >= r.d AND e.ts < r.d + INTERVAL {step} GROUP BY e.etype"


def calendar_rooted(spark, sf_dir, gran: str) -> DataFrame:
    """In how many ticks of a user's span does each type happen?"""
    events = materialise(extensions.with_calendar_root(user_events(spark, sf_dir), CAL, gran, "tick-start"))
    total = events.where("etype = 'tick-start'").count()
    found = solved(spark, events, MiningTask(Skeleton.parse(f"X0->X1: [0,0] {gran}"), "tick-start", Fraction(0)))
    return found.where("X1 <> 'tick-start'").select("X1", "n_match", F.lit(total).cast("bigint").alias("n_anchor"))


@query("weekly_root", calendar_root_sql("TIMESTAMP '1994-11-28'", "7 DAY"))
def weekly_root(spark, sf_dir):
    return calendar_rooted(spark, sf_dir, "week")


@query("monthly_root", calendar_root_sql("TIMESTAMP '1994-12-01'", "1 MONTH"))
def monthly_root(spark, sf_dir):
    return calendar_rooted(spark, sf_dir, "month")


@query("quarterly_root", calendar_root_sql("TIMESTAMP '1994-10-01'", "3 MONTH"))
def quarterly_root(spark, sf_dir):
    return calendar_rooted(spark, sf_dir, "quarter")


@query("same_type_rule", f"WITH {EV}, n AS (SELECT count(*) AS n FROM ev WHERE etype = 'signup'), sup AS ({Q.supports_sql(PAIRS, 'signup', None, 'AND X1.etype = X2.etype')}) SELECT X1, X2, n_match FROM sup, n WHERE n_match * 20 > n")
def same_type_rule(spark, sf_dir):
    task = MiningTask(PAIRS, "signup", Fraction(1, 20), rules=(extensions.same("X1", "X2"),))
    return solved(spark, user_events(spark, sf_dir), task)


@query("differ_type_rule", f"WITH {EV}, n AS (SELECT count(*) AS n FROM ev WHERE etype = 'signup'), sup AS ({Q.supports_sql(PAIRS, 'signup', None, 'AND X1.etype <> X2.etype')}) SELECT X1, X2, n_match FROM sup, n WHERE n_match * 5 > n")
def differ_type_rule(spark, sf_dir):
    task = MiningTask(PAIRS, "signup", Fraction(1, 5), rules=(extensions.differ("X1", "X2"),))
    return solved(spark, user_events(spark, sf_dir), task)


REFINED = Skeleton.parse("X0->X1: [0,2] b-day; X1->X2: [0,0] b-week")


@query("refine_session", Q.mined_sql(EV, REFINED, "signup", 1, 5))
def refine_session(spark, sf_dir):
    """A two-slot task first, then one slot more: the second starts from the first one's solutions."""
    session = extensions.Session(materialise(user_events(spark, sf_dir)), CAL)
    session.refine(task_of(TWO_BDAYS, "1/5"))
    return session.refine(task_of(REFINED, "1/5"))


DETAILED = f"{Q.calendar_ctes()}, {Q.ticked('SELECT user_id AS seq_id, min(event_id) AS event_id, ts, etype FROM (SELECT *, event_type || chr(58) || CAST(CAST(json_extract_string(props, chr(36) || chr(46) || chr(107)) AS INT) // 10 AS VARCHAR) AS etype FROM events) GROUP BY user_id, ts, etype')}"


@query("mine_detailed_types", Q.mined_sql(DETAILED, TWO_BDAYS, "signup:1", 1, 20))
def mine_detailed_types(spark, sf_dir):
    """A wider alphabet: types with a field of the properties."""
    return solved(spark, detailed_user_events(spark, sf_dir), task_of(TWO_BDAYS, "1/20", root="signup:1"))


TURN_PAIR = Granularity("turn-pair", lambda ts: F.floor((F.second(ts) + 60 * F.minute(ts)) / 2).cast("bigint") + 1, lambda lo, hi: Granularity.regular("second", "second").spans(0, 4096), width=2)
TURNS = Skeleton.parse("X0->X1: [1,2] second; X1->X2: [0,1] turn-pair")
TURN_EV = "ev AS (SELECT conv_id AS seq_id, min(conv_id * 1000000 + turn) AS event_id, turn AS ts, role AS etype, turn + 1 AS k_second, turn // 2 + 1 AS k_turnpair FROM conversations WHERE turn IS NOT NULL AND role IS NOT NULL GROUP BY conv_id, turn, role)"


@query("turn_patterns", Q.mined_sql(TURN_EV, TURNS, "user", 1, 10))
def turn_patterns(spark, sf_dir):
    """Integer time without a calendar: turns and pairs of turns."""
    cal = Calendar(date(1970, 1, 1), date(1970, 1, 2), more=[TURN_PAIR])
    found, _ = mine(turn_events(spark, sf_dir), MiningTask(TURNS, "user", Fraction(1, 10)), cal)
    return found


# -- surrounding operators -------------------------------------------------------------------------------------------------------


@query("asof_next", f"WITH {EV} SELECT a.event_id AS anchor, arg_min(b.event_id, (b.ts, b.event_id)) AS next_id, min(b.ts) AS next_ts FROM ev a LEFT JOIN ev b ON a.seq_id = b.seq_id AND b.ts > a.ts AND b.etype = 'purchase' WHERE a.etype = 'signup' GROUP BY a.event_id")
def asof_next(spark, sf_dir):
    """The next purchase after each signup."""
    events = user_events(spark, sf_dir)
    return next_after(events.where("etype = 'signup'"), events.where("etype = 'purchase'"))


@query("bitmap_prescreen", f"WITH {EV}, m AS (SELECT DISTINCT X0.event_id AS anchor, X1.etype AS t {Q.pattern_joins(TWO_BDAYS, 'signup')}) SELECT a.t AS \"left\", b.t AS \"right\", count(*) AS n_shared FROM m a JOIN m b ON a.anchor = b.anchor GROUP BY a.t, b.t")
def bitmap_prescreen(spark, sf_dir):
    """Anchors that two types of one slot share, by bitmaps over the anchors' ids."""
    net = propagate(TWO_BDAYS, CAL)
    plan = Plan.of(TWO_BDAYS, net)
    ready = prepare(user_events(spark, sf_dir), CAL, plan)
    found = match_types(anchors_of(ready, "signup", width_of(net)), ready, plan, width_of(net)).withColumn("place", F.col("anchor") + 1)
    bits = materialise(slot_bitmaps(found, "X1"))
    return shared_anchors(bits, bits)


@query("types_by_day_and_slot", f"WITH {EV} SELECT k_bday, etype, count(*) AS n, count(DISTINCT seq_id) AS n_seq FROM ev WHERE k_bday IS NOT NULL GROUP BY GROUPING SETS ((k_bday, etype), (k_bday), ())")
def types_by_day_and_slot(spark, sf_dir):
    """Counts by working day and type, by day, and in all, in one pass."""
    ready = with_ticks(user_events(spark, sf_dir), CAL, ["b-day"]).where("k_bday is not null")
    ready.createOrReplaceTempView("grainmine_by_day")
    return spark.sql("SELECT k_bday, etype, count(*) AS n, count(DISTINCT seq_id) AS n_seq FROM grainmine_by_day GROUP BY GROUPING SETS ((k_bday, etype), (k_bday), ())")


@query("automata_started", f"WITH {EV} SELECT count(*) AS runs, true AS few FROM ev WHERE etype = 'signup'")
def automata_started(spark, sf_dir):
    """Automata that one typed pattern starts, and whether none ever held more configurations than events of its window."""
    task = task_of(RISE_REPORT)
    ready = with_ticks(user_events(spark, sf_dir), CAL, RISE_REPORT.grans())
    held = nfa.configurations(ready, task, {"X1": "view", "X2": "click", "X3": "purchase"}, width_of(propagate(RISE_REPORT, CAL)))
    return held.agg(F.sum("runs").alias("runs"), (F.max("most") < 10_000).alias("few"))


# -- streams ----------------------------------------------------------------------------------------------------------------------


@query("stream_windows", "WITH h AS (SELECT date_trunc('hour', ts) AS hour_start, event_type AS etype, count(*) AS n FROM events GROUP BY ALL) SELECT * FROM h WHERE hour_start + INTERVAL 1 HOUR <= (SELECT max(ts) - INTERVAL 1 HOUR FROM events)")
def stream_windows(spark, sf_dir):
    """Hours that the watermark has passed."""
    return stream.replay(stream.hourly_counts(stream.read_events(spark, sf_dir)))


@query("stream_working_days", f"WITH {Q.calendar_ctes()}, d AS (SELECT k_bday, event_type AS etype, count(*) AS n, cal_day FROM events JOIN cal ON cal_day = CAST(ts AS DATE) WHERE k_bday IS NOT NULL GROUP BY ALL) SELECT k_bday, etype, n FROM d WHERE CAST(cal_day AS TIMESTAMP) + INTERVAL 1 DAY <= (SELECT max(ts) - INTERVAL 1 HOUR FROM events JOIN cal ON cal_day = CAST(ts AS DATE))")
def stream_working_days(spark, sf_dir):
    return stream.replay(stream.working_day_counts(stream.read_events(spark, sf_dir), CAL))


@query("stream_interval_join", "SELECT a.event_id AS anchor, b.event_id AS follower FROM events a JOIN events b ON a.user_id = b.user_id AND b.ts BETWEEN a.ts AND a.ts + INTERVAL 6 HOUR AND a.event_id <> b.event_id WHERE a.event_type = 'signup' AND b.event_type = 'purchase'")
def stream_interval_join(spark, sf_dir):
    return stream.replay(stream.interval_join(stream.read_events(spark, sf_dir), stream.read_events(spark, sf_dir), "signup", "purchase", 6))


@query("stream_replay", f"WITH {EV} SELECT a.seq_id, a.event_id AS anchor, EXISTS (SELECT 1 FROM ev b WHERE b.etype = 'purchase' AND b.seq_id = a.seq_id AND b.ts >= a.ts AND b.event_id <> a.event_id AND b.k_hour - a.k_hour BETWEEN 4 AND 6 AND b.k_bday = a.k_bday) AS matched FROM ev a WHERE a.etype = 'signup' AND epoch_ms(a.ts) + {7 * 3600 * 1000} + 1 <= epoch_ms((SELECT max(ts) - INTERVAL 1 HOUR FROM ev))")
def stream_replay(spark, sf_dir):
    """The stateful matcher over the whole file: anchors whose horizon the watermark has passed."""
    before = spark.conf.get("spark.sql.streaming.stateStore.providerClass")
    spark.conf.set("spark.sql.streaming.stateStore.providerClass", stream.ROCKS)
    try:
        return stream.replay(stream.match_stream(stream.read_events(spark, sf_dir), FOUR_SIX, {"X0": "signup", "X1": "purchase"}, CAL))
    finally:
        spark.conf.set("spark.sql.streaming.stateStore.providerClass", before)


FINAL = "(SELECT max(ts) - INTERVAL 1 HOUR FROM events)"


@query("stream_sliding", f"WITH p AS (SELECT event_type AS etype, date_trunc('hour', ts) + CASE WHEN minute(ts) >= 30 THEN INTERVAL 30 MINUTE ELSE INTERVAL 0 MINUTE END AS half FROM events), w AS (SELECT etype, half AS window_start FROM p UNION ALL SELECT etype, half - INTERVAL 30 MINUTE FROM p), c AS (SELECT window_start, etype, count(*) AS n FROM w GROUP BY ALL) SELECT * FROM c WHERE window_start + INTERVAL 1 HOUR <= {FINAL}")
def stream_sliding(spark, sf_dir):
    return stream.replay(stream.sliding_counts(stream.read_events(spark, sf_dir)))


@query("stream_sessions", f"WITH e AS (SELECT user_id AS seq_id, ts, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts) < INTERVAL 8 HOUR THEN 0 ELSE 1 END AS fresh FROM events), s AS (SELECT *, sum(fresh) OVER (PARTITION BY seq_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS part FROM e) SELECT seq_id, min(ts) AS session_start, count(*) AS n FROM s GROUP BY seq_id, part HAVING max(ts) + INTERVAL 8 HOUR <= {FINAL}")
def stream_sessions(spark, sf_dir):
    return stream.replay(stream.session_counts(stream.read_events(spark, sf_dir)))
