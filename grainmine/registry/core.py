"""Queries over granularities, bounds, structures, automata and steps."""

from __future__ import annotations

import json
from datetime import date
from fractions import Fraction

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from grainmine.functions import calendar as C
from grainmine.functions.calendar import Calendar, Granularity, with_ticks
from grainmine.functions.udaf import occurs
from grainmine.functions.sql import register_match_events, register_tick_functions
from grainmine.operators import nfa
from grainmine.operators.match import Plan, anchors_of, bucket_of, frequencies, match_types, prepare, supports, width_of
from grainmine.operators.mine import check_consistent, gen_candidates, thin_anchors, thin_events, thinning_condition
from grainmine.plans.propagate import DerivedNetwork, propagate, subchains
from grainmine.plans.skeleton import MiningTask, Skeleton, TypedPattern, random_skeleton
from grainmine.registry import sqltext as Q
from grainmine.sources.events import order_events, read, user_events

CAL = Calendar(date(1994, 12, 1), date(2024, 6, 30))
QUARTER = Calendar(date(2024, 1, 1), date(2024, 3, 31))
HALF = Calendar(date(2024, 1, 1), date(2024, 6, 30))
MWF = Granularity.periodic("mon-wed-fri", (0, 2, 4), 7, date(1970, 1, 5))

TWO_BDAYS = Skeleton.parse("X0->X1: [0,2] b-day")
RISE_REPORT = Skeleton.parse("X0->X1: [1,1] b-day; X1->X3: [0,1] week; X0->X2: [0,5] b-day; X2->X3: [0,8] hour")
FOUR_SIX = Skeleton.parse("X0->X1: [4,6] hour & [0,0] b-day")
PANEL = Skeleton.parse("X0->X1: [0,2] b-day; X1->X2: [1,2] b-day; X2->X3: [0,0] b-week")
DAY_WEEKS = Skeleton.parse("X0->X1: [0,0] day; X0->X2: [0,1] week")
ALLOWED_CONVERSION = Skeleton.parse("X->Y: [0,0] b-day; Y->Z: [0,0] b-day; X->Z: [0,0] day")
REFUSED_CONVERSION = Skeleton.parse("X->Y: [0,0] day")
IMPOSSIBLE = Skeleton.parse("X0->X1: [0,0] day & [25,30] hour")
NO_INSTANT = Skeleton.parse("X0->X1: [0,0] weekend; X1->X2: [0,1] b-day")
REPORT_ALLOWED = {"X3": ("purchase",)}

QUERIES: dict = {}
ORACLE: dict = {}
EV = f"{Q.calendar_ctes()}, {Q.ticked(Q.USER_EVENTS)}"


def query(name: str, sql: str | None = None):
    def register(f):
        QUERIES[name] = f
        if sql:
            ORACLE[name] = sql
        return f

    return register


def raw_events(spark: SparkSession, sf_dir: str) -> DataFrame:
    return read(spark, sf_dir, "events").select("event_id", F.col("ts").cast("timestamp_ntz").alias("ts"))


# -- granularities ------------------------------------------------------------------------------------------------


@query("tick_regular", "SELECT event_id, CAST(floor(epoch(ts)) AS BIGINT) + 1 AS k_second, CAST(floor(epoch(ts) / 3600) AS BIGINT) + 1 AS k_hour, (CAST(ts AS DATE) - DATE '1970-01-01') + 1 AS k_day, ((CAST(ts AS DATE) - DATE '1970-01-01') + 3) // 7 + 1 AS k_week, (year(ts) - 1970) * 12 + month(ts) AS k_month, (year(ts) - 1970) * 4 + quarter(ts) AS k_quarter, year(ts) - 1969 AS k_year FROM events")
def tick_regular(spark, sf_dir):
    return with_ticks(raw_events(spark, sf_dir), CAL, ["second", "hour", "day", "week", "month", "quarter", "year"]).drop("ts")


@query("tick_business", f"WITH {Q.calendar_ctes()} SELECT event_id, k_bday, k_bweek, k_bmonth, k_weekend FROM events LEFT JOIN cal ON cal_day = CAST(ts AS DATE)")
def tick_business(spark, sf_dir):
    return with_ticks(raw_events(spark, sf_dir), CAL, ["b-day", "b-week", "b-month", "weekend"]).drop("ts")


@query("tick_periodic", "SELECT event_id, CASE isodow(ts) WHEN 1 THEN 1 WHEN 3 THEN 2 WHEN 5 THEN 3 END + 3 * ((CAST(ts AS DATE) - DATE '1970-01-05') // 7) AS k_monwedfri FROM events")
def tick_periodic(spark, sf_dir):
    cal = Calendar(CAL.start, CAL.end, more=[MWF])
    return with_ticks(raw_events(spark, sf_dir), cal, ["mon-wed-fri"]).drop("ts")


def order_days(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The instants of the orders, which lie in one or more ticks of each granularity."""
    return read(spark, sf_dir, "orders").where("o_orderdate is not null").select(F.to_date("o_orderdate").alias("day")).distinct().select(F.col("day").cast("timestamp_ntz").alias("ts"))


@query("calendar_validate", f"WITH {Q.calendar_ctes()}, o AS (SELECT DISTINCT o_orderpriority AS gran, CAST(o_orderdate AS DATE) AS day FROM orders WHERE o_orderpriority IS NOT NULL AND o_orderdate IS NOT NULL), t AS (SELECT gran, k_bday AS tick, CAST(day AS TIMESTAMP) AS start FROM o JOIN cal ON cal_day = day WHERE k_bday IS NOT NULL UNION ALL SELECT gran || ' by month and day', (year(day) - 1970) * 12 + month(day) + 100000 * day(day), CAST(day AS TIMESTAMP) FROM o), w AS (SELECT *, lag(tick) OVER v AS last_tick, lag(start) OVER v + INTERVAL 1 DAY AS last_end FROM t WINDOW v AS (PARTITION BY gran ORDER BY tick)) SELECT gran, CAST(tick AS BIGINT) AS tick, CASE WHEN start < last_end THEN 'order' WHEN tick <> last_tick + 1 THEN 'hole' END AS violation FROM w WHERE start < last_end OR tick <> last_tick + 1")
def calendar_validate(spark, sf_dir):
    """Days with an order of each priority as granularities: by working day they have holes, numbered by day of the month first they run back."""
    seen = read(spark, sf_dir, "orders").where("o_orderpriority is not null and o_orderdate is not null").select(F.col("o_orderpriority").alias("gran"), F.to_date("o_orderdate").alias("day")).distinct()
    ready = with_ticks(seen.withColumn("start", F.col("day").cast("timestamp_ntz")), CAL, ["b-day", "month"], "start").withColumn("end", F.date_add("day", 1).cast("timestamp_ntz"))
    by_day = ready.where("k_bday is not null").select("gran", F.col("k_bday").alias("tick"), "start", "end")
    turned = ready.select(F.concat("gran", F.lit(" by month and day")).alias("gran"), (F.col("k_month") + 100_000 * F.dayofmonth("day")).alias("tick"), "start", "end")
    return C.validate_granularity(by_day.unionByName(turned))


@query("cover_week_month", Q.cover_sql("week", "month"))
def cover_week_month(spark, sf_dir):
    return C.cover_tick(C.held_ticks(order_days(spark, sf_dir), CAL, ["week", "month"]), "week", "month")


@query("cover_day_bday", Q.cover_sql("day", "b-day"))
def cover_day_bday(spark, sf_dir):
    return C.cover_tick(C.held_ticks(order_days(spark, sf_dir), CAL, ["day", "b-day"]), "day", "b-day")


ORDER_GRANS = ["day", "b-day", "week", "b-week", "month", "weekend"]


@query("granularity_order", Q.order_sql(ORDER_GRANS))
def granularity_order(spark, sf_dir):
    """Finer-than relation of the ticks that hold an order, with the number of ticks it was seen on."""
    held = C.held_ticks(order_days(spark, sf_dir), CAL, ORDER_GRANS)
    ticks = held.groupBy(F.col("gran").alias("fine")).agg(F.count_distinct("tick").alias("n_ticks"))
    return C.granularity_order(held, ORDER_GRANS).join(ticks, "fine").select("fine", "coarse", "n_ticks")


@query("common_refinement", f"WITH {Q.calendar_ctes()} SELECT k_bday AS tick, CAST(cal_day AS TIMESTAMP) AS start, CAST(cal_day AS TIMESTAMP) + INTERVAL 1 DAY AS \"end\", count(*) AS n_orders FROM cal JOIN orders ON CAST(o_orderdate AS DATE) = cal_day WHERE k_bday IS NOT NULL GROUP BY k_bday, cal_day")
def common_refinement(spark, sf_dir):
    """Ticks of the refinement of weeks and working days, with the orders that lie in each."""
    own = Calendar.frame(spark, {"r": C.common_refinement(CAL, ["week", "b-day"])}).drop("gran")
    gran = Granularity.from_table("refined", own)
    orders = with_ticks(read(spark, sf_dir, "orders").select(F.col("o_orderdate").cast("timestamp_ntz").alias("ts")), Calendar(CAL.start, CAL.end, more=[gran]), ["refined"])
    counted = orders.where("k_refined is not null").groupBy(F.col("k_refined").alias("tick")).agg(F.count("*").alias("n_orders"))
    return counted.join(F.broadcast(own), "tick").select("tick", "start", "end", "n_orders")


@query("thinning_granularity", f"WITH {Q.calendar_ctes('2024-01-01')}, parts AS (SELECT CAST(cal_day AS TIMESTAMP) AS start, CAST(cal_day AS TIMESTAMP) + INTERVAL 1 DAY AS \"end\" FROM cal WHERE k_bday IS NOT NULL UNION ALL SELECT CAST(min(cal_day) AS TIMESTAMP), CAST(max(cal_day) AS TIMESTAMP) + INTERVAL 1 DAY FROM cal WHERE k_weekend IS NOT NULL GROUP BY k_weekend) SELECT row_number() OVER (ORDER BY start) AS tick, start, \"end\" FROM parts")
def thinning_granularity(spark, sf_dir):
    return Calendar.frame(spark, {"r": C.thinning_granularity(HALF, ["b-day", "weekend"])}).drop("gran")


# -- bounds ---------------------------------------------------------------------------------------------------------


def pair_counts(spark, sf_dir, text: str, root_type: str, next_type: str) -> DataFrame:
    """Pairs of events of one sequence that a bound holds for."""
    skeleton = Skeleton.parse(f"X0->X1: {text}")
    net = propagate(skeleton, CAL)
    plan = Plan.of(skeleton, net)
    ready = prepare(user_events(spark, sf_dir), CAL, plan)
    pairs = match_types(anchors_of(ready, root_type, width_of(net)), ready, plan, width_of(net), {"X1": (next_type,)}, keep_events=True)
    return pairs.agg(F.count("*").alias("n_pairs"), F.count_distinct("anchor").alias("n_anchors"))


def pair_sql(condition: str) -> str:
    return f"WITH {EV} SELECT count(*) AS n_pairs, count(DISTINCT a.event_id) AS n_anchors FROM ev a JOIN ev b ON a.seq_id = b.seq_id AND a.ts <= b.ts AND a.event_id <> b.event_id WHERE a.etype = 'signup' AND b.etype = 'purchase' AND {condition}"


@query("bound_same_day", pair_sql("b.k_day = a.k_day"))
def bound_same_day(spark, sf_dir):
    return pair_counts(spark, sf_dir, "[0,0] day", "signup", "purchase")


@query("bound_two_hours", pair_sql("b.k_hour - a.k_hour BETWEEN 0 AND 2"))
def bound_two_hours(spark, sf_dir):
    return pair_counts(spark, sf_dir, "[0,2] hour", "signup", "purchase")


@query("bound_next_month", pair_sql("b.k_month - a.k_month = 1"))
def bound_next_month(spark, sf_dir):
    return pair_counts(spark, sf_dir, "[1,1] month", "signup", "purchase")


@query("day_vs_24h", f"WITH {EV}, p AS (SELECT b.k_day = a.k_day AS same_day, b.ts - a.ts < INTERVAL 24 HOUR AS within FROM ev a JOIN ev b ON a.seq_id = b.seq_id AND a.ts <= b.ts AND a.event_id <> b.event_id WHERE a.etype = 'signup' AND b.etype = 'purchase' AND b.k_day - a.k_day BETWEEN 0 AND 1) SELECT count(*) FILTER (same_day) AS same_day, count(*) FILTER (within) AS within_24h, count(*) FILTER (within AND NOT same_day) AS only_24h FROM p")
def day_vs_24h(spark, sf_dir):
    """A day is not 24 hours: pairs of the same day against pairs less than 24 hours apart."""
    skeleton = Skeleton.parse("X0->X1: [0,1] day")
    net = propagate(skeleton, CAL)
    plan = Plan.of(skeleton, net)
    ready = prepare(user_events(spark, sf_dir), CAL, plan)
    pairs = match_types(anchors_of(ready, "signup", width_of(net)), ready, plan, width_of(net), {"X1": ("purchase",)}, keep_events=True)
    same = F.to_date("X1_ts") == F.to_date("anchor_ts")
    near = F.col("X1_ts") - F.col("anchor_ts") < F.expr("interval 24 hours")
    count = lambda c: F.count(F.when(c, 1))
    return pairs.agg(count(same).alias("same_day"), count(near).alias("within_24h"), count(near & ~same).alias("only_24h"))


# -- structures -----------------------------------------------------------------------------------------------------


@query("skeleton_chains", Q.values_sql(["chain", "path"], [(1, "X0>X1>X3"), (2, "X0>X2>X3")]))
def skeleton_chains(spark, sf_dir):
    rows = [(i, ">".join(c)) for i, c in enumerate(sorted(RISE_REPORT.chain_cover()), 1)]
    return spark.createDataFrame(rows, "chain bigint, path string")


@query("skeleton_subchains", Q.values_sql(["k", "slots"], [(1, "X0,X1"), (1, "X0,X2"), (1, "X0,X3"), (2, "X0,X1,X2"), (2, "X0,X1,X3"), (2, "X0,X2,X3"), (3, "X0,X1,X2,X3")]))
def skeleton_subchains(spark, sf_dir):
    net = propagate(PANEL, QUARTER)
    return spark.createDataFrame([(k, ",".join(c)) for k in (1, 2, 3) for c in subchains(net, k)], "k bigint, slots string")


#: What the rebuilt structures imply on the first quarter of 2024.
REPORT_NET = [("b-day", "X0", "X1", 1, 1, "given"), ("week", "X0", "X1", 0, 1, "derived"), ("hour", "X0", "X1", 1, 95, "derived"), ("b-day", "X0", "X2", 0, 5, "given"), ("week", "X0", "X2", 0, 1, "derived"), ("hour", "X0", "X2", 0, 191, "derived"), ("week", "X0", "X3", 0, 2, "derived"), ("hour", "X0", "X3", 1, 199, "derived"), ("week", "X1", "X3", 0, 1, "given"), ("hour", "X1", "X3", 0, 198, "derived"), ("hour", "X2", "X3", 0, 8, "given"), ("week", "X2", "X3", 0, 1, "derived")]
PANEL_NET = [("b-day", "X0", "X1", 0, 2, "given"), ("b-week", "X0", "X1", 0, 1, "derived"), ("b-day", "X0", "X2", 1, 4, "derived"), ("b-week", "X0", "X2", 0, 1, "derived"), ("b-day", "X0", "X3", 1, 8, "derived"), ("b-week", "X0", "X3", 0, 1, "derived"), ("b-day", "X1", "X2", 1, 2, "given"), ("b-week", "X1", "X2", 0, 1, "derived"), ("b-day", "X1", "X3", 1, 6, "derived"), ("b-week", "X1", "X3", 0, 1, "derived"), ("b-day", "X2", "X3", 0, 4, "derived"), ("b-week", "X2", "X3", 0, 0, "given")]
NET_COLUMNS = ["gran", "src", "dst", "lo", "hi", "origin"]


#: Days after a root occurrence within which bounds are counted; the widest bound here reaches 199 hours or two weeks.
BOUND_DAYS = 21


def counted(spark, sf_dir, bounds: DataFrame) -> DataFrame:
    """Each bound with the pairs of a signup and a later event of its user, at most ``BOUND_DAYS`` on, that it allows: one join for all of them."""
    rows = bounds.collect()
    grans = sorted({r["gran"] for r in rows})
    ready = with_ticks(user_events(spark, sf_dir), CAL, grans)
    width = (BOUND_DAYS + 1) * C.DAY
    cut = bucket_of(F.col("ts"), width)
    roots = ready.where("etype = 'signup'").select("seq_id", cut.alias("bucket"), F.col("event_id").alias("a_id"), F.col("ts").alias("a_ts"), *(F.col(CAL[g].key).alias(f"a_{CAL[g].key}") for g in grans))
    later = ready.withColumn("bucket", F.explode(F.array(cut, cut - 1)))
    near = (F.col("ts") >= F.col("a_ts")) & (F.col("event_id") != F.col("a_id")) & (F.col("ts") <= F.col("a_ts") + F.expr(f"interval {BOUND_DAYS} days"))
    pairs = roots.join(later, ["seq_id", "bucket"]).where(near)
    apart = lambda r: F.col(CAL[r["gran"]].key) - F.col(f"a_{CAL[r['gran']].key}")
    held = pairs.agg(*(F.count(F.when(apart(r).between(r["lo"], r["hi"]), 1)).alias(f"n{i}") for i, r in enumerate(rows)))
    each = [F.struct(*(F.lit(r[c]).cast(bounds.schema[c].dataType).alias(c) for c in bounds.columns), F.col(f"n{i}").alias("n_pairs")) for i, r in enumerate(rows)]
    return held.select(F.explode(F.array(*each)).alias("own")).select("own.*")


def implied(rows: list[tuple], names: list[str]) -> str:
    return Q.implied_sql(EV, names, rows, "signup", BOUND_DAYS)


@query("projected_skeleton", implied([r[:5] for r in REPORT_NET if "X2" not in r], NET_COLUMNS[:5]))
def projected_skeleton(spark, sf_dir):
    own = propagate(RISE_REPORT, QUARTER).project(("X0", "X1", "X3"))
    return counted(spark, sf_dir, spark.createDataFrame([(b.gran, x, y, b.lo, b.hi) for (x, y), v in own.arcs.items() for b in v], "gran string, src string, dst string, lo bigint, hi bigint"))


@query("propagate_fig2", implied(REPORT_NET, NET_COLUMNS))
def propagate_fig2(spark, sf_dir):
    """The bounds that the structure implies, and how many pairs of the user events each allows."""
    return counted(spark, sf_dir, propagate(RISE_REPORT, QUARTER).frame(spark))


@query("propagate_fig4", implied(PANEL_NET, NET_COLUMNS))
def propagate_fig4(spark, sf_dir):
    return counted(spark, sf_dir, propagate(PANEL, QUARTER).frame(spark))


@query("propagate_allowed", implied([("b-day", "X", "Y", 0, 0, "given"), ("day", "X", "Y", 0, 0, "derived"), ("b-day", "Y", "Z", 0, 0, "given"), ("day", "Y", "Z", 0, 0, "derived"), ("b-day", "X", "Z", 0, 0, "derived"), ("day", "X", "Z", 0, 0, "given")], NET_COLUMNS))
def propagate_allowed(spark, sf_dir):
    return counted(spark, sf_dir, propagate(ALLOWED_CONVERSION, QUARTER).frame(spark))


@query("propagate_refused", Q.values_sql(NET_COLUMNS, [("day", "X", "Y", 0, 0, "given")]))
def propagate_refused(spark, sf_dir):
    """Days say nothing in working days, even when working days are in scope."""
    return propagate(REFUSED_CONVERSION, QUARTER, extra_grans=("b-day",)).frame(spark)


GATED = {"fig2": (RISE_REPORT, {"X1": "view", "X2": "click", "X3": "purchase"}), "fig4": (PANEL, {"X1": "view", "X2": "click", "X3": "purchase"}), "day and 25 hours": (IMPOSSIBLE, {"X1": "view"}), "weekend and b-day": (NO_INSTANT, {"X1": "view", "X2": "click"})}


def gated_sql(consistent: dict[str, bool]) -> str:
    one = [f"SELECT '{n}' AS task, {str(consistent[n]).lower()} AS consistent, (SELECT count(DISTINCT X0.event_id) {Q.pattern_joins(s, 'signup', {k: (t,) for k, t in types.items()})}) AS n_match" for n, (s, types) in GATED.items()]
    return f"WITH {EV} {' UNION ALL '.join(one)}"


def matched_roots(ready: DataFrame, skeleton: Skeleton, types: dict) -> DataFrame:
    """How many signups start a match of the typed pattern, by joins on the given bounds alone: a sum of no rows is 0."""
    given = DerivedNetwork(skeleton, {}, 0, None, CAL)
    plan, width = Plan.of(skeleton, given), 62 * C.DAY
    return match_types(anchors_of(ready, "signup", width), ready, plan, width, {s: (t,) for s, t in types.items()}).agg(F.count("*").alias("n_match"))


@query("propagate_inconsistent", gated_sql({"fig2": True, "fig4": True, "day and 25 hours": False, "weekend and b-day": False}))
def propagate_inconsistent(spark, sf_dir):
    """The gate's verdict on each task beside the signups that match it: none where it says inconsistent."""
    ready = with_ticks(user_events(spark, sf_dir), CAL, sorted({g for s, _ in GATED.values() for g in s.grans()}))
    out = None
    for name, (skeleton, types) in GATED.items():
        own = matched_roots(ready, skeleton, types).select(F.lit(name).alias("task"), F.lit(not propagate(skeleton, QUARTER).inconsistent).alias("consistent"), "n_match")
        out = own if out is None else out.unionByName(own)
    return out


RANDOM_GRANS = ("hour", "day", "week", "month", "quarter", "b-day", "b-week", "b-month")


@query("propagate_random")
def propagate_random(spark, sf_dir):
    """Rounds of 300 random structures by size class."""
    from grainmine.operators.measures import rounds_by_size

    year = Calendar(date(2023, 1, 1), date(2024, 6, 30))
    rows = []
    for seed in range(300):
        n = 2 + seed % 19
        net = propagate(random_skeleton(seed, n, RANDOM_GRANS), year)
        rows.append((n, net.rounds, net.inconsistent))
    return rounds_by_size(spark, rows)


# -- matching ---------------------------------------------------------------------------------------------------------


def task_of(skeleton: Skeleton, conf: str = "0", allowed: dict | None = None, root: str = "signup") -> MiningTask:
    return MiningTask(skeleton, root, Fraction(conf), allowed or {})


@query("enumerate_matches", f"WITH {EV} SELECT X0.event_id AS anchor, X1.event_id AS follower, X1.etype AS X1 {Q.pattern_joins(TWO_BDAYS, 'signup')}")
def enumerate_matches(spark, sf_dir):
    net = propagate(TWO_BDAYS, CAL)
    plan = Plan.of(TWO_BDAYS, net)
    ready = prepare(user_events(spark, sf_dir), CAL, plan)
    found = match_types(anchors_of(ready, "signup", width_of(net)), ready, plan, width_of(net), keep_events=True)
    return found.select("anchor", F.col("X1_id").alias("follower"), "X1")


def freq_sql(skeleton: Skeleton, allowed: dict | None = None) -> str:
    free = ", ".join(skeleton.free)
    return f"WITH {EV}, sup AS ({Q.supports_sql(skeleton, 'signup', allowed)}), n AS (SELECT count(*) AS n_anchor FROM ev WHERE etype = 'signup') SELECT {free}, n_match, n_anchor, round(CAST(n_match AS DOUBLE) / n_anchor, 6) AS freq FROM sup, n"


@query("pattern_frequency", freq_sql(TWO_BDAYS))
def pattern_frequency(spark, sf_dir):
    return frequencies(user_events(spark, sf_dir), CAL, task_of(TWO_BDAYS), propagate(TWO_BDAYS, CAL))


@query("join_match_chain", freq_sql(FOUR_SIX))
def join_match_chain(spark, sf_dir):
    return frequencies(user_events(spark, sf_dir), CAL, task_of(FOUR_SIX), propagate(FOUR_SIX, CAL))


@query("join_match_dag", freq_sql(RISE_REPORT, REPORT_ALLOWED))
def join_match_dag(spark, sf_dir):
    return frequencies(user_events(spark, sf_dir), CAL, task_of(RISE_REPORT, allowed=REPORT_ALLOWED), propagate(RISE_REPORT, CAL))


@query("automaton_states", f"WITH {EV} SELECT etype AS root, count(*) AS n_automata, 2 * count(*) AS chains, 6 * count(*) AS states, 4 * count(*) AS clocks, 6 * count(*) AS transitions FROM ev GROUP BY etype")
def automaton_states(spark, sf_dir):
    """Size of all automata that a structure starts on the user events, one a root occurrence, for every type as root."""
    roots = user_events(spark, sf_dir).groupBy(F.col("etype").alias("root")).agg(F.count("*").alias("n_automata"))
    return roots.select("*", *((F.col("n_automata") * F.lit(n)).alias(k) for k, n in nfa.automaton_summary(RISE_REPORT).items()))


@query("nfa_occurs", f"WITH {EV} SELECT seq_id, bool_or(hit) AS occurs FROM (SELECT a.seq_id, EXISTS (SELECT 1 FROM ev b WHERE a.etype = 'signup' AND b.etype = 'purchase' AND b.seq_id = a.seq_id AND b.ts >= a.ts AND b.event_id <> a.event_id AND b.k_bday - a.k_bday BETWEEN 0 AND 2) AS hit FROM ev a) GROUP BY seq_id")
def nfa_occurs(spark, sf_dir):
    return nfa.occurs(with_ticks(user_events(spark, sf_dir), CAL, TWO_BDAYS.grans()), TWO_BDAYS, {"X0": "signup", "X1": "purchase"}, width_of(propagate(TWO_BDAYS, CAL)))


@query("udaf_occurs", ORACLE["nfa_occurs"])
def udaf_occurs(spark, sf_dir):
    ready = with_ticks(user_events(spark, sf_dir), CAL, TWO_BDAYS.grans())
    parts = nfa.by_bucket(ready, TWO_BDAYS.grans(), "signup", width_of(propagate(TWO_BDAYS, CAL))).groupBy("seq_id", "bucket")
    return parts.agg(occurs(TWO_BDAYS, {"X0": "signup", "X1": "purchase"}).alias("part")).groupBy("seq_id").agg(F.bool_or("part").alias("occurs"))


def nfa_counts(spark, events: DataFrame, task: MiningTask, typings: list[dict]) -> DataFrame:
    slots = list(task.skeleton.free)
    cands = spark.createDataFrame([tuple(t[s] for s in slots) for t in typings], ", ".join(f"{s} string" for s in slots))
    return nfa.count_accepting(with_ticks(events, CAL, task.skeleton.grans()), task, cands, width_of(propagate(task.skeleton, CAL)))


@query("nfa_anchored", f"WITH {EV} {Q.supports_sql(RISE_REPORT, 'signup', {'X1': ('view',), 'X2': ('click', 'error'), 'X3': ('purchase',)})}")
def nfa_anchored(spark, sf_dir):
    """The automaton engine over two parallel branches that meet in one slot."""
    return nfa_counts(spark, user_events(spark, sf_dir), task_of(RISE_REPORT), [{"X1": "view", "X2": x, "X3": "purchase"} for x in ("click", "error")])


TIES = Skeleton.parse("X0->X1: [0,30] b-day; X1->X2: [0,30] b-day")


@query("nfa_ties", f"WITH {Q.calendar_ctes()}, {Q.ticked(Q.ORDER_EVENTS)} {Q.supports_sql(TIES, '1-URGENT', {'X1': ('2-HIGH',), 'X2': ('2-HIGH', '5-LOW')})}")
def nfa_ties(spark, sf_dir):
    """Simultaneous events, and two slots of one type."""
    return nfa_counts(spark, order_events(spark, sf_dir), task_of(TIES, root="1-URGENT"), [{"X1": "2-HIGH", "X2": x} for x in ("2-HIGH", "5-LOW")])


# -- steps --------------------------------------------------------------------------------------------------------------


@query("step1_gate", Q.values_sql(["task", "reads_events"], [("two b-days", True), ("day and 25 hours", False)]))
def step1_gate(spark, sf_dir):
    return spark.createDataFrame([(n, not check_consistent(task_of(s), CAL).inconsistent) for n, s in (("two b-days", TWO_BDAYS), ("day and 25 hours", IMPOSSIBLE))], "task string, reads_events boolean")


@query("step2_thin", f"WITH {EV} SELECT etype, count(*) AS n_events, count(k_bday) AS n_kept FROM ev GROUP BY etype")
def step2_thin(spark, sf_dir):
    ready = with_ticks(user_events(spark, sf_dir), CAL, TWO_BDAYS.grans())
    kept = thin_events(ready, TWO_BDAYS).groupBy("etype").agg(F.count("*").alias("n_kept"))
    return ready.groupBy("etype").agg(F.count("*").alias("n_events")).join(kept, "etype", "left").select("etype", "n_events", F.coalesce("n_kept", F.lit(0)).alias("n_kept"))


REPORT_PART = Skeleton.parse("X0->X1: [1,1] b-day; X0->X2: [0,5] b-day")


@query("step2_report_part", f"WITH {EV} SELECT count(*) AS n_events, count(k_bday) AS n_kept, count(k_bday) / count(*) AS share FROM ev")
def step2_report_part(spark, sf_dir):
    """Step 2 on the slots of the report structure that working days alone bound: events kept and their share."""
    ready = with_ticks(user_events(spark, sf_dir), CAL, REPORT_PART.grans())
    marked = ready.select(F.coalesce(thinning_condition(REPORT_PART, "any"), F.lit(False)).cast("int").alias("kept"))
    return marked.agg(F.count("*").alias("n_events"), F.sum("kept").alias("n_kept")).withColumn("share", F.col("n_kept") / F.col("n_events"))


@query("event_cube", f"WITH {EV} SELECT etype, k_week, count(*) AS n, CAST(GROUPING(etype, k_week) AS BIGINT) AS level FROM ev GROUP BY CUBE (etype, k_week)")
def event_cube(spark, sf_dir):
    """Events by type and week, by either and in all; ``level`` tells the sums apart."""
    return with_ticks(user_events(spark, sf_dir), CAL, ["week"]).cube("etype", "k_week").agg(F.count("*").alias("n"), F.grouping_id().cast("bigint").alias("level"))


@query("pattern_is_match", f"WITH {EV} SELECT a.event_id AS anchor, b.event_id AS follower FROM ev a JOIN ev b ON a.seq_id = b.seq_id AND a.k_bday = b.k_bday AND a.ts <= b.ts AND b.k_hour - a.k_hour BETWEEN 4 AND 6 AND a.event_id <> b.event_id WHERE a.etype = 'signup' AND b.etype = 'purchase'")
def pattern_is_match(spark, sf_dir):
    """The typed pattern as one predicate over the events that its slots hold."""
    pattern = TypedPattern(FOUR_SIX, {"X0": "signup", "X1": "purchase"})
    ready = with_ticks(user_events(spark, sf_dir), CAL, FOUR_SIX.grans())
    slot = lambda s: ready.where(F.col("etype") == pattern.types[s]).select(*(F.col(c).alias(f"{s}_{c}") for c in ready.columns))
    pairs = slot("X0").join(slot("X1"), (F.col("X0_seq_id") == F.col("X1_seq_id")) & (F.col("X0_k_bday") == F.col("X1_k_bday")))
    return pairs.where(pattern.is_match()).select(F.col("X0_event_id").alias("anchor"), F.col("X1_event_id").alias("follower"))


def witness_sql(skeleton: Skeleton) -> str:
    net = propagate(skeleton, CAL)
    tests = []
    for s in skeleton.free:
        own = " AND ".join(f"w.{Q.key(b.gran)} - a.{Q.key(b.gran)} BETWEEN {b.lo} AND {b.hi}" for b in net.bounds(skeleton.root, s))
        tests.append(f"EXISTS (SELECT 1 FROM ev w WHERE w.seq_id = a.seq_id AND w.ts >= a.ts AND w.event_id <> a.event_id AND {own})")
    return " AND ".join(tests)


@query("step3_anchors", f"WITH {EV} SELECT a.event_id AS anchor FROM ev a WHERE a.etype = 'signup' AND (a.k_bday IS NOT NULL OR a.k_week IS NOT NULL OR a.k_hour IS NOT NULL) AND {witness_sql(RISE_REPORT)}")
def step3_anchors(spark, sf_dir):
    task = task_of(RISE_REPORT)
    net = check_consistent(task, CAL)
    plan = Plan.of(RISE_REPORT, net)
    ready = thin_events(prepare(user_events(spark, sf_dir), CAL, plan), RISE_REPORT)
    return thin_anchors(anchors_of(ready, "signup", width_of(net)), ready, plan, task, width_of(net)).select(F.col("event_id").alias("anchor"))


def stage_supports(spark, sf_dir, slots: tuple[str, ...]) -> DataFrame:
    task = task_of(RISE_REPORT)
    net = check_consistent(task, CAL)
    own = net.project(("X0", *slots))
    plan = Plan.of(own, net)
    ready = prepare(user_events(spark, sf_dir), CAL, Plan.of(RISE_REPORT, net))
    return supports(match_types(anchors_of(ready, "signup", width_of(net)), ready, plan, width_of(net)), list(own.free))


def stage_sql(slots: tuple[str, ...]) -> str:
    return f"WITH {EV} {Q.supports_sql(propagate(RISE_REPORT, CAL).project(('X0', *slots)), 'signup')}"


@query("step4_single", stage_sql(("X3",)))
def step4_single(spark, sf_dir):
    return stage_supports(spark, sf_dir, ("X3",))


@query("step4_chain", stage_sql(("X1", "X3")))
def step4_chain(spark, sf_dir):
    return stage_supports(spark, sf_dir, ("X1", "X3"))


@query("stage_candidates", f"WITH {EV}, n AS (SELECT count(*) AS n FROM ev WHERE etype = 'signup'), s1 AS ({Q.supports_sql(propagate(RISE_REPORT, CAL).project(('X0', 'X1')), 'signup')}), s3 AS ({Q.supports_sql(propagate(RISE_REPORT, CAL).project(('X0', 'X3')), 'signup')}), s13 AS ({Q.supports_sql(propagate(RISE_REPORT, CAL).project(('X0', 'X1', 'X3')), 'signup')}) SELECT s1.X1, s3.X3 FROM s1, s3, n WHERE s1.n_match * 10 > n AND s3.n_match * 10 > n")
def stage_candidates(spark, sf_dir):
    """Candidates of a two-slot stage: the product of the single slots' survivors above a tenth."""
    events = user_events(spark, sf_dir)
    total = events.where("etype = 'signup'").count()
    single = {(s,): stage_supports(spark, sf_dir, (s,)).where(F.col("n_match") * 10 > total) for s in ("X1", "X3")}
    return gen_candidates(("X1", "X3"), single, True, events.select("etype").distinct(), task_of(RISE_REPORT))


@query("step5_final", f"WITH {EV} SELECT * FROM ({Q.supports_sql(RISE_REPORT, 'signup', {'X1': ('view', 'click'), 'X2': ('click',), 'X3': ('purchase', 'error')})})")
def step5_final(spark, sf_dir):
    """Evaluation of a given candidate list by the joins."""
    from grainmine.operators.mine import evaluate

    cands = spark.createDataFrame([(x, "click", z) for x in ("view", "click") for z in ("purchase", "error")], "X1 string, X2 string, X3 string")
    return evaluate(user_events(spark, sf_dir), task_of(RISE_REPORT), CAL, cands)


# -- SQL surface ------------------------------------------------------------------------------------------------------------


@query("sql_udf_ticks", "SELECT event_id, (CAST(ts AS DATE) - DATE '1970-01-01') + 1 AS k_day, ((CAST(ts AS DATE) - DATE '1970-01-01') + 3) // 7 + 1 AS k_week, (year(ts) - 1970) * 12 + month(ts) AS k_month, CAST(floor(epoch(ts) / 3600) AS BIGINT) + 1 AS k_hour FROM events")
def sql_udf_ticks(spark, sf_dir):
    register_tick_functions(spark)
    raw_events(spark, sf_dir).createOrReplaceTempView("grainmine_raw_events")
    return spark.sql("SELECT event_id, tick_day(ts) AS k_day, tick_week(ts) AS k_week, tick_month(ts) AS k_month, tick_hour(ts) AS k_hour FROM grainmine_raw_events")


@query("udtf_match", f"WITH {EV} SELECT a.seq_id, a.event_id AS anchor, EXISTS (SELECT 1 FROM ev b WHERE b.etype = 'purchase' AND b.seq_id = a.seq_id AND b.ts >= a.ts AND b.event_id <> a.event_id AND b.k_bday - a.k_bday BETWEEN 0 AND 2) AS matched FROM ev a WHERE a.etype = 'signup'")
def udtf_match(spark, sf_dir):
    register_match_events(spark)
    ready = with_ticks(user_events(spark, sf_dir), CAL, ["b-day"])
    nfa.by_bucket(ready, ["b-day"], "signup", width_of(propagate(TWO_BDAYS, CAL))).createOrReplaceTempView("grainmine_ticked_events")
    spec = json.dumps({"skeleton": json.loads(TWO_BDAYS.to_json()), "types": {"X0": "signup", "X1": "purchase"}})
    return spark.sql(f"SELECT * FROM match_events('{spec}', TABLE(SELECT * FROM grainmine_ticked_events) PARTITION BY (seq_id, bucket) ORDER BY ts)")
