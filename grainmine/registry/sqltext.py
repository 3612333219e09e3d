"""SQL of the other engine for the same questions: the calendar, the event views, self-joins of a pattern."""

from __future__ import annotations

from grainmine.functions.calendar import HOLIDAYS
from grainmine.plans.skeleton import Skeleton

FIRST_DAY, LAST_DAY = "1994-12-01", "2024-06-30"


def calendar_ctes(first: str = FIRST_DAY, last: str = LAST_DAY) -> str:
    off = ", ".join(f"'{h}'" for h in HOLIDAYS)
    return f"""
cal_days AS (
  SELECT CAST(d AS DATE) AS cal_day, isodow(d) < 6 AND strftime(d, '%m-%d') NOT IN ({off}) AS works, isodow(d) > 5 AS free_day
  FROM generate_series(TIMESTAMP '{first}', TIMESTAMP '{last}', INTERVAL 1 DAY) s(d)),
cal AS (
  SELECT cal_day,
    CASE WHEN works THEN row_number() OVER (PARTITION BY works ORDER BY cal_day) END AS k_bday,
    CASE WHEN works THEN dense_rank() OVER (PARTITION BY works ORDER BY date_trunc('week', cal_day)) END AS k_bweek,
    CASE WHEN works THEN dense_rank() OVER (PARTITION BY works ORDER BY date_trunc('month', cal_day)) END AS k_bmonth,
    CASE WHEN free_day THEN dense_rank() OVER (PARTITION BY free_day ORDER BY date_trunc('week', cal_day)) END AS k_weekend
  FROM cal_days)"""


def ticked(view: str) -> str:
    """A view of events with the tick columns of all granularities."""
    day = "(CAST(ts AS DATE) - DATE '1970-01-01')"
    return f"""
ev AS (
  SELECT seq_id, event_id, ts, etype, {day} + 1 AS k_day, ({day} + 3) // 7 + 1 AS k_week, {day} * 24 + hour(ts) + 1 AS k_hour,
    (year(ts) - 1970) * 12 + month(ts) AS k_month, k_bday, k_bweek, k_bmonth, k_weekend
  FROM ({view}) v LEFT JOIN cal ON cal_day = CAST(ts AS DATE))"""


USER_EVENTS = "SELECT user_id AS seq_id, min(event_id) AS event_id, ts, event_type AS etype FROM events WHERE ts IS NOT NULL AND event_type IS NOT NULL GROUP BY user_id, ts, event_type"
ORDER_EVENTS = "SELECT o_custkey AS seq_id, min(o_orderkey) AS event_id, o_orderdate AS ts, o_orderpriority AS etype FROM orders GROUP BY o_custkey, o_orderdate, o_orderpriority"


def class_sql(before: str = "before") -> str:
    change = f"100 * (cents - {before})"
    return f"CASE WHEN {change} <= -5 * {before} THEN 1 WHEN {change} <= -3 * {before} THEN 2 WHEN {change} < 0 THEN 3 WHEN {change} = 0 THEN 4 WHEN {change} < 3 * {before} THEN 5 WHEN {change} < 5 * {before} THEN 6 ELSE 7 END"


def panel_ctes(name: str, prices: str) -> str:
    """CTEs up to ``name``: (instrument, ts, k_bday, etype)."""
    return f"""
{name}_daily AS (
  SELECT instrument, CAST(day AS TIMESTAMP) AS ts, k_bday, (2 * sum(CAST(round(price * 100) AS BIGINT)) + count(*)) // (2 * count(*)) AS cents
  FROM ({prices}) p JOIN cal ON cal_day = day WHERE k_bday IS NOT NULL GROUP BY instrument, day, k_bday),
{name}_moved AS (SELECT *, lag(cents) OVER (PARTITION BY instrument ORDER BY k_bday) AS before FROM {name}_daily),
{name} AS (
  SELECT instrument, ts, k_bday, instrument || ':' || CAST({class_sql()} AS VARCHAR) AS etype
  FROM {name}_moved WHERE before IS NOT NULL AND before <> 0)"""


BRAND_PRICES = "SELECT p_brand AS instrument, CAST(l_shipdate AS DATE) AS day, l_extendedprice AS price FROM lineitem JOIN part ON l_partkey = p_partkey"
NATION_PRICES = "SELECT 'n' || CAST(c_nationkey AS VARCHAR) || '/' || c_mktsegment AS instrument, CAST(o_orderdate AS DATE) AS day, o_totalprice AS price FROM orders JOIN customer ON o_custkey = c_custkey"
PRIORITY_PRICES = "SELECT o_orderpriority AS instrument, CAST(o_orderdate AS DATE) AS day, o_totalprice AS price FROM orders"


def key(gran: str) -> str:
    return "k_" + gran.replace("-", "")


def pattern_joins(skeleton: Skeleton, root_type: str, allowed: dict | None = None, root_filter: str = "") -> str:
    """FROM and WHERE of a self-join: one alias a slot, all arcs, distinct events."""
    order = skeleton.order()
    root = order[0]
    where = [f"{root}.etype = '{root_type}'"] + ([root_filter] if root_filter else [])
    for slot, types in (allowed or {}).items():
        where.append(f"{slot}.etype IN ({', '.join(repr(t) for t in types)})")
    for (a, b), bounds in skeleton.arcs.items():
        where.append(f"{a}.ts <= {b}.ts")
        where += [f"{b}.{key(x.gran)} - {a}.{key(x.gran)} BETWEEN {x.lo} AND {x.hi}" for x in bounds]
    where += [f"{a}.event_id <> {b}.event_id" for i, a in enumerate(order) for b in order[i + 1 :]]
    where += [f"{root}.seq_id = {s}.seq_id" for s in order[1:]]
    return f"FROM {', '.join(f'ev {s}' for s in order)} WHERE {' AND '.join(where)}"


def supports_sql(skeleton: Skeleton, root_type: str, allowed: dict | None = None, extra: str = "") -> str:
    free = skeleton.order()[1:]
    free = [s for s in skeleton.slots if s in free]
    names = ", ".join(f"{s}.etype AS {s}" for s in free)
    return f"SELECT {names}, count(DISTINCT {skeleton.root}.event_id) AS n_match {pattern_joins(skeleton, root_type, allowed)} {extra} GROUP BY {', '.join(f'{s}.etype' for s in free)}"


def mined_sql(ctes: str, skeleton: Skeleton, root_type: str, num: int, den: int, allowed: dict | None = None) -> str:
    """Typings whose support exceeds num/den of the root occurrences."""
    return f"WITH {ctes}, sup AS ({supports_sql(skeleton, root_type, allowed)}) SELECT * FROM sup WHERE n_match * {den} > {num} * (SELECT count(*) FROM ev WHERE etype = '{root_type}')"


def values_sql(names: list[str], rows: list[tuple]) -> str:
    """Literal rows under names."""
    show = lambda v: "NULL" if v is None else f"'{v}'" if isinstance(v, str) else str(v).lower() if isinstance(v, bool) else f"CAST({v} AS BIGINT)"
    return f"SELECT * FROM (VALUES {', '.join('(' + ', '.join(map(show, r)) + ')' for r in rows)}) v({', '.join(names)})"


#: Instants of the orders table; the calendar queries work on the ticks that hold an order.
ORDER_DAYS = "SELECT DISTINCT CAST(o_orderdate AS DATE) AS day FROM orders WHERE o_orderdate IS NOT NULL"


def held_ctes(grans: list[str]) -> str:
    """``days`` of every tick of the granularities (gran, tick, cal_day), and ``held``: of the ticks only that some order falls into."""
    day = "(cal_day - DATE '1970-01-01')"
    tick = {"day": f"{day} + 1", "week": f"({day} + 3) // 7 + 1", "month": "(year(cal_day) - 1970) * 12 + month(cal_day)"}
    days = " UNION ALL ".join(f"SELECT '{g}' AS gran, CAST({tick.get(g, key(g))} AS BIGINT) AS tick, cal_day FROM cal" for g in grans)
    return f"{calendar_ctes()}, days AS (SELECT * FROM ({days}) WHERE tick IS NOT NULL), held AS (SELECT * FROM days WHERE (gran, tick) IN (SELECT (gran, tick) FROM days JOIN ({ORDER_DAYS}) o ON o.day = cal_day))"


def cover_sql(fine: str, coarse: str) -> str:
    """The tick of ``coarse`` that holds all days of a tick of ``fine``, else NULL."""
    return f"WITH {held_ctes([fine, coarse])} SELECT a.tick, CASE WHEN count(b.tick) = count(*) AND min(b.tick) = max(b.tick) THEN min(b.tick) END AS covered_by FROM held a LEFT JOIN held b ON b.gran = '{coarse}' AND a.cal_day = b.cal_day WHERE a.gran = '{fine}' GROUP BY a.tick"


def order_sql(grans: list[str]) -> str:
    """(fine, coarse, n_ticks) where every held tick of the finer lies in one of the coarser."""
    return f"WITH {held_ctes(grans)}, names AS (SELECT DISTINCT gran FROM held), t AS (SELECT a.gran AS fine, n.gran AS coarse, a.tick, count(b.tick) = count(*) AND min(b.tick) = max(b.tick) AS inside FROM held a CROSS JOIN names n LEFT JOIN held b ON b.gran = n.gran AND a.cal_day = b.cal_day GROUP BY ALL) SELECT fine, coarse, count(*) AS n_ticks FROM t GROUP BY fine, coarse HAVING bool_and(inside)"


def implied_sql(ctes: str, names: list[str], rows: list[tuple], root_type: str, days: int) -> str:
    """Literal bounds (gran, src, dst, lo, hi, ...), each with the pairs of a root occurrence and a later event of its sequence, at most so many days on, that it allows."""
    pairs = f"p AS (SELECT {', '.join(f'b.{key(g)} - a.{key(g)} AS {key(g)}' for g in dict.fromkeys(r[0] for r in rows))} FROM ev a JOIN ev b ON a.seq_id = b.seq_id AND b.ts >= a.ts AND b.event_id <> a.event_id AND b.ts <= a.ts + INTERVAL {days} DAY WHERE a.etype = '{root_type}')"
    show = lambda v: f"'{v}'" if isinstance(v, str) else f"CAST({v} AS BIGINT)"
    one = [f"SELECT {', '.join(f'{show(v)} AS {n}' for v, n in zip(r, names, strict=True))}, (SELECT count(*) FROM p WHERE {key(r[0])} BETWEEN {r[3]} AND {r[4]}) AS n_pairs" for r in rows]
    return f"WITH {ctes}, {pairs} {' UNION ALL '.join(one)}"
