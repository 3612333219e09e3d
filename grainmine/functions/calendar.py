"""Granularities: partial functions from instants to ticks, as Column arithmetic or as a small calendar table.

Ticks are positive in calendar order from an origin; an instant outside every tick has tick NULL.  Instants are
TIMESTAMP_NTZ and are read in wall-clock fields, so results do not depend on the session zone.
"""

from __future__ import annotations

from collections.abc import Callable, Iterable
from dataclasses import dataclass, field
from datetime import date, datetime, timedelta

import numpy as np
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

DAY = 86_400
EPOCH = date(1970, 1, 1)
CAL_SCHEMA = "gran string, tick bigint, start timestamp_ntz, end timestamp_ntz"
#: Seconds of the units that have a fixed length.
FIXED = {"second": 1, "minute": 60, "hour": 3600, "day": DAY, "week": 7 * DAY}
#: Month-days without work.
HOLIDAYS = ("01-01", "07-04", "12-25")


def seconds_of(ts: Column) -> Column:
    """Wall-clock seconds since 1970, whatever the session zone."""
    return F.unix_date(F.to_date(ts)).cast("bigint") * DAY + F.hour(ts) * 3600 + F.minute(ts) * 60 + F.second(ts)


@dataclass(frozen=True)
class Granularity:
    """``column`` maps an instant to its tick; ``spans`` gives (tick, start, end) in seconds within a range of seconds.

    ``by_day`` holds tables of day-aligned ticks: first day and the tick of each day, 0 where there is none.
    """

    name: str
    column: Callable[[Column], Column] | None
    spans: Callable[[int, int], tuple[np.ndarray, np.ndarray, np.ndarray]] = field(repr=False, compare=False)
    by_day: tuple[int, np.ndarray] | None = field(default=None, repr=False, compare=False)
    rows: tuple = field(default=(), repr=False, compare=False)
    width: int | None = None  # seconds of every tick, where all are equal and none is missing

    @property
    def key(self) -> str:
        return "k_" + self.name.replace("-", "")

    @staticmethod
    def regular(name: str, unit: str, origin: date = EPOCH) -> Granularity:
        """Second to week by division, months, quarters and years by calendar fields; tick 1 holds the origin (weeks start on Monday)."""
        if unit in FIXED:
            width = FIXED[unit]
            zero = (origin - EPOCH).days * DAY
            if unit == "week":
                zero -= origin.weekday() * DAY

            def spans(lo: int, hi: int):
                k = np.arange((lo - zero) // width, (hi - 1 - zero) // width + 1)
                return k + 1, zero + k * width, zero + (k + 1) * width

            return Granularity(name, lambda ts: F.floor((seconds_of(ts) - zero) / width).cast("bigint") + 1, spans, width=width)
        months = {"month": 1, "quarter": 3, "year": 12}[unit]
        first = origin.year * 12 + origin.month - 1
        first -= first % months

        def month_spans(lo: int, hi: int):
            k = np.arange((_month_index(lo) - first) // months, (_month_index(hi - 1) - first) // months + 1)
            edge = np.array([_month_start(first + int(i) * months) for i in [*k, k[-1] + 1]])
            return k + 1, edge[:-1], edge[1:]

        return Granularity(name, lambda ts: F.floor((F.year(ts) * 12 + F.month(ts) - 1 - first) / months).cast("bigint") + 1, month_spans)

    @staticmethod
    def of_days(name: str, first_day: date, ticks: np.ndarray) -> Granularity:
        """Day-aligned ticks, 0 where a day is in none."""
        start = (first_day - EPOCH).days
        ticks = np.asarray(ticks, np.int64)

        def spans(lo: int, hi: int):
            day = np.flatnonzero(ticks) + start
            day = day[(day * DAY < hi) & ((day + 1) * DAY > lo)]
            own = ticks[day - start]
            cut = np.flatnonzero(np.r_[True, (np.diff(own) != 0) | (np.diff(day) != 1)]) if len(day) else day
            stop = np.r_[cut[1:], len(day)] - 1 if len(day) else day
            return own[cut], day[cut] * DAY, (day[stop] + 1) * DAY

        return Granularity(name, None, spans, (start, ticks))

    @staticmethod
    def periodic(name: str, pattern: Iterable[int], period: int, origin: date = EPOCH) -> Granularity:
        """Days ``pattern`` of every ``period`` days from the origin are one tick each, numbered through."""
        pattern = sorted(set(pattern))
        zero = (origin - EPOCH).days

        def column(ts: Column) -> Column:
            day = F.unix_date(F.to_date(ts)) - zero
            slot = F.lit(None).cast("bigint")
            for i, p in enumerate(pattern):
                slot = F.when(F.pmod(day, F.lit(period)) == p, F.lit(i)).otherwise(slot)
            return (F.floor(day / period) * len(pattern) + slot + 1).cast("bigint")

        def spans(lo: int, hi: int):
            day = np.arange(lo // DAY, (hi - 1) // DAY + 1)
            slot = np.full(period, -1)
            slot[pattern] = np.arange(len(pattern))
            own = slot[(day - zero) % period]
            day, own = day[own >= 0], own[own >= 0]
            return (day - zero) // period * len(pattern) + own + 1, day * DAY, (day + 1) * DAY

        return Granularity(name, column, spans)

    @staticmethod
    def from_table(name: str, df: DataFrame) -> Granularity:
        """From rows (tick, start, end), several a tick allowed; collected once, calendars are small."""
        rows = sorted((r["start"], r["end"], r["tick"]) for r in df.select("tick", "start", "end").collect())
        sec = lambda t: int((t - datetime(1970, 1, 1)).total_seconds())
        tick, start, end = (np.array(x, np.int64) for x in zip(*((k, sec(a), sec(b)) for a, b, k in rows), strict=True)) if rows else (np.zeros(0, np.int64),) * 3

        def spans(lo: int, hi: int):
            own = (start < hi) & (end > lo)
            return tick[own], start[own], end[own]

        return Granularity(name, None, spans, None, tuple(zip(tick.tolist(), start.tolist(), end.tolist(), strict=True)))


def _month_index(second: int) -> int:
    d = EPOCH + timedelta(days=int(second) // DAY)
    return d.year * 12 + d.month - 1


def _month_start(index: int) -> int:
    return (date(index // 12, index % 12 + 1, 1) - EPOCH).days * DAY


class Calendar:
    """The granularities of a task over a range of days; ``holidays`` are month-days without work."""

    def __init__(self, start: date, end: date, holidays: Iterable[str] = HOLIDAYS, more: Iterable[Granularity] = ()) -> None:
        self.start, self.end = start, end
        day = [start + timedelta(days=i) for i in range((end - start).days + 1)]
        off = set(holidays)
        work = np.array([d.weekday() < 5 and f"{d:%m-%d}" not in off for d in day])
        dense = lambda key: _dense(np.where(work, key, -1))
        number = np.array([(d - EPOCH).days for d in day])
        made = [Granularity.regular(u, u) for u in ("second", "minute", "hour", "day", "week", "month", "quarter", "year")]
        made += [
            Granularity.of_days("b-day", start, dense(number)),
            Granularity.of_days("b-week", start, dense((number + 3) // 7)),
            Granularity.of_days("b-month", start, dense(np.array([d.year * 12 + d.month for d in day]))),
            Granularity.of_days("weekend", start, _dense(np.where(np.array([d.weekday() >= 5 for d in day]), (number + 3) // 7, -1))),
        ]
        self.grans = {g.name: g for g in [*made, *more]}
        self.lo, self.hi = (start - EPOCH).days * DAY, ((end - EPOCH).days + 1) * DAY

    def __getitem__(self, name: str) -> Granularity:
        return self.grans[name]

    def spans(self, name: str) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        return self.grans[name].spans(self.lo, self.hi)

    def table(self, spark: SparkSession, names: Iterable[str]) -> DataFrame:
        """CAL rows (gran, tick, start, end) of the granularities."""
        return self.frame(spark, {n: self.spans(n) for n in names})

    @staticmethod
    def frame(spark: SparkSession, spans: dict) -> DataFrame:
        at = lambda s: datetime(1970, 1, 1) + timedelta(seconds=int(s))
        rows = [(n, int(k), at(a), at(b)) for n, x in spans.items() for k, a, b in zip(*x, strict=True)]
        return spark.createDataFrame(rows, CAL_SCHEMA)

    def day_table(self, spark: SparkSession, names: Iterable[str]) -> DataFrame:
        """One row a day with a key column for each day-aligned table granularity; bounded by the days of the calendar."""
        names = list(names)
        columns = {}
        for n in names:
            start, ticks = self.grans[n].by_day
            columns[self.grans[n].key] = {start + i: int(k) for i, k in enumerate(ticks) if k}
        rows = [((EPOCH + timedelta(days=d)), *(c.get(d) for c in columns.values())) for d in sorted({d for c in columns.values() for d in c})]
        return spark.createDataFrame(rows, ", ".join(["cal_day date", *(f"{k} bigint" for k in columns)]))


def _dense(key: np.ndarray) -> np.ndarray:
    """Ordinals from 1 in order of first appearance of non-negative keys; 0 for -1."""
    out = np.zeros(len(key), np.int64)
    own = key >= 0
    change = np.r_[True, np.diff(key[own]) != 0] if own.any() else np.zeros(0, bool)
    out[own] = np.cumsum(change)
    return out


def with_ticks(df: DataFrame, cal: Calendar, names: Iterable[str], ts: str = "ts") -> DataFrame:
    """``df`` with one key column a granularity: one projection, and one broadcast join for all tables by day."""
    names = list(dict.fromkeys(names))
    direct = [n for n in names if cal[n].column is not None]
    by_day = [n for n in names if cal[n].by_day is not None]
    by_row = [n for n in names if n not in direct and n not in by_day]
    df = df.select("*", *(cal[n].column(F.col(ts)).alias(cal[n].key) for n in direct))
    if by_day:
        table = cal.day_table(df.sparkSession, by_day)
        df = df.withColumn("cal_day", F.to_date(ts)).join(F.broadcast(table), "cal_day", "left").drop("cal_day")
    for n in by_row:
        table = _by_touched_day(df.sparkSession, cal[n])
        hit = (F.to_date(ts) == F.col("cal_day")) & (F.col(ts) >= F.col("cal_start")) & (F.col(ts) < F.col("cal_end"))
        df = df.join(F.broadcast(table), hit, "left").drop("cal_day", "cal_start", "cal_end")
    return df


def _by_touched_day(spark: SparkSession, gran: Granularity) -> DataFrame:
    """The intervals of a table granularity, once for each day they touch: the day is the join key, the bounds are residual."""
    at = lambda s: datetime(1970, 1, 1) + timedelta(seconds=int(s))
    rows = [(EPOCH + timedelta(days=d), at(a), at(b), int(k)) for k, a, b in gran.rows for d in range(a // DAY, (b - 1) // DAY + 1)]
    return spark.createDataFrame(rows, f"cal_day date, cal_start timestamp_ntz, cal_end timestamp_ntz, {gran.key} bigint")


def held_ticks(events: DataFrame, cal: Calendar, names: Iterable[str], ts: str = "ts") -> DataFrame:
    """CAL rows of the ticks that hold an event."""
    names = list(names)
    seen = with_ticks(events.select(ts), cal, names, ts)
    pairs = F.explode(F.array(*(F.struct(F.lit(n).alias("gran"), F.col(cal[n].key).alias("tick")) for n in names)))
    held = seen.select(*(cal[n].key for n in names)).distinct().select(pairs.alias("own")).select("own.*").where("tick is not null").distinct()
    return held.join(F.broadcast(cal.table(events.sparkSession, names)), ["gran", "tick"]).select("gran", "tick", "start", "end")


# -- relations between granularities, on CAL tables --------------------------------------------------------------


def validate_granularity(cal: DataFrame) -> DataFrame:
    """Violations per granularity: ticks that overlap or run back, and holes in the ordinals; no rows if valid."""
    ticks = cal.groupBy("gran", "tick").agg(F.min("start").alias("start"), F.max("end").alias("end"))
    w = Window.partitionBy("gran").orderBy("tick")
    before = ticks.select("gran", "tick", F.lag("tick").over(w).alias("last_tick"), F.lag("end").over(w).alias("last_end"), "start")
    kind = F.when(F.col("start") < F.col("last_end"), "order").when(F.col("tick") != F.col("last_tick") + 1, "hole")
    return before.select("gran", "tick", kind.alias("violation")).where("violation is not null")


def cover_tick(cal: DataFrame, fine: str, coarse: str) -> DataFrame:
    """(tick, covered_by) for every tick of ``fine``: the tick of ``coarse`` that holds all its intervals, else NULL."""
    a = cal.where(F.col("gran") == fine).select("tick", "start", "end")
    b = cal.where(F.col("gran") == coarse).select(F.col("tick").alias("c_tick"), F.col("start").alias("c_start"), F.col("end").alias("c_end"))
    joined = a.join(F.broadcast(b), (F.col("start") >= F.col("c_start")) & (F.col("end") <= F.col("c_end")), "left")
    one = (F.min("c_tick") == F.max("c_tick")) & (F.count("c_tick") == F.count("*"))
    return joined.groupBy("tick").agg(F.when(one, F.min("c_tick")).alias("covered_by"))


def is_finer(cal: DataFrame, fine: str, coarse: str) -> bool:
    """Every tick of ``fine`` lies inside one tick of ``coarse``."""
    return cover_tick(cal, fine, coarse).where("covered_by is null").isEmpty()


def granularity_order(cal: DataFrame, names: list[str]) -> DataFrame:
    """(fine, coarse) for all pairs of the names in finer-than relation, itself included."""
    a = cal.where(F.col("gran").isin(names)).select(F.col("gran").alias("fine"), "tick", "start", "end")
    b = cal.where(F.col("gran").isin(names)).select(F.col("gran").alias("coarse"), F.col("tick").alias("c_tick"), F.col("start").alias("c_start"), F.col("end").alias("c_end"))
    whole = a.groupBy("fine").agg(F.count_distinct("tick").alias("n"))
    inside = a.join(F.broadcast(b), (F.col("start") >= F.col("c_start")) & (F.col("end") <= F.col("c_end")))
    parts = a.groupBy("fine", "tick").agg(F.count("*").alias("parts"))
    held = inside.groupBy("fine", "coarse", "tick", "c_tick").agg(F.count("*").alias("held")).join(parts, ["fine", "tick"]).where("held = parts")
    covered = held.groupBy("fine", "coarse").agg(F.count_distinct("tick").alias("covered"))
    return covered.join(whole, "fine").where("covered = n").select("fine", "coarse")


def intersect(a, b):
    """Intersections of two lists of spans (tick, start, end), with the pair of ticks that made each."""
    out, i, j = [], 0, 0
    (ka, sa, ea), (kb, sb, eb) = a, b
    oa, ob = np.argsort(sa, kind="stable"), np.argsort(sb, kind="stable")
    while i < len(oa) and j < len(ob):
        x, y = oa[i], ob[j]
        lo, hi = max(sa[x], sb[y]), min(ea[x], eb[y])
        if lo < hi:
            out.append(((int(ka[x]), int(kb[y])), int(lo), int(hi)))
        if ea[x] <= eb[y]:
            i += 1
        else:
            j += 1
    return out


def common_refinement(cal: Calendar, names: Iterable[str]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Greatest lower bound: non-empty intersections of ticks, numbered in order."""
    names = list(names)
    own = cal.spans(names[0])
    for n in names[1:]:
        parts = intersect(own, cal.spans(n))
        ids: dict = {}
        tick = np.array([ids.setdefault(pair, len(ids) + 1) for pair, _, _ in parts], np.int64)
        own = tick, np.array([a for _, a, _ in parts], np.int64), np.array([b for _, _, b in parts], np.int64)
    order = np.argsort(own[1], kind="stable")
    return own[0][order], own[1][order], own[2][order]


def thinning_granularity(cal: Calendar, names: Iterable[str]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Union of the supports, cut at every boundary of every tick: what any of the granularities covers."""
    spans = [cal.spans(n) for n in names]
    edges = np.unique(np.concatenate([x for _, a, b in spans for x in (a, b)]))
    cover = np.zeros(len(edges), np.int64)
    for _, a, b in spans:
        np.add.at(cover, np.searchsorted(edges, a), 1)
        np.add.at(cover, np.searchsorted(edges, b), -1)
    held = np.flatnonzero(np.cumsum(cover)[:-1] > 0)
    return np.arange(1, len(held) + 1), edges[held], edges[held + 1]


def support(spans) -> tuple[np.ndarray, np.ndarray]:
    """Maximal intervals that the ticks cover."""
    _, a, b = spans
    if len(a) == 0:
        return a, b
    order = np.argsort(a, kind="stable")
    a, b = a[order], np.maximum.accumulate(b[order])
    cut = np.flatnonzero(np.r_[True, a[1:] > b[:-1]])
    return a[cut], b[np.r_[cut[1:] - 1, len(b) - 1]]


def covers(outer, inner) -> bool:
    """Whether the support of ``outer`` holds that of ``inner`` (both lists of spans)."""
    a, b = support(outer)
    x, y = support(inner)
    if len(x) == 0:
        return True
    at = np.searchsorted(a, x, side="right") - 1
    return bool(np.all(at >= 0) and np.all(y <= b[np.maximum(at, 0)]))
