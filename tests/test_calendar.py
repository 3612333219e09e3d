from datetime import date, datetime

import numpy as np
import pytest

from grainmine.functions import calendar as C
from grainmine.functions.calendar import Calendar, Granularity, with_ticks

YEAR = Calendar(date(2023, 12, 1), date(2024, 12, 31))


def ticks(spark, name, cal=YEAR, *days):
    df = spark.createDataFrame([(d,) for d in days], "ts timestamp_ntz")
    return [r[cal[name].key] for r in with_ticks(df, cal, [name]).orderBy("ts").collect()]


def test_working_days_have_gaps_and_dense_ordinals(spark):
    friday, saturday, monday, new_year, second = (datetime(2023, 12, 29), datetime(2023, 12, 30), datetime(2024, 1, 8), datetime(2024, 1, 1), datetime(2024, 1, 2))
    a, b, c, d, e = ticks(spark, "b-day", YEAR, friday, saturday, new_year, second, monday)
    assert b is None and c is None
    assert d - a == 1 and e - d == 4


def test_week_without_a_working_day_is_skipped(spark):
    cal = Calendar(date(2024, 1, 1), date(2024, 1, 31), holidays=[f"01-{d:02d}" for d in range(8, 13)])
    a, b, c = ticks(spark, "b-week", cal, datetime(2024, 1, 5), datetime(2024, 1, 10), datetime(2024, 1, 15))
    assert b is None and c - a == 1


def test_covering_ticks(spark):
    cal = YEAR.table(spark, ["week", "month", "day", "b-day"])
    weeks = [r["covered_by"] for r in C.cover_tick(cal, "week", "month").collect()]
    assert any(w is None for w in weeks) and any(w is not None for w in weeks)
    assert C.is_finer(cal, "day", "week") and C.is_finer(cal, "b-day", "week")
    assert not C.is_finer(cal, "week", "month") and not C.is_finer(cal, "day", "b-day")


def test_validation_finds_holes_and_disorder(spark):
    day = lambda d: datetime(2024, 1, d)
    rows = [("g", 1, day(1), day(2)), ("g", 3, day(3), day(4)), ("h", 1, day(5), day(6)), ("h", 2, day(2), day(3))]
    found = {(r["gran"], r["violation"]) for r in C.validate_granularity(spark.createDataFrame(rows, C.CAL_SCHEMA)).collect()}
    assert found == {("g", "hole"), ("h", "order")}
    assert C.validate_granularity(YEAR.table(spark, ["b-day", "month", "weekend"])).isEmpty()


def test_refinement_thinning_and_supports():
    own = C.common_refinement(YEAR, ["week", "b-day"])
    assert len(own[0]) == len(YEAR.spans("b-day")[0])
    assert C.covers(YEAR.spans("week"), YEAR.spans("b-day")) and not C.covers(YEAR.spans("b-day"), YEAR.spans("week"))
    tick, start, end = C.thinning_granularity(YEAR, ["b-day", "weekend"])
    assert (np.diff(tick) == 1).all() and (start[1:] >= end[:-1]).all()
    assert len(C.common_refinement(YEAR, ["weekend", "b-day"])[0]) == 0


def test_custom_and_periodic_granularities(spark):
    shifts = spark.createDataFrame([(1, datetime(2024, 1, 2, 6), datetime(2024, 1, 2, 14)), (2, datetime(2024, 1, 2, 22), datetime(2024, 1, 3, 6)), (2, datetime(2024, 1, 3, 8), datetime(2024, 1, 3, 9))], "tick bigint, start timestamp_ntz, end timestamp_ntz")
    gran = Granularity.from_table("shift", shifts)
    cal = Calendar(date(2024, 1, 1), date(2024, 1, 31), more=[gran, Granularity.periodic("mwf", (0, 2, 4), 7, date(2024, 1, 1))])
    assert ticks(spark, "shift", cal, datetime(2024, 1, 2, 7), datetime(2024, 1, 2, 15), datetime(2024, 1, 3, 5), datetime(2024, 1, 3, 8, 30)) == [1, None, 2, 2]
    assert ticks(spark, "mwf", cal, datetime(2024, 1, 1), datetime(2024, 1, 2), datetime(2024, 1, 3), datetime(2024, 1, 8)) == [1, None, 2, 4]
    assert [tuple(map(int, x)) for x in zip(*cal.spans("mwf"), strict=True)][:2][1][0] == 2


@pytest.mark.parametrize("unit", ["hour", "day", "week", "month", "quarter", "year"])
def test_columns_agree_with_spans(spark, unit):
    tick, start, end = YEAR.spans(unit)
    at = [datetime(1970, 1, 1) + C.timedelta(seconds=int(s)) for s in start[:40]]
    last = [datetime(1970, 1, 1) + C.timedelta(seconds=int(s) - 1) for s in end[:40]]
    assert ticks(spark, unit, YEAR, *at) == tick[:40].tolist()
    assert ticks(spark, unit, YEAR, *last) == tick[:40].tolist()
