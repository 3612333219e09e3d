import json
from datetime import datetime, timedelta
from fractions import Fraction

import pytest

from grainmine.operators.asof import next_after
from grainmine.operators.bitmap import shared_anchors, slot_bitmaps
from grainmine.operators.mine import Report, mine, stage_report
from grainmine.registry.core import CAL, RISE_REPORT, TWO_BDAYS
from grainmine.sources import panels
from grainmine.sources.events import user_events
from grainmine.sources.specs import read_holidays, read_tasks, write_report, write_solutions
from grainmine.sources.storage import write_bucketed

DAY0 = datetime(2024, 1, 1)


def test_specs_and_sinks(spark, sf, tmp_path):
    (tmp_path / "days.csv").write_text("day,name\n01-01,a\n12-25,b\nnot a day,c\n")
    assert read_holidays(spark, f"file://{tmp_path}/days.csv") == ["01-01", "12-25"]
    spec = {"name": "t", "root_type": "signup", "min_conf": "1/4", "slots": ["X0", "X1"], "arcs": [{"from": "X0", "to": "X1", "bounds": [{"lo": 0, "hi": 2, "gran": "b-day"}]}], "allowed": {"X1": ["view"]}}
    (tmp_path / "tasks.json").write_text(json.dumps(spec) + "\n")
    task = read_tasks(spark, f"file://{tmp_path}/tasks.json")["t"]
    assert task.skeleton.arcs == TWO_BDAYS.arcs and task.min_conf == Fraction(1, 4) and task.allowed == {"X1": ("view",)}
    found, report = mine(user_events(spark, sf), task, CAL)
    write_solutions(found, f"file://{tmp_path}/found")
    write_report(spark, report, f"file://{tmp_path}/report")
    assert spark.read.parquet(f"file://{tmp_path}/found").count() == found.count()
    assert spark.read.json(f"file://{tmp_path}/report").count() == len(report.stages) + 1
    write_bucketed(user_events(spark, sf), f"file://{tmp_path}/events")
    assert spark.read.parquet(f"file://{tmp_path}/events").count() == user_events(spark, sf).count()


def test_report_measures(spark):
    r = Report(n_anchor=10, n_dropped=4, stages=[(1, "X0,X1", "100", 20, 5, 0.5), (2, "X0,X1,X2", "1000", 30, 1, 1.5)])
    assert r.automata() == 300 and r.reduction() == [0.2, 0.03]
    total = stage_report(r, spark).where("stage = 0").first()
    assert (total["n_candidates"], total["n_frequent"], total["seconds"]) == (50, 6, 2.0)


@pytest.mark.parametrize("width", [3600, 86_400, 7 * 86_400])
def test_next_event_does_not_hang_on_the_bucket_width(spark, width):
    rows = [(s, 10 * s + i, DAY0 + timedelta(hours=h)) for s in (1, 2) for i, h in enumerate((0, 0, 5, 30, 200))]
    events = spark.createDataFrame(rows, "seq_id bigint, event_id bigint, ts timestamp_ntz")
    got = {r["anchor"]: r["next_id"] for r in next_after(events, events, width).collect()}
    assert got == {10 * s + i: n for s in (1, 2) for i, n in enumerate((10 * s + 2, 10 * s + 2, 10 * s + 3, 10 * s + 4, None))}


def test_bitmaps_count_shared_anchors(spark):
    rows = [(p, t) for p in range(1, 70_000, 7) for t in ("a", "b") if t == "a" or p % 3 == 0]
    bits = slot_bitmaps(spark.createDataFrame(rows, "place bigint, X1 string"), "X1")
    got = {(r["left"], r["right"]): r["n_shared"] for r in shared_anchors(bits, bits).collect()}
    a, b = (sum(t == x for _, t in rows) for x in "ab")
    assert got == {("a", "a"): a, ("a", "b"): b, ("b", "a"): b, ("b", "b"): b}


def test_scans_read_needed_columns_only(spark, sf):
    plan = panels.brand_panel(spark, sf, CAL)._jdf.queryExecution().executedPlan().toString()
    schemas = [x.split("ReadSchema: ")[1].split(">")[0] for x in plan.splitlines() if "ReadSchema" in x]
    assert schemas and all(s.count(":") <= 3 for s in schemas)


def test_annotated_once_or_for_each_stage(spark, sf):
    from grainmine.plans.skeleton import MiningTask

    task = MiningTask(RISE_REPORT, "signup", Fraction(1, 50), {"X3": ("purchase",)})
    a, b = (mine(user_events(spark, sf), task, CAL, fused_pass=f)[0] for f in (True, False))
    assert a.exceptAll(b).isEmpty() and b.exceptAll(a).isEmpty()


def test_censored_anchors_leave_the_denominator(spark, sf):
    from grainmine.plans.skeleton import MiningTask

    task = MiningTask(TWO_BDAYS, "signup", Fraction(0))
    whole, cut = (mine(user_events(spark, sf), task, CAL, censor_tail=c)[1].n_anchor for c in (False, True))
    assert 0 < cut < whole


def test_late_rows_are_counted(spark, tmp_path):
    """A row behind the watermark of an earlier batch is dropped and counted."""
    from grainmine.streaming import stream

    folder = tmp_path / "in"
    rows = [[(1, DAY0 + timedelta(days=3))], [(2, DAY0 + timedelta(days=3, hours=2))], [(3, DAY0), (4, DAY0 + timedelta(days=3, hours=1, minutes=30))]]
    for part in rows:
        spark.createDataFrame([(i, 7, "view", t) for i, t in part], "event_id bigint, seq_id bigint, etype string, at timestamp").coalesce(1).write.mode("append").parquet(f"file://{folder}")
    read = spark.readStream.schema("event_id bigint, seq_id bigint, etype string, at timestamp").option("maxFilesPerTrigger", 1).parquet(f"file://{folder}").withWatermark("at", "1 hour")
    out, late = stream.replay_counted(stream.hourly_counts(read))
    assert late == 1 and out.agg({"n": "sum"}).first()[0] <= 3


def test_matches_across_batches_by_shard(spark, tmp_path):
    """Anchors and followers that come in different batches; sequences share a state of their bucket, in few groups whatever their number."""
    from pyspark.sql import functions as F

    from grainmine.registry.core import CAL, FOUR_SIX
    from grainmine.streaming import stream

    folder, at = tmp_path / "in", lambda h: DAY0 + timedelta(days=1, hours=h)
    users = 3 * stream.SHARDS
    rows = [[(u, u, "A", at(1)) for u in range(users)] + [(5000, 0, "C", at(2))], [(1000 + u, u, "B", at(6)) for u in range(0, users, 2)], [(2000, 1, "A", at(8)), (3000, 1, "B", at(12))], [(4000, 0, "C", at(60))]]
    for part in rows:
        spark.createDataFrame(part, "event_id bigint, seq_id bigint, etype string, at timestamp").coalesce(1).write.mode("append").parquet(f"file://{folder}")
    read = spark.readStream.schema("event_id bigint, seq_id bigint, etype string, at timestamp").option("maxFilesPerTrigger", 1).parquet(f"file://{folder}").withWatermark("at", "1 hour").withColumn("ts", F.col("at").cast("timestamp_ntz"))
    before = spark.conf.get("spark.sql.streaming.stateStore.providerClass")
    spark.conf.set("spark.sql.streaming.stateStore.providerClass", stream.ROCKS)
    try:
        out = stream.match_stream(read, FOUR_SIX, {"X0": "A", "X1": "B"}, CAL)
        assert {"shard", "bucket"} <= set(out._jdf.queryExecution().analyzed().toString().replace("#", " ").replace(",", " ").split())
        got = sorted(tuple(r) for r in stream.replay(out).collect())
    finally:
        spark.conf.set("spark.sql.streaming.stateStore.providerClass", before)
    assert got == sorted([(u, u, u % 2 == 0) for u in range(users)] + [(1, 2000, True)])
