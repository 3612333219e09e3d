"""The SQL surface: scalar tick functions that Catalyst inlines, and a table function that matches a typed pattern."""

from __future__ import annotations

import json
from collections.abc import Iterator

from pyspark.sql import Row, SparkSession
from pyspark.sql.functions import udtf

from grainmine.plans.automaton import Event, of_skeleton, relabel, run
from grainmine.plans.skeleton import Skeleton

#: SQL bodies of the tick functions, with the same numbers as the Column forms.
TICK_FUNCTIONS = {
    "tick_day": "unix_date(to_date(ts)) + 1",
    "tick_week": "floor((unix_date(to_date(ts)) + 3) / 7) + 1",
    "tick_month": "(year(ts) - 1970) * 12 + month(ts)",
    "tick_hour": "unix_date(to_date(ts)) * 24L + hour(ts) + 1",
}


def register_tick_functions(spark: SparkSession) -> None:
    for name, body in TICK_FUNCTIONS.items():
        spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {name}(ts TIMESTAMP_NTZ) RETURNS BIGINT RETURN {body}")


@udtf(returnType="seq_id bigint, anchor bigint, matched boolean")
class MatchEvents:
    """match_events(spec, TABLE(events) PARTITION BY seq_id ORDER BY ts): every root occurrence and whether the typed pattern follows it.

    The spec is JSON with a skeleton and a type for each slot; the table carries the tick columns (k_day ...).  Over
    ``by_bucket`` rows, PARTITION BY (seq_id, bucket) splits long sequences by time: only rows marked ``anchors`` start there.
    """

    def __init__(self) -> None:
        self.spec: dict | None = None
        self.rows: list[Row] = []

    def eval(self, spec: str, row: Row) -> None:
        self.spec = self.spec or json.loads(spec)
        self.rows.append(row)

    def terminate(self) -> Iterator[tuple]:
        if self.spec is None:
            return
        skeleton = Skeleton.from_json(json.dumps(self.spec["skeleton"]))
        types = self.spec["types"]
        aut = relabel(of_skeleton(skeleton), types)
        grans = skeleton.grans()
        events = [Event(r["event_id"], r["ts"], r["etype"], tuple((g, r["k_" + g.replace("-", "")]) for g in grans)) for r in self.rows]
        events.sort(key=lambda e: (e.ts, e.event_id))
        starts = {r["event_id"] for r in self.rows if r["etype"] == types[skeleton.root] and ("anchors" not in r or r["anchors"])}
        for e in events:
            if e.event_id in starts:
                yield self.rows[0]["seq_id"], e.event_id, run(aut, events, e)


def register_match_events(spark: SparkSession) -> None:
    spark.udtf.register("match_events", MatchEvents)
