"""The automaton engine: grouped kernels that run clocked automata over the events of a sequence and time bucket."""

from __future__ import annotations

from collections.abc import Iterator
from datetime import datetime

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from grainmine.operators.match import bucket_of, tick_key
from grainmine.plans.automaton import ClockedAutomaton, Event, of_skeleton, relabel, run
from grainmine.plans.skeleton import MiningTask, Skeleton


def as_events(table: pa.Table, grans: list[str]) -> list[Event]:
    """Rows in time order; simultaneous ones by id, which no result depends on."""
    columns = [table.column(c).to_pylist() for c in ("event_id", "ts", "etype", *(tick_key(g) for g in grans))]
    micros = lambda t: int((t - datetime(1970, 1, 1)).total_seconds() * 1_000_000) if isinstance(t, datetime) else t
    rows = [Event(i, micros(t), e, tuple(zip(grans, k, strict=True))) for i, t, e, *k in zip(*columns, strict=True)]
    return sorted(rows, key=lambda e: (e.ts, e.event_id))


def by_bucket(events: DataFrame, grans: list[str], root_type, width: int) -> DataFrame:
    """Events of each bucket: its anchors, and all events of this bucket and the next as what may follow.

    A bucket is at least as wide as the horizon, so (seq_id, bucket) decides its anchors alone and one long sequence splits by time.
    """
    own = bucket_of(F.col("ts"), width)
    rows = events.select("seq_id", "event_id", "ts", "etype", *(tick_key(g) for g in grans), F.explode(F.array(own, own - 1)).alias("bucket"))
    return rows.withColumn("anchors", (F.col("etype") == F.lit(root_type)) & (bucket_of(F.col("ts"), width) == F.col("bucket")))


def accepting_anchors(events: DataFrame, task: MiningTask, typings: list[dict], width: int) -> DataFrame:
    """(typing number, anchor) for every root occurrence from which the typed automaton, tied to it, accepts."""
    grans = task.skeleton.grans()
    slots = list(task.skeleton.free)
    base = of_skeleton(task.skeleton)
    root = task.skeleton.root
    automata = [relabel(base, {root: task.root_type, **{s: t[s] for s in slots}}) for t in typings]

    def accepted(rows: list[Event], starts: set) -> list[tuple[int, int]]:
        return [(n, e.event_id) for e in rows if e.event_id in starts for n, aut in enumerate(automata) if run(aut, rows, e)]

    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        """Buckets one after another as the rows come; only the one at hand is held."""
        last, rows, starts, hits = None, [], set(), []
        for batch in batches:
            ts = batch.column("ts").cast(pa.timestamp("us")).cast(pa.int64()).to_pylist()
            columns = [batch.column(c).to_pylist() for c in ("seq_id", "bucket", "event_id", "etype", "anchors", *(tick_key(g) for g in grans))]
            for t, seq, bucket, i, kind, start, *k in zip(ts, *columns, strict=True):
                if (seq, bucket) != last:
                    hits += accepted(rows, starts) if starts else []
                    last, rows, starts = (seq, bucket), [], set()
                rows.append(Event(i, t, kind, tuple(zip(grans, k, strict=True))))
                if start:
                    starts.add(i)
            yield found_batch(hits)
            hits = []
        yield found_batch(accepted(rows, starts))

    dealt = by_bucket(events, grans, task.root_type, width).repartition("seq_id", "bucket").sortWithinPartitions("seq_id", "bucket", "ts", "event_id")
    return dealt.mapInArrow(kernel, "typing bigint, anchor bigint")


def found_batch(hits: list[tuple[int, int]]) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([pa.array([h[i] for h in hits], pa.int64()) for i in (0, 1)], ["typing", "anchor"])


#: Typings that one run of automata takes; every task holds all of them.
MAX_TYPINGS = 100_000


def count_accepting(events: DataFrame, task: MiningTask, candidates: DataFrame, width: int) -> DataFrame:
    """Supports of at most ``MAX_TYPINGS`` candidate typings, one automaton a typing and anchor; longer lists are refused."""
    slots = list(task.skeleton.free)
    typings = [r.asDict() for r in candidates.select(*slots).distinct().orderBy(*slots).limit(MAX_TYPINGS + 1).collect()]
    if len(typings) > MAX_TYPINGS:
        raise ValueError(f"more than {MAX_TYPINGS} typings for the automata; deal the list in parts or use the joins")
    found = accepting_anchors(events, task, typings, width).groupBy("typing").agg(F.count("*").alias("n_match"))
    kind = candidates.schema
    names = events.sparkSession.createDataFrame([(n, *(t[s] for s in slots)) for n, t in enumerate(typings)], "typing bigint, " + ", ".join(f"`{s}` {kind[s].dataType.simpleString()}" for s in slots))
    return found.join(F.broadcast(names), "typing").select(*slots, "n_match")


def occurs(events: DataFrame, skeleton: Skeleton, types: dict, width: int) -> DataFrame:
    """(seq_id, occurs): whether the typed pattern occurs anywhere in each sequence (any event may start), bucket by bucket."""
    grans = skeleton.grans()
    aut = relabel(of_skeleton(skeleton), types)

    def kernel(key: tuple, table: pa.Table) -> pa.Table:
        return pa.table({"seq_id": pa.array([key[0].as_py()], pa.int64()), "occurs": [run(aut, as_events(table, grans))]})

    parts = by_bucket(events, grans, types[skeleton.root], width).groupBy("seq_id", "bucket").applyInArrow(kernel, "seq_id bigint, occurs boolean")
    return parts.groupBy("seq_id").agg(F.bool_or("occurs").alias("occurs"))


def configurations(events: DataFrame, task: MiningTask, types: dict, width: int) -> DataFrame:
    """(seq_id, bucket, runs, most): how many automata ran and the most configurations that one held."""
    grans = task.skeleton.grans()
    aut = relabel(of_skeleton(task.skeleton), {task.skeleton.root: task.root_type, **types})

    def kernel(key: tuple, table: pa.Table) -> pa.Table:
        rows, stats = as_events(table, grans), {}
        starts = {i for i, a in zip(table.column("event_id").to_pylist(), table.column("anchors").to_pylist(), strict=True) if a}
        for e in rows:
            if e.event_id in starts:
                run(aut, rows, e, stats)
        return pa.table({"seq_id": pa.array([key[0].as_py()], pa.int64()), "bucket": pa.array([key[1].as_py()], pa.int64()), "runs": pa.array([stats.get("runs", 0)], pa.int64()), "most": pa.array([stats.get("most", 0)], pa.int64())})

    return by_bucket(events, grans, task.root_type, width).groupBy("seq_id", "bucket").applyInArrow(kernel, "seq_id bigint, bucket bigint, runs bigint, most bigint")


def automaton_summary(skeleton: Skeleton) -> dict:
    aut: ClockedAutomaton = of_skeleton(skeleton)
    return {"chains": len(skeleton.chain_cover()), "states": len(aut.states), "clocks": len(aut.clocks), "transitions": len(aut.transitions)}
