"""The brute force that the staged search is held against, and runs over parts of a candidate list."""

from __future__ import annotations

from itertools import product
from math import prod

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from grainmine.functions.calendar import Calendar, with_ticks
from grainmine.operators.match import above, width_of
from grainmine.operators.mine import evaluate, mine
from grainmine.operators.nfa import accepting_anchors
from grainmine.plans.propagate import propagate
from grainmine.plans.skeleton import MiningTask
from grainmine.sources.storage import discard


def naive_candidates(task: MiningTask, n_types: int) -> int:
    return prod(len(task.allowed[s]) if s in task.allowed else n_types for s in task.skeleton.free)


def mine_naive(events: DataFrame, task: MiningTask, cal: Calendar) -> DataFrame:
    """Every typing over the types present, one automaton each at every root occurrence.  For small alphabets only: the list of typings is made on the driver."""
    types = [r["etype"] for r in events.select("etype").distinct().orderBy("etype").collect()]
    slots = list(task.skeleton.free)
    typings = [dict(zip(slots, t, strict=True)) for t in product(*(task.allowed.get(s, types) for s in slots))]
    ready = with_ticks(events, cal, task.skeleton.grans())
    total = events.where(F.col("etype") == F.lit(task.root_type)).count()
    found = accepting_anchors(ready, task, typings, width_of(propagate(task.skeleton, cal))).groupBy("typing").agg(F.count("*").alias("n_match"))
    kind = events.schema["etype"].dataType.simpleString()
    names = events.sparkSession.createDataFrame([(n, *t.values()) for n, t in enumerate(typings)], "typing bigint, " + ", ".join(f"`{s}` {kind}" for s in slots))
    return found.join(F.broadcast(names), "typing").where(above(F.col("n_match"), task.min_conf, total)).select(*slots, "n_match")


def part_of(candidates: DataFrame, part: int, parts: int = 8) -> DataFrame:
    """The first ``part`` of ``parts`` about equal shares of a candidate list, by a hash of its names, so nothing is sorted."""
    digits = F.substring(F.md5(F.concat_ws("|", *candidates.columns)), 1, 4)
    return candidates.where(F.conv(digits, 16, 10).cast("int") % parts < part)


def run_parts(events: DataFrame, task: MiningTask, cal: Calendar, candidates: DataFrame, parts: int = 8, engine: str = "join") -> list[tuple[int, int, float]]:
    """(candidates, frequent, seconds) for 1/parts, 2/parts ... of the list."""
    import time

    out = []
    for k in range(1, parts + 1):
        own = part_of(candidates, k, parts)
        began = time.time()
        total = events.where(F.col("etype") == F.lit(task.root_type)).count()
        found = evaluate(events, task, cal, own, engine).where(above(F.col("n_match"), task.min_conf, total)).count()
        out.append((own.count(), found, time.time() - began))
    return out


def sweep_alphabet(events: DataFrame, types: DataFrame, task: MiningTask, cal: Calendar, tops: list[int]) -> list[tuple[int, int]]:
    """(types, candidates over all stages) of the searches over the first so many types, from one search over the most of them.

    Its stages tell which of the nested alphabets have a candidate, so nothing is searched or made a second time.  ``types``
    are the dictionary (type_id, type_name), ids in name order from 0; the events hold the ids, so it is not read.
    """
    if not tops:
        return []
    _, report = mine(events.where(F.col("etype") < max(tops)), task, cal, steps={1, 2, 4}, nested=tops)
    if report.last_candidates is not None:
        discard(report.last_candidates)
    counts, alive = dict.fromkeys(tops, 0), set(tops)
    for by_level, least in report.nested:
        for top in alive:
            counts[top] += sum(n for level, n in by_level.items() if level <= top)
        alive = {top for top in alive if least is not None and least <= top}
    return [(top, counts[top]) for top in tops]


def ranked_types(types: DataFrame, top: int) -> DataFrame:
    """The first types of the dictionary by name, for sweeps over the size of the alphabet."""
    return types.withColumn("place", F.row_number().over(Window.partitionBy(F.lit(0)).orderBy("type_name"))).where(F.col("place") <= top).drop("place")
