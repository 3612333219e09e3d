"""Calendar roots, type rules between slots, and sessions that refine a task from earlier results."""

from __future__ import annotations

from dataclasses import dataclass, field, replace

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from grainmine.functions.calendar import Calendar
from grainmine.operators.mine import Report, bounded_product, evaluate, mine
from grainmine.operators.match import above
from grainmine.plans.skeleton import MiningTask, Skeleton, TypeRule


def same(a: str, b: str) -> TypeRule:
    return TypeRule(a, b, True)


def differ(a: str, b: str) -> TypeRule:
    return TypeRule(a, b, False)


def with_calendar_root(events: DataFrame, cal: Calendar, gran: str, name: str) -> DataFrame:
    """The events and, in every sequence, a pseudo-event at the start of each tick that the sequence's own span of time touches.

    Its ids are negative, so they meet no event's; ids repeat across sequences, where an anchor is told by both.
    """
    ticks = cal.table(events.sparkSession, [gran]).groupBy("tick").agg(F.min("start").alias("start"), F.max("end").alias("end"))
    span = events.groupBy("seq_id").agg(F.min("ts").alias("low"), F.max("ts").alias("high"))
    # an equality on buckets as wide as the widest tick keeps the join from a nested loop: a tick that touches the span
    # starts in one of the span's buckets or in the one before
    widest = ticks.agg(F.max(F.date_diff("end", "start"))).first()[0]
    bucket = lambda ts: F.floor(F.unix_date(F.to_date(ts)) / ((widest or 0) + 1)).cast("int")
    ranges = span.withColumn("bucket", F.explode(F.sequence(bucket("low") - 1, bucket("high"))))
    made = ranges.join(F.broadcast(ticks.withColumn("bucket", bucket("start"))), "bucket").where((F.col("end") > F.col("low")) & (F.col("start") <= F.col("high")))
    roots = made.select("seq_id", (-F.col("tick")).alias("event_id"), F.col("start").alias("ts"), F.lit(name).alias("etype"))
    return events.select("seq_id", "event_id", "ts", "etype").unionByName(roots)


def tighter(new: Skeleton, old: Skeleton) -> bool:
    """Every arc of the old skeleton is in the new one with bounds that imply the old ones."""
    return new.slots[: len(old.slots)] == old.slots and all(arc in new.arcs and all(any(b.implies(o) for b in new.arcs[arc]) for o in bounds) for arc, bounds in old.arcs.items())


@dataclass
class Session:
    """A run of tasks that grow from simple to complex: a task whose bounds imply an earlier one starts from its solutions."""

    events: DataFrame
    cal: Calendar
    solved: list[tuple[MiningTask, DataFrame]] = field(default_factory=list)
    reused: int = 0

    def refine(self, task: MiningTask) -> DataFrame | None:
        base = self._base(task)
        if base is None:
            found, _ = mine(self.events, task, self.cal)
        else:
            self.reused += 1
            found = self._from(base, task)
        if found is not None:
            self.solved.append((task, found))
        return found

    def _base(self, task: MiningTask) -> tuple[MiningTask, DataFrame] | None:
        for old, found in reversed(self.solved):
            wider = all(set(task.allowed.get(s, ())) <= set(v) if s in task.allowed else False for s, v in old.allowed.items())
            if old.root_type == task.root_type and old.min_conf <= task.min_conf and wider and set(old.rules) <= set(task.rules) and tighter(task.skeleton, old.skeleton):
                return old, found
        return None

    def _from(self, base: tuple[MiningTask, DataFrame], task: MiningTask) -> DataFrame:
        """Old solutions are the only candidates of the old slots; new slots take every allowed type."""
        old, found = base
        cands = found.select(*old.skeleton.free)
        total = self.events.where(F.col("etype") == F.lit(task.root_type)).count()
        types = self.events.select("etype").distinct()
        for s in task.skeleton.free:
            if s not in cands.columns:
                own = types.select(F.col("etype").alias(s))
                cands = bounded_product(cands, own.where(F.col(s).isin(list(task.allowed[s]))) if s in task.allowed else own)
            elif s in task.allowed:
                cands = cands.where(F.col(s).isin(list(task.allowed[s])))
        return evaluate(self.events, task, self.cal, cands).where(above(F.col("n_match"), task.min_conf, total))


def with_report(events: DataFrame, task: MiningTask, cal: Calendar, rules: tuple[TypeRule, ...]) -> tuple[DataFrame | None, Report]:
    """A task under more type rules."""
    return mine(events, replace(task, rules=(*task.rules, *rules)), cal)
