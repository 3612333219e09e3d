"""Set-at-a-time matching: all typed patterns of a skeleton in one chain of joins.

A slot's events meet the rows so far by an equality on ticks: the narrowest bound of few ticks offers each event to the
ticks it may follow.  Where all bounds are wide they meet in time buckets as wide as the horizon, an event in two at most.
Either way one sequence splits by time.  Slots join one after another.  A row keeps, of each slot with something still to decide, its instant, id
and the ticks that later arcs read; everything else is dropped and equal rows are merged at once.  A single undecided slot
keeps its earliest event per ticks: bounds only read ticks and order, so the earliest serves every later slot.
"""

from __future__ import annotations

from collections.abc import Mapping
from dataclasses import dataclass
from fractions import Fraction

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from grainmine.functions.calendar import Calendar, seconds_of, with_ticks
from grainmine.plans.propagate import DerivedNetwork
from grainmine.plans.skeleton import Bound, MiningTask, Skeleton, TypeRule

#: A bound of up to so many ticks becomes an equality, with the events offered once for each.
KEY_TICKS = 32


def tick_key(gran: str) -> str:
    return "k_" + gran.replace("-", "")


@dataclass(frozen=True)
class Plan:
    """What the joins of one (projected) skeleton need: order, bounds between slots, what each slot must keep and until when."""

    skeleton: Skeleton
    window: Mapping[str, tuple[Bound, ...]]  # root bounds, given and derived
    distinct: frozenset  # pairs of slots that one event could fill

    @staticmethod
    def of(skeleton: Skeleton, net: DerivedNetwork) -> Plan:
        root, order = skeleton.root, skeleton.order()
        window = {s: tuple(sorted({*skeleton.arcs.get((root, s), ()), *net.bounds(root, s)})) for s in order[1:]}
        apart = {(a, b) for a, b in net.pairs() if any(x.lo > 0 for x in net.bounds(a, b))}
        pairs = frozenset((a, b) for i, a in enumerate(order) for b in order[i + 1 :] if a != root and (a, b) not in apart)
        return Plan(skeleton, window, pairs)

    def grans(self) -> list[str]:
        return sorted({*self.skeleton.grans(), *(b.gran for v in self.window.values() for b in v)})


def bucket_of(ts: Column, width: int) -> Column:
    return F.floor(seconds_of(ts) / width).cast("bigint")


def anchors_of(events: DataFrame, root_type, width: int) -> DataFrame:
    return events.where(F.col("etype") == F.lit(root_type)).withColumn("bucket", bucket_of(F.col("ts"), width))


#: Anchors that one task numbers.
NUMBERED_AT_ONCE = 50_000


def with_places(anchors: DataFrame, n: int) -> DataFrame:
    """``anchors``, about ``n`` of them, with a whole number of each (seq_id, event_id) in ``place``, for ``supports_of_places``."""
    parts = n // NUMBERED_AT_ONCE + 1
    part = F.pmod(F.xxhash64("seq_id", "event_id"), F.lit(parts).cast("bigint"))
    rank = F.dense_rank().over(Window.partitionBy(part).orderBy("seq_id", "event_id"))
    return anchors.withColumn("place", (rank - 1).cast("bigint") * parts + part)


def width_of(net: DerivedNetwork) -> int:
    return max(net.horizon(), 86_400)


def prepare(events: DataFrame, cal: Calendar, plan: Plan) -> DataFrame:
    return with_ticks(events, cal, plan.grans())


def key_bound(window: tuple[Bound, ...], into: Mapping[str, frozenset]) -> tuple[str | None, Bound] | None:
    """The bound of the fewest ticks and the slot it comes from (None: the root)."""
    options = [(b.hi - b.lo, "", None, b) for b in window] + [(b.hi - b.lo, a, a, b) for a, v in into.items() for b in v]
    if not options:
        return None
    ticks, _, source, bound = min(options, key=lambda o: (o[0], o[1], o[3]))
    return (source, bound) if ticks < KEY_TICKS else None


def offered(rows: DataFrame, tick: Column, bound: Bound) -> DataFrame:
    """Rows once for each tick that the bound lets them follow, in ``meet``; rows outside the granularity go."""
    one = tick - bound.lo
    return rows.where(tick.isNotNull()).withColumn("meet", one if bound.lo == bound.hi else F.explode(F.sequence(tick - bound.hi, one)))


#: Rows of a table of types or typings that is broadcast (a few dozen bytes each); a longer one is shuffled.
BROADCAST_ROWS = 200_000


def only(rows: DataFrame, table: DataFrame, columns: list[str], most: int | None = None) -> DataFrame:
    """Rows whose columns stand in the table, which is broadcast only where it is short; it is counted unless ``most`` rows, which it never exceeds, are few."""
    short = most is not None and most <= BROADCAST_ROWS or table.limit(BROADCAST_ROWS + 1).count() <= BROADCAST_ROWS
    return rows.join(F.broadcast(table) if short else table, columns, "left_semi")


def slot_column(slot: str, what: str) -> str:
    return f"{slot}_{what}"


def witnesses(events: DataFrame, slot: str, grans: list[str], types: DataFrame | None, allowed: tuple | None, most: int | None = None) -> DataFrame:
    """Events under a slot's names, those of its types only."""
    if allowed is not None:
        events = events.where(F.col("etype").isin(list(allowed)))
    rows = events.select("seq_id", F.col("event_id").alias(slot_column(slot, "id")), F.col("ts").alias(slot_column(slot, "ts")), F.col("etype").alias(slot), *(F.col(tick_key(g)).alias(slot_column(slot, tick_key(g))) for g in grans))
    return only(rows, types.select(slot).distinct(), [slot], most) if types is not None else rows


def _reads_one_tick(plan: Plan, slot: str, into: Mapping[str, frozenset], key: tuple[str | None, Bound]) -> bool:
    """Whether one bound from one slot decides a slot: other bounds follow from it, and no other event than that slot's could be meant twice."""
    source, bound = key
    own = set(into) == {source} and set(into[source]) == {bound} and (plan.skeleton.root, slot) not in plan.skeleton.arcs
    return own and any(b.lo > 0 for b in plan.window[slot]) and all(a == source for a, s in plan.distinct if s == slot)


def match_types(anchors: DataFrame, events: DataFrame, plan: Plan, width: int, allowed: Mapping[str, tuple] | None = None, candidates: DataFrame | None = None, rules: tuple[TypeRule, ...] = (), keep_events: bool = False, n_candidates: int | None = None) -> DataFrame:
    """(seq_id, anchor, one column a free slot): the distinct typings that each anchor's matches have.

    ``anchors`` and ``events`` carry tick columns, anchors their bucket of ``width`` seconds; ``candidates`` restricts to tuples over some or all slots;
    ``n_candidates`` is their number, where it is known.
    ``keep_events`` returns the matches themselves, with each slot's event id, and merges nothing.
    Anchors with a ``place`` give (place, one column a free slot), where rows repeat: ``supports_of_places`` merges them.
    """
    skeleton, root = plan.skeleton, plan.skeleton.root
    order = skeleton.order()
    allowed = allowed or {}
    root_grans = sorted({b.gran for v in plan.window.values() for b in v})
    own_place = ["place"] if "place" in anchors.columns and not keep_events else []
    state = anchors.select("seq_id", "bucket", F.col("event_id").alias("anchor"), F.col("ts").alias("anchor_ts"), *(F.col(tick_key(g)).alias(f"anchor_{tick_key(g)}") for g in root_grans), *own_place)
    fixed = ["seq_id", "bucket", "anchor", "anchor_ts", *(f"anchor_{tick_key(g)}" for g in root_grans), *own_place]
    placed: list[str] = []
    earliest: str | None = ""  # the slot that the rows hold the earliest event of, if any
    for n, slot in enumerate(order[1:]):
        into = {a: v for (a, b), v in skeleton.arcs.items() if b == slot and a != root}
        later = order[n + 2 :]
        out_grans = sorted({b.gran for (a, b2), v in skeleton.arcs.items() if a == slot and b2 in later for b in v})
        needed = sorted({*(b.gran for b in plan.window[slot]), *(b.gran for v in into.values() for b in v), *out_grans})
        types = candidates.select(slot) if candidates is not None and slot in candidates.columns else None
        side = witnesses(events, slot, needed, types, allowed.get(slot), n_candidates)
        at = {k: F.col(slot_column(slot, k)) for k in ("ts", "id")}
        tick = lambda g, s=slot: F.col(slot_column(s, tick_key(g)))
        on = (at["ts"] >= F.col("anchor_ts")) & (at["id"] != F.col("anchor"))
        for b in plan.window[slot]:
            on &= b.satisfied(F.col("anchor_ts"), at["ts"], F.col(f"anchor_{tick_key(b.gran)}"), tick(b.gran))
        for a, bounds in into.items():
            for b in bounds:
                on &= b.satisfied(F.col(slot_column(a, "ts")), at["ts"], F.col(slot_column(a, tick_key(b.gran))), tick(b.gran))
        for a in placed:
            if (a, slot) in plan.distinct:
                on &= (F.col(a) != F.col(slot)) | (F.col(slot_column(a, "id")) != at["id"])
        for r in rules:
            other = r.b if r.a == slot else r.a if r.b == slot else None
            if other in placed:
                on &= (F.col(other) == F.col(slot)) == F.lit(r.same)
        key = key_bound(plan.window[slot], into)
        if not later and not keep_events and key and key[0] == earliest and _reads_one_tick(plan, slot, into, key):
            # the last slot reads one tick and the order: of each type the latest event of a tick stands for all
            source, bound = key
            side = offered(side, tick(bound.gran), bound).groupBy("seq_id", "meet", slot).agg(F.max(F.struct(slot_column(slot, "ts"), slot_column(slot, "id"))).alias("latest")).select("seq_id", "meet", slot, "latest.*")
            other = (F.col(source) != F.col(slot)) | (F.col(slot_column(source, "id")) != at["id"])
            state = state.withColumn("meet", F.col(slot_column(source, tick_key(bound.gran)))).join(side, ["seq_id", "meet"]).where((at["ts"] >= F.col(slot_column(source, "ts"))) & other).drop("meet")
            for r in rules:
                partner = r.b if r.a == slot else r.a if r.b == slot else None
                if partner in placed:
                    state = state.where((F.col(partner) == F.col(slot)) == F.lit(r.same))
        elif key:
            source, bound = key
            held = f"anchor_{tick_key(bound.gran)}" if source is None else slot_column(source, tick_key(bound.gran))
            state = state.withColumn("meet", F.col(held)).join(offered(side, tick(bound.gran), bound), ["seq_id", "meet"]).where(on).drop("meet")
        else:
            own = bucket_of(at["ts"], width)
            state = state.join(side.withColumn("bucket", F.explode(F.array(own, own - 1))), ["seq_id", "bucket"]).where(on)
        placed.append(slot)
        if candidates is not None and n and all(s in candidates.columns for s in placed):
            state = only(state, candidates.select(*placed).distinct(), placed, n_candidates)
        if keep_events:
            continue
        open_slots = {}
        for s in placed:
            arcs = [t for t in later if (s, t) in skeleton.arcs]
            clash = [t for t in later if (s, t) in plan.distinct]
            if arcs or clash:
                grans = sorted({b.gran for t in arcs for b in skeleton.arcs[s, t]})
                open_slots[s] = ([slot_column(s, tick_key(g)) for g in grans], set(clash) <= set(arcs))
        ticks = [c for cols, _ in open_slots.values() for c in cols]
        if not later:
            state = state.select("place", *placed) if own_place else state.select("seq_id", "anchor", *placed).distinct()
        elif len(open_slots) == 1 and next(iter(open_slots.values()))[1]:
            s = next(iter(open_slots))
            earliest = s
            first = F.min(F.struct(slot_column(s, "ts"), slot_column(s, "id"))).alias("first_event")
            state = state.groupBy(*fixed, *placed, *ticks).agg(first).select(*fixed, *placed, *ticks, "first_event.*")
        else:
            earliest = ""
            own = [slot_column(s, k) for s in open_slots for k in ("ts", "id")]
            state = state.select(*fixed, *placed, *ticks, *own).distinct()
    if keep_events:
        return state.select("seq_id", "anchor", "anchor_ts", *placed, *(slot_column(s, k) for s in placed for k in ("id", "ts")))
    return state


def above(count: Column, conf: Fraction, total: int) -> Column:
    """count > conf * total, in whole numbers."""
    return count * conf.denominator > F.lit(conf.numerator * total)


def supports(matches: DataFrame, slots: list[str]) -> DataFrame:
    """Anchors of each typing; ``matches`` are distinct per anchor."""
    return matches.groupBy(*slots).agg(F.count("*").alias("n_match"))


def supports_of_places(matches: DataFrame, slots: list[str]) -> DataFrame:
    """``supports`` of (place, slots) rows that may repeat: 64 anchors are the bits of one number, so rows merge before they are dealt out."""
    bit = F.expr("shiftleft(1L, cast(place & 63 as int))")
    words = matches.select(*slots, F.shiftright("place", 6).alias("word"), bit.alias("bit")).groupBy(*slots, "word").agg(F.bit_or("bit").alias("bits"))
    return words.groupBy(*slots).agg(F.sum(F.bit_count("bits")).cast("bigint").alias("n_match"))


def frequencies(events: DataFrame, cal: Calendar, task: MiningTask, net: DerivedNetwork) -> DataFrame:
    """n_match, n_anchor and freq of every typing that occurs, without a threshold."""
    plan = Plan.of(task.skeleton, net)
    ready = prepare(events, cal, plan)
    width = width_of(net)
    anchors = anchors_of(ready, task.root_type, width)
    total = anchors.count()
    slots = list(task.skeleton.free)
    found = supports(match_types(anchors, ready, plan, width, task.allowed, rules=task.rules), slots)
    return found.select(*slots, "n_match", F.lit(total).cast("bigint").alias("n_anchor"), F.round(F.col("n_match") / F.lit(max(total, 1)), 6).alias("freq"))
