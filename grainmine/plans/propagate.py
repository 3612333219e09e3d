"""Implicit bounds: path consistency within each granularity, conversion between granularities, until nothing changes."""

from __future__ import annotations

from dataclasses import dataclass, field

import numpy as np
from pyspark.sql import DataFrame, SparkSession

from grainmine.functions.calendar import Calendar, common_refinement, covers
from grainmine.plans.skeleton import Bound, Skeleton

INF = np.int64(1 << 40)


def tighten(upper: np.ndarray) -> np.ndarray:
    """All-pairs shortest paths of an upper-bound matrix (tick of column minus tick of row): one min-plus sweep a middle slot."""
    out = upper.copy()
    for k in range(len(out)):
        out = np.minimum(out, out[:, k : k + 1] + out[k : k + 1, :])
    return np.where(out > INF // 2, INF, out)


class Lines(dict):
    """Tick lines of a calendar's granularities, each built when it is first needed."""

    def __init__(self, cal: Calendar) -> None:
        self.cal = cal

    def __missing__(self, gran: str) -> TickLine:
        self[gran] = line = TickLine(self.cal.spans(gran))
        return line

    def convert(self, lo: int, hi: int | None, source: str, target: str) -> tuple[int | None, int | None]:
        a, b = self.cal[source].width, self.cal[target].width
        fixed = convert_fixed(lo, hi, a, b) if a and b else None
        return fixed or convert(lo, hi, self[source], self[target])


class TickLine:
    """Where the ticks of a granularity begin and end in the calendar's range."""

    def __init__(self, spans) -> None:
        tick, start, end = spans
        order = np.argsort(tick, kind="stable")
        tick, start, end = tick[order], start[order], end[order]
        first = np.flatnonzero(np.r_[True, np.diff(tick) != 0]) if len(tick) else tick
        self.start = start[first]
        self.end = np.maximum.reduceat(end, first) if len(tick) else end
        self.n = len(first)
        self.tick = tick[first]

    def begun(self, at: np.ndarray) -> np.ndarray:
        """Number of ticks that have begun at these seconds."""
        return np.searchsorted(self.start, at, side="right")


def convert_fixed(lo: int, hi: int | None, width: int, target: int) -> tuple[int | None, int | None] | None:
    """Conversion between widths of which one divides the other; None for other pairs (weeks begin on Mondays, so they divide into days)."""
    if width % target == 0:
        r = width // target
        return (max(0, (lo - 1) * r + 1) if lo else 0), None if hi is None else (hi + 1) * r - 1
    if target % width == 0:
        r = target // width
        return lo // r, None if hi is None else -(-hi // r)
    return None


def convert(lo: int, hi: int | None, source: TickLine, target: TickLine) -> tuple[int | None, int | None]:
    """Implied bounds of the target's tick difference, by the widest and the narrowest case on the calendar; None where the range of the calendar is too short to tell."""
    low = high = None
    if hi is not None and hi < source.n:
        last = source.end[hi:] - 1
        first = source.start[: source.n - hi]
        high = int((target.begun(last) - target.begun(first)).max())
    if lo < source.n:
        first = source.start[lo:]
        last = source.end[: source.n - lo] - 1
        low = max(0, int((target.begun(first) - target.begun(last)).min()))
    return low, high


@dataclass
class DerivedNetwork:
    """Per granularity, the upper bounds on tick differences of ordered pairs; unknown ones are INF."""

    skeleton: Skeleton
    upper: dict[str, np.ndarray]
    rounds: int
    reason: str | None
    cal: Calendar = field(repr=False)

    @property
    def inconsistent(self) -> bool:
        return self.reason is not None

    def bounds(self, a: str, b: str) -> list[Bound]:
        """All bounds of a pair with a directed path, one a granularity."""
        i, j = self.skeleton.slots.index(a), self.skeleton.slots.index(b)
        if b not in self.skeleton.reachability()[a]:
            return []
        return [Bound(max(0, -int(m[j, i])), int(m[i, j]), g) for g, m in sorted(self.upper.items()) if m[i, j] < INF and m[i, j] >= max(0, -int(m[j, i]))]

    def pairs(self) -> list[tuple[str, str]]:
        reach = self.skeleton.reachability()
        return [(a, b) for a in self.skeleton.order() for b in self.skeleton.order() if b in reach[a] and self.bounds(a, b)]

    def project(self, slots: tuple[str, ...]) -> Skeleton | None:
        """The slots with every original or derived bound between them; None if the root does not reach them all."""
        arcs = {(a, b): frozenset(self.bounds(a, b)) for a, b in self.pairs() if a in slots and b in slots}
        try:
            return Skeleton(tuple(s for s in self.skeleton.slots if s in slots), arcs)
        except ValueError:
            return None

    def full(self) -> Skeleton:
        return self.project(self.skeleton.slots) or self.skeleton

    def horizon(self) -> int:
        """Seconds after an anchor within which all slots of a match lie."""
        widest = 0
        for slot in self.skeleton.free:
            reach = []
            for b in self.bounds(self.skeleton.root, slot):
                if self.cal[b.gran].width:
                    reach.append((b.hi + 1) * self.cal[b.gran].width)
                    continue
                line = TickLine(self.cal.spans(b.gran))
                if b.hi < line.n:
                    reach.append(int((line.end[b.hi :] - line.start[: line.n - b.hi]).max()))
            if not reach:
                raise ValueError(f"slot {slot} has no bound to the root")
            widest = max(widest, min(reach))
        return widest

    def frame(self, spark: SparkSession) -> DataFrame:
        """(gran, src, dst, lo, hi, origin) of every bound."""
        given = {(a, b, x) for (a, b), v in self.skeleton.arcs.items() for x in v}
        rows = [(x.gran, a, b, x.lo, x.hi, "given" if (a, b, x) in given else "derived") for a, b in self.pairs() for x in self.bounds(a, b)]
        return spark.createDataFrame(rows, "gran string, src string, dst string, lo bigint, hi bigint, origin string")


def slot_spans(skeleton: Skeleton, slot: str, cal: Calendar):
    """Spans of a slot's own granularity: the refinement of all incident ones."""
    names = [g for g in skeleton.incident(slot) if not cal[g].width]  # the others cover everything
    return common_refinement(cal, names) if names else cal.spans("day")


def propagate(skeleton: Skeleton, cal: Calendar, extra_grans: tuple[str, ...] = ()) -> DerivedNetwork:
    """Sound, not complete: an empty bound proves inconsistency, no empty bound proves nothing."""
    grans = sorted({*skeleton.grans(), *extra_grans})
    n = len(skeleton.slots)
    at = {s: i for i, s in enumerate(skeleton.slots)}
    reach = skeleton.reachability()
    upper = {g: np.where(np.eye(n, dtype=bool), np.int64(0), INF) for g in grans}
    for (a, b), bounds in skeleton.arcs.items():
        for x in bounds:
            m = upper[x.gran]
            m[at[a], at[b]] = min(m[at[a], at[b]], x.hi)
            m[at[b], at[a]] = min(m[at[b], at[a]], -x.lo)
    own = {s: slot_spans(skeleton, s, cal) for s in skeleton.slots}
    lines = Lines(cal)
    # a granularity of equal ticks without gaps covers everything
    spans = {g: None if cal[g].width else cal.spans(g) for g in grans}
    holds = {(s, g): spans[g] is None or covers(spans[g], own[s]) for s in skeleton.slots for g in grans}
    for s in skeleton.slots:
        if len(own[s][0]) == 0:
            return DerivedNetwork(skeleton, upper, 0, f"no instant suits slot {s}", cal)
    rounds = 0
    while True:
        rounds += 1
        for g in grans:
            upper[g] = tighten(upper[g])
            if (np.diag(upper[g]) < 0).any():
                return DerivedNetwork(skeleton, upper, rounds, f"empty bound in {g}", cal)
        changed = False
        for g in grans:
            for a in skeleton.slots:
                for b in reach[a]:
                    i, j = at[a], at[b]
                    hi = int(upper[g][i, j]) if upper[g][i, j] < INF else None
                    if hi is None and upper[g][j, i] >= INF:
                        continue
                    lo = max(0, -int(upper[g][j, i])) if upper[g][j, i] < INF else 0
                    if hi is not None and hi < lo:
                        return DerivedNetwork(skeleton, upper, rounds, f"empty bound in {g} on {a}, {b}", cal)
                    for h in grans:
                        if h == g or not (holds[a, h] and holds[b, h]):
                            continue
                        low, high = lines.convert(lo, hi, g, h)
                        m = upper[h]
                        if high is not None and high < m[i, j]:
                            m[i, j] = high
                            changed = True
                        if low is not None and hi is not None and -low < m[j, i]:
                            m[j, i] = -low
                            changed = True
        if not changed:
            return DerivedNetwork(skeleton, upper, rounds, None, cal)


def subchains(net: DerivedNetwork, k: int) -> list[tuple[str, ...]]:
    """Root and k slots on one root-to-sink path, connected by derived bounds."""
    found = []
    for path in net.skeleton.paths():
        for mask in range(1, 1 << (len(path) - 1)):
            if mask.bit_count() == k:
                pick = (path[0], *(s for i, s in enumerate(path[1:]) if mask >> i & 1))
                if pick not in found and net.project(pick) is not None:
                    found.append(pick)
    return sorted(found, key=lambda p: [net.skeleton.slots.index(s) for s in p])
