"""Bounds in granularities, rooted event skeletons, mining tasks; all of them small driver-side values."""

from __future__ import annotations

import json
import random
from collections.abc import Iterable, Mapping
from dataclasses import dataclass, field
from fractions import Fraction
from functools import reduce

from pyspark.sql import Column
from pyspark.sql import functions as F


@dataclass(frozen=True, order=True)
class Bound:
    """The second tick minus the first lies in [lo, hi] of a granularity; both ticks exist and time does not run back."""

    lo: int
    hi: int
    gran: str

    def __post_init__(self) -> None:
        if self.lo < 0 or self.hi < self.lo:
            raise ValueError(f"not a bound: {self}")

    def satisfied(self, t1: Column, t2: Column, k1: Column, k2: Column) -> Column:
        """NULL ticks make it NULL, which no filter passes."""
        return (t1 <= t2) & (k2 - k1).between(self.lo, self.hi)

    def implies(self, other: Bound) -> bool:
        return self.gran == other.gran and other.lo <= self.lo and self.hi <= other.hi

    def meet(self, other: Bound) -> Bound | None:
        """Both at once in one granularity; None when nothing is left."""
        if self.gran != other.gran:
            raise ValueError("bounds of two granularities do not meet")
        lo, hi = max(self.lo, other.lo), min(self.hi, other.hi)
        return Bound(lo, hi, self.gran) if lo <= hi else None

    def then(self, other: Bound) -> Bound:
        if self.gran != other.gran:
            raise ValueError("bounds of two granularities do not add up")
        return Bound(self.lo + other.lo, self.hi + other.hi, self.gran)


def satisfied_all(bounds: Iterable[Bound], t1: Column, t2: Column, tick1, tick2) -> Column:
    """All bounds of an arc; ``tick1(gran)`` and ``tick2(gran)`` give the tick columns."""
    return reduce(lambda x, y: x & y, [b.satisfied(t1, t2, tick1(b.gran), tick2(b.gran)) for b in bounds], t1 <= t2)


@dataclass(frozen=True)
class Skeleton:
    """Slots in order, arcs (from, to) to their bounds; a directed acyclic graph whose first slot reaches all."""

    slots: tuple[str, ...]
    arcs: Mapping[tuple[str, str], frozenset[Bound]] = field(hash=False)

    def __post_init__(self) -> None:
        self.validate()

    @property
    def root(self) -> str:
        return self.slots[0]

    @property
    def free(self) -> tuple[str, ...]:
        return self.slots[1:]

    def validate(self) -> None:
        if len(set(self.slots)) != len(self.slots):
            raise ValueError("a slot is listed twice")
        for a, b in self.arcs:
            if a not in self.slots or b not in self.slots:
                raise ValueError(f"unknown slot in arc {a} -> {b}")
        order = self.order()
        if order[0] != self.root or any(b == self.root for _, b in self.arcs):
            raise ValueError("the root has an incoming arc")
        reached = self.reachability()[self.root] | {self.root}
        if reached != set(self.slots):
            raise ValueError(f"the root does not reach {sorted(set(self.slots) - reached)}")

    def order(self) -> list[str]:
        """Slots such that every arc runs forward; ties in listed order."""
        left = {s: {a for a, b in self.arcs if b == s} for s in self.slots}
        out: list[str] = []
        while left:
            ready = next((s for s in self.slots if s in left and not left[s] - set(out)), None)
            if ready is None:
                raise ValueError("the arcs have a cycle")
            out.append(ready)
            del left[ready]
        return out

    def reachability(self) -> dict[str, set[str]]:
        reach: dict[str, set[str]] = {s: set() for s in self.slots}
        for s in reversed(self.order()):
            for a, b in self.arcs:
                if a == s:
                    reach[s] |= {b} | reach[b]
        return reach

    def grans(self) -> list[str]:
        return sorted({b.gran for bounds in self.arcs.values() for b in bounds})

    def incident(self, slot: str) -> list[str]:
        return sorted({b.gran for arc, bounds in self.arcs.items() if slot in arc for b in bounds})

    def paths(self) -> list[list[str]]:
        """Paths from the root to slots without outgoing arcs."""
        out: list[list[str]] = []

        def walk(path: list[str]) -> None:
            after = [b for a, b in self.arcs if a == path[-1]]
            if not after:
                out.append(path)
            for b in after:
                walk([*path, b])

        walk([self.root])
        return out

    def chain_cover(self) -> list[list[str]]:
        """The fewest root-to-sink paths that hold every arc (arcs may repeat): a minimum flow with one unit on each arc at least.

        Start from one path an arc and cancel: push back as much as the graph with spare units lets through.
        """
        arcs = list(self.arcs)
        flow = dict.fromkeys(arcs, 0)
        sinks = [s for s in self.slots if not any(a == s for a, _ in arcs)]
        into = {s: next(((a, b) for a, b in arcs if b == s), None) for s in self.slots}
        out_of = {s: next(((a, b) for a, b in arcs if a == s), None) for s in self.slots}
        for arc in arcs:
            flow[arc] += 1
            at = arc[0]
            while at != self.root:
                flow[into[at]] += 1
                at = into[at][0]
            at = arc[1]
            while at not in sinks:
                flow[out_of[at]] += 1
                at = out_of[at][1]
        while True:  # a root-to-sink walk in the residual graph whose units can be taken back
            seen, queue = {self.root: None}, [self.root]
            end = None
            while queue and end is None:
                s = queue.pop(0)
                if s in sinks:
                    end = s
                    break
                steps = [(b, (a, b), -1) for a, b in arcs if a == s and flow[a, b] > 1] + [(a, (a, b), 1) for a, b in arcs if b == s]
                for t, arc, d in steps:
                    if t not in seen:
                        seen[t] = (s, arc, d)
                        queue.append(t)
            if end is None:
                break
            while seen[end] is not None:
                end, arc, d = seen[end]
                flow[arc] += d
        chains = []
        while any(flow.values()):
            path = [self.root]
            while path[-1] not in sinks:
                arc = next(((a, b) for a, b in arcs if a == path[-1] and flow[a, b] > 0))
                flow[arc] -= 1
                path.append(arc[1])
            chains.append(path)
        return chains

    @staticmethod
    def parse(text: str) -> Skeleton:
        """``X0 -> X1: [1,1] b-day & [0,4] hour; X1 -> X2: ...``; the first slot named is the root."""
        slots: list[str] = []
        arcs: dict = {}
        for part in filter(None, map(str.strip, text.split(";"))):
            head, _, tail = part.partition(":")
            a, b = (x.strip() for x in head.split("->"))
            slots += [s for s in (a, b) if s not in slots]
            found = set()
            for bound in filter(None, map(str.strip, tail.split("&"))):
                box, _, gran = bound.partition("]")
                lo, hi = (int(x) for x in box.strip("[ ").split(","))
                found.add(Bound(lo, hi, gran.strip()))
            arcs[a, b] = frozenset(found)
        return Skeleton(tuple(slots), arcs)

    def to_json(self) -> str:
        arcs = [{"from": a, "to": b, "bounds": [[x.lo, x.hi, x.gran] for x in sorted(v)]} for (a, b), v in self.arcs.items()]
        return json.dumps({"slots": list(self.slots), "arcs": arcs})

    @staticmethod
    def from_json(text: str) -> Skeleton:
        spec = json.loads(text)
        return Skeleton(tuple(spec["slots"]), {(a["from"], a["to"]): frozenset(Bound(*b) for b in a["bounds"]) for a in spec["arcs"]})


@dataclass(frozen=True)
class TypedPattern:
    """A skeleton with a type for every slot."""

    skeleton: Skeleton
    types: Mapping[str, int | str] = field(hash=False)

    def is_match(self) -> Column:
        """Whether the events in the slots match, over columns ``<slot>_event_id``, ``_ts``, ``_etype`` and ``_k_<granularity>``.

        Slots hold different events of the given types; a null tick matches nothing.
        """
        slots = self.skeleton.slots
        tests = [F.col(f"{s}_etype") == F.lit(self.types[s]) for s in slots]
        tests += [F.col(f"{a}_event_id") != F.col(f"{b}_event_id") for i, a in enumerate(slots) for b in slots[i + 1 :]]
        for (a, b), bounds in self.skeleton.arcs.items():
            for x in sorted(bounds):
                tests.append(x.satisfied(F.col(f"{a}_ts"), F.col(f"{b}_ts"), tick_column(f"{a}_", x.gran), tick_column(f"{b}_", x.gran)))
        return F.coalesce(reduce(Column.__and__, tests), F.lit(False))


@dataclass(frozen=True)
class TypeRule:
    """Two slots must have the same type, or different ones."""

    a: str
    b: str
    same: bool


@dataclass(frozen=True)
class MiningTask:
    """What to look for: skeleton, root type, least share of root occurrences (exceeded strictly), allowed types of slots."""

    skeleton: Skeleton
    root_type: int | str
    min_conf: Fraction
    allowed: Mapping[str, tuple] = field(default_factory=dict, hash=False)
    rules: tuple[TypeRule, ...] = ()

    def __post_init__(self) -> None:
        object.__setattr__(self, "min_conf", Fraction(str(self.min_conf)))
        if not 0 <= self.min_conf <= 1:
            raise ValueError("the confidence lies in [0, 1]")

    def to_json(self) -> str:
        return json.dumps({"skeleton": json.loads(self.skeleton.to_json()), "root_type": self.root_type, "min_conf": str(self.min_conf), "allowed": {k: list(v) for k, v in self.allowed.items()}, "rules": [[r.a, r.b, r.same] for r in self.rules]})

    @staticmethod
    def from_json(text: str) -> MiningTask:
        spec = json.loads(text)
        return MiningTask(Skeleton.from_json(json.dumps(spec["skeleton"])), spec["root_type"], Fraction(spec["min_conf"]), {k: tuple(v) for k, v in spec.get("allowed", {}).items()}, tuple(TypeRule(*r) for r in spec.get("rules", ())))


def random_skeleton(seed: int, n: int, grans: Iterable[str], top: int = 100) -> Skeleton:
    """A rooted graph of n slots: every later slot hangs on an earlier one, some on two; bounds within 0..top."""
    rng = random.Random(seed)
    names = tuple(f"X{i}" for i in range(n))
    grans = list(grans)
    arcs: dict = {}
    for i in range(1, n):
        for j in {rng.randrange(i), *([rng.randrange(i)] if rng.random() < 0.3 else [])}:
            pair = sorted(rng.randint(0, top) for _ in range(2))
            arcs[names[j], names[i]] = frozenset({Bound(pair[0], pair[1], rng.choice(grans))})
    return Skeleton(names, arcs)


def tick_column(prefix: str, gran: str) -> Column:
    return F.col(f"{prefix}k_{gran.replace('-', '')}")
