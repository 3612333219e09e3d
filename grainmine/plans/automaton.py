"""Clocked automata: states of a product of chains, clocks that hold the ticks of each chain's last event, guarded transitions.

A run reads batches of simultaneous events in time order.  A state is a place on every chain; a slot's transition moves
all chains that hold the slot at once.  Skipping is implicit: every configuration may stay.
"""

from __future__ import annotations

from bisect import bisect_left
from collections.abc import Iterable, Mapping, Sequence
from dataclasses import dataclass, field

from grainmine.plans.skeleton import Bound, Skeleton


@dataclass(frozen=True)
class Guard:
    """A Boolean condition over clock readings: comparisons ``("le", clock, k)`` and ``("ge", clock, k)``, ``("and" | "or", ...)``, ``("not", g)``, ``("true",)``.

    A clock without a reading (an instant outside the granularity) fails every comparison.
    """

    term: tuple

    def holds(self, readings: Mapping) -> bool:
        return _holds(self.term, readings)

    @staticmethod
    def within(chain: int, bounds: Iterable[Bound]) -> tuple:
        return ("and", *(c for b in sorted(bounds) for c in (("ge", (chain, b.gran), b.lo), ("le", (chain, b.gran), b.hi))))


def _holds(term: tuple, readings: Mapping) -> bool:
    kind = term[0]
    if kind == "le" or kind == "ge":
        value = readings.get(term[1])
        return value is not None and (value <= term[2] if kind == "le" else value >= term[2])
    if kind == "and":
        return all(_holds(g, readings) for g in term[1:])
    if kind == "or":
        return any(_holds(g, readings) for g in term[1:])
    return kind == "true" or not _holds(term[1], readings)


@dataclass(frozen=True)
class Transition:
    source: tuple
    target: tuple
    symbol: object
    resets: frozenset
    guard: Guard


@dataclass(frozen=True)
class ClockedAutomaton:
    start: tuple
    accept: tuple
    clocks: tuple
    transitions: tuple[Transition, ...]
    by_state: Mapping = field(init=False, repr=False, compare=False, hash=False)
    #: For each state, (place of a clock, its granularity, k) of the upper bounds that every way to acceptance still has to meet.
    needed: Mapping = field(init=False, repr=False, compare=False, hash=False)

    def __post_init__(self) -> None:
        table: dict = {}
        for t in self.transitions:
            table.setdefault(t.source, []).append(t)
        object.__setattr__(self, "by_state", table)
        place = {c: i for i, c in enumerate(self.clocks)}
        known: dict = {}
        object.__setattr__(self, "needed", {s: [(place[c], c[1], k) for c, k in (self._on_all_ways(s, known, ()) or {}).items()] for s in self.states})

    def _on_all_ways(self, state: tuple, known: dict, path: tuple) -> dict | None:
        """Upper bounds of the clocks' present readings common to all ways from a state; None where no way leads on.  A cycle promises nothing."""
        if state == self.accept or state in path:
            return {}
        if state not in known:
            ways = []
            for t in self.by_state.get(state, ()):
                later = self._on_all_ways(t.target, known, (*path, state))
                if later is not None:
                    own = _upper(t.guard.term)
                    ways.append({c: min(own.get(c, later.get(c)), later.get(c, own.get(c))) if c not in t.resets and c in later else own[c] for c in {*own, *(later.keys() - t.resets)}})
            known[state] = {c: max(w[c] for w in ways) for c in ways[0] if all(c in w for w in ways)} if ways else None
        return known[state]

    @property
    def states(self) -> set:
        return {self.start, self.accept} | {s for t in self.transitions for s in (t.source, t.target)}


def chain_automaton(chain: Sequence[str], arcs: Mapping, number: int = 0) -> ClockedAutomaton:
    """One chain: the root without a guard, every later slot guarded by its arc; every transition resets the chain's clocks."""
    grans = sorted({b.gran for pair in zip(chain, chain[1:], strict=False) for b in arcs[pair]})
    clocks = tuple((number, g) for g in grans)
    steps = []
    for i, slot in enumerate(chain):
        guard = Guard(("true",)) if i == 0 else Guard(Guard.within(number, arcs[chain[i - 1], slot]))
        steps.append(Transition((i,), (i + 1,), slot, frozenset(clocks), guard))
    return ClockedAutomaton((0,), (len(chain),), clocks, tuple(steps))


def product(parts: Sequence[ClockedAutomaton]) -> ClockedAutomaton:
    """Reachable part of the product: a symbol moves every part that knows it, and only when all of them can."""
    start = tuple(s for p in parts for s in p.start)
    steps: list[Transition] = []
    seen, queue = {start}, [start]
    while queue:
        state = queue.pop(0)
        symbols = dict.fromkeys(t.symbol for p in parts for t in p.transitions)
        for symbol in symbols:
            target, resets, guards, possible = list(state), frozenset(), [], True
            for i, p in enumerate(parts):
                own = [t for t in p.transitions if t.symbol == symbol]
                if not own:
                    continue
                step = next((t for t in own if t.source == (state[i],)), None)
                if step is None:
                    possible = False
                    break
                target[i] = step.target[0]
                resets |= step.resets
                guards.append(step.guard.term)
            if not possible:
                continue
            guard = Guard(guards[0] if len(guards) == 1 else ("and", *guards))
            steps.append(Transition(state, tuple(target), symbol, resets, guard))
            if tuple(target) not in seen:
                seen.add(tuple(target))
                queue.append(tuple(target))
    return ClockedAutomaton(start, tuple(s for p in parts for s in p.accept), tuple(c for p in parts for c in p.clocks), tuple(steps))


def of_skeleton(skeleton: Skeleton) -> ClockedAutomaton:
    return product([chain_automaton(c, skeleton.arcs, i) for i, c in enumerate(skeleton.chain_cover())])


def relabel(aut: ClockedAutomaton, types: Mapping) -> ClockedAutomaton:
    """Types in the place of slots; two slots may get one type."""
    steps = tuple(Transition(t.source, t.target, types[t.symbol], t.resets, t.guard) for t in aut.transitions)
    return ClockedAutomaton(aut.start, aut.accept, aut.clocks, steps)


@dataclass(frozen=True)
class Event:
    event_id: int
    ts: int
    etype: object
    ticks: tuple  # ((gran, tick or None), ...)


def run(aut: ClockedAutomaton, events: Sequence[Event], anchor: Event | None = None, stats: dict | None = None) -> bool:
    """Whether a run accepts.  With an anchor the first transition consumes exactly that event (anchored mode); else any event may start (occurs mode).

    ``events`` are in time order; simultaneous ones form a batch inside which a run may take several steps, each with
    an event that it has not used.
    """
    none = tuple((c, None) for c in aut.clocks)
    configs = {(aut.start, none)}
    at = 0
    if anchor is not None:
        configs = set(_step(aut, (aut.start, none), anchor))
        at = bisect_left(events, anchor.ts, key=lambda e: e.ts)
    most = len(configs)
    while configs and at < len(events):
        if any(s == aut.accept for s, _ in configs):
            break
        stop = at + 1
        while stop < len(events) and events[stop].ts == events[at].ts:
            stop += 1
        batch, at = [e for e in events[at:stop] if anchor is None or e.event_id != anchor.event_id], stop
        if len(batch) < 2:
            reached = {c for e in batch for config in configs for c in _step(aut, config, e)} | configs
        else:
            reached = _through(aut, configs, batch)
        now = dict(batch[0].ticks) if batch else {}
        configs = {c for c in reached if not _expired(aut, c, now)}
        most = max(most, len(configs))
    if stats is not None:
        stats["most"] = max(stats.get("most", 0), most)
        stats["runs"] = stats.get("runs", 0) + 1
    return any(s == aut.accept for s, _ in configs)


def _through(aut: ClockedAutomaton, configs: set, batch: list[Event]) -> set:
    """Configurations after simultaneous events, each of which a run may use once."""
    frontier = {(c, frozenset()) for c in configs}
    seen = set(frontier)
    while frontier:
        reached = set()
        for config, used in frontier:
            for e in batch:
                if e.event_id not in used:
                    reached |= {(c, used | {e.event_id}) for c in _step(aut, config, e)}
        frontier = reached - seen
        seen |= reached
    return {c for c, _ in seen}


def _step(aut: ClockedAutomaton, config: tuple, event: Event) -> list[tuple]:
    state, held = config
    out, ticks, readings = [], None, None
    for t in aut.by_state.get(state, ()):
        if t.symbol is not None and t.symbol != event.etype:
            continue
        if ticks is None:
            ticks = dict(event.ticks)
            readings = {c: ticks[c[1]] - v for c, v in held if v is not None and ticks.get(c[1]) is not None}
        if _holds(t.guard.term, readings):
            out.append((t.target, tuple((c, ticks.get(c[1]) if c in t.resets else v) for c, v in held)))
    return out


def _upper(term: tuple) -> dict:
    """Clocks that a conjunction bounds from above."""
    if term[0] == "le":
        return {term[1]: term[2]}
    if term[0] == "and":
        out: dict = {}
        for g in term[1:]:
            for c, k in _upper(g).items():
                out[c] = min(k, out.get(c, k))
        return out
    return {}


def _expired(aut: ClockedAutomaton, config: tuple, now: Mapping) -> bool:
    """No way on: an upper bound that every way needs has been passed (readings never fall)."""
    state, held = config
    for place, gran, k in aut.needed[state]:
        stored, tick = held[place][1], now.get(gran)
        if stored is not None and tick is not None and tick - stored > k:
            return True
    return False
