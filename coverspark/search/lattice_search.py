"""Searches over the pattern lattice with any counter.

A counter is asked in batches; pattern sets and the heap stay in the searching
process, the data never does.  Every search returns the same set: all patterns
below the threshold whose parents all reach it.
"""

from __future__ import annotations

import heapq
from collections.abc import Iterable
from dataclasses import dataclass, field
from itertools import count

from pyspark.sql import DataFrame

from ..plans.counting import PatternCounter
from ..plans.lattice import Pattern, dominated_by, generalizations, layer, parents
from ..plans.spec import Share, monotone


@dataclass
class SearchStats:
    count_ops: int = 0  # patterns counted, each once
    rounds: int = 0  # batches asked
    inferred: int = 0  # statuses settled without a count


@dataclass
class Result:
    mups: dict[Pattern, float]
    counter: PatternCounter
    stats: SearchStats = field(default_factory=SearchStats)

    def frame(self) -> DataFrame:
        """(attributes as text, layer, coverage)."""
        w = self.counter.words
        kind = "long" if self.counter.exact else "double"
        rows = [(*w.show(p), layer(p), int(n) if kind == "long" else float(n)) for p, n in sorted(self.mups.items())]
        return self.counter.spark.createDataFrame(rows, ", ".join(f"{n} string" for n in w.names) + f", layer int, coverage {kind}")


class _Asked:
    """Memoised answers and what they imply.  With ``early`` the counter is
    asked for statuses only, which it may settle before a count is complete."""

    def __init__(self, counter: PatternCounter, tau: float | dict[int, int], early: bool = False):
        self.counter, self.tau, self.early, self.known, self.stats = counter, tau, early, {}, SearchStats()

    def _tau(self, p: Pattern) -> float:
        return self.tau[layer(p)] if isinstance(self.tau, dict) else self.tau

    def ask(self, patterns: Iterable[Pattern]) -> None:
        new = [p for p in dict.fromkeys(patterns) if p not in self.known]
        if not new:
            return
        if self.early:
            by: dict[float, list[Pattern]] = {}
            for p in new:
                by.setdefault(self._tau(p), []).append(p)
            for tau, some in by.items():
                self.known |= self.counter.status_batch(some, tau)
        else:
            self.known |= self.counter.count_batch(new)
        self.stats.count_ops += len(new)
        self.stats.rounds += 1

    def covered(self, p: Pattern) -> bool:
        return self.known[p] if self.early else self.known[p] >= self._tau(p)


def topdown(a: _Asked, max_layer: int) -> dict[Pattern, float]:
    """Level by level; a node is asked once all its parents are covered."""
    lat, found, level = a.counter.lattice, {}, [a.counter.lattice.root]
    depth = 0
    while level:
        a.ask(level)
        up = {p for p in level if a.covered(p)}
        found |= {p: a.known[p] for p in level if p not in up}
        depth += 1
        level = [c for p in up for c in lat.own_children(p) if all(q in up for q in parents(c))] if depth <= max_layer else []
    return found


#: leaves that a bottom-up search enumerates here; over more it refuses, and
#: ``frames.bottom_up_search`` keeps them in tables
MAX_LEAVES = 2_000_000


def bottomup(a: _Asked, max_layer: int) -> dict[Pattern, float]:
    """From all leaves upwards; parents of uncovered nodes are asked next."""
    from itertools import product

    if max_layer < len(a.counter.lattice.cards):
        raise ValueError("bottom-up starts at the leaves")
    if a.counter.lattice.leaves > MAX_LEAVES:
        raise ValueError(f"{a.counter.lattice.leaves} leaves: bottom-up enumerates at most {MAX_LEAVES}")
    level, low = [*product(*[range(c) for c in a.counter.lattice.cards])], []
    while level:
        a.ask(level)
        bad = [p for p in level if not a.covered(p)]
        low += bad
        level = [*dict.fromkeys(q for p in bad for q in parents(p))]
    return {p: a.known[p] for p in low if all(a.covered(q) for q in parents(p))}


def dive(a: _Asked, max_layer: int, batch: int = 1) -> dict[Pattern, float]:
    """Depth first, ``batch`` nodes of the stack at a time; an uncovered node is
    followed up to the maximal ones over it."""
    found: dict[Pattern, float] = {}
    stack = [a.counter.lattice.root]
    while stack:
        now: list[Pattern] = []
        while stack and len(now) < batch:
            p = stack.pop()
            if dominated_by(p, found.keys()):
                a.stats.inferred += 1
            else:
                now.append(p)
        a.ask(now)
        low = []
        for p in reversed(now):
            if not a.covered(p):
                low.append(p)
            elif layer(p) < max_layer:
                stack += reversed(a.counter.lattice.own_children(p))
        _climb(a, low, found, set())
    return found


def _climb(a: _Asked, starts: list[Pattern], found: dict[Pattern, float], known_up: set[Pattern], themselves: bool = True) -> list[Pattern]:
    """Adds every maximal uncovered pattern over the uncovered ``starts``,
    these included if ``themselves``; returns the covered nodes met.  A layer
    is asked at a time; parents known to be covered are not asked."""
    level, seen, met, first = [*dict.fromkeys(starts)], set(starts), [], set(starts)
    while level:
        over = [q for p in level for q in parents(p)]
        a.stats.inferred += sum(q in known_up and q not in a.known for q in over)
        a.ask(q for q in over if q not in known_up)
        above = []
        for p in level:
            low = []
            for q in parents(p):
                if q in known_up or a.covered(q):
                    met.append(q)
                else:
                    low.append(q)
            if not low and (themselves or p not in first):
                found[p] = a.known[p]
            for q in low:
                if q not in seen:
                    seen.add(q)
                    above.append(q)
        level = above
    return met


def priority(a: _Asked, max_layer: int, wp: float, wc: float, batch: int, complete: bool = True) -> dict[Pattern, float]:
    """Best score first, ``batch`` patterns to a round.

    Patterns that a known covered pattern implies are expanded without being
    counted; patterns under a found maximal one are dropped.  A batch holds no
    pattern that dominates another of it, since one answer could settle both;
    one set aside for that comes back in the next round.
    ``complete=False`` drops implied patterns unexpanded and starts a climb at
    the parents, which loses answers; it is there to measure how many.
    """
    lat, found, up = a.counter.lattice, {}, set()
    order = count()

    def score(p: Pattern) -> float:
        n, c = lat.degree(p)
        return -(wp * n + wc * c)

    heap = [(score(lat.root), next(order), lat.root)]
    queued = {lat.root}

    def settle(p: Pattern) -> None:
        for g in generalizations(p):
            up.add(g)

    def expand(p: Pattern) -> None:
        if layer(p) < max_layer:
            for c in lat.own_children(p):
                if c not in queued:
                    queued.add(c)
                    heapq.heappush(heap, (score(c), next(order), c))

    while heap:
        now: list[Pattern] = []
        chosen: set[Pattern] = set()
        over: set[Pattern] = set()  # what is more general than a chosen one
        aside = []
        while heap and len(now) < batch:
            s, k, p = heapq.heappop(heap)
            if dominated_by(p, found.keys()):
                a.stats.inferred += 1
            elif p in up:
                if p not in a.known:
                    a.stats.inferred += 1
                if complete:
                    expand(p)
            elif batch > 1 and (p in over or any(g in chosen for g in generalizations(p))):
                aside.append((s, k, p))
            else:
                now.append(p)
                if batch > 1:
                    chosen.add(p)
                    over.update(generalizations(p))
        for item in aside:
            heapq.heappush(heap, item)
        a.ask(now)
        for p in now:
            if a.covered(p):
                settle(p)
                expand(p)
        low = [p for p in now if not a.covered(p) and not dominated_by(p, found.keys())]
        for q in _climb(a, low, found, up, complete):
            settle(q)
    return found


def exhaustive(a: _Asked, max_layer: int) -> dict[Pattern, float]:
    """The definition, on every node; the only one for thresholds that fall with depth."""
    a.ask(p for p in a.counter.lattice.all_patterns() if layer(p) <= max_layer)
    return {p: n for p, n in a.known.items() if not a.covered(p) and all(a.covered(q) for q in parents(p))}


def find_mups(counter: PatternCounter, tau: float | Share | dict[int, int], method: str = "priority", batch: int = 1, wp: float = 1.0, wc: float = 0.0, max_layer: int | None = None, early: bool = False) -> Result:
    """All maximal uncovered patterns (of at most ``max_layer`` bound slots).
    With ``early`` statuses are settled by :meth:`status_batch`, which stops a
    count that cannot reach the threshold; the answers are counted at the end.

    ``tau`` may be one threshold, a share of the join's rows, or one per layer; the pruning searches refuse
    thresholds that fall with the layer, under which a covered pattern may have
    an uncovered parent.
    """
    if isinstance(tau, Share):
        tau = tau.of(int(counter.count_batch([counter.lattice.root])[counter.lattice.root]))
    if isinstance(tau, dict) and method != "exhaustive" and not monotone(tau):
        raise ValueError("thresholds that fall with depth break pruning: use method='exhaustive'")
    a = _Asked(counter, tau, early)
    depth = len(counter.lattice.cards) if max_layer is None else max_layer
    if method in ("priority", "priority_incomplete"):
        found = priority(a, depth, wp, wc, batch, method == "priority")
    elif method == "dive":
        found = dive(a, depth, batch)
    else:
        found = {"topdown": topdown, "bottomup": bottomup, "exhaustive": exhaustive}[method](a, depth)
    return Result(counter.count_batch(found) if early else found, counter, a.stats)
