"""Patterns: one slot per attribute, a code or unbound (-1)."""

from __future__ import annotations

from collections.abc import Iterable, Iterator
from dataclasses import dataclass
from functools import cached_property
from itertools import combinations, product
from math import prod

import numpy as np

X = -1
Pattern = tuple[int, ...]


def matches(p: Pattern, row: Pattern) -> bool:
    return all(a == X or a == b for a, b in zip(p, row))


def dominates(p: Pattern, q: Pattern) -> bool:
    """p is at least as general as q: every bound slot of p is bound alike in q."""
    return all(a == X or a == b for a, b in zip(p, q))


def layer(p: Pattern) -> int:
    return sum(a != X for a in p)


def parents(p: Pattern) -> list[Pattern]:
    return [p[:i] + (X,) + p[i + 1 :] for i, a in enumerate(p) if a != X]


def generalizations(p: Pattern) -> Iterator[Pattern]:
    """All patterns that dominate p, itself included, most general first."""
    bound = [i for i, a in enumerate(p) if a != X]
    for n in range(len(bound) + 1):
        for keep in combinations(bound, n):
            yield tuple(a if i in keep else X for i, a in enumerate(p))


def dominated_by(p: Pattern, others: set[Pattern]) -> bool:
    """Whether any pattern of the set dominates p."""
    if 2 ** layer(p) <= len(others):
        return any(g in others for g in generalizations(p))
    return any(dominates(q, p) for q in others)


def dominates_any(p: Pattern, others: Iterable[Pattern]) -> bool:
    return any(dominates(p, q) for q in others)


@dataclass(frozen=True)
class Lattice:
    """All patterns over domains of the given sizes.  A pattern's id is its
    slots as digits of mixed radix, 0 for unbound, so a child differs from
    its parent by one addition."""

    cards: tuple[int, ...]

    @cached_property
    def radix(self) -> tuple[int, ...]:
        out, r = [], 1
        for c in self.cards:
            out.append(r)
            r *= c + 1
        if r >= 2**62:
            raise ValueError("pattern ids exceed 62 bits")
        return tuple(out)

    @property
    def size(self) -> int:
        return prod(c + 1 for c in self.cards)

    @property
    def leaves(self) -> int:
        return prod(self.cards)

    @property
    def root(self) -> Pattern:
        return (X,) * len(self.cards)

    def layer_sizes(self) -> list[int]:
        """Nodes by number of bound slots: the elementary symmetric sums of the domain sizes."""
        e = [1] + [0] * len(self.cards)
        for c in self.cards:
            for k in range(len(self.cards), 0, -1):
                e[k] += c * e[k - 1]
        return e

    def children(self, p: Pattern) -> list[Pattern]:
        return [p[:i] + (v,) + p[i + 1 :] for i, a in enumerate(p) if a == X for v in range(self.cards[i])]

    def own_children(self, p: Pattern) -> list[Pattern]:
        """Children by binding slots right of the last bound one: every node has one such generator."""
        last = max((i for i, a in enumerate(p) if a != X), default=-1)
        return [p[:i] + (v,) + p[i + 1 :] for i in range(last + 1, len(p)) for v in range(self.cards[i])]

    def degree(self, p: Pattern) -> tuple[int, int]:
        """(parents, children)."""
        bound = layer(p)
        return bound, sum(c for a, c in zip(p, self.cards) if a == X)

    def pattern_id(self, p: Pattern) -> int:
        return sum((a + 1) * r for a, r in zip(p, self.radix))

    def pattern(self, pid: int) -> Pattern:
        out = []
        for c in self.cards:
            pid, digit = divmod(pid, c + 1)
            out.append(digit - 1)
        return tuple(out)

    def mask(self, p: Pattern) -> int:
        return sum(1 << i for i, a in enumerate(p) if a != X)

    def all_patterns(self) -> Iterator[Pattern]:
        return product(*[range(-1, c) for c in self.cards])

    def ids(self, patterns: np.ndarray) -> np.ndarray:
        return (patterns + 1) @ np.array(self.radix, np.int64)
