"""Functional-dependency rules: which columns go, which column subsets are never formed."""

from __future__ import annotations

from dataclasses import dataclass
from itertools import product

from ..spec import FD, ContrastSpec


def closure(fds: tuple[FD, ...]) -> tuple[FD, ...]:
    """fds with all that follows from them by transitivity of single columns; composite left sides are kept as they are."""
    single = {(f.lefts[0], f.right) for f in fds if len(f.lefts) == 1 and f.lefts[0] != f.right}
    while True:
        more = {(a, d) for (a, b), (c, d) in product(single, single) if b == c and a != d} - single
        if not more:
            break
        single |= more
    return tuple(FD(a, b) for a, b in sorted(single)) + tuple(f for f in fds if len(f.lefts) > 1)


@dataclass(frozen=True)
class BoundFDs:
    """dropped: columns whose two-way partner stays; forbidden: sets of columns that explain no more than part of them."""

    dropped: frozenset[int]
    forbidden: tuple[frozenset[int], ...]

    def allowed(self, subset: tuple[int, ...]) -> bool:
        mine = set(subset)
        return not mine & self.dropped and not any(f <= mine for f in self.forbidden)


def bound_fds(spec: ContrastSpec) -> BoundFDs:
    """Of two columns that determine each other the one first in ON stays; a column never meets one it determines."""
    at = {c: i for i, c in enumerate(spec.on)}
    known = [f for f in closure(tuple(spec.fds)) if f.right in at and all(x in at for x in f.lefts)]
    pairs = {(at[f.lefts[0]], at[f.right]) for f in known if len(f.lefts) == 1}
    dropped = frozenset(max(a, b) for a, b in pairs if (b, a) in pairs)
    forbidden = {frozenset({*(at[x] for x in f.lefts), at[f.right]}) for f in known}
    return BoundFDs(dropped, tuple(sorted(forbidden, key=sorted)))
