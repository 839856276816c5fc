"""Covers by updating candidates with one evidence after the other, and by enumeration."""

from __future__ import annotations

from itertools import combinations

from ..cover import Cover, EvidenceTable, budget
from ..space import PredicateSpace


def invert(masks: list[int], space: PredicateSpace, start: set[int] | None = None) -> set[int]:
    """Minimal exact covers of the evidence masks: each evidence extends the candidates it breaks
    by one of its predicates, and what isn't minimal any more goes."""
    covers = {0} if start is None else set(start)
    group = space.group_of
    similar = {i: sum(1 << q for q in range(len(group)) if group[q] == group[i]) for i in range(len(group))}
    for e in masks:
        broken = {c for c in covers if not c & e}
        kept = covers - broken
        for c in sorted(broken, key=int.bit_count):
            for p in range(len(group)):
                if e >> p & 1 and not c & similar[p]:
                    new = c | 1 << p
                    if not any(k & new == k for k in kept):
                        kept.add(new)
        covers = {c for c in kept if not any(k != c and k & c == k for k in kept)} if broken else kept
    return covers


def enumerate_covers(table: EvidenceTable, space: PredicateSpace, eps="0", max_len: int = 3) -> list[Cover]:
    """All minimal covers of up to max_len predicates, at most one per attribute pair, by trying each set."""
    allowed = budget(eps, table.pairs)
    if table.pairs <= allowed:
        return []
    found: dict[int, int] = {}
    for k in range(1, max_len + 1):
        for some in combinations(range(len(space.predicates)), k):
            if len({space.group_of[i] for i in some}) < k:
                continue
            mask = sum(1 << i for i in some)
            if any(m & mask == m for m in found):
                continue
            if (left := table.uncovered(mask)) <= allowed:
                found[mask] = left
    return sorted(Cover(m, u) for m, u in found.items())
