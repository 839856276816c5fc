"""Sound, incomplete implication between denial constraints by closure of assumed predicates."""

from __future__ import annotations

from dataclasses import dataclass

from .model import IMPLIES, DenialConstraint, Op, Predicate

#: Two operators of one attribute pair that together give a third.
TOGETHER = {frozenset({Op.LE, Op.GE}): Op.EQ, frozenset({Op.LE, Op.NE}): Op.LT, frozenset({Op.GE, Op.NE}): Op.GT}


def _close(have: set[Predicate]) -> bool:
    """Adds what follows within each attribute pair; True if two predicates exclude each other."""
    while True:
        new = {Predicate(p.left, op, p.right) for p in have for op in IMPLIES[p.op]}
        by: dict[tuple[str, str], set[Op]] = {}
        for p in new:
            by.setdefault((p.left, p.right), set()).add(p.op)
        for (a, b), ops in by.items():
            new |= {Predicate(a, op, b) for two, op in TOGETHER.items() if two <= ops}
        if any(p.negate() in new for p in new):
            return True
        if new <= have:
            return False
        have |= new


def implies(sigma: list[DenialConstraint], dc: DenialConstraint) -> bool:
    """Whether no pair can satisfy dc's predicates while sigma holds, as far as closure shows."""
    have = set(dc.predicates)
    if _close(have):
        return True
    rules = [r.predicates for s in sigma for r in {s, s.mirror()}]
    while True:
        grown = False
        for r in rules:
            missing = r - have
            if not missing:
                return True
            if len(missing) == 1 and (p := next(iter(missing)).negate()) not in have:
                have.add(p)
                grown = True
                if _close(have):
                    return True
        if not grown:
            return False


def is_trivial(dc: DenialConstraint) -> bool:
    return _close(set(dc.predicates))


def remove_implied(dcs: list[DenialConstraint]) -> list[DenialConstraint]:
    """What is left when each constraint that the others imply goes, the longest first, ties by text."""
    kept = sorted(set(dcs), key=lambda d: (-len(d), str(d)))
    for d in list(kept):
        attrs = d.attributes
        others = [k for k in kept if k != d and k.attributes & attrs]
        if implies(others, d):
            kept.remove(d)
    return sorted(kept, key=lambda d: (len(d), str(d)))


@dataclass(frozen=True)
class FunctionalDependency:
    determinant: frozenset[str]
    dependent: str


def as_fd(dc: DenialConstraint) -> FunctionalDependency | None:
    """X -> A, if the constraint is equality on X and one inequality on A."""
    eq = {p.left for p in dc.predicates if p.op is Op.EQ and p.left == p.right}
    ne = [p for p in dc.predicates if p.op is Op.NE and p.left == p.right]
    return FunctionalDependency(frozenset(eq), ne[0].left) if len(ne) == 1 and len(eq) + 1 == len(dc) else None


def as_key(dc: DenialConstraint) -> frozenset[str] | None:
    """The unique column combination, if the constraint is equality alone."""
    return frozenset(p.left for p in dc.predicates) if all(p.op is Op.EQ and p.left == p.right for p in dc.predicates) else None


def as_order(dc: DenialConstraint) -> tuple[frozenset[str], tuple[Predicate, Predicate]] | None:
    """(X, two order predicates): an order dependency within groups of equal X."""
    order = sorted((p for p in dc.predicates if p.op in (Op.LT, Op.LE, Op.GT, Op.GE)), key=str)
    eq = [p for p in dc.predicates if p.op is Op.EQ and p.left == p.right]
    return (frozenset(p.left for p in eq), (order[0], order[1])) if len(order) == 2 and len(eq) + 2 == len(dc) else None
