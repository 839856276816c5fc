"""Exact constraints from sampled pairs, refined with violations until none is left.

If the minimal covers of the evidence seen cover all evidence, they are the minimal covers of all
evidence: one that covers everything covers the part, so contains one of the part's, and that one
covers everything too.  Hence a round without violations ends the search.  No pair counts come
out of it, so it serves eps = 0 only."""

from __future__ import annotations

from dataclasses import dataclass
from functools import reduce

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..encode import Encoded
from ..evidence.codes import state_code
from ..model import Op
from ..space import PredicateSpace
from .inversion import invert


@dataclass
class Refined:
    covers: list[int]
    rounds: int
    touched: int  # pairs evaluated, with repeats: of the sample, and those each verification joins
    pairs: int

    @property
    def touched_fraction(self) -> float:
        return self.touched / self.pairs if self.pairs else 0.0


def sample_pairs(enc: Encoded, attr: str, neighbours: int = 2) -> DataFrame:
    """Codes of each tuple with its next neighbours in the order of one attribute, both ways.

    Ordered within blocks of ranks, so that no window has all rows."""
    space, r = enc.space, enc.column[attr]
    blocks = max(1, enc.n // 100_000)
    part = F.pmod(F.col(r), F.lit(blocks))
    w = Window.partitionBy(part).orderBy(r, "tid")
    me = F.struct("tid", *enc.column.values())
    out = []
    for k in range(1, neighbours + 1):
        near = enc.df.select(me.alias("x"), F.lead(me, k).over(w).alias("y")).filter("y is not null")
        out += [near.select(*state_code(space, enc.column, "x", "y")), near.select(*state_code(space, enc.column, "y", "x"))]
    return reduce(lambda a, b: a.unionAll(b), out)


def _rank_condition(space: PredicateSpace, column: dict[str, str], cover: int):
    """The negations of a cover's predicates, on ranks: a violating pair has none of the predicates."""
    conds = []
    for p in space.set_of(cover):
        q = p.negate()
        a, b = F.col(f"x.{column[q.left]}"), F.col(f"y.{column[q.right]}")
        conds.append({Op.EQ: a == b, Op.NE: a != b, Op.LT: a < b, Op.LE: a <= b, Op.GT: a > b, Op.GE: a >= b}[q.op])
    return reduce(lambda u, v: u & v, sorted(conds, key=str))


def joined_pairs(enc: Encoded, cover: int) -> int:
    """Pairs that the join which verifies a candidate has to look at: those that agree on its
    equalities, in closed form from the sizes of their groups."""
    same = sorted({enc.column[q.left] for q in (p.negate() for p in enc.space.set_of(cover)) if q.op is Op.EQ and q.left == q.right})
    if not same:
        return enc.pairs
    n = F.col("n").cast("decimal(38,0)")
    return int(enc.df.groupBy(*same).agg(F.count("*").alias("n")).agg(F.coalesce(F.sum(n * (n - 1)), F.lit(0)).alias("p")).first().p)


def sample_and_refine(enc: Encoded, neighbours: int = 2, per_candidate: int = 50, max_rounds: int = 200, parallel_grid: tuple[int, int] | None = None, eps="0") -> Refined:
    """Minimal exact covers.  `parallel_grid` samples all attributes in one job, else one by one."""
    if str(eps) not in ("0", "0.0"):
        raise ValueError("sampled evidence has no counts, so only eps = 0 can be searched")
    space = enc.space
    if enc.n < 2:
        return Refined([], 0, 0, 0)
    attrs = list(enc.column)
    if parallel_grid:
        jobs = [reduce(lambda a, b: a.unionAll(b), [sample_pairs(enc, a, neighbours) for a in attrs]).repartition(parallel_grid[0] * parallel_grid[1])]
    else:
        jobs = [sample_pairs(enc, a, neighbours) for a in attrs]
    seen: dict[tuple, int] = {}
    for job in jobs:
        for r in job.distinct().collect():  # distinct evidence of a sample linear in n
            seen.setdefault(tuple(r), space.mask(tuple(r)))
    touched = 2 * neighbours * enc.n * len(attrs)
    covers = invert(list(seen.values()), space)
    verified: set[int] = set()
    for rounds in range(1, max_rounds + 1):
        todo = sorted(covers - verified)
        if not todo:
            return Refined(sorted(covers), rounds - 1, touched, enc.pairs)
        parts = []
        touched += sum(joined_pairs(enc, c) for c in todo[:40])
        for c in todo[:40]:
            bad = enc.df.alias("x").join(enc.df.alias("y"), _rank_condition(space, enc.column, c) & (F.col("x.tid") != F.col("y.tid")))
            parts.append(bad.select(F.lit(str(c)).alias("cover"), *state_code(space, enc.column)).limit(per_candidate))
        rows = reduce(lambda a, b: a.unionAll(b), parts).collect()  # at most per_candidate rows each
        broken = {int(r.cover) for r in rows}
        verified |= set(todo[:40]) - broken
        new = {}
        for r in rows:
            code = tuple(r)[1:]
            if code not in seen:
                new[code] = seen[code] = space.mask(code)
        covers = invert(list(new.values()), space, covers)
    raise RuntimeError(f"{max_rounds} rounds did not settle the candidates")
