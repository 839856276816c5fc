"""Minimal covers of an evidence set within an error budget.

A cover is a set of predicates that every evidence, but for pairs within the budget, shares a
member with; the negations of its members form a denial constraint.  The search enumerates sets:
a child adds a predicate that comes later in its node's order and isn't similar to one already
taken.  Nodes are bounded by `node_limit`; reaching it raises, nothing is cut silently."""

from __future__ import annotations

import math
from dataclasses import dataclass
from fractions import Fraction
from functools import reduce

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .evidence.codes import predicate_test
from .model import DenialConstraint
from .space import PredicateSpace


class SearchLimitExceeded(RuntimeError):
    """More nodes than allowed; the search is not complete."""


@dataclass(frozen=True, order=True)
class Cover:
    mask: int
    uncovered: int


def budget(eps: str | float | Fraction, pairs: int) -> int:
    """Most violating pairs that eps allows: its decimal text is taken exactly."""
    e = Fraction(str(eps))
    if not 0 <= e < 1:
        raise ValueError(f"eps {eps} is outside [0, 1)")
    return math.floor(e * pairs)


class EvidenceTable:
    """Distinct evidence on the driver: a truth row per predicate, and pair counts."""

    def __init__(self, codes: list[tuple[int, ...]], counts: list[int], space: PredicateSpace):
        self.space = space
        self.masks = [space.mask(c) for c in codes]
        self.counts = np.array(counts, dtype=np.int64)
        self.hits = np.array([[m >> i & 1 for m in self.masks] for i in range(len(space.predicates))], bool).reshape(len(space.predicates), len(codes))
        self.pairs = int(self.counts.sum())

    @classmethod
    def load(cls, evidence: DataFrame, space: PredicateSpace, limit: int = 2_000_000) -> EvidenceTable:
        """Collects the distinct evidence; more than `limit` rows raise, see backend `frontier`."""
        rows = evidence.select(*space.words, "cnt").limit(limit + 1).collect()
        if len(rows) > limit:
            raise SearchLimitExceeded(f"more than {limit} distinct evidence for the driver; use backend='frontier'")
        return cls([tuple(r)[:-1] for r in rows], [r.cnt for r in rows], space)

    def uncovered(self, mask: int) -> int:
        """Pairs of the evidence that has no predicate of the set."""
        rows = [i for i in range(len(self.space.predicates)) if mask >> i & 1]
        return int(self.counts[~self.hits[rows].any(0)].sum()) if rows else self.pairs

    def pair_coverage(self) -> list[int]:
        return [int(self.counts[h].sum()) for h in self.hits]


def symbols_of(space: PredicateSpace, mask: int) -> int:
    """Symbols of the constraint that a cover stands for; growing with the cover."""
    return space.dc(mask).symbols if mask else 0


class Search:
    def __init__(self, table: EvidenceTable, allowed: int, max_symbols=None, max_len=None, order="dynamic", siblings="after", node_limit=5_000_000):
        self.t, self.allowed, self.max_symbols, self.max_len = table, allowed, max_symbols, max_len
        self.order, self.siblings, self.node_limit = order, siblings, node_limit
        self.group = table.space.group_of
        self.weight = table.counts.astype(np.float64)
        self.static = np.argsort(-np.array(table.pair_coverage(), dtype=np.float64), kind="stable").tolist()
        self.found: dict[int, int] = {}
        self.nodes = 0

    def sort(self, cands: list[int], left: np.ndarray) -> list[int]:
        if self.order == "dynamic":
            worth = self.t.hits[np.ix_(cands, left)] @ self.weight[left]
            return [cands[i] for i in np.argsort(-worth, kind="stable")]
        if self.order == "static":
            place = {p: i for i, p in enumerate(self.static)}
            return sorted(cands, key=place.__getitem__)
        return sorted(cands)

    def is_cover(self, remaining: int) -> bool:
        return remaining <= self.allowed

    def is_minimal(self, mask: int) -> bool:
        return all(self.t.uncovered(mask & ~(1 << i)) > self.allowed for i in range(mask.bit_length()) if mask >> i & 1)

    def is_superset_of_found(self, mask: int) -> bool:
        return any(m & mask == m for m in self.found)

    def child_candidates(self, cands: list[int], p: int) -> list[int]:
        return [q for q in cands if self.group[q] != self.group[p]]

    def run(self, mask: int, left: np.ndarray, cands: list[int]) -> None:
        """`left`: indexes of the evidence that the set leaves uncovered."""
        self.nodes += 1
        if self.nodes > self.node_limit:
            raise SearchLimitExceeded(f"{self.nodes} nodes and {len(self.found)} covers so far; raise node_limit or set max_len or max_symbols")
        remaining = int(self.t.counts[left].sum())
        if self.is_cover(remaining):
            if self.is_minimal(mask):
                self.found[mask] = remaining
            return
        if not cands or (self.max_len is not None and mask.bit_count() >= self.max_len):
            return
        # Dead branch: what no candidate can cover exceeds the budget.
        open_ = left[~self.t.hits[np.ix_(cands, left)].any(0)]
        if int(self.t.counts[open_].sum()) > self.allowed:
            return
        ordered = self.sort(cands, left)
        for i, p in enumerate(ordered):
            new = mask | 1 << p
            if self.is_superset_of_found(new) or (self.max_symbols is not None and symbols_of(self.t.space, new) > self.max_symbols):
                continue
            rest = left[~self.t.hits[p, left]]
            if len(rest) == len(left):  # covers nothing more: no minimal cover has it here
                continue
            self.run(new, rest, self.child_candidates(ordered[i + 1 :] if self.siblings == "after" else ordered, p))


def find_covers(evidence, space: PredicateSpace, eps="0", max_symbols=None, max_len=None, order="dynamic", siblings="after", backend="driver", node_limit=5_000_000) -> list[Cover]:
    """Minimal eps-covers of an evidence DataFrame (or EvidenceTable), sorted by mask."""
    if backend == "frontier":
        return frontier(evidence, space, eps, max_len or len(space.groups), max_symbols, node_limit)
    table = evidence if isinstance(evidence, EvidenceTable) else EvidenceTable.load(evidence, space)
    allowed = budget(eps, table.pairs)
    make = lambda: Search(table, allowed, max_symbols, max_len, order, siblings, node_limit)
    everything = np.arange(len(table.counts))
    if backend == "driver":
        s = make()
        s.run(0, everything, list(range(len(space.predicates))))
        return sorted(Cover(m, u) for m, u in s.found.items() if m)
    if backend != "branches":
        raise ValueError(f"unknown backend {backend}")
    # First-level subtrees as tasks, the evidence broadcast: it was bounded when it was loaded.
    s = make()
    if table.pairs <= allowed:
        return []
    ordered = s.sort(list(range(len(space.predicates))), everything)
    spark = evidence.sparkSession
    shared = spark.sparkContext.broadcast((table, allowed, ordered, max_symbols, max_len, order, siblings, node_limit))

    def run(frames):
        import pandas as pd

        table, allowed, ordered, *how = shared.value
        for f in frames:
            for i in f["i"]:
                s, p = Search(table, allowed, *how), ordered[i]
                left = np.arange(len(table.counts))
                s.run(1 << p, left[~table.hits[p]], s.child_candidates(ordered[i + 1 :], p))
                yield pd.DataFrame({"mask": [str(m) for m in s.found], "uncovered": list(s.found.values())}, columns=["mask", "uncovered"]).astype({"mask": str, "uncovered": "int64"})

    rows = spark.range(len(ordered)).select(F.col("id").alias("i")).repartition(len(ordered), "i").mapInPandas(run, "mask string, uncovered long").distinct().collect()
    return sorted(Cover(int(r.mask), r.uncovered) for r in rows)


#: Candidates that are broadcast against the evidence at once, 8 bytes each.
AT_ONCE = 50_000


def frontier(evidence: DataFrame, space: PredicateSpace, eps, max_len: int, max_symbols=None, node_limit: int = 5_000_000) -> list[Cover]:
    """Level by level, where the evidence stays distributed: a level's candidates, one row each, are
    broadcast against the evidence in parts of AT_ONCE and counted.  More than `node_limit`
    candidates raise.  For spaces of up to 62 predicates."""
    if len(space.predicates) > 62:
        raise ValueError("the frontier's candidate masks have 62 bits")
    spark = evidence.sparkSession
    masked = evidence.select(predicate_mask(space)[0].alias("m"), "cnt").persist()
    try:
        pairs = masked.agg(F.sum("cnt").alias("n")).first().n or 0
        allowed = budget(eps, pairs)
        if pairs <= allowed:
            return []
        level, covers, nodes = [0], {}, 0
        for _ in range(max_len):
            nxt = []
            for m in level:
                taken = {space.group_of[i] for i in range(m.bit_length()) if m >> i & 1}
                for p in range(m.bit_length(), len(space.predicates)):
                    new = m | 1 << p
                    if space.group_of[p] not in taken and not any(c & new == c for c in covers) and (max_symbols is None or symbols_of(space, new) <= max_symbols):
                        nxt.append(new)
                nodes_now = nodes + len(nxt)
                if nodes_now > node_limit:
                    raise SearchLimitExceeded(f"{nodes_now} candidates and {len(covers)} covers so far; raise node_limit or set max_len or max_symbols")
            if not nxt:
                break
            nodes += len(nxt)
            left: dict[int, int] = {}
            for a in range(0, len(nxt), AT_ONCE):
                cand = spark.createDataFrame([(x,) for x in nxt[a : a + AT_ONCE]], "c long")
                got = masked.join(F.broadcast(cand), F.col("m").bitwiseAND(F.col("c")) == 0).groupBy("c").agg(F.sum("cnt").alias("u")).collect()
                left.update((r.c, r.u) for r in got)
            covers |= {c: left.get(c, 0) for c in nxt if left.get(c, 0) <= allowed}
            level = [c for c in nxt if c not in covers]
        return sorted(Cover(m, u) for m, u in covers.items())
    finally:
        masked.unpersist()


def predicate_mask(space: PredicateSpace) -> list:
    """The predicates of an evidence row as bit masks, 62 to a column."""
    out = []
    for a in range(0, max(1, len(space.predicates)), 62):
        bits = [F.when(predicate_test(space, i), F.lit(1 << (i - a))).otherwise(0).cast("long") for i in range(a, min(a + 62, len(space.predicates)))]
        out.append(reduce(lambda x, y: x.bitwiseOR(y), bits) if bits else F.lit(0).cast("long"))
    return out


def uncovered(evidence: DataFrame, space: PredicateSpace, predicates) -> DataFrame:
    """Pairs whose evidence has none of the predicates."""
    none = reduce(lambda x, y: x & y, (~predicate_test(space, space.position[p]) for p in predicates), F.lit(True))
    return evidence.filter(none).agg(F.coalesce(F.sum("cnt"), F.lit(0)).alias("uncovered"))


def cover_to_dc(space: PredicateSpace, cover: Cover) -> DenialConstraint:
    return space.dc(cover.mask)
