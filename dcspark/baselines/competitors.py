"""Evidence by comparing all pairs, and by indexing every predicate."""

from __future__ import annotations

from functools import reduce

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..encode import Encoded, apply_null_policy, assign_tid, rank_encode
from ..evidence.ahead import merged, over_tiles
from ..evidence.bits import SLICED_CHUNK, Sliced
from ..evidence.codes import LONG
from ..evidence.plans import LISTED_PAIRS
from ..model import Op
from ..pli import build_pli, pair_ids
from ..space import PredicateSpace

#: Predicates whose lists for an x hold the y below it, those of its value, and those above.
LISTS = ({Op.NE, Op.GT, Op.GE}, {Op.EQ, Op.LE, Op.GE}, {Op.NE, Op.LT, Op.LE})
#: Pairs of a tile of the index of every predicate.
INDEXED_CHUNK = 1 << 28
#: Different lists of x, and masks of y, up to which tuples share them.
SHARED = 64


def _codes_of_masks(space: PredicateSpace, masks: DataFrame) -> DataFrame:
    """(mask, cnt) of up to 62 predicates as state codes, to compare with the other plans."""
    words: list[list] = [[] for _ in range(space.n_words)]
    at = 0
    for g, (w, off) in zip(space.groups, space.layout, strict=True):
        bit = lambda op, at=at, g=g: F.shiftright("mask", at + g.ops.index(op)).bitwiseAND(F.lit(1))
        state = F.when(bit(Op.EQ) == 1, 1 << off)
        if g.ordered:
            state = state.when(bit(Op.GT) == 1, 2 << off)
        words[w].append(state.otherwise(0).cast(LONG))
        at += len(g.ops)
    cols = [reduce(lambda a, b: a.bitwiseOR(b), parts).alias(n) for parts, n in zip(words, space.words, strict=True)]
    return masks.select(*cols, F.col("cnt").cast(LONG).alias("cnt"))


def _checked(space: PredicateSpace) -> None:
    if len(space.predicates) > 62:
        raise ValueError("the baselines' masks have 62 bits")


def _short(df: DataFrame, space: PredicateSpace) -> DataFrame:
    """df with digests in place of long strings that are only ever equal or not; no short one is 64 long."""
    ordered = {c for g in space.groups if g.ordered for c in (g.left, g.right)}
    texts = [a.name for a in space.attrs if a.kind == "string" and a.name not in ordered]
    long = lambda c: F.when(F.octet_length(f"`{c}`") >= 64, F.sha2(F.col(f"`{c}`").cast("binary"), 256)).otherwise(F.col(f"`{c}`"))
    return df.withColumns({c: long(c) for c in texts})


def pairwise_scan(df: DataFrame, space: PredicateSpace, grid: tuple[int, int] | None = None) -> DataFrame:
    """Every predicate of every ordered pair on raw values, dealt out over a grid of row blocks, by
    default of some 4,000 tuples a side.  Too many pairs for rows of their own are taken as bits, 64 a
    word (see `Sliced`), and values travel as ranks, so that no text goes to every block."""
    _checked(space)
    n = df.count()
    if grid is None and n * (n - 1) >= LISTED_PAIRS:
        return over_tiles(rank_encode(_short(df, space), space), Sliced, SLICED_CHUNK, ranges=True)
    rows = assign_tid(apply_null_policy(df.select(*[f"`{c}`" for c in space.columns]), space))
    gx, gy = grid or (max(4, -(-n // 4_000)),) * 2
    x = rows.withColumn("bx", F.pmod("tid", F.lit(gx))).withColumn("by", F.explode(F.sequence(F.lit(0), F.lit(gy - 1))))
    y = rows.withColumn("by", F.pmod("tid", F.lit(gy)).cast("int")).withColumn("bx", F.explode(F.sequence(F.lit(0).cast("long"), F.lit(gx - 1).cast("long"))))
    pairs = x.alias("x").join(y.alias("y"), (F.col("x.bx") == F.col("y.bx")) & (F.col("x.by") == F.col("y.by")) & (F.col("x.tid") != F.col("y.tid")))
    bits = []
    nullable = {a.name for a in space.attrs if a.kind != "string"}
    for i, p in enumerate(space.predicates):
        a, b = F.col(f"x.`{p.left}`"), F.col(f"y.`{p.right}`")
        truth = p.to_column("x", "y")
        if p.left in nullable:  # null equals null and is below every value
            eq, lt, gt = a.eqNullSafe(b), F.coalesce(a < b, a.isNull() & b.isNotNull()), F.coalesce(a > b, a.isNotNull() & b.isNull())
            truth = {Op.EQ: eq, Op.NE: ~eq, Op.LT: lt, Op.LE: lt | eq, Op.GT: gt, Op.GE: gt | eq}[p.op]
        bits.append(F.when(truth, F.lit(1 << i)).otherwise(0).cast(LONG))
    masks = pairs.select(reduce(lambda u, v: u.bitwiseOR(v), bits).alias("mask")).groupBy("mask").agg(F.count("*").alias("cnt"))
    return _codes_of_masks(space, masks)


def distinct_masks(masks: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Distinct masks and how often each comes: by a table of 2**16 places where no two share one, else sorted."""
    bits = masks.dtype.itemsize * 8
    for factor in (0x9E3779B1, 0x85EBCA77, 0xC2B2AE3D):
        at = (masks * masks.dtype.type(factor << bits - 32 | 1)) >> masks.dtype.type(bits - 16)
        seen = np.zeros(1 << 16, masks.dtype)
        seen[at] = masks
        if (seen[at] == masks).all():
            n = np.bincount(at.astype(np.int64), minlength=1 << 16)
            there = np.flatnonzero(n)
            return seen[there], n[there]
    return np.unique(masks, return_counts=True)


class Indexed:
    """One tile of the index of every predicate: the lists of all predicates of a group lie in one
    index of y, so they are OR-ed there, range by range, and dealt to the pairs' masks by one gather."""

    def __init__(self, space: PredicateSpace, x: dict[str, np.ndarray], y: dict[str, np.ndarray], same: bool, weights=None):
        self.space, self.same = space, same
        self.nx, self.ny = len(next(iter(x.values()))), len(next(iter(y.values())))
        self.kind = np.uint32 if len(space.predicates) <= 32 else np.uint64
        orders, self.index, at = {}, [], 0
        for g in space.groups:
            if g.right not in orders:
                order = np.argsort(y[g.right], kind="stable")
                place = np.empty(self.ny, np.int64)
                place[order] = np.arange(self.ny)
                orders[g.right] = y[g.right][order], place
            keys, place = orders[g.right]
            low, high = np.searchsorted(keys, x[g.left], "left"), np.searchsorted(keys, x[g.left], "right")
            ranges = tuple(reduce(lambda u, v: u | v, [self.kind(1 << at + j) for j, op in enumerate(g.ops) if op in holds]) for holds in LISTS)
            self.index.append((place, low.tolist(), high.tolist(), ranges, {}))
            at += len(g.ops)

    def masks(self, row: int, index: list | None = None) -> np.ndarray:
        """The predicates that one x satisfies with each y, by all groups' indexes or some."""
        out = np.zeros(self.ny, self.kind)
        for place, low, high, (below, same, above), kept in self.index if index is None else index:
            lo, hi = low[row], high[row]
            bits = kept.get((lo, hi))
            if bits is None:
                listed = np.empty(self.ny, self.kind)
                listed[:lo], listed[lo:hi], listed[hi:] = below, same, above
                bits = listed[place]
                if len(kept) < 64:  # tuples of one value share their lists
                    kept[lo, hi] = bits
            out |= bits
        return out

    def ranges(self) -> tuple[np.ndarray, np.ndarray] | None:
        """(masks, counts) of all pairs, where the x have few different lists in all groups but one: the lists
        of those groups are OR-ed once for all such x, and with the ranges of the last group's list in
        place of its pairs.  Nothing where they have many."""
        lists = [np.asarray(low) * (self.ny + 1) + np.asarray(high) for _, low, high, *_ in self.index]
        last = max(range(len(lists)), key=lambda i: len(np.unique(lists[i])))
        alike = np.zeros(self.nx, np.int64)
        for i, own in enumerate(lists):
            if i != last:
                alike = np.unique(alike * (self.nx + 1) + np.unique(own, return_inverse=True)[1], return_inverse=True)[1]
        if int(alike.max(initial=0)) >= SHARED:
            return None
        others, (place, low, high, (below, same, above), _) = [g for i, g in enumerate(self.index) if i != last], self.index[last]
        order, low, high, found = np.argsort(place), np.asarray(low), np.asarray(high), {}
        for a in range(int(alike.max(initial=-1)) + 1):
            rows = np.flatnonzero(alike == a)
            distinct, number = np.unique(self.masks(int(rows[0]), others)[order], return_inverse=True)
            if len(distinct) > SHARED:
                return None
            for d, mask in enumerate(distinct):
                run = np.r_[0, np.cumsum(number == d)]
                lo, hi = int(run[low[rows]].sum()), int(run[high[rows]].sum())
                for bits, n in ((below, lo), (same, hi - lo), (above, int(run[-1]) * len(rows) - hi)):
                    if n:
                        found[int(mask | bits)] = found.get(int(mask | bits), 0) + n
        return np.array(list(found), np.int64), np.array(list(found.values()), np.int64)

    def counts(self, fragment: int = 0) -> tuple[np.ndarray, np.ndarray]:
        """(words, counts) of the tile's pairs, only those y > x where it meets itself."""
        if not self.same and (shared := self.ranges()) is not None:
            return self.words(shared[0]), shared[1]
        step, found = max(1, fragment // max(self.ny, 1)), []
        for a in range(0, self.nx, step):
            masks = np.concatenate([self.masks(r)[r + 1 if self.same else 0 :] for r in range(a, min(a + step, self.nx))])
            if len(masks):
                distinct, n = distinct_masks(masks)
                found.append((distinct.astype(np.int64)[:, None], n))
                if len(found) > 64:
                    found = [merged(found)]
        masks, n = merged(found) if found else (np.empty((0, 1), np.int64), np.empty(0, np.int64))
        return self.words(masks[:, 0]), n

    def words(self, masks: np.ndarray) -> np.ndarray:
        """State codes of distinct masks."""
        out, at = np.zeros((len(masks), self.space.n_words), np.int64), 0
        for g, (w, off) in zip(self.space.groups, self.space.layout, strict=True):
            for op, state in ((Op.EQ, 1), (Op.GT, 2))[: 1 + g.ordered]:
                out[:, w] |= ((masks >> at + g.ops.index(op)) & 1) * (state << off)
            at += len(g.ops)
        return out


def all_predicate_index(enc: Encoded) -> DataFrame:
    """Pair ids of every predicate, inverse and implied ones too, OR-ed together per pair.  Lists too
    long to be exchanged are made and OR-ed tile by tile."""
    space, parts = enc.space, []
    _checked(space)
    if enc.pairs >= LISTED_PAIRS:
        return over_tiles(enc, Indexed, INDEXED_CHUNK, every=True)
    for i, p in enumerate(space.predicates):
        a = build_pli(enc, p.left)
        b = a if p.left == p.right else build_pli(enc, p.right)
        x, y = F.col("a.rank"), F.col("b.rank")
        cond = {Op.EQ: x == y, Op.NE: x != y, Op.LT: x < y, Op.LE: x <= y, Op.GT: x > y, Op.GE: x >= y}[p.op]
        lists = a.alias("a").join(b.alias("b"), cond).select(F.col("a.tids").alias("l1"), F.col("b.tids").alias("l2"))
        parts.append(pair_ids(lists, enc.n).select("pair_id", F.lit(1 << i).cast(LONG).alias("bit")))
    masks = reduce(lambda u, v: u.unionAll(v), parts).groupBy("pair_id").agg(F.bit_or("bit").alias("mask"))
    return _codes_of_masks(space, masks.groupBy("mask").agg(F.count("*").alias("cnt")))
