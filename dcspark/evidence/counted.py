"""Evidence without pairs: sums of signs over groups, turned into counts of states.

For a pair of tuples let e be 1 where an attribute is equal, and s the sign of its difference.  The
number of ordered pairs with given states is a sum of products of these, one factor (1, e or s) for
each attribute.  Products with an odd number of signs cancel between a pair's two orders.  Those
without signs are group sizes; those with two signs are concordant less discordant pairs within
groups, by merge counting; those with four signs are first split at the bits of two ranks, where two
ranks in order part at exactly one bit.  So up to five ordered attributes cost n log n, or
n log^3 n where four signs meet, whatever the number of pairs.

A task holds the ranks of some blocks of tuples and takes a bundle of sums.  A table of k blocks is
counted as all unions of two blocks less k - 2 times each block; the driver holds one number a sum."""

from __future__ import annotations

from itertools import combinations, product

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..encode import Encoded
from ..space import PredicateSpace
from ..storage import written

#: From so many pair states on, evidence is counted where the space allows it.
COUNTED_PAIRS = 1_000_000_000
#: Tuples of a task: one block, or two of half the size.
TASK_TUPLES = 1_500_000
MAX_ORDERED, MAX_NOMINAL = 5, 6
BASE = 32

Sum = tuple[tuple[int, ...], tuple[int, ...]]  # equal attributes, attributes whose signs are multiplied


def countable(space: PredicateSpace) -> bool:
    """Whether every group compares an attribute with itself, and there are few enough of them."""
    ordered = sum(g.ordered for g in space.groups)
    return bool(space.groups) and all(g.left == g.right for g in space.groups) and ordered <= MAX_ORDERED and len(space.groups) - ordered <= MAX_NOMINAL


def sums_of(space: PredicateSpace) -> list[Sum]:
    """The sums that the counts of all states need: equal and signed groups by number."""
    every, ordered = range(len(space.groups)), [i for i, g in enumerate(space.groups) if g.ordered]
    out = []
    for k in (0, 2, 4):
        for signs in combinations(ordered, k):
            rest = [i for i in every if i not in signs]
            out += [(equal, signs) for r in range(len(rest) + 1) for equal in combinations(rest, r)]
    return out


def _dense(keys: np.ndarray) -> np.ndarray:
    return np.unique(keys, return_inverse=True)[1]


def _joined(cols: list[np.ndarray], n: int) -> np.ndarray:
    """One number for each combination of the columns, in their order."""
    out, size = np.zeros(n, np.int64), 1
    for c in cols:
        span = int(c.max(initial=0)) + 1
        if size * span >= 1 << 62:
            out = _dense(out)
            size = int(out.max(initial=0)) + 1
            if size * span >= 1 << 62:
                c = _dense(c)
                span = int(c.max(initial=0)) + 1
        out, size = out * span + c, size * span
    return out


def _pairs_within(keys: np.ndarray) -> int:
    """Pairs of rows with equal keys."""
    keys = np.sort(keys)
    ends = np.flatnonzero(np.r_[keys[1:] != keys[:-1], True]) if len(keys) else np.empty(0, np.int64)
    sizes = np.diff(ends, prepend=-1)
    return int((sizes * (sizes - 1) // 2).sum())


def inversions(v: np.ndarray) -> int:
    """Places i < j with v[i] > v[j], by merging runs of doubling length."""
    n = len(v)
    if n < 2:
        return 0
    width = BASE
    while width < n:
        width *= 2
    full = np.full(-(-n // BASE) * BASE, v.max(), v.dtype)
    full[:n] = v
    runs, total = full.reshape(-1, BASE), 0
    for gap in range(1, BASE):
        total += int(np.count_nonzero(runs[:, :-gap] > runs[:, gap:]))
    runs = np.sort(runs, axis=1)
    top, w = int(v.max()), BASE
    kind = np.int32 if top < (1 << 30) - 1 else np.int64
    flat = runs.reshape(-1).astype(kind)
    while w < len(flat):
        rest = -len(flat) % (2 * w)
        if rest:  # values that no other exceeds
            flat = np.r_[flat, np.full(rest, top, kind)]
        keys = flat.reshape(-1, 2, w) * 2
        keys[:, 1] += 1  # of equal values the left one comes first
        keys = np.sort(keys.reshape(-1, 2 * w), axis=1)
        right = (keys & 1).astype(np.int32)
        before = np.cumsum(right, axis=1, dtype=np.int32)
        total += int(np.sum(before * (1 - right), dtype=np.int64))
        flat = (keys >> 1).reshape(-1)
        w *= 2
    return total


def two_signs(group: np.ndarray, a: np.ndarray, b: np.ndarray) -> int:
    """Concordant less discordant pairs of a and b within groups."""
    n = len(group)
    ga, gb = _joined([group, a], n), _joined([group, b], n)
    full = _joined([group, a, b], n)
    strict = _pairs_within(group) - _pairs_within(ga) - _pairs_within(gb) + _pairs_within(full)
    if not strict:
        return 0
    # In order of group, a and b, a later row with a smaller b of the same group is discordant.
    seq = gb if int(gb.max(initial=0)) < (1 << 30) - 1 else _dense(gb)
    return strict - 2 * inversions(seq[np.argsort(full, kind="stable")])


def _bits(c: np.ndarray) -> int:
    return max(1, int(c.max(initial=0)).bit_length())


def four_signs(group: np.ndarray, cols: list[np.ndarray], bit: int) -> int:
    """Sum of the product of four signs within groups, over the pairs whose first ranks part at `bit`."""
    a, b, c, d = cols
    high = (a >> bit) & 1
    keep, top = _both(_joined([group, a >> (bit + 1)], len(group)), high)
    if not len(keep):
        return 0
    top, high, b, c, d = top[keep], high[keep], b[keep], c[keep], d[keep]
    total = 0
    for at in range(_bits(b)):
        along = high ^ ((b >> at) & 1)  # 0: both ranks part the same way
        keep, sub = _both(_joined([top, b >> (at + 1), along], len(top)), high)
        if not len(keep):
            continue
        sub, h, u, v, sign = sub[keep], high[keep], c[keep], d[keep], along[keep]
        for way in (0, 1):
            some = sign == way
            if not some.any():
                continue
            g, x, y, z = _dense(sub[some]), u[some], v[some], h[some]
            # Pairs between the two halves: all pairs less those within a half.
            across = two_signs(g, x, y) - two_signs(g * 2 + z, x, y)
            total += across if way == 0 else -across
    return total


def _both(node: np.ndarray, high: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Rows whose node has both halves, and nodes numbered densely."""
    node = _dense(node)
    n = int(node.max(initial=0)) + 1
    ones, every = np.bincount(node, high, n), np.bincount(node, minlength=n)
    return np.flatnonzero(((ones > 0) & (ones < every))[node]), node


def measure(cols: list[np.ndarray], equal: tuple[int, ...], signs: tuple[int, ...], bit: int = -1) -> int:
    """One sum over the unordered pairs of the rows; for four signs, its part at a bit of the first."""
    n = len(cols[0])
    group = _joined([cols[i] for i in equal], n)
    if equal:
        group = _dense(group)
        size = np.bincount(group)
        if int(size.max(initial=0)) < 2:
            return 0
        keep = np.flatnonzero(size[group] > 1)
        group, cols = _dense(group[keep]), {i: cols[i][keep] for i in signs}
    if not signs:
        return _pairs_within(group)
    some = [cols[i].astype(np.int64) for i in signs]
    return two_signs(group, *some) if len(signs) == 2 else four_signs(group, [_dense(c) for c in some], bit)


def states_of(space: PredicateSpace, sums: dict[Sum, int]) -> list[tuple[int, ...]]:
    """Evidence rows (words, count) from the sums over unordered pairs."""
    table: dict[tuple[str, ...], int] = {}
    for (equal, signs), value in sums.items():
        table[tuple("e" if i in equal else "s" if i in signs else "1" for i in range(len(space.groups)))] = 2 * value
    # Twice the indicators of <, = and >, and those of != and =, in the factors 1, e and s.
    wide = {0: {"1": 1, "e": -1, "s": -1}, 1: {"e": 2}, 2: {"1": 1, "e": -1, "s": 1}}
    flat = {0: {"1": 1, "e": -1}, 1: {"e": 1}}
    for i, g in enumerate(space.groups):
        step: dict[tuple, int] = {}
        for key, value in table.items():
            for state, parts in (wide if g.ordered else flat).items():
                if (x := parts.get(key[i], 0) * value) != 0:
                    to = (*key[:i], state, *key[i + 1 :])
                    step[to] = step.get(to, 0) + x
        table = step
    scale, rows = 1 << sum(g.ordered for g in space.groups), []
    for states, value in table.items():
        if value:
            words = [0] * space.n_words
            for s, (w, at) in zip(states, space.layout, strict=True):
                words[w] |= int(s) << at
            if value < 0 or value % scale:
                raise ArithmeticError(f"{value} is no count of states {states}")
            rows.append((*words, value // scale))
    return rows


def _bundles(jobs: list[tuple[int, int, float]], n: int) -> list[list[tuple[int, int]]]:
    """Jobs (sum, bit, cost) in at most n bundles, the dearest first to the lightest."""
    load, out = [0.0] * n, [[] for _ in range(n)]
    for number, bit, cost in sorted(jobs, key=lambda j: -j[2]):
        at = load.index(min(load))
        load[at] += cost
        out[at].append((number, bit))
    return [b for b in out if b]


def counted(enc: Encoded, task_tuples: int | None = None, parallelism: int | None = None) -> DataFrame:
    """Evidence of a countable space by sums; the same rows as every other plan.  Large tables are cut
    by value (see `parted`), or where one value has too many tuples and by `task_tuples`, by tid."""
    from .parted import PARTED_TUPLES, parted

    space, spark = enc.space, enc.df.sparkSession
    if not countable(space):
        raise ValueError("the space has cross pairs or too many attributes to be counted by sums")
    schema = ", ".join(f"{w} long" for w in (*space.words, "cnt"))
    limit = task_tuples or TASK_TUPLES
    if enc.n < 2:
        return spark.createDataFrame([], schema)
    if task_tuples is None and enc.n >= PARTED_TUPLES and (found := parted(enc)) is not None:
        return found
    k = 1 if enc.n <= limit else max(2, -(-2 * enc.n // limit))
    names = [enc.column[g.left] for g in space.groups]
    some = list(dict.fromkeys(names))
    most = enc.df.agg(*[F.countDistinct(r).alias(r) for r in some]).first().asDict()
    sums = sums_of(space)
    sums = [(e, tuple(sorted(s, key=lambda i: (most[names[i]], i)))) for e, s in sums]  # few ranks have few bits
    unique = {i for i, r in enumerate(names) if most[r] == enc.n}
    jobs: list[tuple[int, int, float]] = []
    for number, (equal, signs) in enumerate(sums):
        if unique & set(equal):
            continue  # no two tuples agree
        if len(signs) < 4:
            jobs.append((number, -1, 1.0 if signs else 0.1))
        else:
            a, b = (most[names[i]].bit_length() for i in signs[:2])
            jobs += [(number, bit, 2.0 * min(b, bit + 2 + max(0, enc.n.bit_length() - a))) for bit in range(a)]
    tiles = [(i, j) for i, j in product(range(k), repeat=2) if i < j] + [(i, i) for i in range(k) if k != 2]
    cores = spark.sparkContext.defaultParallelism
    bundles = _bundles(jobs, max(1, min(len(jobs), parallelism or -(-4 * cores // len(tiles)) if len(tiles) < 4 * cores else 1)))

    def pack(group: pa.Table) -> pa.Table:
        data = np.stack([group.column(r).to_numpy().astype(np.int32) for r in some]).tobytes()
        return pa.table({"block": group.column("block").slice(0, 1), "ranks": pa.array([data], pa.binary())})

    dealt = enc.df.select(F.pmod("tid", F.lit(k)).cast("int").alias("block"), *some)
    blocks = written(dealt.groupBy("block").applyInArrow(pack, "block int, ranks binary"), "counted-blocks")
    cells = spark.createDataFrame([(i * k + j, b, block) for i, j in tiles for b in range(len(bundles)) for block in {i, j}], "tile int, bundle int, block int")
    work = blocks.join(F.broadcast(cells), "block").select("tile", "bundle", "ranks").repartition(len(tiles) * len(bundles), "tile", "bundle")

    def run(key: tuple[pa.Scalar, ...], table: pa.Table) -> pa.Table:
        parts = [np.frombuffer(r.as_py(), np.int32).reshape(len(some), -1) for r in table.column("ranks")]
        data = np.concatenate(parts, axis=1) if len(parts) > 1 else parts[0]
        ranks = {r: data[i].astype(np.int64) for i, r in enumerate(some)}
        tile, todo = key[0].as_py(), bundles[key[1].as_py()]
        times = 1 if k == 1 or tile // k != tile % k else 2 - k
        values = [times * measure([ranks[r] for r in names], *sums[number], bit) for number, bit in todo]
        return pa.table({"number": pa.array([number for number, _ in todo], pa.int32()), "value": pa.array(values, pa.int64())})

    found = work.groupBy("tile", "bundle").applyInArrow(run, "number int, value long").groupBy("number").agg(F.sum(F.col("value").cast("decimal(38,0)")).alias("value"))
    value = {r.number: int(r.value) for r in found.collect()}  # one row a sum
    return spark.createDataFrame(states_of(space, {s: value.get(i, 0) for i, s in enumerate(sums)}), schema)
