"""Sums of signs of large tables: coarse and fine signs, so that no tuple meets more than its bucket.

The ranks of an attribute are cut into buckets of about as many tuples each.  The sign of a pair is
then its coarse sign, that of the two buckets, or, within one bucket, its fine sign.  A product of
signs is so the product of the coarse ones, plus for each attribute the product of its fine sign with
the coarse signs of the attributes before it and the whole signs of those after it.  The first is
read off a histogram of buckets, signs being applied along one axis after the other.  The others, and
all sums over pairs that agree on an attribute of many values, need only the tuples of one bucket.

Every tuple is dealt once to a bucket of each attribute of many values, and once, as bucket numbers,
for each choice of attributes of few values that are to be equal.  Products of four signs within a
bucket are counted as bits, 64 pairs a word.  The driver holds one number a sum and a histogram."""

from __future__ import annotations

from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..encode import Encoded
from .counted import TASK_TUPLES, Sum, _dense, _joined, _pairs_within, states_of, sums_of, two_signs

#: From so many tuples on, they are dealt to buckets.
PARTED_TUPLES = 50_000
#: Buckets of an attribute at most, and tuples of a bucket where there are fewer of them.
GRID, BUCKET_TUPLES = 96, 30_000
#: Cells of an attribute's histogram, from which buckets are made.
BINS = 4096
#: Combinations at most of the attributes of few values, whose groups are not dealt to buckets.
FEW = 64
#: Tuples up to which four signs are taken pair by pair (as bits) where a histogram has many cells, and groups listed as pairs.
DIRECT, LISTED = 250_000, 48
#: Pairs that take the time of a histogram's cell; tuples from which four signs are cut once more, and of a part.
CELL_PAIRS, SPLIT, PART = 290, 40_000, 3_000
#: Tuples of y taken together, words of a chunk of x, and tuples dealt out at once.
STRIP, WORDS, DEALT = 2048, 32768, 250_000


def _signed(h: np.ndarray, axis: int) -> np.ndarray:
    """Sums of h over the places before each one, less those over the places after it."""
    run = np.cumsum(h, axis=axis)
    total = np.take(run, [-1], axis=axis)
    run *= 2
    run -= h
    run -= total
    return run


def coarse_two(a: np.ndarray, b: np.ndarray, na: int, nb: int) -> int:
    """Concordant less discordant pairs of bucket numbers."""
    h = np.bincount(a.astype(np.int64) * nb + b, minlength=na * nb).reshape(na, nb)
    return int((h * _signed(_signed(h, 0), 1)).sum()) // 2


def coarse_four(cols: list[np.ndarray], sizes: list[int]) -> int:
    """Sum of the product of the signs of four bucket numbers over all pairs."""
    (a, *rest), (na, *dims), m = cols, sizes, len(cols[0])
    if m <= DIRECT and na * dims[0] * dims[1] * dims[2] * CELL_PAIRS > m * m:
        return four_bits(cols)
    order = np.argsort(a, kind="stable")
    starts = np.searchsorted(a[order], np.arange(na + 1))
    seen, total = np.zeros(dims, np.int64), 0
    for v in range(na):
        rows = order[starts[v] : starts[v + 1]]
        if not len(rows):
            continue
        at = (rest[0][rows].astype(np.int64) * dims[1] + rest[1][rows]) * dims[2] + rest[2][rows]
        if v and seen.any():
            total += int(_signed(_signed(_signed(seen, 0), 1), 2).reshape(-1)[at].sum())
        seen += np.bincount(at, minlength=seen.size).reshape(dims)
    return total


class _Strip:
    """Rows of bits of some y by one attribute: those below a value, and those that have it."""

    def __init__(self, ranks: np.ndarray, start: int, end: int, n: int):
        width = -(-(end - start) // 64)
        there = np.zeros(n + 1, np.int32)
        there[ranks[start:end] + 1] = 1
        self.place = np.cumsum(there, dtype=np.int32)  # of each rank: how many distinct ones of the strip are below
        k, y = int(self.place[-1]), np.arange(end - start)
        own = np.zeros((k + 1, width), np.uint64)  # the last row is that of values the strip does not have
        np.add.at(own, (self.place[ranks[start:end]], y >> 6), np.uint64(1) << (y & 63).astype(np.uint64))
        self.own = own
        self.below = np.zeros((k + 1, width), np.uint64)
        np.bitwise_or.accumulate(own[:-1], axis=0, out=self.below[1:])
        self.equal = np.where(there[1:] > 0, self.place[:-1], k).astype(np.int32)


def _ones(words: np.ndarray) -> int:
    return int(np.bitwise_count(words).sum(dtype=np.int64))


@lru_cache(4)
def _later(n: int) -> np.ndarray:
    """Rows of bits of n y: those from each place on."""
    at = np.arange(-(-n // 64) * 64, dtype=np.int16)
    return np.packbits((at >= np.arange(n + 1, dtype=np.int16)[:, None]) & (at < n), axis=1, bitorder="little").view(np.uint64)


def four_bits(cols: list[np.ndarray]) -> int:
    """Sum of the product of four signs over all pairs of rows, 64 pairs a word."""
    m = len(cols[0])
    if m < 2:
        return 0
    cols = [_dense(c) for c in cols]
    spans = [int(c.max()) + 1 for c in cols]
    if min(spans) < 2:
        return 0
    first = int(np.argmin(spans))  # ties of the attribute that orders the rows cost nothing
    order = np.argsort(cols[first], kind="stable")
    a = cols[first][order]
    rest = [(c[order], n) for i, (c, n) in enumerate(zip(cols, spans, strict=True)) if i != first]
    total = 0
    for start in range(0, m, STRIP):
        end = min(start + STRIP, m)
        sure, nx = int(np.searchsorted(a, a[start])), int(np.searchsorted(a, a[end - 1]))  # x below all y, below any
        if not nx:
            continue
        strips = [(_Strip(c, start, end, n), c, n < m) for c, n in rest]
        width = strips[0][0].below.shape[1]
        step = max(1, WORDS // width)
        for lo, hi in [(i, min(i + step, sure)) for i in range(0, sure, step)] + [(i, min(i + step, nx)) for i in range(sure, nx, step)]:
            odd, none = None, None
            for s, c, ties in strips:
                rank = c[lo:hi]
                below = s.below[s.place[rank]]
                odd = below if odd is None else np.bitwise_xor(odd, below, out=odd)
                if ties:
                    same = s.own[s.equal[rank]]
                    none = same if none is None else np.bitwise_or(none, same, out=none)
            if lo >= sure:
                later = _later(end - start)[np.searchsorted(a[start:end], a[lo:hi], "right")]  # y from there on are above x
                valid = later if none is None else later & ~none
                total += _ones(valid) - 2 * _ones(odd & valid)
            elif none is None:
                total += (hi - lo) * (end - start) - 2 * _ones(odd)
            else:
                np.bitwise_or(odd, none, out=odd)
                total += (hi - lo) * (end - start) + _ones(none) - 2 * _ones(odd)
    return total


def four_cut(cols: list[np.ndarray]) -> int:
    """The same, many rows by coarse and fine signs again."""
    m = len(cols[0])
    if m < SPLIT:
        return four_bits(cols)
    cols, parts = [_dense(c) for c in cols], max(2, min(24, m // PART))
    marks = []
    for c in cols:
        n = np.bincount(c)
        marks.append(((np.cumsum(n) - n) * parts // m)[c])
    total = coarse_four(marks, [parts] * 4)
    for k, mark in enumerate(marks):
        mixed = [*marks[:k], *cols[k:]]
        order = np.argsort(mark, kind="stable")
        ends = np.cumsum(np.bincount(mark, minlength=parts)).tolist()
        total += sum(four_bits([c[order[a:b]] for c in mixed]) for a, b in zip([0, *ends], ends, strict=False))
    return total


def four_within(group: np.ndarray, cols: list[np.ndarray]) -> int:
    """Sum of the product of four signs over the pairs within groups (numbered densely)."""
    order = np.argsort(group, kind="stable")
    sizes = np.bincount(group)
    ends = np.cumsum(sizes)
    cols = [c[order] for c in cols]
    total = sum(four_cut([c[e - s : e] for c in cols]) for s, e in zip(sizes.tolist(), ends.tolist(), strict=True) if s > LISTED)
    size = sizes[group[order]]
    rows = np.flatnonzero(size <= LISTED)
    after = ends[group[order][rows]] - rows - 1
    for i in range(0, len(rows), 40_000):
        left, n = rows[i : i + 40_000], after[i : i + 40_000]
        x = np.repeat(left, n)
        y = x + 1 + np.arange(len(x)) - np.repeat(np.cumsum(n) - n, n)
        out = np.ones(len(x), np.int8)
        for c in cols:
            out *= np.sign(c[y] - c[x]).astype(np.int8)
        total += int(out.sum(dtype=np.int64))
    return total


def within(group: np.ndarray, cols: list[np.ndarray]) -> int:
    """Sum of the product of no, two or four signs over the pairs within groups."""
    if not cols:
        return _pairs_within(group)
    return two_signs(group, *cols) if len(cols) == 2 else four_within(group, cols)


def _refined(group: np.ndarray, col: np.ndarray, rows: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Groups split by a column, without rows that are then alone: dense numbers, and the rows."""
    part = _dense(_joined([group, col[rows]], len(rows)))
    keep = np.flatnonzero(np.bincount(part)[part] > 1)
    return _dense(part[keep]), rows[keep]


Jobs = dict[tuple[int, ...], list[tuple[int, tuple[int, ...]]]]  # equal attributes: sums by number, with their signs


def agreeing(data: np.ndarray, group: np.ndarray, rows: np.ndarray, jobs: Jobs, equal: tuple[int, ...] = ()) -> Iterator[tuple[int, int]]:
    """(number, value) of the sums over pairs of a group that agree on further attributes too."""
    if not len(rows):
        return
    for number, signs in jobs.get(equal, ()):
        yield number, within(group, [data[s][rows] for s in signs])
    for i in sorted({e[len(equal)] for e in jobs if len(e) > len(equal) and e[: len(equal)] == equal}):
        yield from agreeing(data, *_refined(group, data[i], rows), jobs, (*equal, i))


def parted(enc: Encoded, buckets: int | None = None, most: int = TASK_TUPLES) -> DataFrame | None:
    """Evidence of a countable space by coarse and fine signs; nothing if a bucket had more than `most`
    tuples, since one value has so many."""
    space, spark, n = enc.space, enc.df.sparkSession, enc.n
    names = [enc.column[g.left] for g in space.groups]
    every, ordered = range(len(names)), [i for i, g in enumerate(space.groups) if g.ordered]
    top = enc.df.agg(*[F.max(r) for r in names]).first()
    span = [int(t) + 1 for t in top]
    cell = [-(-s // BINS) for s in span]
    few: list[int] = []
    cells = 1
    for i in sorted(every, key=lambda i: (span[i], i)):
        if (cells := cells * span[i]) > FEW:
            break
        few.append(i)
    wide = [i for i in every if i not in few]
    parts = buckets or min(GRID, max(2, -(-n // BUCKET_TUPLES)))
    starts = {i: np.arange(span[i]) for i in few}  # first rank of each bucket
    if wide:
        bins = F.explode(F.array(*[F.struct(F.lit(i).alias("at"), F.expr(f"cast({names[i]} div {cell[i]} as int)").alias("bin")) for i in wide]))
        counts = {i: np.zeros(BINS + 1, np.int64) for i in wide}
        for r in enc.df.select(bins.alias("e")).groupBy("e.at", "e.bin").count().collect():  # at most BINS rows an attribute
            counts[r["at"]][r["bin"]] = r["count"]
        for i in wide:
            before = np.cumsum(counts[i]) - counts[i]
            bucket = np.minimum(before * parts // n, parts - 1)
            if int(np.bincount(bucket, counts[i]).max()) > most:
                return None
            starts[i] = np.flatnonzero(np.r_[True, bucket[1:] != bucket[:-1]]) * cell[i]
    sums = sums_of(space)
    agree: dict[int, Jobs] = {i: {} for i in wide}
    fine: dict[int, Jobs] = {i: {} for i in wide}
    grids: Jobs = {}
    for number, (equal, signs) in enumerate(sums):
        if some := [i for i in equal if i in starts and i not in few]:
            home = max(some, key=lambda i: (span[i], i))  # few tuples agree there
            agree[home].setdefault(tuple(e for e in equal if e != home), []).append((number, signs))
            continue
        grids.setdefault(equal, []).append((number, signs))
        for s in signs:
            if s in fine:
                fine[s].setdefault(equal, []).append((number, signs))
    choices = list(grids)
    size = {i: len(s) for i, s in starts.items()}
    kinds = "part int, bucket int, data binary"

    def coarse(i: int, ranks: np.ndarray) -> np.ndarray:
        return (np.searchsorted(starts[i], ranks, "right") - 1).astype(np.uint8)

    def cut(data: np.ndarray) -> pa.RecordBatch:
        rough = {i: coarse(i, data[i]) for i in every}
        marks = np.stack([rough[i] for i in ordered]) if ordered else np.empty((0, data.shape[1]), np.uint8)
        out: list[tuple[int, int, bytes]] = []
        jobs = [(i, rough[i].astype(np.int64), data) for i in wide] + [(-1 - c, _joined([rough[i].astype(np.int64) for i in equal], data.shape[1]), marks if ordered else data[:1].astype(np.uint8)) for c, equal in enumerate(choices)]
        for part, key, what in jobs:
            order = np.argsort(key, kind="stable")
            found, first = np.unique(key[order], return_index=True)
            what = what[:, order]
            out += [(part, int(k), what[:, a:b].tobytes()) for k, a, b in zip(found, first, [*first[1:], len(order)], strict=True)]
        return pa.RecordBatch.from_arrays([pa.array([o[0] for o in out], pa.int32()), pa.array([o[1] for o in out], pa.int32()), pa.array([o[2] for o in out], pa.binary())], ["part", "bucket", "data"])

    def deal(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held, rows = [], 0
        for b in batches:
            if b.num_rows:
                held.append(np.stack([b.column(i).to_numpy(zero_copy_only=False).astype(np.int32) for i in every]))
                rows += b.num_rows
            if rows >= DEALT:
                yield cut(np.concatenate(held, axis=1))
                held, rows = [], 0
        if held:
            yield cut(np.concatenate(held, axis=1))

    def bucket(at: int, data: np.ndarray) -> Iterator[tuple[int, int]]:
        rows = np.arange(data.shape[1])
        yield from agreeing(data, *_refined(np.zeros(len(rows), np.int64), data[at], rows), agree[at])
        if int(data[at].min()) == int(data[at].max()):
            return  # no fine sign
        rough = {i: coarse(i, data[i]).astype(np.int64) for i in ordered if i < at}
        for equal, jobs in fine[at].items():
            group = _dense(_joined([data[i] for i in equal], len(rows)))
            for number, signs in jobs:
                yield number, within(group, [rough.get(s, data[s]) for s in signs])

    def histogram(equal: tuple[int, ...], marks: np.ndarray) -> Iterator[tuple[int, int]]:
        m = marks.shape[1]
        for number, signs in grids[equal]:
            cols, sizes = [marks[ordered.index(s)] for s in signs], [size[s] for s in signs]
            yield number, m * (m - 1) // 2 if not signs else coarse_two(*cols, *sizes) if len(signs) == 2 else coarse_four(cols, sizes)

    def run(key: tuple[pa.Scalar, ...], table: pa.Table) -> pa.Table:
        part = key[0].as_py()
        kind, lines = (np.int32, len(names)) if part >= 0 else (np.uint8, max(1, len(ordered)))
        data = np.concatenate([np.frombuffer(b.as_py(), kind).reshape(lines, -1) for b in table.column("data")], axis=1)
        found = list(bucket(part, data.astype(np.int64)) if part >= 0 else histogram(choices[-1 - part], data))
        return pa.table({"number": pa.array([f[0] for f in found], pa.int32()), "value": pa.array([f[1] for f in found], pa.int64())})

    tasks = sum(size[i] for i in wide) + sum(int(np.prod([span[i] for i in e], dtype=np.int64)) for e in choices)
    dealt = enc.df.select(*names).mapInArrow(deal, kinds).repartition(max(1, min(tasks, 1000)), "part", "bucket")
    values = dealt.groupBy("part", "bucket").applyInArrow(run, "number int, value long").groupBy("number").agg(F.sum(F.col("value").cast("decimal(38,0)")).alias("value"))
    total: dict[int, int] = {r.number: int(r.value) for r in values.collect()}  # one row a sum
    found: dict[Sum, int] = {s: total.get(i, 0) for i, s in enumerate(sums)}
    return spark.createDataFrame(states_of(space, found), ", ".join(f"{w} long" for w in (*space.words, "cnt")))
