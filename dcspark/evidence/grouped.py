"""Presume and correct over groups of tuples: 64 pairs a machine word, and lists for rare equalities.

Tuples of a block are grouped by their attributes of few values, so that all pairs of two groups have
one state there.  Of the other attributes each x has a row of bits: the y below it.  Pairs are presumed
unequal there (> where the bit is set, else <), and the pairs of every combination of bits are counted
at once, as how many have all bits of each subset of attributes.  Pairs that are equal in such an
attribute are named by its value index, taken from the presumed state and added to their own.  Where
equality is common, >= is a second row of bits and nothing is listed.  No pair is left out, and a task
holds two blocks, the rows of bits of one strip of y, and a table of states."""

from __future__ import annotations

from collections.abc import Iterator
from functools import partial

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..encode import SMALL, Encoded, _global_order
from .ahead import Tile, block_rows, over_tiles
from .bits import SLICED_CHUNK

#: Words of a strip of y; subsets of bits and words of all of them taken at once.
WIDTH, SUBSETS, STACK = 128, 128, 1 << 18
#: Tuples of x whose counts of 64 at most are added up in two bytes.
SEGMENT = 960
#: Listed pairs held at once.
LISTED = 1_000_000
#: Pairs of groups, and cells of the table of states, beyond which a tile is left to plain tiles.
GROUP_PAIRS, CELLS = 4_000_000, 1 << 23
#: Nanoseconds of a word and subset, of a listed pair, and of a pair in plain tiles, to choose between them.
WORD_NS, LISTED_NS, TILE_NS = 1, 100, 100
#: Tuples a combination of the attributes of few values must have on average.
GROUP_TUPLES = 8
#: Tiles up to which each has a task of its own, as far as dealing them out by key allows.
OWN_TASKS = 2_000


class Grouped:
    """One tile: blocks x and y as arrays of ranks by attribute; of a block with itself each pair once.

    `few` names attributes by which tuples may be grouped; the tile takes as many of the first as pay."""

    def __init__(self, space, x: dict[str, np.ndarray], y: dict[str, np.ndarray], same: bool, weights=None, few: tuple[str, ...] = ()):
        if weights is not None:
            raise ValueError("bits stand for one pair each")
        self.space, self.same = space, same
        self.x, self.y = _in_order(x, few), _in_order(y, few)
        self.nx, self.ny = len(next(iter(x.values()))), len(next(iter(y.values())))
        self.share = [self._equal(g) for g in space.groups]
        plans = [p for k in range(len(few) + 1) if (p := self._plan(few[:k])) is not None]
        self.plan = min(plans, key=lambda p: p[0], default=None)

    def _equal(self, g) -> float:
        """Part of the pairs that are equal in a group, from the value index."""
        low, high = _places(np.sort(self.y[g.right]), self.x[g.left])
        return float((high - low).sum(dtype=np.int64)) / max(1, self.nx * self.ny)

    def _plan(self, few: tuple[str, ...]) -> tuple | None:
        """(nanoseconds, few, groups of attributes without one state, those of them with = as bits)."""
        starts = _starts(self.y, few, self.ny)
        if len(_starts(self.x, few, self.nx)) * len(starts) > GROUP_PAIRS:
            return None
        words = int(((np.diff(np.r_[starts, self.ny]) + 63) // 64).sum())
        many = [i for i, g in enumerate(self.space.groups) if g.left not in few or g.right not in few]
        bits, subsets = set(), 1
        for i in many:
            subsets *= 2 if self.space.groups[i].ordered else 1
        cost = 0.0
        for i in sorted(many, key=lambda i: -self.share[i]):
            factor = 1.5 if self.space.groups[i].ordered else 2
            listed = self.share[i] * self.ny * LISTED_NS
            if listed > subsets * (factor - 1) * words * WORD_NS:
                bits.add(i)
                subsets *= factor
            else:
                cost += listed
        return self.nx * (cost + subsets * words * WORD_NS), few, many, bits

    def counts(self, fragment: int = 0) -> tuple[np.ndarray, np.ndarray]:
        """(words, counts) of the tile's pairs."""
        if self.plan is not None and self.plan[0] <= TILE_NS * self.nx * self.ny:
            _, few, self.many, self.bits = self.plan
            self.x_starts, self.y_starts = _starts(self.x, few, self.nx), _starts(self.y, few, self.ny)
            self.state, self.few_words = self._few_states()
            self.bases = [3 if self.space.groups[i].ordered else 2 for i in self.many]
            if len(self.few_words) * float(np.prod(self.bases, dtype=np.float64)) <= CELLS:
                return self._counted()
        return Tile(self.space, self.x, self.y, self.same).counts(*[fragment] if fragment else [])

    def _few_states(self) -> tuple[np.ndarray, np.ndarray]:
        """Number of the state that two groups of tuples have in the attributes of few values, and its words."""
        code = np.zeros((len(self.x_starts), len(self.y_starts)), np.int64)
        kept, found = [], np.zeros((1, self.space.n_words), np.int64)
        for i, g in enumerate(self.space.groups):
            if i in self.many:
                continue
            a, b = self.x[g.left][self.x_starts][:, None], self.y[g.right][self.y_starts][None, :]
            code = code * 3 + ((a >= b).astype(np.int8) + (a > b) if g.ordered else a == b)
            kept.append(i)
            if len(kept) % 16 == 0 or i == len(self.space.groups) - 1:  # made dense before it overflows
                found, code, kept = self._dense(found, code, kept)
        found, code, _ = self._dense(found, code, kept)
        return code.astype(np.int32), found

    def _dense(self, found: np.ndarray, code: np.ndarray, kept: list[int]) -> tuple[np.ndarray, np.ndarray, list[int]]:
        some, place = np.unique(code, return_inverse=True)
        out, rest = np.zeros((len(some), self.space.n_words), np.int64), some.copy()
        for i in reversed(kept):
            w, at = self.space.layout[i]
            out[:, w] |= (rest % 3) << at
            rest //= 3
        return out | found[rest], place.reshape(code.shape).astype(np.int64), []

    def _counted(self) -> tuple[np.ndarray, np.ndarray]:
        self.sizes = [(3 if i in self.bits else 2) if self.space.groups[i].ordered else 1 + (i in self.bits) for i in self.many]
        self.sums = np.zeros((int(np.prod(self.sizes, dtype=np.int64)), len(self.few_words)), np.int64)
        slots = _slots(self.y_starts, self.ny)
        group_of = np.searchsorted(self.y_starts, slots.reshape(-1, 64)[:, 0], "right") - 1  # a word's first slot is never empty
        for a in range(0, len(group_of), WIDTH):
            self._strip(slots[a * 64 : (a + WIDTH) * 64], group_of[a : a + WIDTH])
        table = self._exact().reshape(-1)
        for i in self.many:
            if i not in self.bits:
                self._correct(table, i)
        at = np.flatnonzero(table)
        p, s = np.divmod(at, len(self.few_words))
        words = self.few_words[s]
        for i, base in zip(reversed(self.many), reversed(self.bases), strict=True):
            w, bit = self.space.layout[i]
            words[:, w] |= (p % base).astype(np.int64) << bit
            p = p // base
        return words, table[at]

    # -- bits ------------------------------------------------------------------------------------
    def _strip(self, slots: np.ndarray, group_of: np.ndarray) -> None:
        """All x with the y of some slots (-1 is empty): sums by subset of bits and state."""
        there = np.flatnonzero(slots >= 0)
        ys, width = slots[there], len(group_of)
        tables, places = {}, []
        for i in self.many:
            g = self.space.groups[i]
            if g.right not in tables:
                tables[g.right] = _below(self.y[g.right][ys], there, width)
            places.append((tables[g.right][1], *_places(tables[g.right][0], self.x[g.left])))
        full = np.packbits(slots >= 0, bitorder="little").view(np.uint64)
        inner = len(self.many)  # the attributes from here on are taken at once, those before one subset after the other
        while inner and np.prod(self.sizes[inner - 1 :]) <= SUBSETS:
            inner -= 1
        subsets = int(np.prod(self.sizes[inner:], dtype=np.int64))
        rows = max(3, STACK // (subsets * width) // 3 * 3)
        self.stack, self.ones = np.empty(subsets * rows * width, np.uint64), np.empty(subsets * rows * width, np.uint8)
        sums = np.empty((len(self.sums) // subsets, subsets, width), np.uint16)
        nx = min(self.nx, int(ys[-1])) if self.same else self.nx  # of the block itself, only x before y
        for f, start, end in _segments(self.x_starts, nx):
            sums[:] = 0
            for a in range(start, end, rows):
                b = min(a + rows, end)
                some = np.minimum(np.arange(a, b + (a - b) % 3), b - 1)  # full threes
                root = np.tile(full, (len(some), 1))
                if self.same and b > ys[0]:
                    root = np.packbits(slots[None, :] > some[:, None], axis=1, bitorder="little").view(np.uint64)
                root[b - a :] = 0
                self.leaf = 0
                self._walk(root, [self._rows(i, *p, some) for i, p in zip(self.many, places, strict=True)], 0, inner, sums)
            state = self.state[f, group_of]
            order = np.argsort(state, kind="stable")
            state = state[order]
            first = np.flatnonzero(np.r_[True, state[1:] != state[:-1]])
            self.sums[:, state[first]] += np.add.reduceat(sums.reshape(-1, width)[:, order], first, axis=1, dtype=np.int64)

    def _rows(self, i: int, table: np.ndarray, low: np.ndarray, high: np.ndarray, some: np.ndarray) -> list[np.ndarray]:
        """Rows of bits of some x: >, and >= or = where equality is taken as bits."""
        if self.space.groups[i].ordered:
            return [table[low[some]], *([table[high[some]]] if i in self.bits else [])]
        return [table[high[some]] ^ table[low[some]]] if i in self.bits else []

    def _walk(self, node: np.ndarray, rows: list[list[np.ndarray]], depth: int, inner: int, sums: np.ndarray) -> None:
        """Adds the pairs that have all bits of a subset, for each subset of the attributes from depth on."""
        if depth < inner:
            self._walk(node, rows, depth + 1, inner, sums)
            for r in rows[depth]:
                self._walk(node & r, rows, depth + 1, inner, sums)
            return
        n, width = node.shape
        subsets = sums.shape[1]
        stack = self.stack[: subsets * n * width].reshape(subsets, n, width)
        ones = self.ones[: subsets * n * width].reshape(subsets, 3, n // 3, width)
        stack[0], made = node, 1
        for some in reversed(rows[inner:]):
            for k, r in enumerate(some, 1):
                np.bitwise_and(stack[:made], r, out=stack[made * k : made * (k + 1)])
            made *= 1 + len(some)
        np.bitwise_count(stack, out=ones.reshape(stack.shape))
        three = ones[:, 0] + ones[:, 1]  # three counts of at most 64 fit a byte
        three += ones[:, 2]
        for k in range(n // 3):
            np.add(sums[self.leaf], three[:, k], out=sums[self.leaf])
        self.leaf += 1

    def _exact(self) -> np.ndarray:
        """Pairs by their states from pairs by subsets, attribute by attribute; listed equalities have none yet."""
        out = self.sums.reshape(*self.sizes, -1)
        for axis, i in enumerate(self.many):
            part = np.moveaxis(out, axis, 0)
            zero = np.zeros_like(part[0])
            if self.space.groups[i].ordered:
                part = [part[0] - part[2], part[2] - part[1], part[1]] if i in self.bits else [part[0] - part[1], zero, part[1]]
            else:
                part = [part[0] - part[1], part[1]] if i in self.bits else [part[0], zero]
            out = np.stack(part, axis)
        return np.ascontiguousarray(out)

    # -- lists -----------------------------------------------------------------------------------
    def _correct(self, table: np.ndarray, i: int) -> None:
        """Pairs listed as equal in group i, and in no listed group before it, go from their presumed state to their own."""
        x_group, y_group = _group_of(self.x_starts, self.nx), _group_of(self.y_starts, self.ny)
        for xs, ys in self._listed(i):
            at, moved = np.zeros(len(xs), np.int64), np.zeros(len(xs), np.int64)
            new = np.ones(len(xs), bool)
            for j, base in zip(self.many, self.bases, strict=True):
                g = self.space.groups[j]
                a, b = self.x[g.left][xs], self.y[g.right][ys]
                at *= base
                moved *= base
                equal = a == b
                at += equal
                if g.ordered:
                    above = (a > b).astype(np.int64) * 2
                    at += above
                if j not in self.bits:
                    moved += equal
                    if j < i:
                        new &= ~equal
            s = self.state[x_group[xs[new]], y_group[ys[new]]]
            at, moved = at[new], moved[new]
            own, presumed = at * len(self.few_words) + s, (at - moved) * len(self.few_words) + s
            table += np.bincount(own, minlength=len(table))
            table -= np.bincount(presumed, minlength=len(table))

    def _listed(self, i: int) -> Iterator[tuple[np.ndarray, np.ndarray]]:
        """(x, y) of the pairs equal in group i, some at a time."""
        g = self.space.groups[i]
        order = np.argsort(self.y[g.right], kind="stable")
        low, high = _places(self.y[g.right][order], self.x[g.left])
        sizes = high - low
        ends = np.cumsum(sizes)
        a = 0
        while a < self.nx:
            done = int(ends[a - 1]) if a else 0
            b = max(a + 1, int(np.searchsorted(ends, done + LISTED, "right")))
            n = sizes[a:b]
            xs = np.repeat(np.arange(a, b), n)
            ys = order[np.arange(len(xs)) + np.repeat(low[a:b] - (ends[a:b] - n - done), n)]
            if self.same:
                after = ys > xs
                xs, ys = xs[after], ys[after]
            if len(xs):
                yield xs, ys
            a = b


def _in_order(block: dict[str, np.ndarray], few: tuple[str, ...]) -> dict[str, np.ndarray]:
    if not few:
        return block
    order = np.lexsort([block[c] for c in reversed(few)])
    return {c: v[order] for c, v in block.items()}


def _starts(block: dict[str, np.ndarray], few: tuple[str, ...], n: int) -> np.ndarray:
    """First tuples of the groups alike in some attributes, in a block in their order."""
    new = np.zeros(n, bool)
    new[:1] = True
    for c in few:
        new[1:] |= block[c][1:] != block[c][:-1]
    return np.flatnonzero(new)


def _segments(starts: np.ndarray, n: int) -> Iterator[tuple[int, int, int]]:
    """(group, start, end) of the first n tuples, groups of many in several."""
    for f, (a, b) in enumerate(zip(starts.tolist(), [*starts[1:].tolist(), n], strict=True)):
        for start in range(a, min(b, n), SEGMENT):
            yield f, start, min(start + SEGMENT, b, n)


def _group_of(starts: np.ndarray, n: int) -> np.ndarray:
    return np.repeat(np.arange(len(starts)), np.diff(np.r_[starts, n]))


def _slots(starts: np.ndarray, n: int) -> np.ndarray:
    """Tuple at each bit, -1 where there is none: each group begins a word."""
    sizes = np.diff(np.r_[starts, n])
    words = (sizes + 63) // 64
    first = (np.cumsum(words) - words) * 64
    out = np.full(int(words.sum()) * 64, -1, np.int64)
    out[np.arange(n) + np.repeat(first - starts, sizes)] = np.arange(n)
    return out


def _places(keys: np.ndarray, values: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    return np.searchsorted(keys, values, "left"), np.searchsorted(keys, values, "right")


def _below(values: np.ndarray, slots: np.ndarray, width: int) -> tuple[np.ndarray, np.ndarray]:
    """Values in order, and rows of bits: row i names the slots of the first i of them."""
    order = np.argsort(values, kind="stable")
    at = slots[order]
    rows = np.zeros((len(values) + 1, width), np.uint64)
    rows[np.arange(1, len(rows)), at >> 6] = np.uint64(1) << (at & 63).astype(np.uint64)
    return values[order], np.bitwise_or.accumulate(rows, axis=0, out=rows)


def grouped(enc: Encoded) -> DataFrame:
    """Evidence of every pair, tile by tile, where the tuples of a block are alike in attributes of few values.

    Needs a space that has the swapped order of its cross pairs."""
    names, cores = list(enc.column), enc.df.sparkSession.sparkContext.defaultParallelism
    distinct = enc.df.agg(*[F.approx_count_distinct(c).alias(c) for c in enc.column.values()]).first()
    names.sort(key=lambda c: distinct[enc.column[c]])
    firsts = [names[: k + 1] for k in range(len(names))]
    alike = enc.df.agg(*[F.approx_count_distinct(F.xxhash64(*[enc.column[c] for c in p])).alias(f"n{k}") for k, p in enumerate(firsts)]).first()
    few = max((p for p, n in zip(firsts, alike, strict=True) if n * GROUP_TUPLES <= enc.n), key=len, default=[])
    # Tids in that order, so that a block has whole groups; the other attributes cut large ones.
    keys = [F.col(enc.column[c]) for c in names]
    dealt = _global_order(enc.df.drop("tid"), keys, "tid", enc.n, SMALL)
    k = -(-enc.n // block_rows(enc.n, SLICED_CHUNK, cores))
    tasks = k * (k + 1) if k * (k + 1) // 2 <= OWN_TASKS else None
    return over_tiles(Encoded(dealt, enc.n, enc.space, enc.column), partial(Grouped, few=tuple(few)), SLICED_CHUNK, parallelism=tasks, ranges=True)
