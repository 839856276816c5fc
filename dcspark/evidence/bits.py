"""Every predicate of every pair as one bit, 64 pairs of a tuple a machine word.

A tile meets each of its x with all its y.  The places of y in the order of an attribute give, for
each of its values, one row of bits that say which y are below.  Two such rows are the truth of all
six predicates of an x with every y: > and >=, their complements <= and <, and what lies between,
= and !=.  The pairs of a state of all groups are then counted by AND and by counting bits, group
after group; words without a pair left are skipped.  Nothing is presumed and no pair is left out."""

from __future__ import annotations

from functools import cached_property

import numpy as np

from ..space import PredicateSpace

#: Tuples of y taken together, and words of a chunk of x.
STRIP, WORDS = 8192, 32768
#: Pairs of a tile: some 65,000 tuples a block.
SLICED_CHUNK = 1 << 32


def _ones(words: np.ndarray) -> int:
    return int(np.bitwise_count(words).sum(dtype=np.int64))


class Below:
    """Rows of bits by place: row i names the y whose value is less than the i-th distinct one."""

    def __init__(self, values: np.ndarray, width: int):
        self.keys, place = np.unique(values, return_inverse=True)
        self.order = np.argsort(place, kind="stable")
        self.starts = np.searchsorted(place[self.order], np.arange(len(self.keys) + 1))
        self.place, self.width = place, width

    @cached_property
    def rows(self) -> np.ndarray:
        """Made when first asked for: no y is below where a whole tile is in order."""
        padded = np.full(self.width * 64, len(self.keys), np.int32)
        padded[: len(self.place)] = self.place
        rows = np.empty((len(self.keys) + 1, self.width), np.uint64)
        for a in range(0, len(rows), 256):
            steps = np.arange(a, min(a + 256, len(rows)), dtype=np.int32)
            rows[a : a + 256] = np.packbits(padded[None, :] < steps[:, None], axis=1, bitorder="little").view(np.uint64)
        return rows

    def bounds(self, values: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Rows of the y below each value, and of those not above it."""
        low = np.searchsorted(self.keys, values)
        there = self.keys[np.minimum(low, len(self.keys) - 1)] == values
        return low, low + there

    def listed(self, low: np.ndarray, high: np.ndarray) -> tuple[np.ndarray, np.ndarray] | None:
        """Words that hold a y between the two rows, and their places; nothing where there are many."""
        start, sizes = self.starts[low], self.starts[high] - self.starts[low]
        n = int(sizes.sum())
        if n * 8 > len(low) * self.width:
            return None
        inside = np.arange(n) - np.repeat(np.cumsum(sizes) - sizes, sizes)
        y = self.order[np.repeat(start, sizes) + inside]
        at, bit = np.repeat(np.arange(len(low)) * self.width, sizes) + (y >> 6), np.uint64(1) << (y & 63).astype(np.uint64)
        order = np.argsort(at, kind="stable")
        at, bit = at[order], bit[order]
        first = np.flatnonzero(np.r_[True, at[1:] != at[:-1]]) if n else np.empty(0, np.int64)
        return at[first], np.bitwise_or.reduceat(bit, first) if n else bit


class Sliced:
    """One tile: blocks x and y as arrays of ranks by attribute; of a block with itself only y > x."""

    def __init__(self, space: PredicateSpace, x: dict[str, np.ndarray], y: dict[str, np.ndarray], same: bool, weights=None):
        if weights is not None:
            raise ValueError("bits stand for one pair each")
        self.space, self.x, self.y, self.same = space, x, y, same
        self.nx, self.ny = len(next(iter(x.values()))), len(next(iter(y.values())))

    def counts(self, fragment: int = 0) -> tuple[np.ndarray, np.ndarray]:
        """(words, counts) of the tile's pairs."""
        self.found: dict[tuple[int, ...], int] = {}
        for start in range(0, self.ny, STRIP):
            self._strip(start, min(start + STRIP, self.ny))
        words = np.array(list(self.found), np.int64).reshape(len(self.found), self.space.n_words)
        return words, np.array(list(self.found.values()), np.int64)

    def _strip(self, start: int, end: int) -> None:
        """All x with the y from start to end."""
        width = -(-(end - start) // 64)
        table = {r: Below(self.y[r][start:end], width) for r in {g.right for g in self.space.groups}}
        full = np.packbits(np.arange(width * 64) < end - start, bitorder="little").view(np.uint64)
        nx = min(self.nx, end) if self.same else self.nx
        groups = []
        for i, g in enumerate(self.space.groups):
            low, high = table[g.right].bounds(self.x[g.left][:nx])
            groups.append((float(np.mean(high > low)), i, table[g.right], low, high))
        groups.sort(key=lambda g: (g[0], g[1]))  # where few are equal, few words go on
        step = max(1, WORDS // width)
        every = np.tile(full, step)
        for a in range(0, nx, step):
            b = min(a + step, nx)
            node, n = every[: (b - a) * width], (b - a) * (end - start)
            if self.same and b > start:  # of the strip itself, only the y after x
                after = np.arange(start, start + width * 64)[None, :] > np.arange(a, b)[:, None]
                node = node & np.packbits(after, axis=1, bitorder="little").view(np.uint64).reshape(-1)
                n = _ones(node)
            if n:
                self._walk(node, n, None, [self._states(*g[1:], a, b) for g in groups], 0, [0] * self.space.n_words)

    def _states(self, i: int, table: Below, low: np.ndarray, high: np.ndarray, a: int, b: int) -> tuple:
        """Group, words of > and of = in a chunk (none where no pair has it), and the places of = where those are few."""
        low, high = low[a:b], high[a:b]
        greater = table.rows[low].reshape(-1) if self.space.groups[i].ordered and low.any() else None
        if not (high > low).any():
            return i, greater, None, None
        if (few := table.listed(low, high)) is not None:
            return i, greater, few[1], few[0]
        return i, greater, (table.rows[high] ^ table.rows[low]).reshape(-1), None

    def _walk(self, node: np.ndarray, n: int, at: np.ndarray | None, states: list[tuple], depth: int, code: list[int]) -> None:
        """Counts the n pairs of a node, words at places `at` of the chunk, by the states of the groups from depth on."""
        if depth == len(states):
            key = tuple(code)
            self.found[key] = self.found.get(key, 0) + n
            return
        i, greater, equal, few = states[depth]
        word, bit = self.space.layout[i]

        def on(part: np.ndarray, n: int, at: np.ndarray | None, state: int) -> None:
            if n:
                more = code if not state else [c | state << bit if w == word else c for w, c in enumerate(code)]
                if depth + 1 < len(states) and n * 8 <= len(part):  # the words that still have a pair
                    there = np.flatnonzero(part)
                    part, at = part[there], there if at is None else at[there]
                self._walk(part, n, at, states, depth + 1, more)

        last, rest, left = depth + 1 == len(states), node, n
        if equal is not None and few is not None:
            if at is None:
                hit, e, places = few, node[few] & equal, few
            else:
                pos = np.minimum(np.searchsorted(few, at), len(few) - 1)
                hit = np.flatnonzero(few[pos] == at)
                e, places = node[hit] & equal[pos[hit]], at[hit]
            if k := _ones(e):
                on(e, k, places, 1)
                left -= k
                if not last:
                    rest = node.copy()
                    rest[hit] ^= e
        elif equal is not None:
            e = node & (equal if at is None else equal[at])
            if k := _ones(e):
                on(e, k, at, 1)
                left -= k
                if not last:
                    rest = node ^ e
        if greater is not None and left:
            e = rest & (greater if at is None else greater[at])  # no y is both
            if k := _ones(e):
                on(e, k, at, 2)
                left -= k
                if left and not last:
                    rest = rest ^ e
        on(rest, left, at, 0)
