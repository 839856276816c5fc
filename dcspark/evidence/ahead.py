"""The presume-and-correct method in tiles of pairs: value indexes, shrunk lists, XOR, fragments.

Tuples are dealt to blocks by tid, and a task takes one block of x and one of y, a chunk of pair
ids in both dimensions.  There every evidence starts as presumed (<, !=), which is code 0.  For each
attribute pair the index of y's values (its tuples in order of value) is probed with x's values:
the places from `low` to `high` of that order hold equal values, those before `low` smaller ones.
These are the lists of pairs whose evidence must be corrected, already shrunk to the chunk, and in
a chunk that meets itself to y > x.  Corrections are XORed into fragments of some rows of x, by list
where the closed-form length of the lists is a small part of the fragment, else over the whole
fragment by comparing places with `low` and `high`.  A fragment's distinct codes are counted before
the next one begins.  No task holds more than two blocks and a fragment, and the driver none."""

from __future__ import annotations

import math

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..encode import Encoded
from ..space import PredicateSpace
from ..storage import written
from .codes import LONG, merge_evidence, self_code, with_mirror
from .counted import COUNTED_PAIRS, countable, counted

#: Pairs of a tile, so that a block has some 31,000 tuples: each block is read once for every other one,
#: and what a task holds of a tile's pairs is a fragment.
CHUNK, FRAGMENT = 1_000_000_000, 200_000
#: Lists that hold less than this part of a fragment are expanded and corrected one by one.
LIST_SHARE = 1 / 16
BINS = 1 << 21


def planes_of(space: PredicateSpace) -> tuple[list[tuple[int, int]], int]:
    """(plane, bit) of each group, no group across two planes of eight bits, and their number."""
    out, plane, at = [], 0, 0
    for g in space.groups:
        bits = 2 if g.ordered else 1
        if at + bits > 8:
            plane, at = plane + 1, 0
        out.append((plane, at))
        at += bits
    return out, plane + 1


def distinct_codes(planes: list[np.ndarray], weight: np.ndarray | None) -> tuple[np.ndarray, np.ndarray]:
    """(codes, counts): the distinct columns of byte planes, and how often (or how heavily) each comes.

    Planes are joined from the left; after each the numbers are made dense, by counting while they
    are few and by sorting beyond."""
    every = np.arange(256, dtype=np.uint8)
    ids, rows = _dense(planes[0], 256, every[:, None])
    for p in planes[1:]:
        ids = ids.astype(np.int64) * 256 + p
        if len(rows) * 256 <= BINS:
            ids, rows = _dense(ids, len(rows) * 256, np.column_stack([np.repeat(rows, 256, 0), np.tile(every, len(rows))]))
        else:
            some, ids = np.unique(ids, return_inverse=True)
            rows = np.column_stack([rows[some >> 8], (some & 255).astype(np.uint8)])
    if weight is None:
        return rows, np.bincount(ids, minlength=len(rows))
    if int(weight.sum(dtype=np.float64)) < 1 << 52:
        return rows, np.bincount(ids, weight, len(rows)).astype(np.int64)
    out = np.zeros(len(rows), np.int64)
    np.add.at(out, ids, weight)
    return rows, out


def _dense(ids: np.ndarray, n: int, rows: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Ids below n renumbered without gaps, and the rows that remain."""
    there = np.zeros(n, bool)
    there[ids] = True
    if there.all():
        return ids, rows
    place = np.cumsum(there, dtype=np.int32) - 1
    return place[ids], rows[there]


class Tile:
    """One chunk: blocks x and y as arrays of ranks by attribute, and the indexes of y."""

    def __init__(self, space: PredicateSpace, x: dict[str, np.ndarray], y: dict[str, np.ndarray], same: bool, weights=None):
        self.space, self.same, self.weights = space, same, weights
        self.nx, self.ny = len(next(iter(x.values()))), len(next(iter(y.values())))
        self.at, self.n_planes = planes_of(space)
        kind = np.int16 if self.ny < 1 << 15 else np.int32
        self.index = []
        orders: dict[str, tuple] = {}
        for g in space.groups:
            if g.right not in orders:
                order = np.argsort(y[g.right], kind="stable")
                place = np.empty(self.ny, kind)
                place[order] = np.arange(self.ny)
                orders[g.right] = order, y[g.right][order], place
            order, keys, place = orders[g.right]
            low, high = np.searchsorted(keys, x[g.left], "left"), np.searchsorted(keys, x[g.left], "right")
            self.index.append((order, place, low.astype(kind), high.astype(kind)))

    def fragment(self, a: int, b: int) -> list[np.ndarray]:
        """Code planes of the rows a to b of x with all of y, corrected."""
        planes = [np.zeros((b - a, self.ny), np.uint8) for _ in range(self.n_planes)]
        cells = (b - a) * self.ny
        for g, (plane, bit), (order, place, low, high) in zip(self.space.groups, self.at, self.index, strict=True):
            out, lo, hi = planes[plane], low[a:b, None], high[a:b, None]
            equal, greater = int(hi.sum(dtype=np.int64) - lo.sum(dtype=np.int64)), int(lo.sum(dtype=np.int64)) if g.ordered else 0
            if equal + greater <= cells * LIST_SHARE:
                flat = out.reshape(-1)
                for fix, start, end in ((1, lo, hi), (2, np.zeros_like(lo), lo))[: 1 + g.ordered]:
                    flat[self._listed(order, start[:, 0].astype(np.int64), end[:, 0].astype(np.int64))] ^= np.uint8(fix << bit)
                continue
            below = (place < hi).view(np.uint8)  # x's value is that of y or above
            if g.ordered:
                below = below + (place < lo).view(np.uint8)
            else:
                below = below ^ (place < lo).view(np.uint8)
            out ^= below << np.uint8(bit) if bit else below
        return planes

    def _listed(self, order: np.ndarray, start: np.ndarray, end: np.ndarray) -> np.ndarray:
        """Cells of the fragment that the lists order[start:end] of its rows name."""
        sizes = end - start
        rows = np.repeat(np.arange(len(sizes)), sizes)
        inside = np.arange(len(rows)) - np.repeat(np.cumsum(sizes) - sizes, sizes)
        return rows * self.ny + order[np.repeat(start, sizes) + inside]

    def counts(self, fragment: int = FRAGMENT) -> tuple[np.ndarray, np.ndarray]:
        """(words, counts) of the tile's pairs, only those y > x where it meets itself."""
        step = max(1, fragment // max(self.ny, 1))
        found, held = [], 0
        for a in range(0, self.nx, step):
            b = min(a + step, self.nx)
            planes = [p.reshape(-1) for p in self.fragment(a, b)]
            weight = None if self.weights is None else np.multiply.outer(self.weights[0][a:b], self.weights[1]).reshape(-1)
            if self.same:
                keep = (np.arange(self.ny) > np.arange(a, b)[:, None]).reshape(-1)
                planes, weight = [p[keep] for p in planes], None if weight is None else weight[keep]
            if len(planes[0]):
                codes, n = distinct_codes(planes, weight)
                found.append((self.words(codes), n))
                held += len(n)
                if held > 1_000_000 and len(found) > 1:
                    found = [merged(found)]
                    held = len(found[0][1])
        return merged(found) if found else (np.empty((0, self.space.n_words), np.int64), np.empty(0, np.int64))

    def words(self, codes: np.ndarray) -> np.ndarray:
        """Evidence words of distinct plane codes."""
        out = np.zeros((len(codes), self.space.n_words), np.int64)
        for g, (plane, bit), (w, at) in zip(self.space.groups, self.at, self.space.layout, strict=True):
            out[:, w] |= ((codes[:, plane] >> bit) & (3 if g.ordered else 1)).astype(np.int64) << at
        return out


def merged(parts: list[tuple[np.ndarray, np.ndarray]]) -> tuple[np.ndarray, np.ndarray]:
    """One evidence set of several."""
    words, n = np.concatenate([p[0] for p in parts]), np.concatenate([p[1] for p in parts])
    order = np.lexsort(words.T)
    words, n = words[order], n[order]
    first = np.flatnonzero(np.r_[True, (words[1:] != words[:-1]).any(1)])
    return words[first], np.add.reduceat(n, first)


def block_rows(n: int, chunk: int, cores: int) -> int:
    """Tuples of a block: the chunk's side, less where that would leave cores without work."""
    return max(1, min(math.isqrt(max(chunk, 1)), max(32, -(-n // max(4, math.isqrt(32 * cores))))))


def ahead(enc: Encoded, chunk: int = CHUNK, fragment: int = FRAGMENT, parallelism: int | None = None, weight: str | None = None) -> DataFrame:
    """Evidence by the tiled method; `weight` names a column of tuples that stand for several.

    With too many pairs for that, equal tuples are taken together or pairs are not made, see
    `without_pairs`; sizes given by the caller keep it to tiles."""
    if weight is None and parallelism is None and (chunk, fragment) == (CHUNK, FRAGMENT) and (found := without_pairs(enc)) is not None:
        return found
    return over_tiles(enc, Tile, chunk, fragment, parallelism, weight)


def over_tiles(enc: Encoded, tile: type, chunk: int = CHUNK, fragment: int = FRAGMENT, parallelism: int | None = None, weight: str | None = None, every: bool = False, ranges: bool = False) -> DataFrame:
    """Evidence of every pair, block against block, as the class `tile` counts those of two blocks;
    `every` makes both orders of two blocks in place of mirroring the distinct codes, and with `ranges`
    a block is a range of tids, so that tuples of two blocks are in order of the first attribute."""
    space, spark = enc.space, enc.df.sparkSession
    cores = spark.sparkContext.defaultParallelism
    rows = block_rows(enc.n, chunk, cores)
    k = max(1, -(-enc.n // rows))
    names = list(enc.column)
    ranks = [enc.column[c] for c in names]
    more = [weight] if weight else []

    def pack(group: pa.Table) -> pa.Table:
        data = np.stack([group.column(r).to_numpy().astype(np.int32) for r in ranks]).tobytes()
        heavy = group.column(weight).to_numpy().astype(np.int64).tobytes() if weight else b""
        return pa.table({"block": group.column("block").slice(0, 1), "ranks": pa.array([data], pa.binary()), "heavy": pa.array([heavy], pa.binary())})

    # A block is one row from here on: 4 bytes for each rank of its tuples.
    at = F.floor(F.col("tid") / rows) if ranges else F.pmod(F.xxhash64("tid"), F.lit(k))
    dealt = enc.df.select(at.cast("int").alias("block"), *ranks, *more)
    blocks = written(dealt.groupBy("block").applyInArrow(pack, "block int, ranks binary, heavy binary"), "ahead-blocks")
    side = lambda other, name: blocks.withColumn(other, F.explode(F.sequence(F.lit(0), F.lit(k - 1)))).withColumnRenamed("block", name)
    both = every or space.mirrored is None  # then each order of two blocks is a tile of its own
    x = side("j", "i")
    y = side("i", "j").withColumnsRenamed({"ranks": "y_ranks", "heavy": "y_heavy"})  # names of its own: shared ones are pruned from one side
    if not both:
        x, y = x.filter("i <= j"), y.filter("i <= j")
    # Dealt out explicitly: tiles are few and small beside the work in them.
    cells = k * k if both else k * (k + 1) // 2
    parts = parallelism or max(1, min(cells, max(min(4 * cores, 1 + enc.pairs // 200_000), k * k // 8)))
    x, y = x.repartition(parts, "i", "j"), y.repartition(parts, "i", "j")

    def arrays(t: pa.Table, prefix: str = "") -> tuple[dict[str, np.ndarray], np.ndarray]:
        data = np.frombuffer(t.column(f"{prefix}ranks")[0].as_py(), np.int32).reshape(len(names), -1)
        return dict(zip(names, data, strict=True)), np.frombuffer(t.column(f"{prefix}heavy")[0].as_py(), np.int64)

    schema = ", ".join(f"{w} long" for w in (*space.words, "cnt"))

    def run(key, left: pa.Table, right: pa.Table) -> pa.Table:
        if not left.num_rows or not right.num_rows:  # a block without tuples
            return pa.table({w: pa.array([], pa.int64()) for w in (*space.words, "cnt")})
        (a, wa), (b, wb) = arrays(left), arrays(right, "y_")
        same = key[0].as_py() == key[1].as_py()
        heavy = (wa, wb) if weight else None
        words, n = tile(space, a, b, same, heavy).counts(fragment)
        if both and same:  # the other order of a block's own pairs, which no other tile has
            flipped = [v[::-1].copy() for v in a.values()]
            z = dict(zip(names, flipped, strict=True))
            other = tile(space, z, z, True, (wa[::-1], wa[::-1]) if weight else None).counts(fragment)
            words, n = merged([(words, n), other]) if len(n) else (words, n)
        return pa.table({**{w: pa.array(words[:, i]) for i, w in enumerate(space.words)}, "cnt": pa.array(n.astype(np.int64))})

    found = x.groupBy("i", "j").cogroup(y.groupBy("i", "j")).applyInArrow(run, schema)
    counted = found.groupBy(*space.words).agg(F.sum("cnt").cast(LONG).alias("cnt"))
    return counted if both else with_mirror(counted, space)


def collapse(enc: Encoded) -> DataFrame:
    """Distinct tuples of ranks: tid (the least), weight w, and the ranks."""
    return enc.df.groupBy(*enc.column.values()).agg(F.min("tid").alias("tid"), F.count("*").alias("w"))


def alone_evidence(enc: Encoded, rows: DataFrame) -> DataFrame:
    """Evidence of the pairs of a tuple with its equals, from the distinct tuples."""
    return rows.filter("w > 1").select(*self_code(enc.space, enc.column), (F.col("w") * (F.col("w") - 1)).alias("cnt"))


def without_pairs(enc: Encoded) -> DataFrame | None:
    """Beyond `COUNTED_PAIRS`: tiles of the distinct tuples where those are few, else the evidence
    counted by sums of signs, else by groups of tuples, 64 pairs a word; nothing where none will do."""
    if enc.pairs // 2 < COUNTED_PAIRS:
        return None
    rows = written(collapse(enc), "collapsed")
    n = rows.count()
    if n < enc.n and n * (n - 1) // 2 < COUNTED_PAIRS:
        return collapsed_ahead(enc, rows, n, alone_evidence(enc, rows))
    if countable(enc.space):
        return counted(enc)
    if enc.space.mirrored is not None and n * 2 > enc.n:
        from .grouped import grouped  # made of the tiles here

        return grouped(enc)
    return collapsed_ahead(enc, rows, n, alone_evidence(enc, rows)) if n < enc.n else None


def collapsed_ahead(enc: Encoded, rows: DataFrame, n: int, alone: DataFrame, **how) -> DataFrame:
    """The same over distinct tuples with weights `w`, and the pairs of a tuple with its equals."""
    small = Encoded(rows, n, enc.space, enc.column)
    return merge_evidence([ahead(small, weight="w", **how), alone], enc.space)
