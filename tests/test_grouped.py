"""Evidence by groups of tuples and rows of bits, with lists for rare equalities."""

from importlib import import_module

import numpy as np
import pytest

from dcspark import evidence as ev, sources
from dcspark.encode import rank_encode
from dcspark.evidence.ahead import merged
from dcspark.model import AttrPair, Attribute
from dcspark.space import PredicateSpace, build_space, same_attribute

cut, tiles = (import_module(f"dcspark.evidence.{m}") for m in ("grouped", "ahead"))
KINDS = {"a": "long", "b": "long", "c": "string", "d": "double", "e": "double", "f": "string", "g": "long"}
SPANS = (3, 50, 4, 5, 5, 200, 900)


def rows(df):
    return sorted(map(tuple, df.collect()))


def counts(tile):
    words, n = tile.counts(500)
    words, n = merged([(words, n)]) if len(n) else (words, n)
    return words.tolist(), n.tolist()


@pytest.mark.parametrize("few", [(), ("a",), ("a", "d", "e"), ("a", "c", "d", "e", "b")])
@pytest.mark.parametrize("cross", [(), (("d", "e", True),), (("d", "e", True), ("a", "g", True), ("c", "f", False))])
def test_tiles_agree(monkeypatch, few, cross):
    """With equalities as bits, as lists, and chosen by cost; one strip and many."""
    rng, attrs = np.random.default_rng(11), [Attribute(*a) for a in KINDS.items()]
    space = PredicateSpace((*same_attribute(attrs), *(AttrPair(*p, o) for a, b, o in cross for p in ((a, b), (b, a)))), tuple(attrs))
    block = lambda n: {a: rng.integers(0, s, n).astype(np.int32) for a, s in zip(KINDS, SPANS, strict=True)}
    monkeypatch.setattr(cut, "TILE_NS", 1e12)
    for nx, ny, width, subsets, stack, listed, cost in ((90, 130, 128, 128, 1 << 18, 1_000_000, 100), (70, 41, 1, 16, 3_000, 7, 1e-3), (1, 1, 128, 128, 1 << 18, 9, 1), (130, 64, 2, 64, 3_000, 50, 1e9)):
        for name, value in (("WIDTH", width), ("SUBSETS", subsets), ("STACK", stack), ("LISTED", listed), ("LISTED_NS", cost), ("SEGMENT", 30)):
            monkeypatch.setattr(cut, name, value)
        x, y = block(nx), block(ny)
        assert counts(ev.Grouped(space, x, y, False, few=few)) == counts(ev.Tile(space, x, y, False))
        same = ev.Grouped(space, y, y, True, few=few)
        assert counts(same) == counts(ev.Tile(space, same.x, same.y, True))


def test_left_to_plain_tiles(monkeypatch):
    """Too many pairs of groups or cells of states: the same result by plain tiles."""
    rng, attrs = np.random.default_rng(12), [Attribute(a, "long") for a in "abc"]
    space = PredicateSpace(tuple(same_attribute(attrs)), tuple(attrs))
    x, y = ({a: rng.integers(0, 9, n).astype(np.int32) for a in "abc"} for n in (60, 70))
    want = counts(ev.Tile(space, x, y, False))
    for name in ("GROUP_PAIRS", "CELLS", "TILE_NS"):
        with monkeypatch.context() as m:
            m.setattr(cut, name, 0)
            assert counts(ev.Grouped(space, x, y, False, few=("a", "b"))) == want


def test_whole_lineitem(spark, small, monkeypatch):
    """All columns with cross pairs, which sums of signs do not count, beyond the pairs that plain tiles take."""
    df = sources.prefix(sources.load(spark, small, "lineitem"), 1500)
    enc = rank_encode(df, build_space(df))
    assert not ev.countable(enc.space) and len(enc.space.groups) > len(df.columns)
    want = rows(ev.tiled(enc))
    assert rows(ev.grouped(enc)) == want
    made = []
    monkeypatch.setattr(tiles, "COUNTED_PAIRS", 10)
    monkeypatch.setattr(cut, "grouped", lambda e: made.append(e) or ev.grouped(e))
    assert rows(ev.ahead(enc)) == want and made == [enc]
