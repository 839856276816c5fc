"""Every pair as bits, and the index of every predicate, tile by tile."""

import random
from importlib import import_module

import numpy as np
import pytest

from dcspark import baselines, evidence as ev, violations as vio
from dcspark.baselines.competitors import Indexed, distinct_masks
from dcspark.encode import rank_encode
from dcspark.evidence.ahead import merged
from dcspark.queries import encoded, frame, static_space
from dcspark.space import build_space

bits, competitors, plans = (import_module(f"dcspark.{m}") for m in ("evidence.bits", "baselines.competitors", "evidence.plans"))


def rows(df):
    return sorted(map(tuple, df.collect()))


def counts(tile):
    words, n = tile.counts(500)
    words, n = merged([(words, n)]) if len(n) else (words, n)
    return words.tolist(), n.tolist()


@pytest.mark.parametrize("kind", [ev.Sliced, Indexed])
@pytest.mark.parametrize("name", ["customer", "labels", "events"])
def test_tiles_agree(monkeypatch, kind, name):
    rng, space = np.random.default_rng(5), static_space(name)
    for nx, ny, strip, words in ((300, 200, 64, 8), (130, 170, 8192, 32768), (1, 1, 64, 1)):
        monkeypatch.setattr(bits, "STRIP", strip)
        monkeypatch.setattr(bits, "WORDS", words)
        x, y = ({a: rng.integers(0, rng.integers(2, n + 3), n).astype(np.int32) for a in space.columns} for n in (nx, ny))
        assert counts(kind(space, x, y, False)) == counts(ev.Tile(space, x, y, False))
        assert counts(kind(space, x, x, True)) == counts(ev.Tile(space, x, x, True))


@pytest.mark.parametrize("name", ["labels", "supplier", "events"])
def test_shared_lists(monkeypatch, name):
    """Tuples alike in all attributes but one share the lists of those, and no pair is looked at."""
    rng, space = np.random.default_rng(7), static_space(name)
    x, y = ({a: rng.integers(0, 99 if i == 0 else 3, n).astype(np.int32) for i, a in enumerate(space.columns)} for n in (150, 240))
    want = counts(Indexed(space, x, y, False))
    assert want == counts(ev.Tile(space, x, y, False))
    monkeypatch.setattr(competitors, "SHARED", 0)
    assert Indexed(space, x, y, False).ranges() is None and counts(Indexed(space, x, y, False)) == want
    monkeypatch.setattr(competitors, "SHARED", 10_000)
    monkeypatch.setattr(Indexed, "masks", lambda self, row, index=None, made=Indexed.masks: made(self, row, index) if index is not None else 1 / 0)
    assert counts(Indexed(space, x, y, False)) == want


def test_distinct_masks():
    rng = np.random.default_rng(6)
    for few in (20, 5_000):  # the second shares places of the table
        for kind in (np.uint32, np.uint64):
            m = rng.integers(0, 1 << 31, few).astype(kind)
            m = np.r_[m, m[: few // 2]]
            found, want = dict(zip(*map(np.ndarray.tolist, distinct_masks(m)), strict=True)), np.unique(m, return_counts=True)
            assert found == dict(zip(*map(np.ndarray.tolist, want), strict=True))


@pytest.fixture
def many(monkeypatch):
    """A few pairs are too many for rows of their own."""
    monkeypatch.setattr(competitors, "LISTED_PAIRS", 10)
    monkeypatch.setattr(plans, "COUNTED_PAIRS", 10)
    monkeypatch.setattr(vio, "LISTED_PAIRS", 10)


@pytest.mark.parametrize("name", ["customer", "documents"])
def test_scans_as_bits(spark, small, many, name):
    df, space = frame(spark, small, name), static_space(name)
    want = rows(ev.tiled(encoded(spark, small, name)))
    plan = baselines.pairwise_scan(df, space)
    assert "NestedLoop" not in (text := plan._jdf.queryExecution().toString()) and "FlatMapCoGroupsInArrow" in text
    assert rows(plan) == rows(ev.naive(df, space)) == want


def test_long_texts_stay_behind(spark, small):
    """Texts of many kilobytes are not sorted and dealt out; equal ones stay equal, and no others."""
    df, space = frame(spark, small, "documents"), static_space("documents")
    short = competitors._short(df, space)
    assert short.selectExpr("max(length(text)) AS n").first().n == 64
    assert short.select("text").distinct().count() == df.select("text").distinct().count() and short.columns == df.columns


@pytest.mark.parametrize("name", ["supplier", "labels"])
def test_index_by_tiles(spark, small, many, name):
    enc = encoded(spark, small, name)
    plan = baselines.all_predicate_index(enc)
    assert "pair_id" not in plan._jdf.queryExecution().toString()
    assert rows(plan) == rows(ev.tiled(enc))


def test_sparse_by_tiles(spark):
    """Lists that name most of two million pairs several times are not written out."""
    df = spark.range(2000).selectExpr("id AS a", "id * 7 % 300 AS b", "string(id % 9) AS c")
    enc = rank_encode(df, build_space(df, cross=False))
    plan = ev.sparse(enc)
    assert "pair_id" not in plan._jdf.queryExecution().toString()
    assert rows(plan) == rows(ev.tiled(enc))


def test_self_join_as_bits(spark, monkeypatch):
    rng = random.Random(12)
    data = [(rng.choice([None, *range(9)]), rng.choice([0.5, -0.0, 0.0, 2.5, float("nan")]), rng.choice(["", "a", "b", None]), i) for i in range(60)]
    df = spark.createDataFrame(data, "a long, d double, s string, k long")
    texts = ("x.k < y.k and x.a >= y.a", "x.d <= y.d and x.k > y.k and x.s != y.s", "x.s > y.s and x.k != y.k")
    want = [vio.violation_count(df, f"not({t})", "self_join").first().violations for t in texts]
    monkeypatch.setattr(vio, "LISTED_PAIRS", 10)
    for text, n in zip(texts, want, strict=True):
        out = vio.violation_count(df, f"not({text})", "self_join")
        assert "FlatMapCoGroupsInArrow" in out._jdf.queryExecution().toString()
        assert out.first().violations == n > 0, text
