"""Evidence counted by sums of signs, beside pairs."""

from importlib import import_module

import numpy as np
import pytest

from dcspark import evidence as ev
from dcspark.queries import encoded

tiles, sums, plans = (import_module(f"dcspark.evidence.{m}") for m in ("ahead", "counted", "plans"))


def rows(df):
    return sorted(map(tuple, df.collect()))


def test_sums_against_every_pair():
    rng = np.random.default_rng(3)
    cols = [rng.integers(0, m, 90) for m in (90, 20, 7, 40, 4)]
    later = np.triu(np.ones((90, 90), bool), 1)
    for equal, signs in [((), (0, 1)), ((4,), (1, 2)), ((2, 4), ()), ((), (0, 1, 2, 3)), ((4,), (2, 1, 0, 3))]:
        want = later.astype(int)
        for e in equal:
            want = want * (cols[e][:, None] == cols[e])
        for s in signs:
            want = want * np.sign(cols[s][:, None] - cols[s])
        bits = range(8) if len(signs) == 4 else [-1]
        assert sum(sums.measure(cols, equal, signs, b) for b in bits) == want.sum()


def test_inversions():
    rng = np.random.default_rng(4)
    for n in (0, 1, 31, 33, 64, 700):
        v = rng.integers(0, 40, n)
        assert sums.inversions(v) == sum(int((v[i] > v[i + 1 :]).sum()) for i in range(n))


@pytest.fixture
def many(monkeypatch):
    """A few pairs count as too many to be made."""
    for module in (tiles, plans):
        monkeypatch.setattr(module, "COUNTED_PAIRS", 10)


@pytest.mark.parametrize("name", ["customer", "supplier", "events"])
def test_plans_without_pairs(spark, small, many, name):
    enc = encoded(spark, small, name)
    want = rows(ev.tiled(enc))
    assert rows(ev.without_pairs(enc)) == want
    assert rows(ev.counted(enc, task_tuples=enc.n // 2)) == want  # in blocks
    for made in (ev.ahead, ev.dense, ev.collapsed):
        assert rows(made(enc)) == want


def test_few_distinct_tuples_are_taken_together(spark, small, monkeypatch):
    enc = encoded(spark, small, "lineitem")
    n = ev.collapse(enc).count()
    monkeypatch.setattr(tiles, "COUNTED_PAIRS", n * n)
    assert enc.pairs // 2 >= n * n and (found := ev.without_pairs(enc)) is not None
    assert rows(found) == rows(ev.ahead(enc)) == rows(ev.collapsed(enc))


def test_append_without_pairs(spark, small, many):
    enc = encoded(spark, small, "events")
    first = enc.n - enc.n // 4
    old = plans.Encoded(enc.df.filter(f"tid < {first}"), first, enc.space, enc.column)
    assert rows(ev.append(ev.tiled(old), enc, first)) == rows(ev.tiled(enc))


def test_projected_evidence(spark, small):
    """Fewer attributes from the evidence of all, as attribute scaling takes them."""
    from dcspark.encode import rank_encode
    from dcspark.queries import columns, frame, static_space

    enc = encoded(spark, small, "customer")
    for some in (["c_custkey", "c_acctbal"], ["c_name", "c_mktsegment", "c_nationkey"]):
        part = static_space("customer", [c for c, _ in columns("customer") if c in some])
        assert rows(ev.project(ev.tiled(enc), enc.space, part)) == rows(ev.tiled(rank_encode(frame(spark, small, "customer"), part)))


def test_residual_takes_equal_tuples_together(spark):
    """A hundred thousand equal tuples are no ten billion pairs; nulls satisfy nothing."""
    from dcspark import violations as vio

    df = spark.createDataFrame([("a", "b", 1), ("b", "a", 1), ("b", "b", 2), ("b", "b", 2), (None, "a", 3)], "p string, q string, v long")
    rule = "not(x.p = y.q and x.v != y.v)"
    want = df.crossJoin(df.toDF("a", "b", "w")).filter("p = b and v <> w").count()
    assert vio.violation_count(df, rule).first().violations == want > 0
    rule = "not(x.p = y.q and x.v <= y.v)"  # ("b", "b", 2) would match itself
    own = df.filter("p = q").count()
    assert vio.violation_count(df, rule).first().violations == df.crossJoin(df.toDF("a", "b", "w")).filter("p = b and v <= w").count() - own
    big = spark.range(100_000).selectExpr("'a' as p", "'a' as q", "id % 2 as v")
    assert vio.violation_count(big, "not(x.p = y.q and x.v != y.v)").first().violations == 2 * 50_000**2


def test_holds_counts_two_orders(spark, monkeypatch):
    from dcspark import violations as vio

    monkeypatch.setattr(vio, "_join", None)  # no pair is made
    df = spark.createDataFrame([(i, i // 2) for i in range(50)], "a long, b long")
    assert vio.holds(df, "not(x.a < y.a and x.b > y.b)")
    assert not vio.holds(df, "not(x.a < y.a and x.b >= y.b)")


def test_blocks_are_few():
    """The tuples of all blocks are written once for every block, so 600,000 make some twenty blocks."""
    assert -(-600_000 // tiles.block_rows(600_000, tiles.CHUNK, 8)) <= 20
    assert tiles.block_rows(15_000, tiles.CHUNK, 8) < 1_000  # and few tuples still go to every core
