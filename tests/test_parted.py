"""Evidence of large tables, by coarse and fine signs."""

import threading
from importlib import import_module

import numpy as np
import pytest

from dcspark import encode, evidence as ev, streaming
from dcspark.encode import rank_encode
from dcspark.queries import encoded
from dcspark.space import build_space, value_overlap

sums, cut, tiles = (import_module(f"dcspark.evidence.{m}") for m in ("counted", "parted", "ahead"))


def rows(df):
    return sorted(map(tuple, df.collect()))


def every_pair(cols):
    out = np.triu(np.ones((len(cols[0]),) * 2, int), 1)
    for c in cols:
        out = out * np.sign(c[:, None] - c[None, :])
    return int(out.sum())


def test_four_signs(monkeypatch):
    rng = np.random.default_rng(8)
    for name, value in (("STRIP", 200), ("SPLIT", 100), ("PART", 60)):
        monkeypatch.setattr(cut, name, value)
    for n, spans in ((700, (700, 60, 9000, 17)), (1, (9, 9, 9, 9)), (450, (2, 3, 4, 5)), (450, (450, 1, 9, 9))):
        cols = [rng.integers(0, s, n) for s in spans]
        cols[2] += cols[0] * spans[2] // spans[0]
        assert cut.four_bits(cols) == cut.four_cut(cols) == every_pair(cols)
        group = sums._dense(rng.integers(0, 3, n) * rng.integers(0, 30, n))
        assert cut.four_within(group, cols) == sum(every_pair([c[group == g] for c in cols]) for g in range(group.max() + 1))
        monkeypatch.setattr(cut, "DIRECT", 0)
        marks = [(c % 7).astype(np.uint8) for c in cols]
        assert cut.coarse_four(marks, [7] * 4) == every_pair([m.astype(int) for m in marks])
        assert cut.coarse_two(*marks[:2], 7, 7) == every_pair([m.astype(int) for m in marks[:2]])


@pytest.mark.parametrize("name", ["customer", "supplier", "part", "events", "orders"])
def test_cut_by_value(spark, small, monkeypatch, name):
    monkeypatch.setattr(cut, "BINS", 64)
    monkeypatch.setattr(cut, "DEALT", 70)
    enc = encoded(spark, small, name)
    want = rows(ev.tiled(enc))
    assert rows(cut.parted(enc, buckets=5)) == want
    monkeypatch.setattr(cut, "PARTED_TUPLES", 10)
    monkeypatch.setattr(sums, "_bundles", None)  # not cut by tid
    assert rows(ev.counted(enc)) == want


def test_one_value_of_most_tuples(spark):
    """Tuples of one value would meet in one task: the table is cut by tid."""
    df = spark.range(300).selectExpr("if(id % 9 = 0, id, 0) AS a", "id * 7 % 300 AS b", "id * id % 90 AS c", "string(id % 2) AS d")
    enc = rank_encode(df, build_space(df, cross=False))
    assert cut.parted(enc, buckets=8, most=100) is None
    assert rows(cut.parted(enc, buckets=8)) == rows(ev.counted(enc)) == rows(ev.tiled(enc))


def test_columns_ranked_at_once(spark, monkeypatch):
    """Columns of a large table do not wait for each other."""
    df = spark.range(60).selectExpr("id AS a", "id * 7 % 13 AS b", "string(id % 5) AS c")
    space = build_space(df, cross=False)
    want = rows(rank_encode(df, space).df)
    both, made = threading.Barrier(2, timeout=60), encode.dictionary

    def dictionary(df, cols, small):
        if cols[0] in "ab":
            both.wait()
        return made(df, cols, small)

    monkeypatch.setattr(encode, "dictionary", dictionary)
    assert rows(rank_encode(df, space, small=20).df) == want


def test_overlap_without_lists(spark):
    """The columns that hold a value are bits, which are combined before the shuffle without sorting."""
    df = spark.range(90).selectExpr("id AS a", "id % 30 + 15 AS b", "nullif(id % 60, 7) AS c")
    found = value_overlap(df, [("a", "b"), ("a", "c"), ("b", "c")])
    assert "collect_set" not in found._jdf.queryExecution().toString()
    assert [(r.common, r.distinct_a, r.distinct_b) for r in found.orderBy("a", "b").collect()] == [(30, 90, 30), (59, 90, 59), (30, 30, 59)]


def test_stream_counts_once(spark, small, monkeypatch):
    """A large batch is not counted with all tuples and then with the earlier ones again; a small one is appended."""
    enc = encoded(spark, small, "events")
    keep, table = streaming.EvidenceStream(enc.space), spark.read.parquet(f"{small}/events.parquet").select(*enc.space.columns)
    monkeypatch.setattr(streaming, "COUNTED_PAIRS", 10)
    monkeypatch.setattr(tiles, "COUNTED_PAIRS", 10)
    monkeypatch.setattr(streaming, "append", None)
    for k in range(2):
        keep.update(table.filter(f"event_id % 2 = {k}"), k)
    assert rows(keep.evidence) == rows(ev.tiled(enc))
