"""The running example's gold values, equality of plans, and search against brute force."""

import random
from fractions import Fraction

import pytest
from pyspark.sql import functions as F

from dcspark import baselines, discover, evidence as ev, measures, pli, sources, violations as vio
from dcspark.cover import EvidenceTable, SearchLimitExceeded, budget, find_covers
from dcspark.encode import assign_tid, dictionary, rank_encode
from dcspark.implication import as_fd, as_key, as_order, implies, is_trivial, remove_implied
from dcspark.model import DenialConstraint as DC
from dcspark.model import Op, Predicate
from dcspark.plans import TooManyPairs, choose
from dcspark.space import POLICIES, build_space, classify, value_overlap

PHI = [
    "not(x.Name = y.Name and x.Phone = y.Phone and x.Position != y.Position)",
    "not(x.Position = y.Position and x.Hired < y.Hired and x.Salary < y.Salary)",
    "not(x.Name = y.Name and x.Phone = y.Phone)",
]


def rows(df):
    return sorted(tuple(r) for r in df.collect())


@pytest.fixture(scope="module")
def employees(spark):
    df = sources.employees(spark)
    space = build_space(df)
    enc = rank_encode(df, space)
    return df, space, enc, EvidenceTable.load(ev.dense(enc), space)


def test_space_and_presumption(employees):
    _, space, _, _ = employees
    assert len(space.predicates) == 18 and space.search_space_log2 == 18
    assert ev.presumed_evidence(space).bit_count() == 9


def test_evidence_gold(employees):
    _, space, _, table = employees
    # FIXTURES.md prints the two rows of J. and D. Miller as =!!; their phones agree, so they are !=!
    # (with =!! Name= would hold for 8 pairs, not 6).
    state = {"!!!<=": 3, "!!!>=": 3, "!!!<>": 2, "!!!><": 2, "!!=<=": 2, "!!=>=": 2, "!!=<>": 2, "!!=><": 2, "!==<>": 2, "!==><": 2, "=!!<>": 2, "=!!><": 2, "!=!<=": 1, "!=!>=": 1, "===<=": 1, "===>=": 1}
    got = {}
    for m, c in zip(table.masks, table.counts.tolist(), strict=True):
        s = space.set_of(m)
        text = "".join("=" if Predicate(a, Op.EQ, a) in s else "!" for a in ("Name", "Phone", "Position"))
        text += "".join("=" if Predicate(a, Op.EQ, a) in s else "<" if Predicate(a, Op.LT, a) in s else ">" for a in ("Salary", "Hired"))
        got[text] = c
    assert got == state


def test_all_plans_agree(employees):
    df, space, enc, _ = employees
    want = rows(ev.naive(df, space))
    for f in (ev.dense, ev.collapsed, ev.sparse, lambda e: ev.tiled(e, 7, 3), lambda e: ev.tiled(e, 100, 100), baselines.all_predicate_index):
        assert rows(f(enc)) == want
    assert rows(baselines.pairwise_scan(df, space, (2, 3))) == want
    masks = sorted((space.mask(r[:-1]), r[-1]) for r in want)
    for policy in POLICIES:
        assert rows(ev.mask_evidence(enc, policy)) == masks


def test_closed_forms(employees):
    _, _, enc, table = employees
    got = {r.predicate: r.satisfied for r in pli.satisfied_pairs(enc).collect()}
    want = dict(zip(map(str, enc.space.predicates), table.pair_coverage(), strict=True))
    assert got == want and got["x.Name = y.Name"] == 6 and got["x.Hired <= y.Hired"] == 22


@pytest.mark.parametrize(("eps", "allowed", "raw"), [("0", 0, 31), ("0.0667", 2, 81), ("0.1", 3, 73), ("0.2", 6, 89)])
def test_cover_counts(employees, eps, allowed, raw):
    _, space, _, table = employees
    assert budget(eps, 30) == allowed
    found = find_covers(table, space, eps)
    assert len(found) == raw
    assert found == find_covers(table, space, eps, siblings="all") == find_covers(table, space, eps, order="schema") == baselines.enumerate_covers(table, space, eps, 5)


def test_backends_and_inversion(employees):
    _, space, enc, table = employees
    exact = find_covers(table, space)
    e = ev.dense(enc)
    assert find_covers(e, space, backend="branches") == exact == find_covers(e, space, backend="frontier")
    assert sorted(baselines.invert(table.masks, space)) == [c.mask for c in exact]
    for grid in (None, (2, 2)):
        assert baselines.sample_and_refine(enc, parallel_grid=grid).covers == [c.mask for c in exact]
    with pytest.raises(ValueError):
        baselines.sample_and_refine(enc, eps="0.1")
    with pytest.raises(SearchLimitExceeded):
        find_covers(table, space, node_limit=3)


def test_irreducible(employees):
    df, _, _, _ = employees
    got = {r.dc for r in discover.discover(df).collect()}
    want = ["not(x.Salary = y.Salary)", "not(x.Salary >= y.Salary and x.Hired > y.Hired)", "not(x.Name = y.Name and x.Position = y.Position and x.Hired > y.Hired)", "not(x.Name = y.Name and x.Position != y.Position and x.Hired = y.Hired)",
            "not(x.Name = y.Name and x.Phone != y.Phone and x.Position = y.Position)", "not(x.Phone = y.Phone and x.Position != y.Position and x.Hired > y.Hired)", "not(x.Name != y.Name and x.Phone = y.Phone and x.Position = y.Position and x.Hired = y.Hired)"]
    assert got == {str(DC.parse(w)) for w in want}
    dcs = [DC.parse(w) for w in want]
    assert set(remove_implied(dcs)) == set(dcs)


def test_measures(employees):
    _, space, enc, _ = employees
    dcs = [DC.parse(p) for p in PHI]
    e = ev.dense(enc)
    for strategy in ("broadcast", "prefix_tree"):
        got = {r.dc: round(r.coverage, 4) for r in measures.coverage(e, space, dcs, strategy=strategy).collect()}
        assert [got[str(d)] for d in dcs] == [0.6667, 0.7444, 0.6786]
    hist = {(r.dc, r.k): r.pairs for r in measures.satisfied_histogram(e, space, dcs).collect()}
    assert [hist[str(dcs[2]), k] for k in range(3)] == [18, 10, 2]
    assert [d.symbols for d in dcs] == [5, 5, 3] and round(measures.succinctness(dcs[2]), 4) == 0.6667
    same = measures.coverage(e, space, dcs, weight=measures.default_weight)
    assert {r.dc: round(r.coverage, 4) for r in same.collect()}[str(dcs[0])] == 0.6667


def test_given_constraints(employees):
    df, _, _, _ = employees
    for text, n in zip(PHI, (0, 0, 2), strict=True):
        for strategy in ("auto", "self_join"):
            assert vio.check(df, text, strategy).first().violations == n
    assert rows(vio.violating_pairs(assign_tid(df).drop("tid"), PHI[2]).select("x_Name", "y_Phone")) == [("W. Jones", "202-222")] * 2
    assert vio.clean_tuples(df, PHI[2]).count() == 4 and vio.violating_tuples(df, PHI[2]).count() == 2
    assert vio.holds(df, PHI[0]) and not vio.holds(df, PHI[2])


def test_text_round_trip():
    for p in PHI:
        assert DC.parse(str(DC.parse(p))) == DC.parse(p)
    assert DC.parse("not(x.a <> y.b)") == DC.of(Predicate("a", Op.NE, "b"))
    with pytest.raises(ValueError):
        DC.parse("x.a = y.a")


def test_views_and_implication():
    fd, key = DC.parse("not(x.a = y.a and x.b != y.b)"), DC.parse("not(x.a = y.a)")
    assert as_fd(fd).dependent == "b" and as_key(key) == {"a"} and as_order(DC.parse("not(x.a < y.a and x.b >= y.b)"))
    assert implies([key], fd) and not implies([fd], key)
    assert is_trivial(DC.parse("not(x.a = y.a and x.a != y.a)"))


def random_relation(spark, seed, n):
    rng = random.Random(seed)
    data = [(rng.randint(0, 3), rng.choice([None, 0, 1, 2, 3]), rng.choice(["p", "q", "", None])) for _ in range(n)]
    return data, spark.createDataFrame(data, "a long, b long, s string")


@pytest.mark.parametrize("seed", range(4))
def test_random_relations(spark, seed):
    """Plans, covers and closed forms against Python on small relations with nulls and repeats."""
    data, df = random_relation(spark, seed, 7)
    space = build_space(df, min_share=0.3)
    enc = rank_encode(df, space)
    low = lambda v: -1 if v is None else v
    value = {"a": lambda r: low(r[0]), "b": lambda r: low(r[1]), "s": lambda r: r[2] or ""}
    test = {Op.EQ: lambda u, v: u == v, Op.NE: lambda u, v: u != v, Op.LT: lambda u, v: u < v, Op.LE: lambda u, v: u <= v, Op.GT: lambda u, v: u > v, Op.GE: lambda u, v: u >= v}
    want: dict[int, int] = {}
    for i, x in enumerate(data):
        for j, y in enumerate(data):
            if i != j:
                m = sum(test[p.op](value[p.left](x), value[p.right](y)) << k for k, p in enumerate(space.predicates))
                want[m] = want.get(m, 0) + 1
    for f in (ev.dense, ev.collapsed, ev.sparse, lambda e: ev.tiled(e, 11, 4)):
        got = {space.mask(tuple(r)[:-1]): r.cnt for r in f(enc).collect()}
        assert got == want
    table = EvidenceTable.load(ev.dense(enc), space)
    for eps in ("0", "0.1"):
        covers = find_covers(table, space, eps)
        assert covers == baselines.enumerate_covers(table, space, eps, len(space.groups))
        for c in covers[:10]:
            assert table.uncovered(c.mask) <= budget(eps, table.pairs)
    assert sorted(baselines.sample_and_refine(enc).covers) == [c.mask for c in find_covers(table, space)]


def test_closed_form_counts_on_random(spark):
    rng = random.Random(5)
    df = spark.createDataFrame([(rng.randint(0, 4), rng.randint(0, 9), rng.randint(0, 9), rng.random()) for _ in range(60)], "g long, a long, b long, d double")
    for text in ("x.g = y.g", "x.g = y.g and x.a != y.a", "x.g = y.g and x.a != y.a and x.b != y.b", "x.a = y.b", "x.g = y.g and x.a = y.b", "x.g = y.g and x.a < y.a", "x.a >= y.b", "x.g = y.g and x.a <= y.b",
                 "x.a < y.a and x.b > y.b", "x.g = y.g and x.a < y.b and x.b >= y.a", "x.a <= y.b and x.d < y.d", "x.a != y.b", "x.g = y.g and x.a < y.a and x.b < y.b and x.d > y.d"):
        dc = f"not({text})"
        assert vio.violation_count(df, dc).first().violations == vio.violation_count(df, dc, "self_join").first().violations, text


def test_large_paths_match_small(spark):
    df = spark.createDataFrame([(i * 7 % 50, i % 13, f"s{i % 5}") for i in range(300)], "a long, b long, s string")
    space = build_space(df, cross=False)
    small, large = rank_encode(df, space), rank_encode(df, space, small=40)
    assert rows(ev.collapsed(small)) == rows(ev.collapsed(large))
    assert [r.tid for r in assign_tid(df, small=40).orderBy("tid").collect()] == list(range(300))
    assert rows(dictionary(df, ["a"], 10)) == rows(dictionary(df, ["a"]))
    values = spark.createDataFrame([(i * 3 % 101, i) for i in range(101)], "v long, c long")
    from dcspark.encode import running_before

    for up in (True, False):
        assert rows(running_before(values, "v", "c", up)) == rows(running_before(values, "v", "c", up, small=10))
    single = build_space(df.withColumn("b2", df.b), cross_orders="single")
    assert single.mirrored is None
    pairs_ = rank_encode(df.withColumn("b2", df.b), single)
    assert rows(ev.dense(pairs_)) == rows(ev.collapsed(pairs_)) == rows(ev.sparse(pairs_))
    from dcspark.evidence import plans

    old = plans.BROADCAST_TUPLES
    try:
        plans.BROADCAST_TUPLES = 10
        grid = plans.with_mirror(plans.count_evidence(plans._pair_codes(small.df, small.df, small.n, small, "tid", block=64), space), space)
        got = rows(grid)
    finally:
        plans.BROADCAST_TUPLES = old
    assert got == rows(ev.dense(small))


def test_incremental_and_stream(spark):
    from dcspark.streaming import EvidenceStream

    _, df = random_relation(spark, 9, 12)
    df = df.fillna(0)
    space = build_space(df, cross=False)
    whole = rows(ev.dense(rank_encode(df, space)))
    keep = EvidenceStream(space)
    t = assign_tid(df)
    keep.update(t.filter("tid < 5"))
    keep.update(t.filter("tid >= 5"))
    assert rows(keep.evidence) == whole


def test_edges(spark):
    empty = spark.createDataFrame([], "a long, s string")
    assert discover.discover(empty).count() == 0
    one = spark.createDataFrame([(1, "x")], "a long, s string")
    assert discover.discover(one).count() == 0 and vio.check(one, "not(x.a = y.a)").first().g1 == 0.0
    two = spark.createDataFrame([(1, "x"), (1, "x")], "a long, s string")
    assert vio.check(two, "not(x.a = y.a and x.s = y.s)").first().violations == 2
    odd = spark.createDataFrame([(float("nan"), 0.0), (float("nan"), -0.0), (float("inf"), 1.0)], "v double, w double")
    space = build_space(odd, cross=False)
    assert rows(ev.dense(rank_encode(odd, space))) == rows(ev.naive(odd, space))
    wide = spark.createDataFrame([tuple(i * j % 3 for j in range(34)) for i in range(5)], ", ".join(f"c{j} long" for j in range(34)))
    space = build_space(wide, cross=False)
    assert space.n_words == 2 and rows(ev.dense(rank_encode(wide, space))) == rows(ev.naive(wide, space))
    named = spark.createDataFrame([(1, 2), (2, 2)], "`a b` long, `c.d` long")
    assert discover.discover(named, cross=False).count() > 0
    with pytest.raises(TypeError):
        classify(spark.createDataFrame([([1],)], "v array<int>").schema)
    for bad in ("1", "-0.1"):
        with pytest.raises(ValueError):
            budget(bad, 10)
    assert budget("0.05", 10) == 0 and budget(Fraction(1, 3), 30) == 10


def test_planner(spark, small):
    enc = rank_encode(df := sources.load(spark, small, "labels"), build_space(df))
    assert choose(enc).plan in ("dense", "collapsed")
    assert choose(enc, max_pairs=10).plan == "sample_and_refine"
    with pytest.raises(TooManyPairs):
        choose(enc, eps="0.1", max_pairs=10)


def test_plan_stays_in_the_jvm(spark, small):
    enc = rank_encode(df := sources.load(spark, small, "customer"), build_space(df))
    text = ev.dense(enc)._jdf.queryExecution().toString()
    assert "Python" not in text and "Arrow" not in text and "HashAggregate" in text
    pruned = sources.load(spark, small, "orders", cols=["o_custkey"]).filter(F.col("o_custkey") > 5)._jdf.queryExecution().toString()
    assert "ReadSchema: struct<o_custkey:bigint>" in pruned and "PushedFilters: [IsNotNull(o_custkey)" in pruned


def test_sinks(spark, tmp_path, employees):
    df, space, enc, _ = employees
    key = sources.fingerprint(df, space)
    sources.write_evidence(ev.dense(enc), str(tmp_path), key)
    assert rows(sources.read_evidence(spark, str(tmp_path), key)) == rows(ev.dense(enc))
    df.write.option("header", True).csv(str(tmp_path / "t.csv"))
    assert rows(sources.load(spark, str(tmp_path), "t", "csv", df.schema, header=True)) == rows(df)
    with pytest.raises(ValueError):
        sources.load(spark, str(tmp_path), "t", "csv")


def test_sql_surface(spark, employees):
    from dcspark.sqlapi import discover_view

    employees[0].createOrReplaceTempView("staff")
    discover_view(spark, "staff", "rules")
    assert spark.sql("select count(*) n from rules where symbols <= 4").first().n == 2
    assert spark.sql("select dc_negate('x.a = y.a') v").first().v == "x.a != y.a"


def test_observation(spark, small, tmp_path):
    from dcspark.observe import plan_contains, task_metrics

    enc = rank_encode(df := sources.load(spark, small, "nation"), build_space(df))
    assert plan_contains(ev.dense(enc), "HashAggregate", "Python") == {"HashAggregate": True, "Python": False}
    e = {"Event": "SparkListenerTaskEnd", "Stage ID": 1, "Task Metrics": {"Executor CPU Time": 2_000_000_000, "Executor Run Time": 10, "Disk Bytes Spilled": 3_000_000}}
    import json

    (tmp_path / "log").write_text("\n".join(json.dumps(e | {"Task Metrics": e["Task Metrics"] | {"Executor Run Time": t}}) for t in (10, 10, 40)))
    got = task_metrics(str(tmp_path / "log"))
    assert got["tasks"] == 3 and got["cpu_s"] == 6.0 and got["spill_mb"] == 9.0 and got["skew"] == 4.0


def test_tiles_against_every_pair():
    """Fragments, lists and places, weights and many planes, without Spark."""
    import numpy as np

    from dcspark.evidence import Tile
    from dcspark.model import AttrPair
    from dcspark.space import PredicateSpace

    rng = np.random.default_rng(2)
    names = [f"a{i}" for i in range(9)]
    groups = tuple(AttrPair(c, c, i % 3 != 0) for i, c in enumerate(names)) + (AttrPair("a1", "a2", True), AttrPair("a2", "a1", True))
    space = PredicateSpace(groups)
    x, y = ({c: rng.integers(0, 2 + 9 * i, n).astype(np.int32) for i, c in enumerate(names)} for n in (37, 53))
    heavy = rng.integers(1, 9, 37), rng.integers(1, 9, 53)

    def brute(u, v, same, w):
        out = {}
        for i in range(len(u["a0"])):
            for j in range(i + 1 if same else 0, len(v["a0"])):
                code = [0] * space.n_words
                for g, (word, at) in zip(space.groups, space.layout, strict=True):
                    p, q = u[g.left][i], v[g.right][j]
                    code[word] |= (1 if p == q else 2 if g.ordered and p > q else 0) << at
                out[tuple(code)] = out.get(tuple(code), 0) + (int(w[0][i] * w[1][j]) if w else 1)
        return out

    for u, v, same, w in ((x, y, False, None), (x, y, False, heavy), (x, x, True, None), (y, y, True, (heavy[1], heavy[1]))):
        for fragment in (1, 60, 100_000):
            words, n = Tile(space, u, v, same, w).counts(fragment)
            assert {tuple(map(int, k)): int(c) for k, c in zip(words, n, strict=True)} == brute(u, v, same, w)


def test_ranking_pruning_and_precision(spark):
    rows = [("a", 0.9, 0.5, 0.02, 4), ("b", 0.9, 1.0, 0.0, 2), ("c", 0.2, 0.25, 0.01, 8), ("d", 0.5, 0.4, 0.0, 5)]
    df = spark.createDataFrame(rows, "dc string, coverage double, succinctness double, g1 double, symbols int")
    names = lambda out: [r.dc for r in out.collect()]
    assert names(measures.rank(df)) == ["a", "b", "d", "c"] and names(measures.rank(df, "succinctness", 2)) == ["b", "a"]
    assert names(measures.rank(df, "g1")) == ["b", "d", "c", "a"] and names(measures.rank(df, "g1", best_first=False))[0] == "a"
    assert names(measures.rank(df, {"coverage": 0.5, "succinctness": 0.5}, 1)) == ["b"] and names(measures.rank(df, ascending=True))[0] == "c"
    assert sorted(names(measures.prune(df, min_coverage=0.5, max_symbols=4))) == ["a", "b"] and sorted(names(measures.prune(df, max_g1=0.0))) == ["b", "d"]
    assert tuple(measures.precision_at_k(df, ["b", "c", "x"], 2).first()) == (2, 1, 0.5)
    assert tuple(measures.precision_at_k(df.limit(0), ["b"], 2).first()) == (2, 0, 0.0)


def test_many_comparable_columns(spark):
    df = spark.createDataFrame([tuple(range(70)), tuple(range(1, 71))], [f"c{i}" for i in range(70)])
    got = {(r.a, r.b): r.share for r in value_overlap(df, [("c0", "c1"), ("c0", "c69"), ("c68", "c69")]).collect()}
    assert got == {("c0", "c1"): 1 / 3, ("c0", "c69"): 0.0, ("c68", "c69"): 1 / 3}


def test_running_counts_of_large_groups(spark):
    from dcspark.encode import running_before

    df = spark.range(4_000).selectExpr("case when id % 3 = 0 then null else id % 2 end as k", "id as v", "id % 7 as c")
    want = sorted(map(str, running_before(df, "v", "c", True, 10_000, ("k",)).select("k", "v", "before").collect()))
    cut = running_before(df, "v", "c", True, 300, ("k",))
    assert sorted(map(str, cut.select("k", "v", "before").collect())) == want
    assert "SinglePartition" not in cut._jdf.queryExecution().toString().split("Physical Plan")[1].split("Window")[0]


def test_append_needs_no_nested_loop(spark, small):
    df = sources.load(spark, small, "customer")
    enc = rank_encode(df, build_space(df))
    first = enc.n - 20
    import dataclasses

    from dcspark.evidence import plans

    old = dataclasses.replace(enc, df=enc.df.filter(f"tid < {first}"), n=first)
    assert rows(ev.append(ev.dense(old), enc, first)) == rows(ev.dense(enc))
    kept, plans.BROADCAST_TUPLES = plans.BROADCAST_TUPLES, 10
    try:
        out = plans._pair_codes(enc.df, enc.df.filter(f"tid >= {first}"), enc.n, enc, "tid", block=40)
        assert "NestedLoop" not in out._jdf.queryExecution().toString()
        assert out.count() == 20 * first + 190
    finally:
        plans.BROADCAST_TUPLES = kept


def test_sampled_and_frontier_limits(spark, small):
    from dcspark.cover import SearchLimitExceeded, frontier

    df = sources.load(spark, small, "customer", cols=["c_custkey", "c_nationkey", "c_mktsegment"])
    got = {r.dc: (r.violations, r.complete) for r in discover.discover(df, "0.05", engine="sampled", sample=40).collect()}
    exact = {r.dc: r.violations for r in discover.discover(df, "0.05", backend="frontier").collect()}
    assert got and all(not c for _, c in got.values()) and all(exact.get(d, v) == v for d, (v, _) in got.items())
    enc = rank_encode(df, build_space(df))
    with pytest.raises(SearchLimitExceeded):
        frontier(ev.dense(enc), enc.space, "0", 3, node_limit=5)


def test_two_orders_make_no_pairs(spark):
    rng = random.Random(11)
    data = [(rng.randint(0, 2), rng.choice([None, *range(6)]), rng.randint(0, 40), rng.choice([0.5, -0.0, 0.0, 2.5, float("nan")])) for _ in range(70)]
    df = spark.createDataFrame(data, "g long, a long, b long, d double")
    for text in ("x.a <= y.a and x.b >= y.b", "x.g = y.g and x.b < y.b and x.d >= y.d", "x.d > y.d and x.a > y.b", "x.g = y.g and x.a >= y.b and x.b <= y.a"):
        out = vio.violation_count(df, f"not({text})")
        assert out.first().violations == vio.violation_count(df, f"not({text})", "self_join").first().violations, text
        assert "NestedLoop" not in out._jdf.queryExecution().executedPlan().toString().replace("BroadcastNestedLoopJoin BuildRight, Cross", "")
    one = spark.createDataFrame([(1, 1), (1, 1), (1, None)], "a long, b long")
    assert vio.violation_count(one, "not(x.a <= y.a and x.b <= y.b)").first().violations == 2
    assert vio.violation_count(one, "not(x.a < y.a and x.b <= y.b)").first().violations == 0


def test_range_join_needs_no_nested_loop(spark):
    from dcspark import operators as op

    rng = random.Random(3)
    xs, ys = [rng.choice([None, rng.randint(-60, 60)]) for _ in range(40)], [rng.randint(-60, 60) for _ in range(30)]
    a, b = spark.createDataFrame([(v,) for v in xs], "l long"), spark.createDataFrame([(v,) for v in ys], "r long")
    for width in (1, 7, 1000):
        out = op.range_join(a, b, "l", "r", width)
        assert "NestedLoop" not in out._jdf.queryExecution().executedPlan().toString()
        assert rows(out) == sorted((x, y) for x in xs for y in ys if x is not None and x > y)
    assert op.range_join(a.limit(0), b.limit(0), "l", "r", 5).count() == 0


def test_tiles_as_sql(spark):
    from dcspark import operators as op

    for n, k in ((10, 3), (9, 3), (2, 5), (0, 4)):
        df = spark.range(n).withColumnRenamed("id", "v")
        want = [r.t for r in df.selectExpr(f"ntile({k}) over (order by v) as t", "v").orderBy("v").collect()]
        assert [r.tile for r in op.ntile(df, ["v"], k).orderBy("v").collect()] == want


def test_late_rows_are_counted(spark, tmp_path):
    from dcspark import streaming

    made = spark.sql("select timestamp'2024-01-01 10:00:00' as ts, 1L as user_id union all select timestamp'2024-01-01 12:00:00', 1L")
    made.coalesce(1).write.parquet(str(tmp_path / "in"))
    out, at = str(tmp_path / "out"), str(tmp_path / "at")

    def go():
        stream = spark.readStream.schema(made.schema).parquet(str(tmp_path / "in"))
        q = streaming.key_groups(stream, ["user_id"], "1 hour").writeStream.outputMode("append").format("parquet").option("path", out).option("checkpointLocation", at).trigger(availableNow=True).start()
        q.awaitTermination()
        return q

    assert streaming.late_rows(go()) == 0
    late = spark.sql("select timestamp'2024-01-01 10:05:00' as ts, 1L as user_id union all select timestamp'2024-01-01 15:00:00', 1L")
    late.coalesce(1).write.mode("append").parquet(str(tmp_path / "in"))
    assert streaming.late_rows(go()) == 1
    assert [(str(r.start), r.n) for r in spark.read.parquet(out).orderBy("start").collect()] == [("2024-01-01 10:00:00", 1), ("2024-01-01 12:00:00", 1)]


def test_tiles_under_column_pruning(spark, small):
    df = sources.load(spark, small, "customer")
    enc = rank_encode(df, build_space(df, cross=False))
    want = ev.dense(enc)
    assert ev.ahead(enc).count() == want.count()
    assert rows(ev.ahead(enc).select("cnt")) == rows(want.select("cnt"))
