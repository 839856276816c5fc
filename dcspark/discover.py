"""Discovery end to end: space, evidence, covers, constraints, measures."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import baselines, evidence as ev, measures
from .cover import EvidenceTable, budget, find_covers
from .encode import Encoded, rank_encode
from .implication import remove_implied as without_implied
from .model import DenialConstraint
from .plans import choose
from .space import PredicateSpace, build_space

SCHEMA = "dc string, predicates array<struct<left:string,op:string,right:string>>, n_predicates int, violations long, g1 double, symbols int, succinctness double"


def evidence_set(df: DataFrame, cols: list[str] | None = None, engine: str = "auto", space: PredicateSpace | None = None, eps="0", **how) -> tuple[DataFrame, Encoded]:
    """(evidence, encoded table) by the named plan, or by the planner's choice."""
    space = space or build_space(df, cols, **how)
    if engine in ("naive", "pairwise_scan"):
        enc = Encoded(df, df.count(), space, {})
        return (ev.naive(df, space) if engine == "naive" else baselines.pairwise_scan(df, space)), enc
    enc = rank_encode(df, space)
    if engine == "auto":
        engine = choose(enc, eps).plan
    made = {"ahead": ev.ahead, "dense": ev.dense, "collapsed": ev.collapsed, "sparse": ev.sparse, "tiled": ev.tiled, "all_predicate_index": baselines.all_predicate_index}
    if engine == "sample_and_refine":
        raise ValueError("sample_and_refine has no evidence set; use discover()")
    return made[engine](enc), enc


def constraints(space: PredicateSpace, covers) -> list[tuple[DenialConstraint, int]]:
    return [(space.dc(c.mask), c.uncovered) for c in covers]


def discover(
    df: DataFrame, eps="0", cols: list[str] | None = None, engine: str = "auto", cross: bool = True, min_share: float = 0.3, max_symbols: int | None = None, max_len: int | None = None,
    remove_implied: bool = True, rank_by: str | None = None, top_k: int | None = None, mode: str = "jaccard", backend: str = "driver", sample: int = 20_000,
) -> DataFrame:
    """All minimal eps-approximate denial constraints, with their measures.

    `engine='sampled'` searches a sample's evidence and then counts each constraint exactly on the
    whole table; such a result may miss constraints, says so in `complete`, and has no coverage.
    `backend='frontier'` never brings the evidence to the driver."""
    space = build_space(df, cols, cross, min_share, mode=mode)
    spark, complete = df.sparkSession, True
    if engine == "auto":
        enc = rank_encode(df, space)
        engine = choose(enc, eps).plan
    if engine == "sample_and_refine":
        enc = rank_encode(df, space)
        got = baselines.sample_and_refine(enc)
        found = [(space.dc(c), 0) for c in got.covers]
        found = [(d, u) for d, u in found if (max_symbols is None or d.symbols <= max_symbols) and (max_len is None or len(d) <= max_len)]
        table, pairs, evidence = None, enc.pairs, None
    elif engine == "sampled":
        from .violations import check

        part, enc = ev.sampled(df, space, sample)
        table = EvidenceTable.load(part, space)
        found = []
        n = df.count()
        pairs, evidence, complete = n * (n - 1), part, False
        for d, _ in constraints(space, find_covers(table, space, eps, max_symbols, max_len)):
            row = check(df, d).first()
            if row.violations <= budget(eps, pairs):
                found.append((d, row.violations))
        table = None  # coverage of a sample would be an estimate beside exact counts
    else:
        evidence, enc = evidence_set(df, cols, engine, space, eps)
        evidence = evidence.persist()
        table = None if backend == "frontier" else EvidenceTable.load(evidence, space)
        pairs = enc.pairs
        found = constraints(space, find_covers(table if backend == "driver" else evidence, space, eps, max_symbols, max_len, backend=backend))
    if remove_implied:
        kept = set(without_implied([d for d, _ in found]))
        found = [(d, u) for d, u in found if d in kept]
    cover = measures.prefix_tree_coverage(table, [d for d, _ in found]) if table is not None else {}
    if backend == "frontier" and complete and evidence is not None and found:  # the evidence stays distributed
        texts = {str(d): d for d, _ in found}
        cover = {texts[r.dc]: r.coverage for r in measures.coverage(evidence, space, list(texts.values())).collect()}
    if complete and evidence is not None:
        evidence.unpersist()
    rows = [
        (str(d), [(p.left, p.op.value, p.right) for p in sorted(d.predicates, key=str)], len(d), u, measures.g1(u, pairs), d.symbols, measures.succinctness(d), cover.get(d), complete)
        for d, u in sorted(found, key=lambda x: (len(x[0]), str(x[0])))
    ]
    out = spark.createDataFrame(rows, SCHEMA + ", coverage double, complete boolean")
    return measures.rank(out, rank_by, top_k) if rank_by else out if top_k is None else out.orderBy("dc").limit(top_k)


def same_result(a: DataFrame, b: DataFrame) -> DataFrame:
    """Rows of either side that the other lacks, with multiplicity; empty if the results are equal."""
    return a.exceptAll(b).withColumn("side", F.lit("left")).unionAll(b.exceptAll(a).withColumn("side", F.lit("right")))
