"""Interestingness of constraints, ranking, and precision at k."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .cover import EvidenceTable, predicate_mask
from .model import DenialConstraint
from .space import PredicateSpace

MIN_LEN = 2


def g1(violations: int, pairs: int) -> float:
    """Violating ordered pairs over all ordered pairs; 0 without pairs."""
    return violations / pairs if pairs else 0.0


def symbols(dc: DenialConstraint) -> int:
    return dc.symbols


def succinctness(dc: DenialConstraint, min_len: int = MIN_LEN) -> float:
    return min_len / dc.symbols


def default_weight(k: int, m: int) -> float:
    return (k + 1) / m


def satisfied_histogram(evidence: DataFrame, space: PredicateSpace, dcs: list[DenialConstraint]) -> DataFrame:
    """(dc, m, k, pairs): pairs that satisfy exactly k of a constraint's m predicates.

    One pass: the constraints' masks, a row each, are broadcast against the distinct evidence."""
    spark = evidence.sparkSession
    cols = predicate_mask(space)
    names = [f"p{i}" for i in range(len(cols))]
    masked = evidence.select(*[c.alias(n) for c, n in zip(cols, names, strict=True)], "cnt")
    rows = []
    for d in dcs:
        mask = space.mask_of(d.predicates)
        rows.append((str(d), len(d), *[(mask >> (62 * i)) & ((1 << 62) - 1) for i in range(len(names))]))
    table = spark.createDataFrame(rows, "dc string, m int, " + ", ".join(f"d{i} long" for i in range(len(names))))
    k = sum((F.bit_count(F.col(f"p{i}").bitwiseAND(F.col(f"d{i}"))) for i in range(1, len(names))), F.bit_count(F.col("p0").bitwiseAND(F.col("d0"))))
    return masked.crossJoin(F.broadcast(table)).groupBy("dc", "m", k.cast("int").alias("k")).agg(F.sum("cnt").alias("pairs"))


def histogram_maps(evidence: DataFrame, space: PredicateSpace, dcs: list[DenialConstraint]) -> DataFrame:
    """(dc, pairs, shares): coverage in detail, as maps from k to the pairs that satisfy exactly k
    predicates and, below violation, to their share of all pairs that do not violate."""
    h = satisfied_histogram(evidence, space, dcs)
    maps = h.groupBy("dc", "m").agg(F.map_from_entries(F.sort_array(F.collect_list(F.struct("k", "pairs")))).alias("pairs"))  # at most m + 1 entries
    ok = F.map_filter("pairs", lambda k, _: k < F.col("m"))
    maps = maps.withColumn("h_all", F.aggregate(F.map_values(ok), F.lit(0).cast("long"), lambda t, n: t + n))
    return maps.select("dc", "pairs", F.transform_values(ok, lambda _, n: n / F.col("h_all")).alias("shares"))


def coverage(evidence: DataFrame, space: PredicateSpace, dcs: list[DenialConstraint], weight: Callable[[int, int], float] | None = None, strategy: str = "broadcast") -> DataFrame:
    """(dc, coverage): weighted share of non-violating pairs by how many predicates they satisfy."""
    spark = evidence.sparkSession
    if strategy == "prefix_tree":
        got = prefix_tree_coverage(EvidenceTable.load(evidence, space), dcs, weight or default_weight)
        return spark.createDataFrame([(str(d), c) for d, c in got.items()], "dc string, coverage double")
    h = satisfied_histogram(evidence, space, dcs)
    if weight is None:
        w = (F.col("k") + 1) / F.col("m")
    else:
        longest = max((len(d) for d in dcs), default=0)
        w = F.lit(0.0)
        for m in range(1, longest + 1):
            for k in range(m):
                w = F.when((F.col("k") == k) & (F.col("m") == m), F.lit(float(weight(k, m)))).otherwise(w)
    ok = F.col("k") < F.col("m")
    share = F.try_divide(F.sum(F.when(ok, w * F.col("pairs"))), F.sum(F.when(ok, F.col("pairs"))))
    return h.groupBy("dc").agg(F.coalesce(share, F.lit(0.0)).alias("coverage"))


def prefix_tree_coverage(table: EvidenceTable, dcs: list[DenialConstraint], weight=default_weight) -> dict[DenialConstraint, float]:
    """The same on the driver: constraints that begin alike share their sums of satisfied predicates."""
    import numpy as np

    place, out, held = table.space.position, {}, {(): np.zeros(len(table.counts), np.int64)}
    for path, d in sorted(((tuple(sorted(place[p] for p in d.predicates)), d) for d in dcs), key=lambda x: x[0]):
        held = {k: v for k, v in held.items() if path[: len(k)] == k}
        at = max(held, key=len)
        for i in path[len(at) :]:
            held[(*at, i)] = held[at] + table.hits[i]
            at = (*at, i)
        k, m = held[path], len(path)
        by = np.bincount(k, weights=table.counts, minlength=m + 1)[:m]
        out[d] = float(sum(weight(i, m) * c for i, c in enumerate(by)) / by.sum()) if by.sum() else 0.0
    return out


BEST = {"coverage": True, "succinctness": True, "g1": False}  # whether a larger value is better


def rank(dcs: DataFrame, by: str | dict[str, float] = "coverage", k: int | None = None, best_first: bool = True, ascending: bool | None = None) -> DataFrame:
    """Constraints by one measure, or by a weighted sum of measures; ties by text."""
    if isinstance(by, dict):
        total = sum((w * F.col(c) for c, w in by.items()), F.lit(0.0))
        dcs, by, larger = dcs.withColumn("score", total), "score", True
    else:
        larger = BEST[by]
    up = ascending if ascending is not None else (not larger if best_first else larger)
    out = dcs.orderBy(F.col(by).asc() if up else F.col(by).desc(), "dc")
    return out.limit(k) if k else out


def prune(dcs: DataFrame, min_coverage: float | None = None, max_symbols: int | None = None, max_g1: float | None = None) -> DataFrame:
    for cond in (min_coverage is not None and F.col("coverage") >= min_coverage, max_symbols is not None and F.col("symbols") <= max_symbols, max_g1 is not None and F.col("g1") <= max_g1):
        if cond is not False:
            dcs = dcs.filter(cond)
    return dcs


def precision_at_k(ranked: DataFrame, relevant: list[str] | DataFrame, k: int = 10, by: str = "coverage") -> DataFrame:
    """(k, relevant_found, precision): relevant constraints among the first k of the ranking."""
    if not isinstance(relevant, DataFrame):
        relevant = ranked.sparkSession.createDataFrame([(d,) for d in relevant], "dc string")
    top = rank(ranked, by, k).select("dc").join(relevant.select("dc", F.lit(1).alias("hit")).distinct(), "dc", "left")
    return top.agg(F.lit(k).alias("k"), F.count("hit").alias("relevant_found"), F.coalesce(F.try_divide(F.count("hit"), F.count("*")), F.lit(0.0)).alias("precision"))


def count_dcs(dcs: DataFrame) -> DataFrame:
    return dcs.agg(F.count("*").alias("n_dcs"))


def ranks_of(dcs: DataFrame) -> DataFrame:
    """Place of each constraint under each measure; one row per constraint, so a window over all."""
    for m, larger in BEST.items():
        dcs = dcs.withColumn(f"rank_{m}", F.row_number().over(Window.orderBy(F.col(m).desc() if larger else F.col(m).asc(), "dc")))
    return dcs
