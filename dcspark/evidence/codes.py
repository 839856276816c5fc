"""State codes: two bits for each ordered attribute pair (<, =, >), one for each nominal one."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..model import STATE_OPS, Op
from ..space import PredicateSpace

LONG = "long"


def _or(parts: list[Column]) -> Column:
    return reduce(lambda a, b: a.bitwiseOR(b), parts) if parts else F.lit(0).cast(LONG)


def state_code(space: PredicateSpace, name: dict[str, str], x: str = "x", y: str = "y") -> list[Column]:
    """One column per evidence word for the tuples x and y, from rank columns.

    What is presumed (< or !=) is code 0 and the last branch; '=' and '>' are its corrections."""
    words: list[list[Column]] = [[] for _ in range(space.n_words)]
    for g, (w, at) in zip(space.groups, space.layout, strict=True):
        a, b = F.col(f"{x}.{name[g.left]}"), F.col(f"{y}.{name[g.right]}")
        case = F.when(a == b, F.lit(1 << at))
        if g.ordered:
            case = case.when(a > b, F.lit(2 << at))
        words[w].append(case.otherwise(F.lit(0)).cast(LONG))
    return [_or(parts).alias(n) for parts, n in zip(words, space.words, strict=True)]


def self_code(space: PredicateSpace, name: dict[str, str]) -> list[Column]:
    """The code of a pair of two equal tuples, from one row."""
    words: list[list[Column]] = [[] for _ in range(space.n_words)]
    for g, (w, at) in zip(space.groups, space.layout, strict=True):
        a, b = F.col(name[g.left]), F.col(name[g.right])
        case = F.when(a == b, F.lit(1 << at))
        if g.ordered:
            case = case.when(a > b, F.lit(2 << at))
        words[w].append(case.otherwise(F.lit(0)).cast(LONG))
    return [_or(parts).alias(n) for parts, n in zip(words, space.words, strict=True)]


def mirror_code(space: PredicateSpace) -> list[Column]:
    """Words of the code with the tuples swapped; for distinct codes only."""
    if space.mirrored is None:
        raise ValueError("the space lacks the swapped order of a cross pair")
    words: list[list[Column]] = [[] for _ in range(space.n_words)]
    for g, (w, at), m in zip(space.groups, space.layout, space.mirrored, strict=True):
        word, off = space.layout[m]
        state = F.shiftright(F.col(f"w{word}"), off).bitwiseAND(F.lit(3 if g.ordered else 1))
        if g.ordered:  # 0 <-> 2, 1 stays
            state = F.lit(2) - state
        words[w].append(F.shiftleft(state.cast(LONG), at))
    return [_or(parts).alias(n) for parts, n in zip(words, space.words, strict=True)]


def count_evidence(codes: DataFrame, space: PredicateSpace, weight: Column | None = None) -> DataFrame:
    """Distinct codes with the ordered pairs that have them."""
    return codes.groupBy(*space.words).agg((F.count("*") if weight is None else F.sum(weight)).cast(LONG).alias("cnt"))


def merge_evidence(parts: list[DataFrame], space: PredicateSpace) -> DataFrame:
    """One evidence set of several over disjoint pairs."""
    return reduce(lambda a, b: a.unionByName(b), parts).groupBy(*space.words).agg(F.sum("cnt").cast(LONG).alias("cnt"))


def project(evidence: DataFrame, space: PredicateSpace, part: PredicateSpace) -> DataFrame:
    """Evidence of some of the space's groups from that of all: the same pairs, fewer states."""
    words: list[list[Column]] = [[] for _ in range(part.n_words)]
    for g, (w, at) in zip(part.groups, part.layout, strict=True):
        word, off = space.layout[space.groups.index(g)]
        words[w].append(F.shiftleft(F.shiftright(F.col(f"w{word}"), off).bitwiseAND(F.lit(3 if g.ordered else 1).cast(LONG)), at))
    named = [_or(parts).alias(n) for parts, n in zip(words, part.words, strict=True)]
    return count_evidence(evidence.select(*named, "cnt"), part, F.col("cnt"))


def with_mirror(half: DataFrame, space: PredicateSpace) -> DataFrame:
    """Evidence of both orders from that of pairs taken in one order."""
    return merge_evidence([half, half.select(*mirror_code(space), "cnt")], space)


def predicate_test(space: PredicateSpace, position: int) -> Column:
    """Whether an evidence row's code satisfies the predicate at a position."""
    p, (w, at) = space.predicates[position], space.layout[space.group_of[position]]
    g = space.groups[space.group_of[position]]
    state = F.shiftright(F.col(f"w{w}"), at).bitwiseAND(F.lit(3 if g.ordered else 1))
    if not g.ordered:
        return state == (1 if p.op is Op.EQ else 0)
    return state.isin(*[s for s in range(3) if p.op in STATE_OPS[s]])


def expand(evidence: DataFrame, space: PredicateSpace) -> DataFrame:
    """Evidence with the texts of its predicates."""
    named = F.array(*(F.when(predicate_test(space, i), F.lit(str(p))) for i, p in enumerate(space.predicates)))
    return evidence.select(F.array_compact(named).alias("predicates"), "cnt")


def multiplicity(evidence: DataFrame) -> DataFrame:
    return evidence.agg(F.coalesce(F.sum("cnt"), F.lit(0)).alias("pairs"))


def evidence_ratio(evidence: DataFrame) -> DataFrame:
    """Distinct evidence, ordered pairs and their quotient."""
    out = evidence.agg(F.count("*").alias("distinct_evidence"), F.coalesce(F.sum("cnt"), F.lit(0)).cast(LONG).alias("pairs"))
    return out.withColumn("ratio", F.when(F.col("pairs") > 0, F.col("distinct_evidence") / F.col("pairs")).otherwise(0.0))


def evidence_profile(evidence: DataFrame) -> DataFrame:
    """Skew of the counts: largest, median, and evidence of a single pair."""
    return evidence.agg(
        F.count("*").alias("distinct_evidence"), F.max("cnt").alias("largest"), F.percentile_approx("cnt", 0.5, 100_000).alias("median"), F.sum(F.when(F.col("cnt") == 1, 1).otherwise(0)).alias("singletons")
    )
