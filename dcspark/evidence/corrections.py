"""What a presumption gets wrong, as (pair_id, correction), and its repair by XOR."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..encode import Encoded
from ..model import STATE_OPS, AttrPair, Op, Predicate
from ..pli import build_pli, cluster_pairs, pair_ids, satisfied_map
from ..space import POLICIES, PredicateSpace, split_by_satisfaction
from .codes import LONG


def presumed_evidence(space: PredicateSpace, policy: str = "ne_lt") -> int:
    """Mask of the predicates presumed of every pair."""
    ops = POLICIES[policy]
    return space.mask_of(p for p, g in zip(space.predicates, space.group_of, strict=True) if p.op in (ops if space.groups[g].ordered else ops & {Op.NE}))


def fix_words(group: AttrPair, offset: int, op: Op) -> int:
    """XOR value that turns the presumed state of a group into '=' or '>'."""
    return (1 if op is Op.EQ else 2) << offset


def fix_mask(space: PredicateSpace, group: AttrPair, op: Op) -> int:
    """The same as a predicate mask: symmetric difference of the presumed and the right predicates."""
    ops = {Op.EQ: {Op.EQ, Op.NE} if not group.ordered else {Op.EQ, Op.NE, Op.LT, Op.GE}, Op.GT: {Op.LT, Op.LE, Op.GT, Op.GE}}[op]
    return space.mask_of(Predicate(group.left, o, group.right) for o in ops)


def corrections(enc: Encoded, group: AttrPair, op: Op) -> DataFrame:
    """pair_id of every pair that satisfies '=' or '>' on an attribute pair, from the indexes."""
    a = build_pli(enc, group.left)
    b = a if group.same else build_pli(enc, group.right)
    return pair_ids(cluster_pairs(a, b, op), enc.n)


def state_corrections(enc: Encoded) -> DataFrame:
    """(pair_id, words): every correction of the presumption {!=, <, <=}."""
    parts = []
    for g, (w, at) in zip(enc.space.groups, enc.space.layout, strict=True):
        for op in (Op.EQ, Op.GT) if g.ordered else (Op.EQ,):
            value = fix_words(g, at, op)
            parts.append(corrections(enc, g, op).select("pair_id", *[F.lit(value if i == w else 0).cast(LONG).alias(n) for i, n in enumerate(enc.space.words)]))
    return reduce(lambda x, y: x.unionAll(y), parts)


def reconstruct(fixes: DataFrame, space: PredicateSpace) -> DataFrame:
    """(pair_id, words): XOR of each pair's corrections with the presumed code, which is 0."""
    return fixes.groupBy("pair_id").agg(*[F.bit_xor(w).alias(w) for w in space.words])


def all_fixes(enc: Encoded) -> DataFrame:
    """(policy, fixes, per_pair): groups that must be changed under each presumption, in closed form."""
    stats = satisfied_map(enc)
    rows = []
    for policy in (*POLICIES, "measured"):
        rows.append((policy, n := fix_count(enc.space, stats, policy, enc.pairs), n / enc.pairs if enc.pairs else 0.0))
    return enc.df.sparkSession.createDataFrame(rows, "policy string, fixes long, per_pair double")


def fix_count(space: PredicateSpace, satisfied: dict[Predicate, int], policy: str, pairs: int) -> int:
    """State changes summed over groups: pairs whose state isn't the presumed one."""
    if policy == "measured":
        presumed, _ = split_by_satisfaction(space, satisfied, "measured")
    total = 0
    for g in space.groups:
        of = lambda op, g=g: satisfied[Predicate(g.left, op, g.right)]
        if policy == "none":
            total += pairs
        elif not g.ordered:
            good = Op.EQ if policy == "measured" and Predicate(g.left, Op.EQ, g.right) in presumed else Op.NE
            total += pairs - of(good)
        elif policy in ("ne_lt", "ne_gt"):
            total += pairs - of(Op.LT if policy == "ne_lt" else Op.GT)
        elif policy == "measured":
            total += pairs - max(of(Op.LT), of(Op.EQ), of(Op.GT))
        else:  # '!=' alone, or both directions: never the whole truth of an ordered group
            total += pairs
    return total


def mask_evidence(enc: Encoded, policy: str) -> DataFrame:
    """(mask, cnt): evidence as predicate masks under any presumption.

    A pair's mask is the presumed one XOR, for each group, what the pair's state differs by from
    it; pairs without a difference are counted by subtraction.  One word, so 62 predicates."""
    space = enc.space
    if len(space.predicates) > 62:
        raise ValueError("more than 62 predicates; the state codes have room for them")
    base, parts = presumed_evidence(space, policy), []
    for g in space.groups:
        a = build_pli(enc, g.left)
        b = a if g.same else build_pli(enc, g.right)
        mine = space.mask_of(Predicate(g.left, o, g.right) for o in g.ops)
        states = {Op.LT: 0, Op.EQ: 1, Op.GT: 2} if g.ordered else {Op.NE: 0, Op.EQ: 1}
        for op, state in states.items():
            ops = STATE_OPS[state] if g.ordered else {op}
            if fix := (base & mine) ^ space.mask_of(Predicate(g.left, o, g.right) for o in ops):
                parts.append(pair_ids(_lists(a, b, op), enc.n).select("pair_id", F.lit(fix).cast(LONG).alias("fix")))
    fixed = reduce(lambda x, y: x.unionAll(y), parts).groupBy("pair_id").agg(F.bit_xor("fix").alias("fix"))
    masks = fixed.select(F.col("fix").bitwiseXOR(F.lit(base).cast(LONG)).alias("mask")).groupBy("mask").agg(F.count("*").alias("cnt"))
    rest = masks.agg(F.coalesce(F.sum("cnt"), F.lit(0)).alias("seen")).select(F.lit(base).cast(LONG).alias("mask"), (F.lit(enc.pairs) - F.col("seen")).alias("cnt")).filter("cnt > 0")
    return masks.unionByName(rest).groupBy("mask").agg(F.sum("cnt").alias("cnt"))


def _lists(a: DataFrame, b: DataFrame, op: Op) -> DataFrame:
    x, y = F.col("a.rank"), F.col("b.rank")
    cond = {Op.EQ: x == y, Op.NE: x != y, Op.LT: x < y, Op.GT: x > y}[op]
    return a.alias("a").join(b.alias("b"), cond).select(F.col("a.tids").alias("l1"), F.col("b.tids").alias("l2"))
