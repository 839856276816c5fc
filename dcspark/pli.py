"""Position list indexes, look-ups in them, and closed-form counts of satisfied pairs."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .encode import Encoded, running_before
from .model import Op, Predicate


def build_pli(enc: Encoded, attr: str, order: str | None = None, stripped: bool = False) -> DataFrame:
    """(attr, rank, size, tids): the tuples of each value, ascending; `order='desc'` sorts by key."""
    out = enc.df.groupBy(F.col(enc.column[attr]).alias("rank")).agg(F.count("*").alias("size"), F.sort_array(F.collect_list("tid")).alias("tids"))
    out = out.select(F.lit(attr).alias("attr"), "rank", "size", "tids")
    if stripped:
        out = out.filter("size > 1")
    return out.orderBy(F.desc("rank")) if order == "desc" else out


def sizes(enc: Encoded, attr: str) -> DataFrame:
    """(rank, size) without the lists, for any number of tuples."""
    return enc.df.groupBy(F.col(enc.column[attr]).alias("rank")).agg(F.count("*").alias("size"))


def intersect_pli(enc: Encoded, attrs: list[str]) -> DataFrame:
    """Clusters of tuples that agree on all the attributes."""
    keys = [enc.column[a] for a in attrs]
    return enc.df.groupBy(*keys).agg(F.count("*").alias("size"), F.sort_array(F.collect_list("tid")).alias("tids"))


def probe_equal(a: DataFrame, b: DataFrame) -> DataFrame:
    """Clusters of two indexes with one key."""
    return a.alias("a").join(b.alias("b"), F.col("a.rank") == F.col("b.rank")).select(F.col("a.rank").alias("rank"), F.col("a.tids").alias("l1"), F.col("b.tids").alias("l2"))


def probe_next(pli: DataFrame, key: int) -> DataFrame:
    """The least key above `key`."""
    return pli.filter(F.col("rank") > key).agg(F.min("rank").alias("next_rank"))


def cluster_pairs(a: DataFrame, b: DataFrame, op: Op) -> DataFrame:
    """(l1, l2): lists of tuples whose every pair satisfies the operator, '=' or '>'."""
    if op is Op.EQ:
        return probe_equal(a, b).select("l1", "l2")
    if op is Op.GT:
        return a.alias("a").join(b.alias("b"), F.col("a.rank") > F.col("b.rank")).select(F.col("a.tids").alias("l1"), F.col("b.tids").alias("l2"))
    raise ValueError("pairs are listed for = and > only; the others follow by complement")


def pair_ids(clusters: DataFrame, n: int) -> DataFrame:
    """Pair ids x*n+y of the lists' pairs, x different from y."""
    if n * n >= 1 << 63:
        raise OverflowError(f"{n} tuples have too many pairs for 64-bit ids")
    return clusters.select(F.explode("l1").alias("x"), "l2").select("x", F.explode("l2").alias("y")).filter("x <> y").select((F.col("x") * n + F.col("y")).alias("pair_id"))


def clip_lists(clusters: DataFrame, low: int, high: int, n: int) -> DataFrame:
    """The lists' parts that can have ids in [low, high): x outside its rows goes, and y in the two
    rows that the range cuts."""
    first, last = low // n, (high - 1) // n
    rows = F.filter("l1", lambda x: (x >= first) & (x <= last))
    each = clusters.select(F.explode(rows).alias("x"), "l2")
    keep = F.filter("l2", lambda y: (F.col("x") * n + y >= low) & (F.col("x") * n + y < high))
    return each.select(F.array("x").alias("l1"), keep.alias("l2")).filter(F.size("l2") > 0)


def satisfied_pairs(enc: Encoded) -> DataFrame:
    """(predicate, satisfied, rate) for the whole space, from cluster sizes alone: '=' from
    products of sizes, '>' from running sums, the rest by complement and implication."""
    spark, space, total = enc.df.sparkSession, enc.space, enc.pairs
    rows: list[tuple[str, int]] = []
    for g in space.groups:
        count = _group_counts(enc, g.left, g.right, g.ordered)
        for op in g.ops:
            rows.append((str(Predicate(g.left, op, g.right)), count[op]))
    return spark.createDataFrame([(p, c, c / total if total else 0.0) for p, c in rows], "predicate string, satisfied long, rate double")


def _group_counts(enc: Encoded, a: str, b: str, ordered: bool) -> dict[Op, int]:
    n, total = enc.n, enc.pairs
    left, right = sizes(enc, a).withColumnRenamed("size", "sa"), sizes(enc, b).withColumnRenamed("size", "sb")
    both = left.join(right, "rank", "full").select("rank", F.coalesce("sa", F.lit(0)).alias("sa"), F.coalesce("sb", F.lit(0)).alias("sb"))
    dec = lambda c: F.col(c).cast("decimal(38,0)")
    sums = [F.sum(dec("sa") * F.col("sb")).alias("eq")]
    if ordered:  # of every rank of a, the tuples of b below it
        both = running_before(both, "rank", "sb").withColumnRenamed("before", "below")
        sums.append(F.sum(dec("sa") * F.col("below")).alias("gt"))
    got = both.agg(*sums).first()
    ra, rb = F.col(enc.column[a]), F.col(enc.column[b])
    own = enc.df.agg(F.sum((ra == rb).cast("long")).alias("eq"), F.sum((ra > rb).cast("long")).alias("gt")).first()
    eq = int(got.eq or 0) - int(own.eq or 0)
    if not ordered:
        return {Op.EQ: eq, Op.NE: total - eq}
    gt = int(got.gt or 0) - int(own.gt or 0)
    lt = total - eq - gt
    return {Op.EQ: eq, Op.NE: total - eq, Op.LT: lt, Op.LE: lt + eq, Op.GT: gt, Op.GE: gt + eq} if n else dict.fromkeys(Op, 0)


def satisfied_map(enc: Encoded) -> dict[Predicate, int]:
    return {Predicate(g.left, op, g.right): c for g in enc.space.groups for op, c in _group_counts(enc, g.left, g.right, g.ordered).items() if op in g.ops}
