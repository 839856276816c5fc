"""Counting and listing a given constraint's violations without an evidence set.

Closed forms over groups where the shape allows; joins on the equality part beyond."""

from __future__ import annotations

from functools import reduce
from itertools import combinations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .encode import assign_tid, rank_encode, running_before
from .evidence.ahead import over_tiles
from .evidence.bits import SLICED_CHUNK, Sliced
from .evidence.codes import predicate_test
from .evidence.plans import LISTED_PAIRS
from .model import AttrPair, Attribute, DenialConstraint, Op, Predicate
from .space import PredicateSpace
from .storage import written

KINDS = {"double": "double", "float": "double", "string": "string"}
ORDER = (Op.LT, Op.LE, Op.GT, Op.GE)


def _c(name: str) -> Column:
    return F.col(f"`{name}`")


def pair_count(c: Column | str) -> Column:
    """Ordered pairs of distinct members of groups of c: sum of c(c-1), in 38 digits."""
    c = F.col(c) if isinstance(c, str) else c
    return F.coalesce(F.sum(c.cast("decimal(38,0)") * (c - 1)), F.lit(0)).cast("decimal(38,0)")


def _one(value: Column) -> Column:
    return value.cast("long").alias("violations")


def count_equal(df: DataFrame, x: list[str]) -> DataFrame:
    """Key shape: pairs that agree on all of x."""
    return df.groupBy(*[_c(a) for a in x]).agg(F.count("*").alias("v_n")).agg(_one(pair_count("v_n")))


def count_fd(df: DataFrame, x: list[str], neq: list[str]) -> DataFrame:
    """Pairs that agree on x and differ in every attribute of neq: inclusion and exclusion over the
    subsets of neq, all in one pass of grouping sets."""
    some = [list(s) for r in range(len(neq) + 1) for s in combinations(neq, r)]
    df = df.select(*[_c(a) for a in dict.fromkeys([*x, *neq])])
    sets = [[_c(a) for a in (*x, *s)] for s in some]
    cols = [_c(a) for a in df.columns]
    grouped = df.groupingSets(sets, *cols).agg(F.count("*").alias("v_n"), F.grouping_id().alias("v_id"))
    sign = F.when(F.bit_count("v_id") % 2 == len(neq) % 2, 1).otherwise(-1)
    return grouped.agg(_one(F.coalesce(F.sum(sign * F.col("v_n").cast("decimal(38,0)") * (F.col("v_n") - 1)), F.lit(0))))


def count_cross_equal(df: DataFrame, x: list[str], a: str, b: str) -> DataFrame:
    """Pairs that agree on x with x.a = y.b: products of group sizes, less tuples that match themselves."""
    keys = [_c(k).alias(f"k{i}") for i, k in enumerate(x)]
    names = [f"k{i}" for i in range(len(x))]
    left = df.groupBy(*keys, _c(a).alias("v")).agg(F.count("*").alias("ca"))
    right = df.groupBy(*keys, _c(b).alias("v")).agg(F.count("*").alias("cb"))
    both = left.alias("l").join(right.alias("r"), reduce(lambda p, q: p & q, [F.col(f"l.{n}").eqNullSafe(F.col(f"r.{n}")) for n in names] + [F.col("l.v") == F.col("r.v")]))
    total = both.agg(F.coalesce(F.sum(F.col("ca").cast("decimal(38,0)") * F.col("cb")), F.lit(0)).alias("t"))
    own = df.agg(F.coalesce(F.sum((_c(a) == _c(b)).cast("long")), F.lit(0)).alias("o"))
    return total.crossJoin(own).select(_one(F.col("t") - F.col("o")))


def count_order(df: DataFrame, x: list[str], pred: Predicate) -> DataFrame:
    """Pairs that agree on x and satisfy one order predicate: running counts along the values.

    Values are counted first; running counts go in two levels, so that no group, however large,
    is in one task."""
    keys = [_c(k).alias(f"k{i}") for i, k in enumerate(x)]
    names = [f"k{i}" for i in range(len(x))]
    side = lambda c, l, r: df.groupBy(*keys, _c(c).alias("v")).agg(F.count("*").alias("n")).select(*names, "v", (F.col("n") * l).alias("ln"), (F.col("n") * r).alias("rn"))
    total = _running_pairs(side(pred.left, 1, 0).unionByName(side(pred.right, 0, 1)).filter("v is not null"), names, pred)
    own = df.agg(F.coalesce(F.sum(_self(pred).cast("long")), F.lit(0)).alias("o"))
    return total.crossJoin(own).select(_one(F.col("t") - F.col("o")))


def _running_pairs(rows: DataFrame, names: list[str], pred: Predicate) -> DataFrame:
    """One row t: over rows (names, v, ln, rn), the pairs of a left and a right tuple of equal names whose v satisfy pred."""
    rows = running_before(_summed(rows, [*names, "v"]), "v", "rn", pred.op in (Op.GT, Op.GE), keys=tuple(names), kind="long")
    tie = F.col("rn") if pred.op in (Op.LE, Op.GE) else F.lit(0)
    return rows.select((F.col("ln").cast("decimal(38,0)") * (F.col("before") + tie)).alias("p")).agg(F.coalesce(F.sum("p"), F.lit(0)).alias("t"))


def _summed(rows: DataFrame, names: list[str]) -> DataFrame:
    return rows.groupBy(*names).agg(F.sum("ln").alias("ln"), F.sum("rn").alias("rn"))


def _self(p: Predicate) -> Column:
    a, b = _c(p.left), _c(p.right)
    return {Op.EQ: a == b, Op.NE: a != b, Op.LT: a < b, Op.LE: a <= b, Op.GT: a > b, Op.GE: a >= b}[p.op]


def count_dominance(df: DataFrame, x: list[str], p1: Predicate, p2: Predicate) -> DataFrame:
    """Pairs that agree on x and satisfy two order predicates, by merge counting over the bits of a rank.

    Values of the first predicate are ranked within their group of x.  Two ranks in order part at
    exactly one bit, below a prefix they share, so each row counts once at each bit, and within a
    group, bit and prefix the second predicate is a running count.  Rows are n log n and no pair is
    made; equal ranks are one more level where the first predicate allows them."""
    keys = [_c(k).alias(f"k{i}") for i, k in enumerate(x)]
    names = [f"k{i}" for i in range(len(x))]
    side = lambda u, v, l, r: df.select(*keys, _c(u).alias("u"), _c(v).alias("v"), F.lit(l).alias("ln"), F.lit(r).alias("rn"))
    rows = side(p1.left, p2.left, 1, 0).unionByName(side(p1.right, p2.right, 0, 1)).filter("u is not null and v is not null")
    rows = written(_summed(rows, [*names, "u", "v"]), "dominance")
    ranks = running_before(rows.select(*names, "u").distinct().withColumn("one", F.lit(1)), "u", "one", keys=tuple(names), kind="long").withColumnRenamed("before", "k").drop("one")
    top = ranks.groupBy(*names).agg(F.length(F.bin(F.max("k"))).alias("bits"))
    rows, tie = _same(rows, _same(ranks, top, names), [*names, "u"]), p1.op in (Op.LE, Op.GE)
    rows = rows.withColumn("bit", F.explode(F.sequence(F.lit(-1 if tie else 0), F.col("bits") - 1)))
    high = F.expr("shiftright(k, bit) & 1") == (1 if p1.op in (Op.GT, Op.GE) else 0)
    part = lambda c, here: F.when((F.col("bit") < 0) | here, F.col(c)).otherwise(0).alias(c)
    rows = rows.select(*names, "bit", F.expr("shiftright(k, bit + 1)").alias("prefix"), "v", part("ln", high), part("rn", ~high)).filter("ln > 0 or rn > 0")
    nodes = [*names, "bit", "prefix"]  # written, since the running count reads its rows more than once
    total = _running_pairs(written(_summed(rows, [*nodes, "v"]), "dominance-bits"), nodes, p2)
    own = df.agg(F.coalesce(F.sum((_self(p1) & _self(p2)).cast("long")), F.lit(0)).alias("o"))
    return total.crossJoin(own).select(_one(F.col("t") - F.col("o")))


def _same(a: DataFrame, b: DataFrame, names: list[str]) -> DataFrame:
    """a with the columns of b's one row of the same names, nulls equal; without names b is one row."""
    if not names:
        return a.crossJoin(F.broadcast(b))
    b = b.withColumnsRenamed({n: f"s_{n}" for n in names})
    return a.join(b, reduce(lambda p, q: p & q, [F.col(n).eqNullSafe(F.col(f"s_{n}")) for n in names])).drop(*[f"s_{n}" for n in names])


def _join(df: DataFrame, dc: DenialConstraint) -> DataFrame:
    """Violating pairs as a join of x and y: equality keys, the rest as residual."""
    t = df if "tid" in df.columns else assign_tid(df)
    return t.alias("x").join(t.alias("y"), dc.violated() & (F.col("x.tid") != F.col("y.tid")))


def count_residual(df: DataFrame, dc: DenialConstraint) -> DataFrame:
    """Any other shape: a join of the distinct tuples with themselves, each pair as often as it stands
    for, less tuples that match themselves.  Without an equality to join on, pairs too many to be rows
    are bits, see `count_every_pair`."""
    t = written(df.groupBy(*[_c(c) for c in df.columns]).agg(F.count("*").cast("decimal(38,0)").alias("v_w")), "residual")
    if dc.predicates and all(p.left == p.right and p.op is not Op.EQ for p in dc.predicates) and (m := t.count()) * (m - 1) >= LISTED_PAIRS and df.count() < 2 * m:
        return count_every_pair(df, dc)
    pairs = t.alias("x").join(t.alias("y"), dc.violated()).select((F.col("x.v_w") * F.col("y.v_w")).cast("decimal(38,0)").alias("v_p"))
    own = df.agg(F.coalesce(F.sum(reduce(lambda p, q: p & q, map(_self, dc.predicates), F.lit(True)).cast("long")), F.lit(0)).alias("o"))
    return pairs.agg(F.coalesce(F.sum("v_p"), F.lit(0)).alias("t")).crossJoin(own).select(_one(F.col("t") - F.col("o")))


def count_every_pair(df: DataFrame, dc: DenialConstraint) -> DataFrame:
    """A join of the table with itself in which each pair is a bit, for predicates that compare an
    attribute with itself: the pairs whose states satisfy them all."""
    groups = {p.left: AttrPair(p.left, p.left, True) for p in sorted(dc.predicates, key=str)}
    space = PredicateSpace(tuple(groups.values()), tuple(Attribute(c, KINDS.get(kind, "ordered")) for c, kind in df.select(*map(_c, groups)).dtypes))
    there = reduce(lambda p, q: p & q, [_c(c).isNotNull() for c in groups])  # null satisfies nothing
    evidence = over_tiles(rank_encode(df.filter(there), space), Sliced, SLICED_CHUNK, ranges=True)
    held = reduce(lambda p, q: p & q, [predicate_test(space, i) for i, p in enumerate(space.predicates) if p in dc.predicates])
    return evidence.filter(held).agg(_one(F.coalesce(F.sum("cnt"), F.lit(0))))


def shape(dc: DenialConstraint) -> tuple[str, dict]:
    """Which count applies, and its arguments."""
    same_eq = sorted(p.left for p in dc.predicates if p.op is Op.EQ and p.left == p.right)
    rest = sorted((p for p in dc.predicates if not (p.op is Op.EQ and p.left == p.right)), key=str)
    if not rest:
        return ("equal", {"x": same_eq}) if same_eq else ("residual", {})
    if all(p.op is Op.NE and p.left == p.right for p in rest) and len(rest) <= 6:
        return "fd", {"x": same_eq, "neq": [p.left for p in rest]}
    if len(rest) == 1 and rest[0].op is Op.EQ:
        return "cross_equal", {"x": same_eq, "a": rest[0].left, "b": rest[0].right}
    if len(rest) == 1 and rest[0].op in ORDER:
        return "order", {"x": same_eq, "pred": rest[0]}
    if len(rest) == 2 and all(p.op in ORDER for p in rest):
        return "dominance", {"x": same_eq, "p1": rest[0], "p2": rest[1]}
    return "residual", {}


COUNTS = {"equal": count_equal, "fd": count_fd, "cross_equal": count_cross_equal, "order": count_order, "dominance": count_dominance}


def violation_count(df: DataFrame, dc: DenialConstraint | str, strategy: str = "auto") -> DataFrame:
    """One row: the ordered pairs of distinct tuples that violate the constraint."""
    dc = DenialConstraint.parse(dc) if isinstance(dc, str) else dc
    df = df.select(*[_c(a) for a in sorted(dc.attributes)])
    kind, args = shape(dc)
    if strategy == "self_join" or kind == "residual":
        return count_residual(df, dc)
    return COUNTS[kind](df, **args)


def check(df: DataFrame, dc: DenialConstraint | str, strategy: str = "auto") -> DataFrame:
    """(violations, pairs, g1) of a constraint."""
    n = df.agg((F.count("*") * (F.count("*") - 1)).alias("pairs"))
    out = violation_count(df, dc, strategy).crossJoin(n)
    return out.select("violations", "pairs", F.when(F.col("pairs") > 0, F.col("violations") / F.col("pairs")).otherwise(0.0).alias("g1"))


def violating_pairs(df: DataFrame, dc: DenialConstraint | str, limit: int | None = None) -> DataFrame:
    """(x_tid, y_tid, compared columns of both); `limit` is for reading, off by default."""
    dc = DenialConstraint.parse(dc) if isinstance(dc, str) else dc
    cols = [c for c in df.columns if c in dc.attributes]
    out = _join(df, dc).select(F.col("x.tid").alias("x_tid"), F.col("y.tid").alias("y_tid"), *[F.col(f"{t}.`{c}`").alias(f"{t}_{c}") for t in "xy" for c in cols])
    return out.limit(limit) if limit else out


def violating_tuples(df: DataFrame, dc: DenialConstraint | str) -> DataFrame:
    """Tuples that take part in a violation, on either side."""
    return _semi(df, dc, "left_semi")


def clean_tuples(df: DataFrame, dc: DenialConstraint | str) -> DataFrame:
    return _semi(df, dc, "left_anti")


def _semi(df: DataFrame, dc: DenialConstraint | str, how: str) -> DataFrame:
    dc = DenialConstraint.parse(dc) if isinstance(dc, str) else dc
    t = df if "tid" in df.columns else assign_tid(df)
    ids = _join(t, dc).select(F.explode(F.array("x.tid", "y.tid")).alias("tid")).distinct()
    return t.join(ids, "tid", how).select(*df.columns)


def top_offenders(df: DataFrame, dc: DenialConstraint | str, k: int = 10) -> DataFrame:
    """The k tuples in most violations (tid, times)."""
    dc = DenialConstraint.parse(dc) if isinstance(dc, str) else dc
    return _join(df, dc).select(F.explode(F.array("x.tid", "y.tid")).alias("tid")).groupBy("tid").agg(F.count("*").alias("times")).orderBy(F.desc("times"), "tid").limit(k)


def holds(df: DataFrame, dc: DenialConstraint | str) -> bool:
    """Whether no pair violates the constraint: by its count where the shape has one, else a join that
    stops at the first pair that does."""
    dc = DenialConstraint.parse(dc) if isinstance(dc, str) else dc
    kind, _ = shape(dc)
    if kind in COUNTS:
        return violation_count(df, dc).first().violations == 0
    return _join(df.select(*[_c(a) for a in sorted(dc.attributes)]), dc).limit(1).isEmpty()


def segment_g1(df: DataFrame, dc: DenialConstraint | str, dims: list[str], mode: str = "rollup") -> DataFrame:
    """g1 within segments by rollup, cube or sets of dimensions, for constraints of the key shape."""
    dc = DenialConstraint.parse(dc) if isinstance(dc, str) else dc
    kind, args = shape(dc)
    if kind != "equal":
        raise ValueError("segments are counted for equality constraints")
    cells = df.groupBy(*[_c(d) for d in dims], *[_c(a).alias(f"e{i}") for i, a in enumerate(args["x"])]).agg(F.count("*").alias("n"))
    keys = [f"e{i}" for i in range(len(args["x"]))]
    sets = {"rollup": [dims[:i] for i in range(len(dims), -1, -1)], "cube": [list(s) for r in range(len(dims), -1, -1) for s in combinations(dims, r)], "sets": [[d] for d in dims]}[mode]
    # All sets of dimensions in one pass over the cells; the set's number keeps its totals apart.
    grouped = cells.groupingSets([[F.col(c) for c in (*s, *keys)] for s in sets], *[F.col(c) for c in (*dims, *keys)]).agg(F.sum("n").alias("s_n"), F.grouping_id().alias("s_id"))
    out = grouped.groupBy(*dims, "s_id").agg(pair_count("s_n").cast("long").alias("violations"), F.sum("s_n").alias("t"))
    out = out.select(*dims, "violations", (F.col("t") * (F.col("t") - 1)).alias("pairs"))
    return out.withColumn("g1", F.when(F.col("pairs") > 0, F.col("violations") / F.col("pairs")).otherwise(0.0))
