"""Relational operators around constraints: joins, windows, aggregates and small helpers."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..discover import same_result
from ..encode import assign_tid, running_before
from ..model import DenialConstraint
from ..violations import _join, pair_count

__all__ = [
    "blocks", "cardinality", "cluster_join", "common_predicates", "dc_join", "grid_join", "half_pairs", "interval_join", "nearest_by_rank", "ntile", "ordered_pairs", "pair_count",
    "pair_join", "prefix_counts", "previous_value", "project", "range_join", "same_result", "where",
]

#: Largest side, in rows, that a nested-loop pair join takes; beyond it use grid_join.
PAIR_JOIN_ROWS = 200_000


def project(df: DataFrame, cols: list[str], **exprs: Column | str) -> DataFrame:
    """Named columns, and computed ones beside them."""
    return df.select(*[f"`{c}`" for c in cols], *[(F.expr(e) if isinstance(e, str) else e).alias(n) for n, e in exprs.items()])


def where(df: DataFrame, cond: Column | str) -> DataFrame:
    """Constant filter before discovery; reaches the Parquet scan."""
    return df.filter(cond)


def cluster_join(a: DataFrame, b: DataFrame, on: list[str], hint: str | None = None) -> DataFrame:
    """Equi-join; hint is broadcast, shuffle_hash or merge, else Spark's own choice."""
    return a.join(b.hint(hint) if hint else b, on)


def ordered_pairs(df: DataFrame, key: str = "tid") -> DataFrame:
    """All pairs of different tuples, both orders; columns under x and y."""
    return df.alias("x").join(df.alias("y"), F.col(f"x.{key}") != F.col(f"y.{key}"))


def half_pairs(df: DataFrame, key: str = "tid") -> DataFrame:
    return df.alias("x").join(df.alias("y"), F.col(f"x.{key}") < F.col(f"y.{key}"))


def pair_join(a: DataFrame, b: DataFrame, cond: Column, limit: int = PAIR_JOIN_ROWS) -> DataFrame:
    """Nested-loop join of x and y on any condition; the right side's size is checked."""
    if not b.limit(limit + 1).count() <= limit:
        raise ValueError(f"more than {limit} rows on the right; use grid_join")
    return a.alias("x").join(F.broadcast(b.alias("y")), cond)


def grid_join(a: DataFrame, b: DataFrame, cond: Column, bx: int, by: int) -> DataFrame:
    """Join of x and y on any condition, dealt out over bx * by cells by row hash.

    Each row goes to one row or column of cells, so a task sees about 1/bx and 1/by of the sides."""
    salt = lambda d, k: F.pmod(F.xxhash64(*[F.col(f"`{c}`") for c in d.columns]), F.lit(k)).cast("int")
    every = lambda k: F.explode(F.sequence(F.lit(0), F.lit(k - 1)))
    x = a.withColumn("g_x", salt(a, bx)).withColumn("g_y", every(by)).alias("x")
    y = b.withColumn("g_y", salt(b, by)).withColumn("g_x", every(bx)).alias("y")
    return x.join(y, (F.col("x.g_x") == F.col("y.g_x")) & (F.col("x.g_y") == F.col("y.g_y")) & cond)


def range_join(a: DataFrame, b: DataFrame, left: str, right: str, width: int) -> DataFrame:
    """Rows of x and y with x.left > y.right, by whole buckets of `width` and one shared bucket.

    Buckets are whole numbers; two in order part at exactly one bit below a prefix they share, so
    an equality join of bit and prefix finds the pairs of buckets, and no nested loop is needed."""
    x = a.withColumn("r_b", F.floor(F.col(left) / width)).alias("x")
    y = b.withColumn("r_b", F.floor(F.col(right) / width)).alias("y")
    inside = x.join(y, (F.col("x.r_b") == F.col("y.r_b")) & (F.col(f"x.{left}") > F.col(f"y.{right}"))).drop("r_b")
    ends = x.select("r_b").unionAll(y.select("r_b")).agg(F.min("r_b").alias("low"), F.max("r_b").alias("high")).first()
    bits = 0 if ends.low is None else int(ends.high - ends.low).bit_length()
    if not bits:
        return inside

    def parts(df: DataFrame, side: int) -> DataFrame:
        out = df.withColumn("r_b", F.col("r_b") - F.lit(ends.low)).withColumn("r_bit", F.explode(F.sequence(F.lit(0), F.lit(bits - 1))))
        return out.filter(F.expr(f"shiftright(r_b, r_bit) & 1 = {side}")).withColumn("r_prefix", F.expr("shiftright(r_b, r_bit + 1)"))

    across = parts(x, 1).alias("x").join(parts(y, 0).alias("y"), (F.col("x.r_bit") == F.col("y.r_bit")) & (F.col("x.r_prefix") == F.col("y.r_prefix")))
    return inside.unionAll(across.drop("r_b", "r_bit", "r_prefix"))


def interval_join(a: DataFrame, b: DataFrame, key: str, ts: str, seconds: int) -> DataFrame:
    """Rows of x and y with one key and y.ts within `seconds` after x.ts.  Time buckets of that
    width join the key, so a hot key is spread over time."""
    bucket = lambda c: F.floor(F.unix_seconds(c.cast("timestamp")) / seconds)
    x = a.withColumn("i_b", bucket(F.col(ts))).withColumn("i_b", F.explode(F.array("i_b", F.col("i_b") + 1))).alias("x")
    y = b.withColumn("i_b", bucket(F.col(ts))).alias("y")
    near = (F.col(f"y.{ts}") >= F.col(f"x.{ts}")) & (F.col(f"y.{ts}") <= F.col(f"x.{ts}") + F.make_interval(secs=F.lit(seconds)))
    return x.join(y, (F.col(f"x.{key}") == F.col(f"y.{key}")) & (F.col("x.i_b") == F.col("y.i_b")) & near)


def nearest_by_rank(df: DataFrame, group: list[str], order: list[str], value: str, k: int = 1) -> DataFrame:
    """df with the values k places before and after, in the order within a group."""
    w = Window.partitionBy(*group).orderBy(*order)
    return df.select("*", F.lag(value, k).over(w).alias("before"), F.lead(value, k).over(w).alias("after"))


def previous_value(df: DataFrame, group: list[str], order: list[str], value: str) -> DataFrame:
    """As-of: the last value before each row that isn't null."""
    w = Window.partitionBy(*group).orderBy(*order).rowsBetween(Window.unboundedPreceding, -1)
    return df.withColumn("previous", F.last(value, ignorenulls=True).over(w))


def dc_join(df: DataFrame, dc: DenialConstraint | str) -> DataFrame:
    """Violating pairs: equality part as keys, the rest as residual."""
    return _join(df, DenialConstraint.parse(dc) if isinstance(dc, str) else dc)


def cardinality(df: DataFrame, approx: bool = False, rsd: float = 0.02) -> DataFrame:
    """(column, distinct_values) of every column, in one pass."""
    f = (lambda c: F.approx_count_distinct(c, rsd)) if approx else F.count_distinct
    row = df.agg(*[f(F.col(f"`{c}`")).alias(f"c{i}") for i, c in enumerate(df.columns)])
    names = F.array(*[F.struct(F.lit(c).alias("column"), F.col(f"c{i}").alias("distinct_values")) for i, c in enumerate(df.columns)])
    return row.select(F.explode(names).alias("u")).select("u.*")


def common_predicates(evidence: DataFrame, words: list[str]) -> DataFrame:
    """Bits that all, some, and an odd number of the evidence codes have."""
    return evidence.agg(*[f(w).alias(f"{n}_{w}") for w in words for n, f in (("all", F.bit_and), ("some", F.bit_or), ("odd", F.bit_xor))])


def prefix_counts(df: DataFrame, value: str) -> DataFrame:
    """(value, n, before): tuples of each value and of all lower values; one row per value."""
    g = df.groupBy(F.col(value).alias("value")).agg(F.count("*").alias("n"))
    return running_before(g, "value", "n").withColumn("before", F.col("before").cast("long"))


def blocks(df: DataFrame, order: list[str], n: int) -> DataFrame:
    """df with n blocks of equal size in an order; ranks come from tuple ids, not one window beyond small tables."""
    t = assign_tid(df, order)
    total = F.lit(df.count())
    return t.withColumn("block", F.floor(F.col("tid") * n / total).cast("int"))


def ntile(df: DataFrame, order: list[str], n: int) -> DataFrame:
    """df with `tile` 1..n as SQL's ntile gives it, the first tiles one row larger; from tuple ids, like blocks."""
    t, total = assign_tid(df, order), df.count()
    small, large = divmod(total, n)
    head = large * (small + 1)
    rest = F.floor((F.col("tid") - head) / max(small, 1)) + large
    return t.withColumn("tile", (F.when(F.col("tid") < head, F.floor(F.col("tid") / (small + 1))).otherwise(rest) + 1).cast("int"))


def union_all(parts: list[DataFrame]) -> DataFrame:
    return reduce(lambda a, b: a.unionByName(b), parts)
