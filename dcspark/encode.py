"""Tuple identifiers, NULL defaults and dense ranks.

Small tables are ranked by windows in one task, bounded by `SMALL` rows; larger ones by a range
partitioning that is written once, so that offsets and rows come from the same cut."""

from __future__ import annotations

import uuid
from concurrent.futures import ThreadPoolExecutor
from dataclasses import dataclass

from pyspark import inheritable_thread_target
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .space import PredicateSpace
from .storage import written

SMALL = 200_000
#: Columns of a large table that are ranked at once.
AT_ONCE = 4


@dataclass(frozen=True)
class Encoded:
    """`df` holds tid and one integer rank per attribute; `n` tuples; `column` names the ranks."""

    df: DataFrame
    n: int
    space: PredicateSpace
    column: dict[str, str]

    @property
    def pairs(self) -> int:
        return self.n * (self.n - 1)


def _global_order(df: DataFrame, keys: list, name: str, n: int, small: int) -> DataFrame:
    """df with `name`: its row's place, from 0, in the order of keys (distinct or tied rows alike)."""
    if n <= small:
        return df.withColumn(name, F.row_number().over(Window.orderBy(*keys)) - 1)
    token = f"o_{uuid.uuid4().hex[:8]}"
    cut = df.repartitionByRange(max(1, n // small + 1), *keys).sortWithinPartitions(*keys).withColumn(token, F.monotonically_increasing_id())
    cut = written(cut, "order")
    part = F.shiftright(F.col(token), 33)
    # one row per partition of the cut
    sizes = cut.groupBy(part.alias("o_part")).count()
    ends = sizes.withColumn("o_before", F.coalesce(F.sum("count").over(Window.orderBy("o_part").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)))
    place = F.col("o_before") + F.col(token).bitwiseAND(F.lit((1 << 33) - 1))
    return cut.withColumn("o_part", part).join(F.broadcast(ends.select("o_part", "o_before")), "o_part").withColumn(name, place).drop("o_part", "o_before", token)


def running_before(df: DataFrame, value: str, amount: str, ascending: bool = True, small: int = SMALL, keys: tuple[str, ...] = (), kind: str = "decimal(38,0)") -> DataFrame:
    """df (one row per keys and value) with `before`: the sum of `amount` over the values of its
    keys before its own.

    Up to `small` rows in one window; beyond, in two levels over a range partitioning by keys and
    value, so that a key of any size is spread over many tasks.  `kind` is the sums' type; long will do
    for numbers of rows."""
    total = F.sum(F.col(amount).cast(kind))
    key = F.col(value).asc() if ascending else F.col(value).desc()
    earlier = lambda w: F.coalesce(total.over(w.rowsBetween(Window.unboundedPreceding, -1)), F.lit(0).cast(kind))
    n = _bounded_count(df, small)
    if n <= small:
        return df.withColumn("before", earlier(Window.partitionBy(*keys).orderBy(key)))
    cut = written(df.repartitionByRange(n // small + 1, *keys, key).withColumn("o_part", F.spark_partition_id()), "running")
    sums = cut.groupBy("o_part", *keys).agg(total.alias("o_sum"))
    one = Window.partitionBy(*keys).orderBy("o_part").rowsBetween(Window.unboundedPreceding, -1)
    ends = sums.select("o_part", *[F.col(k).alias(f"o_{k}") for k in keys], F.coalesce(F.sum("o_sum").over(one), F.lit(0).cast(kind)).alias("o_before"))
    ends = ends.filter("o_before <> 0").withColumnRenamed("o_part", "o_at")  # only keys that go on from an earlier part: at most one a part
    same = F.col("o_part") == F.col("o_at")
    for k in keys:
        same = same & F.col(k).eqNullSafe(F.col(f"o_{k}"))
    out = cut.withColumn("before", earlier(Window.partitionBy("o_part", *keys).orderBy(key))).join(F.broadcast(ends), same, "left")
    return out.withColumn("before", F.col("before") + F.coalesce("o_before", F.lit(0))).drop("o_part", "o_at", "o_before", *[f"o_{k}" for k in keys])


def assign_tid(df: DataFrame, order_by: list[str] | None = None, small: int = SMALL) -> DataFrame:
    """df with tid 0..n-1 by a total order on the given columns, by default all."""
    keys = [F.col(f"`{c}`") for c in order_by or df.columns]
    return _global_order(df, keys, "tid", df.count(), small).withColumn("tid", F.col("tid").cast("long"))


def apply_null_policy(df: DataFrame, space: PredicateSpace, policy: str = "default_value") -> DataFrame:
    """Strings that are null become ''; other kinds keep null, which ranks below every value.
    Policy `sql` changes nothing: a comparison with null is then false in verifiers."""
    if policy == "sql":
        return df
    strings = [a.name for a in space.attrs if a.kind == "string"]
    zero = lambda c: F.when(F.col(f"`{c}`") == 0, F.lit(0.0)).otherwise(F.col(f"`{c}`"))  # noqa: E731  -0.0 is 0.0
    return df.withColumns({c: F.coalesce(F.col(f"`{c}`"), F.lit("")) for c in strings} | {a.name: zero(a.name) for a in space.attrs if a.kind == "double"})


def domains(space: PredicateSpace) -> list[list[str]]:
    """Attributes that some group compares with each other, together."""
    home = {c: {c} for c in space.columns}
    for g in space.groups:
        if home[g.left] is not home[g.right]:
            merged = home[g.left] | home[g.right]
            for c in merged:
                home[c] = merged
    seen: list[list[str]] = []
    for c in space.columns:
        d = [x for x in space.columns if x in home[c]]
        if d not in seen:
            seen.append(d)
    return seen


def dictionary(df: DataFrame, cols: list[str], small: int = SMALL) -> DataFrame:
    """(value, rank): ranks from 1 over the distinct values of the columns; nulls are rank 0."""
    values = None
    for c in cols:
        one = df.select(F.col(f"`{c}`").alias("value"))
        values = one if values is None else values.union(one)
    values = values.filter("value is not null").distinct()
    return _global_order(values, [F.col("value")], "rank", values.count() if small < SMALL else _bounded_count(values, small), small).withColumn("rank", (F.col("rank") + 1).cast("int"))


def _bounded_count(df: DataFrame, small: int) -> int:
    n = df.limit(small + 1).count()
    return n if n <= small else df.count()


def rank_encode(df: DataFrame, space: PredicateSpace, policy: str = "default_value", small: int = SMALL, id_column: str | None = None) -> Encoded:
    """Integer ranks in place of values; columns that are compared share one dictionary.  `id_column`
    holds tuple ids that are there already."""
    df = apply_null_policy(df.select(*[f"`{c}`" for c in space.columns], *([F.col(id_column).alias("tid")] if id_column else [])), space, policy)
    n = df.count()
    name = {c: f"r{i}" for i, c in enumerate(space.columns)}
    if n <= small:
        # One pass: order of each column alone; a shared domain orders its columns' values together.
        out = df if id_column else _global_order(df, [F.col(f"`{c}`") for c in space.columns], "tid", n, small)
        for d in domains(space):
            if len(d) == 1:
                c = F.col(f"`{d[0]}`")
                out = out.withColumn(name[d[0]], F.when(c.isNull(), 0).otherwise(F.dense_rank().over(Window.orderBy(c.asc_nulls_first()))))
            else:
                out = _joined(out, d, dictionary(df, d, small), name)
        return Encoded(out.select(F.col("tid").cast("long").alias("tid"), *[F.col(name[c]).cast("int").alias(name[c]) for c in space.columns]), n, space, name)
    # None of these needs another's result, and most leave cores without work.
    own = inheritable_thread_target(df.sparkSession)
    with ThreadPoolExecutor(AT_ONCE) as pool:
        numbered = pool.submit(own(lambda: df if id_column else assign_tid(df, small=small)))
        words = list(pool.map(own(lambda d: written(dictionary(df, d, small), "dictionary")), domains(space)))
        out = numbered.result()
    for d, found in zip(domains(space), words, strict=True):
        out = _joined(out, d, found, name)
    return Encoded(written(out.select("tid", *name.values()), "encoded"), n, space, name)


def _joined(df: DataFrame, cols: list[str], words: DataFrame, name: dict[str, str]) -> DataFrame:
    for c in cols:
        look = words.select(F.col("value").alias("d_value"), F.col("rank").alias("d_rank"))
        df = df.join(look, F.col(f"`{c}`") == F.col("d_value"), "left").withColumn(name[c], F.coalesce("d_rank", F.lit(0))).drop("d_value", "d_rank")
    return df
