"""Predicate space: which comparisons are worth forming, from the schema and the data."""

from __future__ import annotations

from dataclasses import dataclass, field
from functools import cached_property, reduce
from operator import or_

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .model import AttrPair, Attribute, DenialConstraint, Op, Predicate, STATE_OPS

WORD_BITS = 62
LONGS, DOUBLES = (T.ByteType, T.ShortType, T.IntegerType, T.LongType), (T.FloatType, T.DoubleType)
ORDERED_TYPES = (T.TimestampType, T.TimestampNTZType, T.DateType, T.DecimalType, T.DayTimeIntervalType)


def classify(schema: T.StructType, overrides: dict[str, str] | None = None) -> list[Attribute]:
    """Attributes of a schema as long, double, string, ordered or nominal; nested types are refused."""
    out = []
    for f in schema.fields:
        kind = (overrides or {}).get(f.name)
        if kind is None:
            t = f.dataType
            if isinstance(t, LONGS):
                kind = "long"
            elif isinstance(t, DOUBLES):
                kind = "double"
            elif isinstance(t, ORDERED_TYPES):
                kind = "ordered"
            elif isinstance(t, (T.StringType, T.CharType, T.VarcharType)):
                kind = "string"
            elif isinstance(t, (T.BooleanType, T.BinaryType)):
                kind = "nominal"
            else:
                raise TypeError(f"column {f.name} has type {t.simpleString()}; derive scalar columns from it first")
        out.append(Attribute(f.name, kind))
    return out


def same_attribute(attrs: list[Attribute]) -> list[AttrPair]:
    """Each attribute beside itself: six operators if ordered, else two."""
    return [AttrPair(a.name, a.name, a.ordered) for a in attrs]


def value_overlap(df: DataFrame, pairs: list[tuple[str, str]], mode: str = "jaccard") -> DataFrame:
    """(a, b, common, distinct_a, distinct_b, share) of the distinct values of column pairs.

    One shuffle: values are unpivoted with their column, made distinct, and counted by the set of
    columns that hold them, a bit a column; only those counts, at most one row per set of columns, go on."""
    cols = sorted({c for p in pairs for c in p})
    place = {c: i for i, c in enumerate(cols)}
    cast = {c: isinstance(df.schema[c].dataType, (*LONGS, *DOUBLES)) for c in cols}
    words = [f"m{i}" for i in range(-(-len(cols) // WORD_BITS))]
    bit = lambda c, i: F.lit(1 << place[c] % WORD_BITS if place[c] // WORD_BITS == i else 0).cast("long").alias(words[i])
    values = df.select(F.explode(F.array(*(F.struct(*[bit(c, i) for i in range(len(words))], F.lit(cast[c]).alias("k"), F.col(f"`{c}`").cast("string").alias("v")) for c in cols))).alias("u")).select("u.*")
    held = values.filter("v is not null").groupBy("k", "v").agg(*[F.bit_or(w).alias(w) for w in words])
    sets = held.groupBy(*words).agg(F.count("*").alias("n"))
    masks = [(a, b, *[1 << place[x] % WORD_BITS if place[x] // WORD_BITS == i else 0 for x in (a, b) for i in range(len(words))]) for a, b in pairs]
    table = df.sparkSession.createDataFrame(masks, "a string, b string, " + ", ".join(f"{x}{w} long" for x in "ab" for w in words))
    has = lambda x: F.coalesce(reduce(or_, [F.col(w).bitwiseAND(F.col(f"{x}{w}")) != 0 for w in words]), F.lit(False))
    total = lambda cond: F.coalesce(F.sum(F.when(cond, F.col("n"))), F.lit(0))
    out = table.join(F.broadcast(sets), has("a") | has("b"), "left").groupBy("a", "b").agg(
        total(has("a") & has("b")).alias("common"), total(has("a")).alias("distinct_a"), total(has("b")).alias("distinct_b")
    )
    whole = {"jaccard": F.col("distinct_a") + F.col("distinct_b") - F.col("common"), "min": F.least("distinct_a", "distinct_b"), "max": F.greatest("distinct_a", "distinct_b")}[mode]
    return out.withColumn("share", F.when(whole > 0, F.col("common") / whole).otherwise(0.0))


def cross_attribute(df: DataFrame, attrs: list[Attribute], min_share: float = 0.3, cross_orders: str = "both", mode: str = "jaccard") -> list[AttrPair]:
    """Pairs of different attributes of one kind whose values overlap enough."""
    pairs = [(a, b) for i, a in enumerate(attrs) for b in attrs[i + 1 :] if a.kind == b.kind and a.kind in ("long", "double", "string")]
    if not pairs:
        return []
    share = {(r.a, r.b): r.share for r in value_overlap(df, [(a.name, b.name) for a, b in pairs], mode).collect()}
    out = []
    for a, b in pairs:
        if share[a.name, b.name] >= min_share:
            out.append(AttrPair(a.name, b.name, a.ordered))
            if cross_orders == "both":
                out.append(AttrPair(b.name, a.name, a.ordered))
    return out


@dataclass(frozen=True)
class PredicateSpace:
    groups: tuple[AttrPair, ...]
    attrs: tuple[Attribute, ...] = field(default=())

    @cached_property
    def predicates(self) -> list[Predicate]:
        return [Predicate(g.left, op, g.right) for g in self.groups for op in g.ops]

    @cached_property
    def position(self) -> dict[Predicate, int]:
        return {p: i for i, p in enumerate(self.predicates)}

    @cached_property
    def group_of(self) -> list[int]:
        """Group number of each predicate."""
        return [i for i, g in enumerate(self.groups) for _ in g.ops]

    @cached_property
    def columns(self) -> list[str]:
        """Attributes that some group compares, in schema order."""
        used = {c for g in self.groups for c in (g.left, g.right)}
        named = [a.name for a in self.attrs if a.name in used]
        return named + sorted(used - set(named))

    @property
    def search_space_log2(self) -> int:
        return len(self.predicates)

    # -- evidence words -------------------------------------------------------------------------
    @cached_property
    def layout(self) -> list[tuple[int, int]]:
        """(word, offset) of each group: two bits if ordered, one if not."""
        out, word, at = [], 0, 0
        for g in self.groups:
            bits = 2 if g.ordered else 1
            if at + bits > WORD_BITS:
                word, at = word + 1, 0
            out.append((word, at))
            at += bits
        return out

    @property
    def n_words(self) -> int:
        return self.layout[-1][0] + 1 if self.groups else 1

    @property
    def words(self) -> list[str]:
        return [f"w{i}" for i in range(self.n_words)]

    def states(self, code: tuple[int, ...]) -> list[int]:
        return [(code[w] >> at) & (3 if g.ordered else 1) for g, (w, at) in zip(self.groups, self.layout, strict=True)]

    def mask(self, code: tuple[int, ...]) -> int:
        """Predicate set of a state code, as a bit mask over `predicates`."""
        out = at = 0
        for g, s in zip(self.groups, self.states(code), strict=True):
            for op in g.ops:
                holds = op in STATE_OPS[s] if g.ordered else (op is Op.EQ) == bool(s)
                out |= holds << at
                at += 1
        return out

    def set_of(self, mask: int) -> frozenset[Predicate]:
        return frozenset(p for i, p in enumerate(self.predicates) if mask >> i & 1)

    def mask_of(self, predicates) -> int:
        return sum(1 << self.position[p] for p in predicates)

    def dc(self, cover_mask: int) -> DenialConstraint:
        """Theorem: the negations of a cover's predicates deny each other."""
        return DenialConstraint(frozenset(p.negate() for p in self.set_of(cover_mask)))

    @cached_property
    def mirrored(self) -> list[int] | None:
        """Group that holds each group's state with the tuples swapped; None if one is missing."""
        at = {(g.left, g.right): i for i, g in enumerate(self.groups)}
        out = [at.get((g.right, g.left)) for g in self.groups]
        return None if None in out else out

    def as_dataframe(self, spark) -> DataFrame:
        rows = [(i, p.left, p.op.value, p.right, g) for i, (p, g) in enumerate(zip(self.predicates, self.group_of, strict=True))]
        return spark.createDataFrame(rows, "position int, left string, op string, right string, pair int")


def build_space(df: DataFrame, cols: list[str] | None = None, cross: bool = True, min_share: float = 0.3, cross_orders: str = "both", mode: str = "jaccard", overrides: dict[str, str] | None = None) -> PredicateSpace:
    attrs = classify(df.select(*[f"`{c}`" for c in cols]).schema if cols else df.schema, overrides)
    groups = same_attribute(attrs)
    if cross:
        groups += cross_attribute(df, attrs, min_share, cross_orders, mode)
    return PredicateSpace(tuple(groups), tuple(attrs))


#: What each policy presumes of every pair of tuples, for ordered groups.
POLICIES = {
    "ne_lt": {Op.NE, Op.LT, Op.LE},
    "ne_gt": {Op.NE, Op.GT, Op.GE},
    "ne_only": {Op.NE},
    "none": set(),
    "both": {Op.NE, Op.LT, Op.LE, Op.GT, Op.GE},
}


def split_by_satisfaction(space: PredicateSpace, satisfied: dict[Predicate, int] | None = None, policy: str = "static") -> tuple[set[Predicate], set[Predicate]]:
    """(presumed, to be fixed): by rule (`static`: !=, <, <=), or each group's commonest state."""
    presumed: set[Predicate] = set()
    for g in space.groups:
        if policy == "measured" and satisfied is not None:
            count = {s: satisfied[Predicate(g.left, op, g.right)] for s, op in enumerate((Op.LT, Op.EQ, Op.GT) if g.ordered else (Op.NE, Op.EQ))}
            best = max(count, key=lambda s: (count[s], -s))
            ops = STATE_OPS[best] if g.ordered else {Op.EQ if best else Op.NE}
        else:
            ops = STATE_OPS[0] if g.ordered else {Op.NE}
        presumed |= {Predicate(g.left, op, g.right) for op in ops}
    return presumed, set(space.predicates) - presumed
