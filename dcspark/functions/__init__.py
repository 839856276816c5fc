"""SQL functions around constraints: scalar UDFs on their text, a UDTF, and pair counting."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..model import DenialConstraint, Predicate
from ..violations import check, pair_count

__all__ = ["check_sql", "dc_negate", "dc_symbols", "evidence_merge", "pair_count", "register"]


def _negated(text: str) -> str:
    d = DenialConstraint.parse(f"not({text})")
    return " or ".join(sorted(str(p.negate()) for p in d.predicates))


@F.pandas_udf(T.StringType())
def dc_negate(text: pd.Series) -> pd.Series:
    """Of a conjunction of predicates, the disjunction of their negations."""
    return text.map(lambda t: None if t is None else _negated(t))


@F.pandas_udf(T.IntegerType())
def dc_symbols(text: pd.Series) -> pd.Series:
    return text.map(lambda t: None if t is None else DenialConstraint.parse(t).symbols)


@F.pandas_udf(T.LongType())
def evidence_merge(cnt: pd.Series) -> int:
    """Grouped aggregate: counts of one evidence from several parts."""
    return int(cnt.sum())


class DcPredicateSpace:
    """Table function: the predicates of a schema string `name kind, name kind, ...`."""

    def eval(self, schema: str):
        from ..model import Attribute
        from ..space import PredicateSpace, same_attribute

        attrs = [Attribute(*part.split()) for part in schema.split(",") if part.strip()]
        space = PredicateSpace(tuple(same_attribute(attrs)), tuple(attrs))
        for i, p in enumerate(space.predicates):
            yield i, p.left, p.op.value, p.right


def register(spark: SparkSession) -> None:
    """dc_negate, dc_symbols, evidence_merge and dc_predicate_space for SQL text."""
    spark.udf.register("dc_negate", dc_negate)
    spark.udf.register("dc_symbols", dc_symbols)
    spark.udf.register("evidence_merge", evidence_merge)
    spark.udtf.register("dc_predicate_space", F.udtf(DcPredicateSpace, returnType="position int, left string, op string, right string"))


def check_sql(spark: SparkSession, table: str, dc_text: str) -> DataFrame:
    """check() of a table or view by name."""
    return check(spark.table(table), dc_text)


def predicate_column(text: str, x: str = "x", y: str = "y") -> Column:
    (p,) = DenialConstraint.parse(f"not({text})").predicates
    return p.to_column(x, y)


def parse_predicate(text: str) -> Predicate:
    (p,) = DenialConstraint.parse(f"not({text})").predicates
    return p
