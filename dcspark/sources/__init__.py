"""Tables, prefixes, attribute samples, wide views and result sinks."""

from __future__ import annotations

import hashlib
import random

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..space import PredicateSpace

EMPLOYEES = [
    ("W. Jones", "202-222", "Developer", 2000, 2012),
    ("B. Jones", "202-222", "Developer", 3000, 2010),
    ("J. Miller", "202-333", "Developer", 4000, 2010),
    ("D. Miller", "202-333", "DBA", 8000, 2010),
    ("W. Jones", "202-555", "DBA", 7000, 2010),
    ("W. Jones", "202-222", "Developer", 1000, 2012),
]


def employees(spark: SparkSession) -> DataFrame:
    """The running example's table."""
    return spark.createDataFrame(EMPLOYEES, "Name string, Phone string, Position string, Salary long, Hired long")


def load(spark: SparkSession, folder: str, name: str, format: str = "parquet", schema: T.StructType | str | None = None, cols: list[str] | None = None, **options) -> DataFrame:
    """A table by Spark's readers; csv and json want a schema, jdbc takes url and dbtable options."""
    reader = spark.read.format(format).options(**options)
    if format in ("csv", "json") and schema is None:
        raise ValueError(f"{format} needs an explicit schema")
    if schema is not None:
        reader = reader.schema(schema)
    df = reader.load() if format == "jdbc" else reader.load(f"{folder}/{name}.{format}")
    return df.select(*cols) if cols else df


def prefix(df: DataFrame, n: int) -> DataFrame:
    """The first n tuples in the order of all columns."""
    return df.orderBy(*df.columns).limit(n)


def attribute_sample(df: DataFrame, k: int, seed: int) -> DataFrame:
    """k attributes drawn by seed, in schema order."""
    some = set(random.Random(seed).sample(df.columns, min(k, len(df.columns))))
    return df.select(*[c for c in df.columns if c in some])


def _geo(spark: SparkSession, folder: str, name: str, key: str) -> DataFrame:
    t = lambda x: load(spark, folder, x)
    return t(name).join(t("nation"), F.col(key) == F.col("n_nationkey")).join(t("region"), F.col("n_regionkey") == F.col("r_regionkey"))


def customer_geo(spark: SparkSession, folder: str) -> DataFrame:
    return _geo(spark, folder, "customer", "c_nationkey").drop("r_regionkey", "n_nationkey")


def supplier_geo(spark: SparkSession, folder: str) -> DataFrame:
    return _geo(spark, folder, "supplier", "s_nationkey").drop("r_regionkey", "n_nationkey")


def trade_pairs(spark: SparkSession, folder: str) -> DataFrame:
    """Line items with the nations of customer and supplier."""
    t = lambda x: load(spark, folder, x)
    nation = lambda p: t("nation").select(F.col("n_nationkey").alias(f"{p}_key"), F.col("n_name").alias(f"{p}_nation"))
    out = t("lineitem").join(t("orders"), F.col("l_orderkey") == F.col("o_orderkey")).join(t("customer"), F.col("o_custkey") == F.col("c_custkey"))
    out = out.join(nation("cust"), F.col("c_nationkey") == F.col("cust_key")).join(t("supplier"), F.col("l_suppkey") == F.col("s_suppkey"))
    return out.join(nation("supp"), F.col("s_nationkey") == F.col("supp_key")).select(
        "l_orderkey", "l_linenumber", "l_quantity", "l_returnflag", "o_orderpriority", "c_mktsegment", "cust_nation", "supp_nation"
    )


def sales_wide(spark: SparkSession, folder: str) -> DataFrame:
    """Line items with order, part, customer and supplier; columns in join order."""
    t = lambda x: load(spark, folder, x)
    out = t("lineitem").join(t("orders"), F.col("l_orderkey") == F.col("o_orderkey")).drop("o_orderkey").join(t("part"), F.col("l_partkey") == F.col("p_partkey")).drop("p_partkey")
    out = out.join(t("customer"), F.col("o_custkey") == F.col("c_custkey")).drop("c_custkey")
    return out.join(t("supplier"), F.col("l_suppkey") == F.col("s_suppkey")).drop("s_suppkey")


def planted_region(spark: SparkSession, folder: str) -> DataFrame:
    """customer_geo with a wrong region for every 97th customer key."""
    wrong = F.when(F.col("c_custkey") % 97 == 0, (F.col("n_regionkey") + 1) % 5).otherwise(F.col("n_regionkey"))
    return customer_geo(spark, folder).withColumn("n_regionkey", wrong)


def planted_lang(spark: SparkSession, folder: str) -> DataFrame:
    return load(spark, folder, "documents").withColumn("lang", F.when(F.col("doc_id") % 101 == 0, "xx").otherwise(F.col("lang")))


def planted_nulls(spark: SparkSession, folder: str) -> DataFrame:
    return load(spark, folder, "customer").withColumn("c_nationkey", F.expr("nullif(c_nationkey, 7)"))


def fingerprint(df: DataFrame, space: PredicateSpace) -> str:
    """Key of a stored evidence set: content checksum, row count and predicates."""
    row = df.select(*[f"`{c}`" for c in space.columns]).agg(F.count("*").alias("n"), F.sum(F.xxhash64("*").cast("decimal(38,0)")).alias("s")).first()
    return hashlib.sha256(f"{row.n}|{row.s}|{[str(p) for p in space.predicates]}".encode()).hexdigest()[:32]


def write_evidence(evidence: DataFrame, folder: str, key: str) -> str:
    path = f"{folder.rstrip('/')}/evidence-{key}"
    evidence.write.mode("overwrite").parquet(path)
    return path


def read_evidence(spark: SparkSession, folder: str, key: str) -> DataFrame:
    return spark.read.parquet(f"{folder.rstrip('/')}/evidence-{key}")


def noop(df: DataFrame) -> None:
    """Runs a plan for its time alone."""
    df.write.format("noop").mode("overwrite").save()
