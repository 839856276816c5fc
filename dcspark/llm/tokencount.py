"""Token counts through a cache keyed by content digest and tokenizer version.

The SHA-256 of every text, normalised as the tokenizer's own file says (not at all where it names
no normaliser), is looked up in the stored counts of this tokenizer's version; of the texts that
aren't there, one document per digest is encoded, and its count is appended to the cache.  The cache
is a Parquet folder, given as a parameter or by the session's setting `CACHE_SETTING`, and kept from
run to run; without either, a run has one of its own.  Results are the same on a cold and a warm one.

Only digests and ids are shuffled by digest; a text moves once, by its id, and only its encoded
representative leaves the exchange.  A digest of very many rows is one row in the cache; its rows
find their count in a broadcast of such digests, and keep apart in the exchange of all others.

Defined cases: a null text counts as empty; an empty text has 0 tokens; repeated rows (of one
doc_id too) each get their count; an empty table gives an empty table; extra columns are not read.
"""

from __future__ import annotations

import functools
import hashlib
import os
from collections.abc import Iterator
from pathlib import Path

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import shared_dir, small_batches, text_of, written

CACHE_SCHEMA = "digest string, version string, n_tokens long"
CACHE_SETTING = "spark.dcspark.token_counts.cache"
#: A digest is hot from so many rows on, and from this part of all rows: so at most HOT_SHARE are.
HOT_ROWS, HOT_SHARE = 200, 20_000


@functools.lru_cache
def tokenizer_version(path: str) -> str:
    """Digest of the tokenizer's file and its library's version."""
    import tokenizers

    return hashlib.sha256(Path(path).read_bytes() + tokenizers.__version__.encode()).hexdigest()


@functools.lru_cache
def _tokenizer(path: str):
    os.environ["TOKENIZERS_PARALLELISM"] = "false"
    from tokenizers import Tokenizer

    t = Tokenizer.from_file(path)
    t.no_truncation()
    t.no_padding()
    return t


#: Characters encoded at once: bounds what the library holds of a batch.
AT_ONCE = 1 << 20


def encode_counts(path: str, texts: list[str]) -> list[int]:
    tok, out, some, held = _tokenizer(path), [], [], 0
    for t in texts:
        some.append(t)
        held += len(t)
        if held >= AT_ONCE:
            out += [len(e.ids) for e in tok.encode_batch_fast(some, add_special_tokens=False)]
            some, held = [], 0
    return out + [len(e.ids) for e in tok.encode_batch_fast(some, add_special_tokens=False)] if some else out


def _cached(spark, cache: str) -> DataFrame:
    from pyspark.errors import AnalysisException

    try:
        return spark.read.schema(CACHE_SCHEMA).parquet(cache)
    except AnalysisException as e:
        if e.getCondition() != "PATH_NOT_FOUND":
            raise
        return spark.createDataFrame([], CACHE_SCHEMA)


def normalised(docs: DataFrame, tokenizer: str) -> DataFrame:
    """(t_id, t_text, t_key): a document's text, and what its digest is taken of."""
    base = docs.select(F.coalesce(F.col("doc_id").cast("string"), F.lit("")).alias("t_id"), text_of().alias("t_text"))
    if _tokenizer(tokenizer).normalizer is None:
        return base.withColumn("t_key", F.col("t_text"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        norm = _tokenizer(tokenizer).normalizer.normalize_str
        for b in batches:
            yield pa.RecordBatch.from_arrays([*b.columns, pa.array([norm(t) for t in b.column(1).to_pylist()], pa.string())], ["t_id", "t_text", "t_key"])

    return base.mapInArrow(run, "t_id string, t_text string, t_key string")


def update_cache(docs: DataFrame, tokenizer: str, cache: str) -> DataFrame:
    """Appends the counts of texts that the cache lacks; returns (digest, n_tokens, rows) of docs."""
    spark = docs.sparkSession
    small_batches(spark, 1000)
    version = tokenizer_version(tokenizer)
    have = _cached(spark, cache).filter(F.col("version") == version)
    keyed = normalised(docs, tokenizer).select("t_id", "t_text", F.sha2("t_key", 256).alias("digest"))
    # One representative document per digest; its rows agree on the text, so ids may repeat.
    per = written(keyed.groupBy("digest").agg(F.min("t_id").alias("t_id"), F.count("*").alias("rows")), "token-digests")
    misses = per.select("digest", "t_id").join(have.select("digest"), "digest", "left_anti")
    texts = keyed.join(misses.hint("shuffle_hash"), ["t_id", "digest"], "left_semi")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            counts = encode_counts(tokenizer, b.column(1).to_pylist())
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(counts, pa.int64())], ["digest", "n_tokens"])

    fresh = texts.select("digest", "t_text").mapInArrow(run, "digest string, n_tokens long")
    fresh.select("digest", F.lit(version).alias("version"), "n_tokens").write.mode("append").parquet(cache)
    # Rows repeated under one id, or appended by two runs at once, hold equal counts.
    stored = _cached(spark, cache).filter(F.col("version") == version).groupBy("digest").agg(F.max("n_tokens").alias("n_tokens"))
    return per.select("digest", "rows").join(stored, "digest")


def token_counts(docs: DataFrame, tokenizer: str, cache: str | None = None, limit: int = 512) -> DataFrame:
    """One row per document: UTF-8 bytes, tokens, and whether the tokens exceed `limit`."""
    import uuid

    spark = docs.sparkSession
    cache = cache or spark.conf.get(CACHE_SETTING, None) or f"{shared_dir(spark)}/token-counts-{uuid.uuid4().hex}"
    counts = written(update_cache(docs, tokenizer, cache), "token-counts-found")
    n = counts.agg(F.coalesce(F.sum("rows"), F.lit(0)).alias("n")).first().n
    hot = counts.filter(F.col("rows") >= max(HOT_ROWS, -(-n // HOT_SHARE))).select("digest", F.col("n_tokens").alias("h_tokens"))
    if _tokenizer(tokenizer).normalizer is None:
        keyed = docs.select("doc_id", F.sha2(text_of(), 256).alias("digest"), F.octet_length(text_of()).cast("long").alias("n_bytes"))
    else:  # the id travels as a string beside the normalised text
        kind = docs.schema["doc_id"].dataType
        keyed = normalised(docs, tokenizer).select(F.when(F.col("t_id") != "", F.col("t_id")).cast(kind).alias("doc_id"), F.sha2("t_key", 256).alias("digest"), F.octet_length("t_text").cast("long").alias("n_bytes"))
    keyed = keyed.join(F.broadcast(hot), "digest", "left")
    # Rows that have their count already go to any task.
    keyed = keyed.withColumn("digest", F.when(F.col("h_tokens").isNull(), F.col("digest")).otherwise(F.concat(F.lit("-"), F.monotonically_increasing_id().cast("string"))))
    found = keyed.join(counts.select("digest", "n_tokens"), "digest", "left").withColumn("n_tokens", F.coalesce("h_tokens", "n_tokens"))
    return found.select("doc_id", "n_bytes", "n_tokens", (F.col("n_tokens") > limit).alias("over_limit"))
