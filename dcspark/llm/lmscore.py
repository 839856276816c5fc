"""Cross-entropy difference of documents under a target and a background n-gram model.

Both models are trigrams over the same vocabulary, the 256 bytes of UTF-8, with the same Dirichlet
smoothing towards bigrams, unigrams and the uniform distribution; background counts are scaled to
the target's total, so that both are smoothed alike.  The background counts come from every
document; a table of bytes bounds what a task, the driver and a broadcast can ever hold (2^24
trigrams), whatever the corpus.  The target are all documents labelled good.  A document's score is
its mean loss under the target model less that under the background model, in nats a byte: lower is
closer to the target.  With `leave_out`, a document's own trigrams are taken out of both models
before it is scored, so that no document is favoured for having been counted.

Defined cases: a null text counts as empty; an empty text has 0 tokens and scores 0; without
target documents the target model is uniform; repeated rows count each time and score alike; an
empty table gives an empty table; extra columns are not read.
"""

from __future__ import annotations

import uuid
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import small_batches, text_of

#: STRENGTH: of the smoothing of unigrams, bigrams and trigrams.
STRENGTH, AT_ONCE = (64.0, 16.0, 4.0), 1 << 23
SIZE = 1 << 24


def _keys(raw: bytes) -> np.ndarray:
    """A trigram code for each byte; two zero bytes stand before the text."""
    x = np.frombuffer(b"\0\0" + raw, np.uint8).astype(np.int32)
    return (x[:-2] << 16) | (x[1:-1] << 8) | x[2:]


def trigram_counts(docs: DataFrame, targets: DataFrame) -> DataFrame:
    """(gram, n_all, n_target): one row for each trigram that occurs."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total = [np.zeros(SIZE, np.int64), np.zeros(SIZE, np.int64)]
        held: list[list[np.ndarray]] = [[], []]
        size = [0, 0]

        def empty(k: int) -> None:
            if held[k]:
                total[k] += np.bincount(np.concatenate(held[k]), minlength=SIZE)
                held[k], size[k] = [], 0

        for b in batches:
            for text, mark in zip(b.column(0).to_pylist(), b.column(1).to_pylist(), strict=True):
                keys = _keys(text.encode("utf-8", "surrogatepass"))
                for k in (0, 1)[: 1 + mark]:
                    held[k].append(keys)
                    size[k] += len(keys)
                    if size[k] >= AT_ONCE:
                        empty(k)
        empty(0)
        empty(1)
        grams = np.flatnonzero(total[0])
        for at in range(0, len(grams), 100_000):
            g = grams[at : at + 100_000]
            yield pa.RecordBatch.from_arrays([pa.array(g.astype(np.int32)), pa.array(total[0][g]), pa.array(total[1][g])], ["gram", "n_all", "n_target"])

    # A merge join spills; targets grow with the corpus.
    marked = docs.join(targets.hint("merge"), "doc_id", "left").select(text_of().alias("l_text"), F.col("l_mark").isNotNull().alias("l_mark"))
    counted = marked.mapInArrow(run, "gram int, n_all long, n_target long")
    return counted.groupBy("gram").agg(F.sum("n_all").alias("n_all"), F.sum("n_target").alias("n_target"))


class Model:
    """Trigram, bigram and unigram counts; probabilities are made where they are asked for."""

    def __init__(self, grams: np.ndarray, counts: np.ndarray):
        self.c3 = np.zeros(SIZE, np.float32)
        self.c3[grams] = counts
        cube = self.c3.reshape(256, 256, 256)
        self.c2 = cube.sum(0, dtype=np.float64).reshape(-1)  # of the last two bytes
        self.before = cube.sum(2, dtype=np.float64).reshape(-1)  # of the first two, as a context
        self.c1 = self.c2.reshape(256, 256).sum(0)
        self.before1 = self.c2.reshape(256, 256).sum(1)
        self.n = self.c1.sum()

    def loss(self, keys: np.ndarray, times: np.ndarray, own: float) -> float:
        """Mean -log p of the trigrams `keys`, `times` each; `own` of each time isn't counted."""
        s1, s2, s3 = STRENGTH
        pair, ctx = keys & 0xFFFF, keys >> 8
        last, mid = keys & 0xFF, pair >> 8
        c3, c2, before, c1, before1, n = self.c3[keys].astype(np.float64), self.c2[pair], self.before[ctx], self.c1[last], self.before1[mid], self.n
        if own:
            some = own * times
            c3 = c3 - some
            for counts, at in ((0, pair), (1, ctx), (2, last), (3, mid)):
                mine = np.bincount(at, some)[at]
                if counts == 0:
                    c2 = c2 - mine
                elif counts == 1:
                    before = before - mine
                elif counts == 2:
                    c1 = c1 - mine
                else:
                    before1 = before1 - mine
            n = n - some.sum()
            c3, c2, before, c1, before1 = (np.maximum(x, 0) for x in (c3, c2, before, c1, before1))
        p1 = (c1 + s1 / 256) / (max(n, 0) + s1)
        p2 = (c2 + s2 * p1) / (before1 + s2)
        p3 = (c3 + s3 * p2) / (before + s3)
        return float(-(np.log(p3) @ times) / times.sum())


_TABLES: dict = {}


def score(docs: DataFrame, good: DataFrame, leave_out: bool = False) -> DataFrame:
    """One row per document: the score, tokens (bytes), and both cross-entropies it is the
    difference of.

    `good` holds the doc_ids of target documents, repeated or not."""
    spark = docs.sparkSession
    small_batches(spark)
    targets = good.filter(F.col("doc_id").isNotNull()).select("doc_id").distinct().withColumn("l_mark", F.lit(True))
    rows = trigram_counts(docs, targets).toArrow()  # at most 2^24 rows
    grams, n_all, n_target = (rows.column(i).to_numpy() for i in range(3))
    scale = float(n_target.sum() / max(n_all.sum(), 1) or 1.0)
    order = np.argsort(grams)
    model = spark.sparkContext.broadcast((grams[order], n_target[order].astype(np.float32), (n_all[order] * scale).astype(np.float32)))

    run_id = uuid.uuid4().hex

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        if _TABLES.get("run") != run_id:  # a worker builds the tables once
            grams, target, background = model.value
            _TABLES.clear()
            _TABLES.update(run=run_id, target=Model(grams, target), background=Model(grams, background))
        for b in batches:
            n, means = [], ([], [])
            for text, mark in zip(b.column(1).to_pylist(), b.column(2).to_pylist(), strict=True):
                keys, times = np.unique(_keys(text.encode("utf-8", "surrogatepass")), return_counts=True)
                n.append(int(times.sum()))
                for name, own, out in (("target", float(mark), means[0]), ("background", scale, means[1])):
                    out.append(_TABLES[name].loss(keys, times, own * leave_out) if len(keys) else 0.0)
            diff = [x - y for x, y in zip(*means, strict=True)]
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(diff, pa.float64()), pa.array(n, pa.int64()), *(pa.array(x, pa.float64()) for x in means)], ["doc_id", "score", "n_tokens", "ce_target", "ce_background"])

    schema = f"doc_id {docs.schema['doc_id'].dataType.simpleString()}, score double, n_tokens long, ce_target double, ce_background double"
    if not leave_out:
        return docs.select("doc_id", text_of().alias("l_text"), F.lit(False).alias("l_own")).mapInArrow(run, schema)
    # Which documents the target has counted: a merge join, as for the counts.
    marked = docs.join(targets.hint("merge"), "doc_id", "left").select("doc_id", text_of().alias("l_text"), F.col("l_mark").isNotNull().alias("l_own"))
    return marked.mapInArrow(run, schema)
