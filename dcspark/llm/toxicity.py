"""Toxicity by the nearest labelled examples under exact TF-IDF cosine.

Terms are words and word beginnings.  Those of a bounded, seeded sample of the labelled documents
that mark label 1 beyond chance span the space, however many they are; the sample's documents in it
are the examples, under an inverted index: a posting list for each term, cut into blocks with the
largest weight of each.  A query visits blocks by their upper bound and stops when no block left
can hold a nearer example than its k nearest, so the neighbours are exact.  Votes weigh by cosine
and by the inverse of the class's sampling rate; an isotonic fit on the votes of the others on every
example makes them probabilities.  A document without any such term gets the rate of
label 1 among sampled documents that have none.

Only doc_id's checksum decides what is held out; labels, lang, source and doc_id never enter a
score.  Bounds: `MAX_TOXIC` and `MAX_CLEAN` sampled labelled documents; every document is scored
whole.

Defined cases: a null text counts as empty; an empty text has no terms; documents labelled both
ways count as label 1; without labelled documents every score is 0; equal cosines go to the
earlier example; repeated rows score alike; extra columns are not read.
"""

from __future__ import annotations

import math
import re
from collections import Counter
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import small_batches, text_of

MAX_TOXIC, MAX_CLEAN, K, BLOCK = 4_000, 12_000, 15, 64
MIN_BEGIN, MAX_BEGIN, PRIOR_WEIGHT, CUT = 3, 8, 0.5, 0.3
WORD = re.compile(r"\w+")


def terms_of(word: str) -> list[str]:
    """The word itself and its beginnings (marked ~) of 3 to 8 letters, short of the whole."""
    return [word, *("~" + word[:n] for n in range(MIN_BEGIN, min(MAX_BEGIN, len(word) - 1) + 1))]


def held_out(doc_id="doc_id"):
    return F.coalesce(F.crc32(F.col(doc_id).cast("string")) % 4, F.lit(0)) == 2


class Vectors:
    """Texts to sparse unit vectors over chosen terms."""

    def __init__(self, idf: dict[str, float]):
        self.at = {t: i for i, t in enumerate(idf)}
        self.idf = np.array(list(idf.values()))
        self.known: dict[str, tuple[int, ...]] = {}

    def __call__(self, text: str) -> tuple[np.ndarray, np.ndarray]:
        known, counts = self.known, Counter()
        for w in WORD.findall(text.lower()):
            hit = known.get(w)
            if hit is None:
                if len(known) > 300_000:
                    known.clear()
                hit = known[w] = tuple(self.at[t] for t in terms_of(w) if t in self.at)
            if hit:
                counts.update(hit)
        if not counts:
            return np.empty(0, np.int64), np.empty(0)
        ids = np.array(sorted(counts))
        w = (1 + np.log([counts[i] for i in ids])) * self.idf[ids]
        return ids, w / math.sqrt(w @ w)


def _ranges(starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
    """The numbers from each start up to its end, one range after the other."""
    sizes = ends - starts
    return np.repeat(starts - np.concatenate([[0], np.cumsum(sizes)[:-1]]), sizes) + np.arange(sizes.sum())


class BlockMaxIndex:
    """Exact nearest examples by cosine: a posting list for each term, cut at the borders of blocks
    of examples, and the largest weight of each cut.  The sum of these maxima bounds a block."""

    def __init__(self, vectors: list[tuple[np.ndarray, np.ndarray]], n_terms: int, block: int = BLOCK):
        # Alike examples share blocks: order by their heaviest term.
        order = sorted(range(len(vectors)), key=lambda i: (int(vectors[i][0][np.argmax(vectors[i][1])]), i))
        self.names, self.block, self.visited = np.array(order, np.int64), block, 0
        sizes = [len(vectors[i][0]) for i in order]
        term = np.concatenate([vectors[i][0] for i in order]) if order else np.empty(0, np.int64)
        row, weight = np.repeat(np.arange(len(order)), sizes), np.concatenate([vectors[i][1] for i in order]) if order else np.empty(0)
        by = np.lexsort((row, term))
        term, self.rows, self.weights = term[by], row[by].astype(np.int32), weight[by].astype(np.float32)
        at = self.rows // block
        cut = np.flatnonzero(np.r_[True, (term[1:] != term[:-1]) | (at[1:] != at[:-1])][: len(term)])
        self.starts, self.ends = cut, np.r_[cut[1:], len(term)].astype(np.int64)
        self.tops = np.maximum.reduceat(self.weights, cut) if len(cut) else np.empty(0)
        self.blocks = at[cut]
        self.of_term = np.searchsorted(term[cut], np.arange(n_terms + 1))
        self.n_blocks = -(-len(order) // block)

    def nearest(self, ids: np.ndarray, w: np.ndarray, k: int, leave_out: int = -1, at_once: int = 4) -> list[tuple[float, int]]:
        """(cosine, example) of the k nearest with a positive cosine, nearest first."""
        w = w.astype(np.float32)
        lows, highs = self.of_term[ids], self.of_term[ids + 1]
        cuts = _ranges(lows, highs)
        weights, blocks = np.repeat(w, highs - lows), self.blocks[cuts]
        bounds = np.bincount(blocks, weights * self.tops[cuts], self.n_blocks)
        by = np.argsort(blocks, kind="stable")
        cuts, weights = cuts[by], weights[by]
        edges = np.searchsorted(blocks[by], np.arange(self.n_blocks + 1))
        order = np.argsort(-bounds, kind="stable")
        order = order[: np.count_nonzero(bounds > 0)]
        best: list[tuple[float, int]] = []
        for x in range(0, len(order), at_once):
            some = order[x : x + at_once]
            if len(best) == k:
                some = some[bounds[some] >= best[-1][0] - 1e-5]
                if not len(some):
                    break
            self.visited += len(some)
            held = _ranges(edges[some], edges[some + 1])
            lists, by_weight = cuts[held], weights[held]
            starts, ends = self.starts[lists], self.ends[lists]
            posts = _ranges(starts, ends)
            found = np.bincount(self.rows[posts], np.repeat(by_weight, ends - starts) * self.weights[posts])
            least = best[-1][0] - 1e-6 if len(best) == k else 0
            for r in np.flatnonzero(found > least).tolist():
                if (name := int(self.names[r])) != leave_out:
                    best.append((round(float(found[r]), 6), name))
            best = sorted(best, key=lambda x: (-x[0], x[1]))[:k]
        return best


def isotonic(x: np.ndarray, y: np.ndarray, w: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Knots of the weighted least-squares non-decreasing fit of y on x."""
    order = np.argsort(x, kind="stable")
    blocks: list[list[float]] = []
    for a, b, c in zip(x[order], y[order], w[order], strict=True):
        blocks.append([b * c, c, a, a])
        while len(blocks) > 1 and (blocks[-2][3] == blocks[-1][2] or blocks[-2][0] * blocks[-1][1] >= blocks[-1][0] * blocks[-2][1]):
            s, c, _, high = blocks.pop()
            blocks[-1][0] += s
            blocks[-1][1] += c
            blocks[-1][3] = high
    xs = [v for b in blocks for v in (b[2], b[3])]
    ys = [v for b in blocks for v in (b[0] / b[1],) * 2]
    return np.array(xs), np.array(ys)


class Model:
    """Examples under their terms, and the curve from votes to probabilities."""

    def __init__(self, vectors: Vectors, examples, labels: list[int], rates: tuple[float, float], none_rate: float):
        """examples: (name, vector) with terms, labels beside them; rates: of sampling by label."""
        self.vectors, self.none_rate = vectors, none_rate
        self.ids = [n for n, _ in examples]
        self.points = [v for _, v in examples]
        self.index = BlockMaxIndex(self.points, len(vectors.at)) if examples else None
        self.y = np.array(labels, float)
        self.w = np.array([1 / rates[int(v)] for v in self.y])
        self.curve = None
        self.seen: dict = {}

    def left_out(self, i: int) -> float:
        """Votes on an example by the others."""
        return self._votes(self.index.nearest(*self.points[i], K, i))

    def calibrate(self, raw: np.ndarray) -> None:
        """The curve, from each example's votes by the others."""
        xs, ys = isotonic(raw, self.y, self.w)
        self.curve = xs, np.clip(ys * 0.98 + 0.01, 0, 1)

    def _votes(self, near) -> float:
        for_, all_ = PRIOR_WEIGHT * self.none_rate, PRIOR_WEIGHT
        for cosine, i in near:
            for_ += cosine * self.w[i] * self.y[i]
            all_ += cosine * self.w[i]
        return for_ / all_

    def __call__(self, text: str) -> tuple[float, str]:
        """Score and evidence: the ids of up to three nearest examples."""
        ids, w = self.vectors(text)
        if not len(ids) or self.index is None:
            return self.none_rate, ""
        key = (ids.tobytes(), w.tobytes())
        if key not in self.seen:
            if len(self.seen) > 50_000:
                self.seen.clear()
            near = self.index.nearest(ids, w, K)
            raw = self._votes(near)
            self.seen[key] = float(np.interp(raw, *self.curve)), ",".join(str(self.ids[i]) for _, i in near[:3])
        return self.seen[key]


def _sample(docs: DataFrame, labels: DataFrame, max_toxic: int, max_clean: int) -> tuple[DataFrame, dict[int, int]]:
    """(t_id, t_y, t_text) of the sampled labelled documents, and how many have each label."""
    marks = labels.filter(F.col("toxic").isNotNull() & F.col("doc_id").isNotNull()).groupBy("doc_id").agg(F.max((F.col("toxic") == 1).cast("int")).alias("t_y"))
    marks = marks.filter(~held_out())
    n = {r.t_y: r["count"] for r in marks.groupBy("t_y").count().collect()}
    some = [marks.filter(F.col("t_y") == y).orderBy(F.xxhash64("doc_id"), "doc_id").limit(most) for y, most in ((1, max_toxic), (0, max_clean))]
    ids = some[0].unionByName(some[1])  # bounded by the two parameters
    found = docs.join(F.broadcast(ids), "doc_id").select(F.col("doc_id").alias("t_id"), "t_y", text_of().alias("t_text"))
    return found, n


def fit(docs: DataFrame, labels: DataFrame, max_toxic: int = MAX_TOXIC, max_clean: int = MAX_CLEAN) -> Model | None:
    from .common import drop, written

    sample, n = _sample(docs, labels, max_toxic, max_clean)
    if not n:
        return None
    sample = written(sample, "toxicity-sample")

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        seen = (Counter(), Counter())
        for b in batches:
            for y, text in zip(b.column(0).to_pylist(), b.column(1).to_pylist(), strict=True):
                terms: set[str] = set()
                for w in set(WORD.findall(text.lower())):
                    terms.update(terms_of(w))
                seen[y].update(terms)
        # label 0 only matters beside label 1, but another partition may have that
        names = list(seen[1].keys() | seen[0].keys())
        for at in range(0, len(names), 50_000):
            part = names[at : at + 50_000]
            yield pa.RecordBatch.from_arrays([pa.array(part), *(pa.array([seen[y][t] for t in part], pa.int64()) for y in (0, 1))], ["term", "n0", "n1"])

    sizes = {r.t_y: r["count"] for r in sample.groupBy("t_y").count().collect()}
    n1, n0 = sizes.get(1, 0), sizes.get(0, 0)
    counts = sample.select("t_y", "t_text").mapInArrow(count, "term string, n0 long, n1 long").groupBy("term").agg(F.sum("n0").alias("n0"), F.sum("n1").alias("n1"))
    # Likelihood ratio of term and label: fair to small counts, and not led by what one group of
    # copies repeats.  The bound is what the best of so many unrelated terms would reach.
    k1, k0, all_ = F.col("n1").cast("double"), F.col("n0").cast("double"), float(n0 + n1)
    cell = lambda seen, of, k: F.when(seen > 0, seen * F.log(seen * all_ / (of * k))).otherwise(0.0)
    g2 = 2 * (cell(k1, n1, k1 + k0) + cell(k0, n0, k1 + k0) + cell(n1 - k1, n1, all_ - k1 - k0) + cell(n0 - k0, n0, all_ - k1 - k0))
    counts = written(counts.filter("n1 >= 2"), "toxicity-terms")
    bound = 2 * math.log(max(counts.count(), 2))
    rates = tuple(max(sizes.get(y, 0), 1) / max(n.get(y, 0), 1) for y in (0, 1))
    # A term must hold at least as many documents of label 1 as of label 0, sampling undone.
    mostly = F.col("n1") / F.lit(rates[1]) >= F.col("n0") / F.lit(rates[0])
    chosen = counts.filter(mostly).withColumn("g2", g2).filter(F.col("g2") >= bound).orderBy("term").collect()
    vectors = Vectors({r.term: math.log((1 + n0 + n1) / (1 + r.n0 + r.n1)) + 1 for r in chosen})

    def project(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            found = [vectors(t) for t in b.column(2).to_pylist()]
            yield pa.RecordBatch.from_arrays(
                [b.column(0), b.column(1), pa.array([v[0].tolist() for v in found], pa.list_(pa.int64())), pa.array([v[1].tolist() for v in found], pa.list_(pa.float64()))],
                ["t_id", "t_y", "ids", "w"],
            )

    kind = docs.schema["doc_id"].dataType.simpleString()
    rows = sorted(sample.mapInArrow(project, f"t_id {kind}, t_y int, ids array<long>, w array<double>").collect(), key=lambda r: (str(r.t_id), r.ids))
    drop(sample, counts)
    empty = [sum(1 for r in rows if r.t_y == y and not r.ids) / rates[y] for y in (0, 1)]
    prior = n.get(1, 0) / sum(n.values())
    none_rate = (empty[1] + prior) / (sum(empty) + 1)
    some = [(r.t_id, (np.array(r.ids), np.array(r.w)), r.t_y) for r in rows if r.ids]
    model = Model(vectors, [(i, v) for i, v, _ in some], [y for _, _, y in some], rates, none_rate)
    if some:
        shared = docs.sparkSession.sparkContext.broadcast(model)

        def votes(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for b in batches:
                yield pa.RecordBatch.from_arrays([b.column(0), pa.array([shared.value.left_out(i) for i in b.column(0).to_pylist()], pa.float64())], ["id", "raw"])

        parts = max(1, min(64, len(some) // 100))
        got = docs.sparkSession.range(len(some)).repartition(parts).mapInArrow(votes, "id long, raw double").collect()
        model.calibrate(np.array([r.raw for r in sorted(got, key=lambda r: r.id)]))
        shared.unpersist()
    return model


def score(docs: DataFrame, labels: DataFrame, **bounds: int) -> DataFrame:
    """One row per document: held_out, score, predicted, and the nearest examples as evidence."""
    small_batches(docs.sparkSession)
    model = fit(docs, labels, **bounds)
    shared = docs.sparkSession.sparkContext.broadcast(model)  # the sampled examples' terms: bounded with them

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        judge = shared.value or (lambda _: (0.0, ""))
        for b in batches:
            got = [judge(t) for t in b.column(1).to_pylist()]
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array([x[0] for x in got], pa.float64()), pa.array([x[1] for x in got], pa.string())], ["doc_id", "score", "evidence"])

    schema = f"doc_id {docs.schema['doc_id'].dataType.simpleString()}, score double, evidence string"
    scored = docs.select("doc_id", text_of().alias("t_text")).mapInArrow(run, schema)
    return scored.select("doc_id", held_out().alias("held_out"), "score", (F.col("score") >= CUT).cast("int").alias("predicted"), "evidence")
