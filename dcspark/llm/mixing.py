"""Mixing sources to target weights by highest-quotient apportionment of equal-token blocks.

Sizes are words.  Per source: a target by weight, stopped at `MAX_EPOCHS` times its size; blocks
of `BLOCK` words go to the sources by the highest quotients target/(2k+1).  A source is split by
a seeded hash of doc_id into shards of about `SHARD_DOCS` documents, so that no source, however
large, is ordered in one task; its blocks go to its shards by the same rule.  In a shard the
documents lie end to end in seeded order, cut into blocks; whole passes take all of them, and a
run of blocks from a seeded start (closed to a ring) gives the rest.

Defined cases: a null text has size 0 and takes nothing; a null source is a source of its own
and comes last; repeated rows count each time; an empty table gives an empty table; extra columns
are not read by `plan` and are all returned by `mix`.
The driver holds one row per source, never one per document.
"""

from __future__ import annotations

import heapq
from fractions import Fraction

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import text_of, words_of

BLOCK, SHARD_DOCS, MAX_EPOCHS, WEIGHTS, SEED = 16, 4096, 3, (5, 2, 1), "mix-1"
MAX_BROADCAST_SOURCES = 100_000  # of about 60 bytes each


def targets(sizes: list[int], weights: list[int], times: int = MAX_EPOCHS) -> list[Fraction]:
    """Shares of sum(sizes) by weight, none above `times` its size; what is cut off is shared anew."""
    out: list[Fraction] = [Fraction(0)] * len(sizes)
    open_, rest = set(range(len(sizes))), Fraction(sum(sizes))
    while open_:
        whole = sum(weights[i] for i in open_)
        full = [i for i in open_ if rest * weights[i] > times * sizes[i] * whole]
        for i in full or open_:
            out[i] = Fraction(times * sizes[i]) if full else rest * weights[i] / whole
        if not full:
            break
        rest -= sum(out[i] for i in full)
        open_ -= set(full)
    return out


def highest_quotients(votes: list[Fraction], seats: int, most: list[int]) -> list[int]:
    """Seats by the divisors 1, 3, 5 ..., ties to the earlier entry, none above its `most`."""
    total = sum(votes)
    if not total or seats <= 0:
        return [0] * len(votes)

    def at(price: Fraction) -> list[int]:
        return [min(m, int(v / price + Fraction(1, 2))) for v, m in zip(votes, most, strict=True)]

    # A price too high for the seats, at most a few seats an entry from the right one.
    price = total / seats
    low, high = price / 4, price * 4
    while sum(at(high)) > seats:
        high *= 4
    for _ in range(80):
        if seats - sum(at(high)) <= len(votes):
            break
        mid = (low + high) / 2
        low, high = (mid, high) if sum(at(mid)) > seats else (low, mid)
        if high.denominator > 1 << 200:
            high = high.limit_denominator(1 << 100) + Fraction(1, 1 << 90)
    got = at(high)
    heap = [(-v / (2 * g + 1), i) for i, (v, g, m) in enumerate(zip(votes, got, most, strict=True)) if v and g < m]
    heapq.heapify(heap)
    for _ in range(seats - sum(got)):
        if not heap:
            break
        _, i = heapq.heappop(heap)
        got[i] += 1
        if got[i] < most[i]:
            heapq.heappush(heap, (-votes[i] / (2 * got[i] + 1), i))
    return got


def _hash(*parts) -> F.Column:
    """A number of 32 bits from md5, which other engines can repeat."""
    return F.conv(F.substring(F.md5(F.concat_ws(":", *parts)), 1, 8), 16, 10).cast("long")


def _laid_out(docs: DataFrame, keep: list[str], block: int, seed: str) -> DataFrame:
    spark = docs.sparkSession
    sized = docs.select(
        *keep,
        F.when(F.col("source").isNull(), F.lit("n")).otherwise(F.concat(F.lit("s"), "source")).alias("m_source"),
        F.size(words_of(text_of())).cast("long").alias("m_size"),
        F.coalesce(F.col("doc_id").cast("string"), F.lit("")).alias("m_id"),
    )
    per = sized.groupBy("m_source").agg(F.sum("m_size").alias("size"), F.count("*").alias("docs")).collect()
    # code points in order, the null source last
    per = sorted(per, key=lambda r: (r.m_source == "n", r.m_source))
    sizes = [r["size"] for r in per]
    want = targets(sizes, [WEIGHTS[i % len(WEIGHTS)] for i in range(len(per))])
    seats = highest_quotients(want, round(Fraction(sum(sizes), block)), [MAX_EPOCHS * s // block for s in sizes])
    plan = spark.createDataFrame(
        [(r.m_source, r["size"], float(w), q, -(-r.docs // SHARD_DOCS)) for r, w, q in zip(per, want, seats, strict=True)],
        "m_source string, m_source_size long, m_target double, m_seats long, m_shards long",
    )
    # One row per source.  Broadcast while they are few: joined by exchange, a whole source would
    # stay in one task for the windows below.
    sized = sized.join(F.broadcast(plan) if len(per) <= MAX_BROADCAST_SOURCES else plan, "m_source").withColumn("m_at", _hash(F.lit(seed), "m_id")).withColumn("m_shard", F.col("m_at") % F.col("m_shards"))

    group = Window.partitionBy("m_source")
    shards = sized.groupBy("m_source", "m_shard").agg(
        F.sum("m_size").alias("m_long"), F.first("m_seats").alias("m_seats"), F.first("m_source_size").alias("m_source_size")
    )
    shards = shards.withColumn("m_most", F.floor(MAX_EPOCHS * F.col("m_long") / block)).withColumn(
        "m_q", F.when(F.col("m_source_size") > 0, F.least("m_most", F.floor(F.col("m_seats").cast("double") * F.col("m_long") / F.col("m_source_size") + 0.5))).otherwise(0)
    )
    more = F.when(F.col("m_q") < F.col("m_most"), F.col("m_long") / (2 * F.col("m_q") + 1))
    less = F.when(F.col("m_q") > 0, F.col("m_long") / (2 * F.col("m_q") - 1))
    shards = shards.select(
        "*",
        (F.col("m_seats") - F.sum("m_q").over(group)).alias("m_left"),
        F.row_number().over(group.orderBy(more.desc_nulls_last(), "m_shard")).alias("m_up"),
        F.row_number().over(group.orderBy(less.asc_nulls_last(), "m_shard")).alias("m_down"),
        more.isNotNull().alias("m_can"),
    ).select(
        "m_source",
        "m_shard",
        "m_long",
        (F.col("m_q") + F.when((F.col("m_up") <= F.col("m_left")) & F.col("m_can"), 1).when((F.col("m_down") <= -F.col("m_left")) & (F.col("m_q") > 0), -1).otherwise(0)).alias("m_blocks"),
    )
    line = Window.partitionBy("m_source", "m_shard").orderBy("m_at", "m_id", "m_size")
    laid = sized.withColumn("m_end", F.sum("m_size").over(line.rowsBetween(Window.unboundedPreceding, 0)))
    laid = laid.join(shards, ["m_source", "m_shard"])
    words = F.col("m_blocks") * block
    start = block * (_hash(F.lit(seed), "m_source", F.col("m_shard").cast("string")) % F.greatest(F.lit(1), F.ceil(F.col("m_long") / block)))
    laid = laid.select(
        *keep, "m_size", "m_source_size", "m_target", "m_long",
        (F.col("m_end") - F.col("m_size")).alias("m_a"), "m_end",
        F.when(F.col("m_long") > 0, F.expr("m_blocks * %d div m_long" % block)).otherwise(F.lit(0)).cast("long").alias("m_full"),
        F.when(F.col("m_long") > 0, words % F.col("m_long")).otherwise(F.lit(0)).cast("long").alias("m_rest"),
        start.cast("long").alias("m_start"),
    )
    cut = lambda shift: F.greatest(F.lit(0), F.least(F.col("m_end") + shift, F.col("m_start") + F.col("m_rest")) - F.greatest(F.col("m_a") + shift, F.col("m_start")))
    return laid.select("*", cut(F.lit(0)).alias("m_head"), cut(F.col("m_long")).alias("m_tail"))


def plan(docs: DataFrame, block: int = BLOCK, seed: str = SEED) -> DataFrame:
    """One row per document: its size, its source's size and target, and the words the mix takes."""
    return _laid_out(docs, ["doc_id"], block, seed).select(
        "doc_id",
        F.col("m_size").alias("size"),
        F.col("m_source_size").alias("source_size"),
        F.col("m_target").alias("target"),
        (F.col("m_full") * F.col("m_size") + F.col("m_head") + F.col("m_tail")).cast("long").alias("taken"),
    )


def mix(docs: DataFrame, block: int = BLOCK, seed: str = SEED) -> DataFrame:
    """The mixed documents: a row for each whole pass over a document, and one with the words of
    its part in the selected blocks.  All columns of the input; what the mix doesn't take goes."""
    laid = _laid_out(docs, docs.columns, block, seed)
    parts = F.col("m_head") + F.col("m_tail")
    words = words_of(text_of())
    from_ = F.greatest(F.lit(0), F.col("m_start") - F.col("m_a"))
    # The ring's end may lie in the document that its start lies in: first the end of the ring, then its start.
    part = F.array_join(F.concat(F.slice(words, F.lit(1), F.col("m_tail").cast("int")), F.slice(words, (from_ + 1).cast("int"), F.col("m_head").cast("int"))), " ")
    n = F.col("m_full") + F.when(parts > 0, 1).otherwise(0)
    rows = laid.filter(n > 0).select("*", F.explode(F.sequence(F.lit(1), n)).alias("m_pass"))
    out = {c: F.col(c) for c in docs.columns}
    out["text"] = F.when((F.col("m_pass") > F.col("m_full")) & (parts < F.col("m_size")), part).otherwise(F.col("text"))
    if "n_chars" in out:
        out["n_chars"] = F.char_length(out["text"]).cast(docs.schema["n_chars"].dataType)
    return rows.select(*(v.alias(k) for k, v in out.items()))


__all__ = ["highest_quotients", "mix", "plan", "targets"]
