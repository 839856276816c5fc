"""Constraints over streams: windows, arbitrary state, interval joins, incremental evidence."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming import StreamingQuery

from ..evidence import append, dense
from ..evidence.counted import COUNTED_PAIRS, countable
from ..encode import apply_null_policy, assign_tid, rank_encode
from ..space import PredicateSpace
from ..storage import written

#: Batches after which their tables become one.
COMPACT = 32


def read_events(spark: SparkSession, folder: str, max_files: int = 1) -> DataFrame:
    """The events table as a file stream, with times that watermarks accept."""
    schema = spark.read.parquet(f"{folder}/events.parquet").schema
    # As a pattern, since a stream's plain path must be a folder and the table may be one file.
    stream = spark.readStream.schema(schema).option("maxFilesPerTrigger", max_files).parquet(f"{folder}/events.parque[t]")
    return stream.withColumn("ts", F.col("ts").cast("timestamp"))


def key_groups(df: DataFrame, keys: list[str], window: str, slide: str | None = None, ts: str = "ts", watermark: str | None = "10 minutes") -> DataFrame:
    """(start, keys, n): sizes of groups of equal keys per tumbling or sliding window.

    Batch and stream take the same plan; a group of n tuples holds n(n-1) violating pairs."""
    if watermark and df.isStreaming:
        df = df.withWatermark(ts, watermark)
    return df.groupBy(F.window(ts, window, slide).alias("w"), *keys).agg(F.count("*").alias("n")).select(F.col("w.start").alias("start"), *keys, "n")


def session_groups(df: DataFrame, keys: list[str], gap: str, ts: str = "ts", watermark: str | None = "10 minutes") -> DataFrame:
    """The same per session of a key."""
    if watermark and df.isStreaming:
        df = df.withWatermark(ts, watermark)
    return df.groupBy(F.session_window(ts, gap).alias("w"), *keys).agg(F.count("*").alias("n")).select(F.col("w.start").alias("start"), *keys, "n")


def violations_by_window(groups: DataFrame) -> DataFrame:
    """Violating pairs per window, from finished groups."""
    return groups.groupBy("start").agg(F.sum(F.col("n") * (F.col("n") - 1)).cast("long").alias("violations"))


def late_rows(query: StreamingQuery) -> int:
    """Rows that came after the watermark and were left out, by the operators' own count over all batches."""
    return sum(o["numRowsDroppedByWatermark"] for p in query.recentProgress for o in p["stateOperators"])


def drop_duplicate_keys(df: DataFrame, keys: list[str], ts: str = "ts", watermark: str = "10 minutes") -> DataFrame:
    """First tuple of each key within the watermark; a batch keeps one of each key."""
    return df.withWatermark(ts, watermark).dropDuplicatesWithinWatermark(keys) if df.isStreaming else df.dropDuplicates(keys)


def fd_monitor(df: DataFrame, key: str, value: str) -> DataFrame:
    """(key, new_violations): for a rule key -> value, the ordered pairs each batch of tuples adds.

    State per key: how often each value came, so its size is the key's distinct values."""

    def step(k: tuple, frames: Iterator[pd.DataFrame], state) -> Iterator[pd.DataFrame]:
        names, counts = state.get if state.exists else ([], [])
        seen, added = dict(zip(names, counts, strict=True)), 0
        total = sum(seen.values())
        for f in frames:
            for v in f[value].astype(str):
                added += 2 * (total - seen.get(v, 0))
                seen[v] = seen.get(v, 0) + 1
                total += 1
        state.update((list(seen), list(seen.values())))
        yield pd.DataFrame({key: [k[0]], "new_violations": [added]})

    kind = df.schema[key].dataType.simpleString()
    return df.groupBy(key).applyInPandasWithState(step, f"{key} {kind}, new_violations long", "names array<string>, counts array<long>", "append", "NoTimeout")


def order_violations(df: DataFrame, other: DataFrame, key: str, ts: str, value: str, within: str = "1 hour", watermark: str = "10 minutes") -> DataFrame:
    """Pairs of one key where the later tuple within `within` has the smaller value; stream-stream or batch."""
    a = df.select(F.col(key).alias("xk"), F.col(ts).alias("xt"), F.col(value).alias("xv"))
    b = other.select(F.col(key).alias("yk"), F.col(ts).alias("yt"), F.col(value).alias("yv"))
    if df.isStreaming:
        a, b = a.withWatermark("xt", watermark), b.withWatermark("yt", watermark)
    return a.join(b, F.expr(f"xk = yk and yt > xt and yt <= xt + interval {within} and yv < xv"))


class EvidenceStream:
    """Evidence kept up over micro-batches: new tuples against all earlier ones, both orders.

    State is the evidence set and the tuples so far, written after every batch."""

    def __init__(self, space: PredicateSpace):
        self.space, self.rows, self.evidence, self.n, self.held = space, None, None, 0, 0

    def update(self, batch: DataFrame, batch_id: int = 0) -> None:
        new = apply_null_policy(batch.select(*[f"`{c}`" for c in self.space.columns]), self.space)
        new = assign_tid(new).withColumn("e_at", F.col("tid") + self.n).drop("tid")
        new = written(new, "stream-batch")  # only the batch is written; earlier ones stay as they are
        rows = new if self.rows is None else self.rows.unionByName(new)
        self.held += 1
        if self.held >= COMPACT:  # one table of many small ones, so that plans stay short
            rows, self.held = written(rows, "stream-rows"), 0
        # ranks are made anew with each batch; the place of arrival takes the id's part
        enc = rank_encode(rows, self.space, id_column="e_at")
        # Where append would not make the new pairs, one count of all tuples costs less than its difference from that of the earlier ones.
        whole = self.evidence is None or ((enc.n - self.n) * (enc.n + self.n - 1) // 2 >= COUNTED_PAIRS and countable(enc.space))
        out = dense(enc) if whole else append(self.evidence, enc, self.n)
        self.evidence, self.rows, self.n = written(out, "stream-evidence"), rows, enc.n

    def start(self, stream: DataFrame, checkpoint: str):
        return stream.writeStream.foreachBatch(self.update).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()
