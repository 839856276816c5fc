"""What a run cost inside Spark: task metrics from an event log, and the shape of a plan."""

from __future__ import annotations

import json
from pathlib import Path
from statistics import median

from pyspark.sql import DataFrame


def task_metrics(event_log: str) -> dict[str, float]:
    """Sums over all tasks of an uncompressed event log; skew is the largest task over the median of
    its stage, the worst stage's.  CPU and GC seconds stand in for cache misses, which Spark can't see."""
    out = dict.fromkeys(("tasks", "cpu_s", "gc_s", "shuffle_write_mb", "shuffle_read_mb", "spill_mb", "peak_execution_mb"), 0.0)
    stages: dict[int, list[float]] = {}
    files = [Path(event_log)] if Path(event_log).is_file() else sorted(p for p in Path(event_log).rglob("*") if p.is_file())
    for f in files:
        for line in f.open(errors="replace"):
            if '"SparkListenerTaskEnd"' not in line:
                continue
            e = json.loads(line)
            m = e.get("Task Metrics") or {}
            read = m.get("Shuffle Read Metrics", {})
            out["tasks"] += 1
            out["cpu_s"] += m.get("Executor CPU Time", 0) / 1e9
            out["gc_s"] += m.get("JVM GC Time", 0) / 1e3
            out["shuffle_write_mb"] += m.get("Shuffle Write Metrics", {}).get("Shuffle Bytes Written", 0) / 1e6
            out["shuffle_read_mb"] += (read.get("Remote Bytes Read", 0) + read.get("Local Bytes Read", 0)) / 1e6
            out["spill_mb"] += m.get("Disk Bytes Spilled", 0) / 1e6
            out["peak_execution_mb"] = max(out["peak_execution_mb"], m.get("Peak Execution Memory", 0) / 1e6)
            stages.setdefault(e["Stage ID"], []).append(m.get("Executor Run Time", 0))
    out["skew"] = max((max(t) / max(median(t), 1) for t in stages.values() if len(t) > 1), default=1.0)
    return out


def plan_text(df: DataFrame) -> str:
    return df._jdf.queryExecution().explainString(df.sparkSession._jvm.org.apache.spark.sql.execution.ExplainMode.fromString("formatted"))


def plan_contains(df: DataFrame, *nodes: str) -> dict[str, bool]:
    """Whether the formatted physical plan names each node or property."""
    text = plan_text(df)
    return {n: n in text for n in nodes}
