"""Headline queries and the experiments' measures; prints one JSON line.

    python bench.py                    the headline queries at $BENCH_SF_DIR on local[$BENCH_CPUS]
    python bench.py threads|breakdown|grid|heap|engines   one experiment, a JSON line of its own
"""

from __future__ import annotations

import json
import os
import subprocess
import sys
import time
from pathlib import Path

SF = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
CPUS = int(os.environ.get("BENCH_CPUS", os.cpu_count() or 4))


def session(cpus: int = CPUS, heap: str = "8g"):
    from pyspark.sql import SparkSession

    s = (
        SparkSession.builder.master(f"local[{cpus}]").config("spark.sql.shuffle.partitions", str(2 * cpus)).config("spark.ui.enabled", "false")
        .config("spark.driver.memory", heap).config("spark.sql.session.timeZone", "UTC").getOrCreate()
    )
    s.sparkContext.setLogLevel("ERROR")
    return s


def run(fn, repeat: int = 1) -> float:
    """Mean wall time of an action."""
    took = []
    for _ in range(repeat):
        t = time.perf_counter()
        fn()
        took.append(time.perf_counter() - t)
    return sum(took) / repeat


def headline(spark) -> dict[str, float]:
    from dcspark import baselines, discover, evidence as ev, sources, violations as vio
    from dcspark.cover import EvidenceTable, find_covers
    from dcspark.encode import rank_encode
    from dcspark.space import build_space

    out: dict[str, float] = {}
    load = lambda t: sources.load(spark, SF, t)
    for t, n in (("customer", None), ("part", None), ("documents", None), ("lineitem", 2000), ("sales_wide", 1500)):
        df = sources.sales_wide(spark, SF) if t == "sales_wide" else load(t)
        df = sources.prefix(df, n) if n else df
        space = build_space(df, cross=False)
        enc = rank_encode(df, space)
        enc.df.persist().count()
        took = run(lambda e=enc: ev.count_evidence(ev.dense(e), e.space).count())
        out[f"evidence_dense_{t}"] = round(took, 3)
        out[f"mega_pairs_per_s_{t}"] = round(enc.pairs / took / 1e6, 2)
        enc.df.unpersist()
    small = sources.prefix(load("customer"), 1000)
    space = build_space(small, cross=False)
    enc = rank_encode(small, space)
    enc.df.persist().count()
    plans = {
        "proposed": lambda: ev.ahead(enc).count(), "dense": lambda: ev.dense(enc).count(), "tiled": lambda: ev.tiled(enc).count(), "collapsed": lambda: ev.collapsed(enc).count(),
        "pairwise_scan": lambda: baselines.pairwise_scan(small, space).count(), "all_predicate_index": lambda: baselines.all_predicate_index(enc).count(),
    }
    for name, fn in plans.items():
        out[f"plan_{name}_customer1000"] = round(run(fn), 3)
    out["refine_customer1000"] = round(run(lambda: baselines.sample_and_refine(enc)), 3)
    for t in ("customer", "documents", "part"):
        df = load(t)
        for eps in ("0", "0.01"):
            out[f"discover_{t}_eps{eps}"] = round(run(lambda d=df, e=eps: discover.discover(d, e).count()), 3)
    part = rank_encode(df := sources.prefix(load("part"), 5000), build_space(df))
    table = EvidenceTable.load(ev.collapsed(part), part.space)
    for eps in ("0", "0.01", "0.05"):
        out[f"search_part_eps{eps}"] = round(run(lambda e=eps: find_covers(table, part.space, e)), 3)
    for name, t, dc in (
        ("fd", "documents", "not(x.text = y.text and x.lang != y.lang)"), ("key", "lineitem", "not(x.l_orderkey = y.l_orderkey and x.l_linenumber = y.l_linenumber)"),
        ("order", "lineitem", "not(x.l_returnflag = y.l_returnflag and x.l_extendedprice < y.l_extendedprice)"), ("cross", "lineitem", "not(x.l_partkey = y.l_suppkey)"),
    ):
        out[f"check_{name}_{t}"] = round(run(lambda t=t, dc=dc: vio.check(load(t), dc).collect()), 3)
    return out


def threads() -> dict[str, float]:
    """Evidence seconds on 1, 2, 4 and 8 cores, a fresh process each."""
    code = "import bench,sys; s=bench.session(int(sys.argv[1]))\nfrom dcspark import evidence as ev, sources\nfrom dcspark.encode import rank_encode\nfrom dcspark.space import build_space\ndf=sources.load(s,bench.SF,'customer'); e=rank_encode(df,build_space(df)); e.df.persist().count(); ev.dense(e).count(); print('T',bench.run(lambda: ev.dense(e).count(),2))"
    out = {}
    for k in (1, 2, 4, 8):
        got = subprocess.run([sys.executable, "-c", code, str(k)], capture_output=True, text=True, cwd=Path(__file__).parent, timeout=600)
        out[str(k)] = round(float(got.stdout.rsplit("T ", 1)[1]), 3)
    return out


def breakdown(spark) -> dict[str, float]:
    """Seconds of each phase of the approximate discovery over the customer table; the dense plan
    fuses pair ids, correction and accumulation, so they are one phase here."""
    from dcspark import evidence as ev, pli, sources
    from dcspark.cover import EvidenceTable, find_covers
    from dcspark.encode import rank_encode
    from dcspark.space import build_space

    out, hold = {}, {}
    df = sources.load(spark, SF, "customer")
    out["load"] = run(lambda: sources.noop(df))
    space = build_space(df)
    out["encode"] = run(lambda: hold.update(e=rank_encode(df, space)) or hold["e"].df.persist().count())
    out["indexes"] = run(lambda: [sources.noop(pli.build_pli(hold["e"], c)) for c in space.columns])
    out["evidence"] = run(lambda: hold.update(t=EvidenceTable.load(ev.dense(hold["e"]), space)))
    out["cover_search"] = run(lambda: find_covers(hold["t"], space, "0.01"))
    return {k: round(v, 3) for k, v in out.items()}


def grid(spark) -> dict[str, float]:
    """Chunk and fragment sizes of the chunked plan, on 2,000 parts."""
    from dcspark import evidence as ev, sources
    from dcspark.encode import rank_encode
    from dcspark.space import build_space

    df = sources.prefix(sources.load(spark, SF, "part"), 2000)
    enc = rank_encode(df, build_space(df))
    enc.df.persist().count()
    return {f"{c:g}/{f:g}": round(run(lambda c=c, f=f: ev.tiled(enc, c, f).count()), 3) for c in (10**5, 10**6, 5 * 10**6) for f in (10**3, 5 * 10**3, 10**5) if f <= c}


def engines(spark, n: int = 500) -> dict[str, dict[str, float]]:
    """Seconds of each engine's evidence, of sample-and-refine, and of the search by eps, on prefixes of five tables."""
    from dcspark import baselines, evidence as ev, sources
    from dcspark.cover import EvidenceTable, find_covers
    from dcspark.encode import rank_encode
    from dcspark.space import build_space

    out = {}
    for t in ("customer", "part", "documents", "orders", "events"):
        df = sources.prefix(sources.load(spark, SF, t), n).persist()
        enc = rank_encode(df, build_space(df, cross=False))
        enc.df.persist().count()
        table = EvidenceTable.load(ev.dense(enc), enc.space)
        plans = {"ahead": lambda e=enc: ev.ahead(e).count(), "dense": lambda e=enc: ev.dense(e).count(), "pairwise_scan": lambda d=df, e=enc: baselines.pairwise_scan(d, e.space).count(), "all_predicate_index": lambda e=enc: baselines.all_predicate_index(e).count(), "sample_and_refine": lambda e=enc: baselines.sample_and_refine(e)}
        out[t] = {k: round(run(f), 2) for k, f in plans.items()} | {f"search_eps{e}": round(run(lambda x=table, s=enc.space, e=e: find_covers(x, s, e)), 2) for e in ("0", "0.01", "0.05")}
        print(t, json.dumps(out[t]), file=sys.stderr, flush=True)
    return out


def heap() -> dict[str, str]:
    """The smallest heap, doubling from 256 MB, with which the evidence of 5,000 line items is made."""
    code = "import bench,sys; s=bench.session(4,sys.argv[1]+'m')\nfrom dcspark import evidence as ev, sources\nfrom dcspark.encode import rank_encode\nfrom dcspark.space import build_space\ndf=sources.prefix(sources.load(s,bench.SF,'lineitem'),5000); e=rank_encode(df,build_space(df,cross=False)); print('OK',ev.dense(e).count())"
    mb = 256
    while mb <= 8192:
        got = subprocess.run([sys.executable, "-c", code, str(mb)], capture_output=True, text=True, cwd=Path(__file__).parent, timeout=900)
        if "OK" in got.stdout:
            return {"lineitem_5000_mb": mb}
        mb *= 2
    return {"lineitem_5000_mb": "over 8192"}


def main() -> None:
    what = sys.argv[1] if len(sys.argv) > 1 else ""
    if what in ("threads", "heap"):
        print(json.dumps({what: {"threads": threads, "heap": heap}[what]()}))
        return
    spark = session()
    if what:
        print(json.dumps({what: {"breakdown": breakdown, "grid": grid, "engines": engines}[what](spark)}))
        return
    q = headline(spark)
    total = sum(v for k, v in q.items() if not k.startswith("mega_"))
    print(json.dumps({"metric": "headline_total", "value": round(total, 2), "unit": "sec", "queries": q, "sf": SF.rsplit("sf", 1)[-1]}))


if __name__ == "__main__":
    main()
