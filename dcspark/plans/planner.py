"""Which plan makes the evidence set, and why; refusal with an estimate instead of silent sampling."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import functions as F

from ..encode import Encoded
from ..evidence.corrections import fix_count
from ..pli import satisfied_map

#: Pair states that a run may make before it must be asked for: about an hour on 500 cores.
MAX_PAIRS = 50_000_000_000_000
SPARSE_SHARE = 0.02
#: From so many pair states on, tiles pay for the start of their workers.
TILED_PAIRS = 5_000_000


class TooManyPairs(RuntimeError):
    """The exact evidence would cost more pair states than allowed."""


@dataclass(frozen=True)
class Choice:
    plan: str
    reason: str
    n: int
    distinct: int
    pair_states: int


def choose(enc: Encoded, eps="0", max_pairs: int = MAX_PAIRS) -> Choice:
    distinct = enc.df.select(*enc.column.values()).distinct().agg(F.count("*").alias("d")).first().d
    states = distinct * (distinct - 1) // 2
    made = lambda plan, why: Choice(plan, why, enc.n, distinct, states)
    nominal, tiles = not any(g.ordered for g in enc.space.groups), TILED_PAIRS <= states <= max_pairs and distinct == enc.n
    # In closed form, but a few jobs for each attribute pair: only where its result is used.
    fixes = fix_count(enc.space, satisfied_map(enc), "ne_lt", enc.pairs) if enc.pairs and (nominal or tiles) else 0
    if nominal and fixes < min(SPARSE_SHARE * enc.pairs, states):
        return made("sparse", f"{fixes} corrections for {enc.pairs} pairs")
    if tiles:
        return made("ahead", f"{fixes / enc.pairs:.3g} corrections a pair in {len(enc.space.groups)} attribute pairs, in tiles")
    if states <= max_pairs:
        if distinct < enc.n:
            return made("collapsed", f"{enc.n} tuples are {distinct} distinct ones")
        return made("dense", f"{states} pair states within {max_pairs}")
    if str(eps) in ("0", "0.0"):
        return made("sample_and_refine", f"{states} pair states exceed {max_pairs}, and eps is 0")
    raise TooManyPairs(f"{states} pair states exceed {max_pairs}; pass engine='sampled' for estimates, or count single constraints with check()")


def explain_plan(enc: Encoded, eps="0") -> str:
    c = choose(enc, eps)
    return f"{c.plan}: {c.reason} (n={c.n}, distinct={c.distinct}, pair states={c.pair_states})"
