"""Plans that build the evidence set.  All give the same rows (words, cnt)."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..encode import Encoded, apply_null_policy, rank_encode
from ..model import Op
from ..space import PredicateSpace
from .ahead import CHUNK, FRAGMENT, ahead, alone_evidence, collapse, collapsed_ahead, over_tiles, without_pairs
from .bits import SLICED_CHUNK, Sliced
from .codes import LONG, count_evidence, merge_evidence, state_code, with_mirror
from .counted import COUNTED_PAIRS, countable, counted

#: A side of at most so many tuples may be broadcast (ranks are 4 bytes a column).
BROADCAST_TUPLES, BLOCK_TUPLES = 200_000, 40_000
#: From so many distinct tuples on, the tiled method pays for its start.
TILED_TUPLES = 3_000
#: From so many pairs on, lists of pair ids that name most of them are not written out.
LISTED_PAIRS = 20_000_000
#: From so many pairs on, tiles take less time than lists of corrections, of which each pair has several.
CORRECTED_PAIRS = 1_000_000


def naive(df: DataFrame, space: PredicateSpace, policy: str = "default_value") -> DataFrame:
    """Every predicate of every ordered pair, on raw values; the straw man and internal oracle.  Beyond
    `COUNTED_PAIRS` pairs are taken as bits on ranks, 64 a word (see `Sliced`)."""
    from ..encode import assign_tid

    n = df.count() if policy == "default_value" else 0
    if n * (n - 1) // 2 >= COUNTED_PAIRS:
        return over_tiles(rank_encode(df, space), Sliced, SLICED_CHUNK, ranges=True)
    rows = assign_tid(apply_null_policy(df.select(*[f"`{c}`" for c in space.columns]), space, policy))
    pairs = rows.alias("x").join(rows.alias("y"), F.col("x.tid") != F.col("y.tid"))
    null = {a.name: a.kind != "string" for a in space.attrs}

    def less(a, b):  # null below every value
        return F.coalesce(a < b, a.isNull() & b.isNotNull())

    words: list[list] = [[] for _ in range(space.n_words)]
    for g, (w, at) in zip(space.groups, space.layout, strict=True):
        a, b = F.col(f"x.`{g.left}`"), F.col(f"y.`{g.right}`")
        truth = {Op.EQ: a.eqNullSafe(b) if null[g.left] else a == b}
        if g.ordered:
            truth |= {Op.LT: less(a, b), Op.GT: less(b, a)}
        for op, holds in truth.items():
            words[w].append(F.when(holds, {Op.EQ: 1 << at, Op.LT: 0, Op.GT: 2 << at}[op]).otherwise(0).cast(LONG))
    cols = []
    for n, parts in zip(space.words, words, strict=True):
        out = parts[0]
        for p in parts[1:]:
            out = out.bitwiseOR(p)
        cols.append(out.alias(n))
    return count_evidence(pairs.select(*cols), space)


def _pair_codes(left: DataFrame, right: DataFrame, n: int, enc: Encoded, less: str, extra: list | None = None, block: int = BLOCK_TUPLES, swap: bool = False) -> DataFrame:
    """Codes of the pairs x < y by the id column `less`: one side broadcast while it is small,
    beyond that block against block, so that each task reads two blocks and makes block**2 pairs.
    `swap` gives the codes of (y, x) instead."""
    cols = lambda x, y: [*state_code(enc.space, enc.column, *((y, x) if swap else (x, y))), *(extra or [])]
    if n <= BROADCAST_TUPLES:
        width = left.sparkSession.sparkContext.defaultParallelism
        spread = left.repartition(max(1, min(4 * width, n // 50)), less) if n > 500 else left
        return spread.alias("x").join(F.broadcast(right.alias("y")), F.col(f"x.{less}") < F.col(f"y.{less}")).select(*cols("x", "y"))
    k = -(-n // block)
    at = F.pmod(F.xxhash64(less), F.lit(k)).cast("int")
    every = F.sequence(F.lit(0), F.lit(k - 1))
    # A pair of blocks (i, j) with i <= j is one grid cell; x stands in the cell's row or column.
    cell = lambda own, other: F.struct(F.least(own, other).alias("i"), F.greatest(own, other).alias("j"))
    copies = lambda d: d.withColumn("own", at).withColumn("other", F.explode(every)).withColumn("cell", cell(F.col("own"), F.col("other"))).drop("other")
    x, y = copies(left).alias("x"), copies(right).alias("y")
    cond = (F.col("x.cell") == F.col("y.cell")) & (F.col(f"x.{less}") < F.col(f"y.{less}")) & ((F.col("x.own") != F.col("y.own")) | (F.col("x.cell.i") == F.col("x.cell.j")))
    return x.join(y.hint("shuffle_hash"), cond).select(*cols("x", "y"))


def dense(enc: Encoded, mirror: bool = True) -> DataFrame:
    """Fused plan: the state of each pair x < y in one expression, counted at once; the other
    order follows from the distinct codes.  With too many pairs see `without_pairs`."""
    if (found := without_pairs(enc)) is not None:
        return found
    if mirror and enc.space.mirrored is not None:
        return with_mirror(count_evidence(_pair_codes(enc.df, enc.df, enc.n, enc, "tid"), enc.space), enc.space)
    orders = [count_evidence(_pair_codes(enc.df, enc.df, enc.n, enc, "tid", swap=swap), enc.space) for swap in (False, True)]
    return merge_evidence(orders, enc.space)


def collapsed(enc: Encoded) -> DataFrame:
    """Dense plan over distinct tuples: a pair of u and v counts w(u) w(v), u with itself w(w - 1)."""
    from ..storage import written

    rows = written(collapse(enc), "collapsed")
    n = rows.count()
    weight = (F.col("x.w") * F.col("y.w")).alias("cnt")
    half = lambda swap: count_evidence(_pair_codes(rows, rows, n, enc, "tid", [weight], swap=swap), enc.space, F.col("cnt"))
    alone = alone_evidence(enc, rows)
    if n * (n - 1) // 2 >= COUNTED_PAIRS and countable(enc.space):
        return counted(enc)
    if n > TILED_TUPLES:
        return collapsed_ahead(enc, rows, n, alone)
    pairs = with_mirror(half(False), enc.space) if enc.space.mirrored is not None else merge_evidence([half(False), half(True)], enc.space)
    return merge_evidence([pairs, alone], enc.space)


def sparse(enc: Encoded) -> DataFrame:
    """Only the pairs that a correction touches are made; all others have the presumed code.

    Right for any space, and cheap where equalities are few and no attribute is ordered.  Where the
    touched pairs are too many to be made, see `without_pairs`; short of that, tiles."""
    if enc.pairs // 2 >= CORRECTED_PAIRS:
        return ahead(enc)
    from .corrections import reconstruct, state_corrections

    codes = reconstruct(state_corrections(enc), enc.space)
    touched = count_evidence(codes, enc.space)
    seen = touched.agg(F.coalesce(F.sum("cnt"), F.lit(0)).alias("seen"))
    rest = seen.select(*[F.lit(0).cast(LONG).alias(w) for w in enc.space.words], (F.lit(enc.pairs) - F.col("seen")).cast(LONG).alias("cnt")).filter("cnt > 0")
    return merge_evidence([touched, rest], enc.space)


def tiles(spark, n: int, chunk: int = 5_000_000) -> DataFrame:
    """Chunks of the virtual evidence array: (chunk, low, high) ranges of pair ids x*n+y."""
    return spark.range(0, max(1, -(-n * n // chunk))).select(F.col("id").alias("chunk"), (F.col("id") * chunk).alias("low"), F.least(F.lit(n * n), (F.col("id") + 1) * chunk).alias("high"))


def tiled(enc: Encoded, chunk: int = CHUNK, fragment: int = FRAGMENT, parallelism: int | None = None) -> DataFrame:
    """Chunked plan with given sizes of chunks and fragments, see `ahead`."""
    return ahead(enc, chunk, fragment, parallelism)


def append(evidence: DataFrame, enc: Encoded, first_new: int) -> DataFrame:
    """Evidence of all tuples from that of the tuples below tid `first_new`: pairs whose later tuple
    is new, in both orders.  `enc` ranks old and new tuples together.  Too many pairs to be made are
    those of all tuples less those of the old ones, each counted by sums."""
    fresh = enc.n - first_new
    if fresh * (enc.n + first_new - 1) // 2 >= COUNTED_PAIRS and countable(enc.space):
        old = counted(Encoded(enc.df.filter(F.col("tid") < first_new), first_new, enc.space, enc.column))
        return merge_evidence([evidence, counted(enc), old.withColumn("cnt", -F.col("cnt"))], enc.space).filter("cnt <> 0")
    new = enc.df.filter(F.col("tid") >= first_new)
    half = lambda swap: count_evidence(_pair_codes(enc.df, new, enc.n, enc, "tid", swap=swap), enc.space)
    if enc.space.mirrored is not None:
        return merge_evidence([evidence, with_mirror(half(False), enc.space)], enc.space)
    return merge_evidence([evidence, half(False), half(True)], enc.space)


def sampled(df: DataFrame, space: PredicateSpace, tuples: int, seed: int = 7) -> tuple[DataFrame, Encoded]:
    """Evidence of a uniform sample of tuples.  Never a default: results are estimates, with
    |g1 - estimate| <= `hoeffding(tuples, delta)` at confidence 1 - delta."""
    some = df.select(*[f"`{c}`" for c in space.columns]).orderBy(F.rand(seed)).limit(tuples)
    from ..storage import written

    enc = rank_encode(written(some, "sample"), space)
    return dense(enc), enc


def hoeffding(tuples: int, delta: float = 0.05) -> float:
    """Bound for an average over pairs of a sample of tuples."""
    import math

    return math.sqrt(math.log(2 / delta) / (2 * (tuples // 2))) if tuples > 1 else 1.0
