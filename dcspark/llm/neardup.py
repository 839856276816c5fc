"""Near-duplicate documents: SuperMinHash signatures, banding, exact checks, union-find.

A document's set are its distinct shingles of five words (words lower-cased A-Z; a text of fewer
words is one shingle), as 64-bit hashes.  Documents with one set form a class, which has a number
of its own and goes on once; its smallest doc_id names the document whose text is read again.  SuperMinHash gives each element a permutation of the M registers and
values that rise along it; elements are taken step by step over all of a set at once, and a set
stops as soon as no later step can lower a register.  Bands of R registers make buckets.

Links between classes come in two passes.  First every class in a bucket is compared with the
bucket's leader, the class that shares the most buckets, and what is confirmed on full sets is
joined by union-find; a group of copies then is one component, at a cost linear in its size.
Then the classes of every bucket that still holds two components are compared across components,
by a prefix-filtered join on their shingles, which finds each pair that can reach the threshold.
So each link of a pair that shares a bucket is found or joined already; two sets at the threshold t
share none with probability (1 - t**R)**B, and B and R follow from t so that this is at most 2e-7.

Defined cases: null text, empty text and text without words have the empty set, which is linked
with nothing; rows repeated under one doc_id share their component, so that a doc_id with two texts
joins what both reach; null doc_ids stay alone with a null component and are kept; an empty table
gives an empty table; extra columns are not read by `components_of` and are all returned by
`distinct_documents`.  The latter goes by texts alone: of the texts that are linked it keeps one
row, of the smallest doc_id, so that no text goes without a kept copy, whatever ids repeat.
"""

from __future__ import annotations

import hashlib
import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql.pandas.types import to_arrow_type

from .common import drop, small_batches, text_of, written

WIDTH, PERCENT = 5, 85
MISS, MOST_ROWS, MOST_REGISTERS = 2e-7, 7, 560


def banding(percent: int) -> tuple[int, int]:
    """(bands, rows): the most rows, within both limits, at which a pair at the threshold is missed by MISS at most.

    One row a band needs no limit on registers: fewer rows there are not."""
    if not 1 <= percent <= 100:
        raise ValueError("percent must be from 1 to 100")
    for rows in range(MOST_ROWS, 0, -1):
        same = (percent / 100) ** rows
        bands = math.ceil(math.log(MISS) / math.log1p(-same)) if same < 1 else 1
        if bands * rows <= MOST_REGISTERS:
            break
    return bands, rows


BANDS, ROWS = banding(PERCENT)
M = BANDS * ROWS
AT_ONCE = 60_000  # elements whose permutations of M registers are held at once
GOLD, MIX1, MIX2 = np.uint64(0x9E3779B97F4A7C15), np.uint64(0xBF58476D1CE4E5B9), np.uint64(0x94D049BB133111EB)
FULL = np.uint64(0xFFFFFFFFFFFFFFFF)


def mix(x: np.ndarray) -> np.ndarray:
    """A bijective scrambling of 64-bit numbers."""
    x = (x ^ (x >> np.uint64(30))) * MIX1
    x = (x ^ (x >> np.uint64(27))) * MIX2
    return x ^ (x >> np.uint64(31))


class Words(dict):
    """Word hashes, kept while they fit."""

    def __missing__(self, word: bytes) -> int:
        if len(self) > 400_000:
            self.clear()
        self[word] = h = xxhash.xxh3_64_intdigest(word)
        return h


def shingles(text: str, known: Words) -> np.ndarray:
    """The sorted distinct shingle hashes of a text."""
    words = text.encode("utf-8", "surrogatepass").lower().split()  # bytes: A-Z and six spaces only
    if not words:
        return np.empty(0, np.uint64)
    h = np.fromiter(map(known.__getitem__, words), np.uint64, len(words))
    width = min(WIDTH, len(h))
    n = len(h) - width + 1
    out = np.full(n, width, np.uint64)
    for i in range(width):
        out = mix(out * GOLD + h[i : i + n])
    return np.unique(out)


def superminhash(sets: list[np.ndarray], m: int = M) -> np.ndarray:
    """Signatures (len(sets), m) of non-empty sets; a register holds step << 48 | random bits."""
    sizes = np.array([len(s) for s in sets])
    out = np.full((len(sets), m), FULL)
    if not len(sets):
        return out
    flat = out.reshape(-1)
    x = np.concatenate(sets)
    row = np.repeat(np.arange(len(sets)), sizes)
    low = np.uint64((1 << 48) - 1)
    perm = None
    for j in range(m):
        r = mix(x + GOLD * np.array([j], np.uint64))
        k = j + (((r >> np.uint64(48)) * np.uint64(m - j)) >> np.uint64(16)).astype(np.int64)
        if j == 0:
            at = k
        else:
            if perm is None:  # only sets that step 0 left open come here
                perm = np.broadcast_to(np.arange(m, dtype=np.int16), (len(x), m)).copy()
                perm[np.arange(len(x)), first] = 0
            every = np.arange(len(x))
            at = perm[every, k].astype(np.int64)
            perm[every, k] = perm[:, j]
        np.minimum.at(flat, row * m + at, np.uint64(j << 48) | (r & low))
        open_ = out.max(1) >= np.uint64((j + 1) << 48)
        go = open_[row]
        if not go.any():
            break
        if j == 0 or go.sum() < 0.6 * len(go):
            x, row = x[go], row[go]
            if j == 0:
                first = at[go]
            else:
                perm = perm[go]
    return out


def bands_of(signatures: np.ndarray, bands: int = BANDS, rows: int = ROWS) -> np.ndarray:
    """Bucket keys (n, bands); the band's number is mixed in."""
    out = np.broadcast_to(mix(np.arange(1, bands + 1, dtype=np.uint64) * GOLD), (len(signatures), bands)).copy()
    parts = signatures.reshape(len(signatures), bands, rows)
    for i in range(rows):
        out = mix(out * GOLD + parts[:, :, i])
    return out


def _signed(x: np.ndarray) -> pa.Array:
    return pa.array(x.view(np.int64))


def signatures(docs: DataFrame, percent: int = PERCENT) -> DataFrame:
    """(doc_id, n_shingles, d0, d1, bands): the set's size, its digest and its bucket keys."""
    small_batches(docs.sparkSession)
    kind = docs.schema["doc_id"].dataType.simpleString()
    n_bands, n_rows = banding(percent)
    at_once = AT_ONCE * M // (n_bands * n_rows)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        known = Words()
        for b in batches:
            ids, texts = b.column(0), b.column(1).to_pylist()
            a = 0
            while a < len(texts):
                sets: list[np.ndarray] = []
                held, e = 0, a
                while e < len(texts) and (not sets or held < at_once):
                    sets.append(shingles(texts[e], known))
                    held, e = held + len(sets[-1]), e + 1
                digests = np.array([_digest(s) for s in sets])
                full = [i for i, s in enumerate(sets) if len(s)]
                keys = bands_of(superminhash([sets[i] for i in full], n_bands * n_rows), n_bands, n_rows)
                sizes = np.zeros(len(sets) + 1, np.int32)
                sizes[np.array(full, int) + 1] = n_bands
                lists = pa.ListArray.from_arrays(pa.array(np.cumsum(sizes, dtype=np.int32)), _signed(keys.reshape(-1)))
                yield pa.RecordBatch.from_arrays(
                    [ids.slice(a, e - a), pa.array([len(s) for s in sets], pa.int64()), pa.array(digests[:, 0]), pa.array(digests[:, 1]), lists],
                    ["doc_id", "n_shingles", "d0", "d1", "bands"],
                )
                a = e

    return docs.select("doc_id", text_of().alias("n_text")).mapInArrow(run, f"doc_id {kind}, n_shingles long, d0 long, d1 long, bands array<long>")


def _digest(s: np.ndarray) -> np.ndarray:
    return np.frombuffer(hashlib.blake2b(s.tobytes(), digest_size=16).digest(), np.int64)


def _sets(docs: DataFrame, classes: DataFrame) -> DataFrame:
    """(cls, elements) of the classes (cls, rep, d0, d1), from the texts of their representatives.

    A representative's rows may differ in text; those of another class are told by their digest."""
    wanted = classes.select("cls", F.col("rep").alias("doc_id"), "d0", "d1").hint("shuffle_hash")
    found = docs.select("doc_id", text_of().alias("n_text")).join(wanted, "doc_id").select("cls", "d0", "d1", "n_text")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        known = Words()
        for b in batches:
            texts = b.column(3).to_pylist()
            d0, d1 = b.column(1).to_numpy(), b.column(2).to_numpy()
            for a in range(0, len(texts), 200):
                sets = [shingles(t, known) for t in texts[a : a + 200]]
                same = [tuple(_digest(x)) == (d0[a + i], d1[a + i]) for i, x in enumerate(sets)]
                sets = [x for x, ok in zip(sets, same, strict=True) if ok]
                ends = np.cumsum([0, *map(len, sets)], dtype=np.int32)
                flat = np.concatenate(sets) if sets else np.empty(0, np.uint64)
                yield pa.RecordBatch.from_arrays([b.column(0).slice(a, 200).filter(pa.array(same)), pa.ListArray.from_arrays(pa.array(ends), _signed(flat))], ["cls", "elements"])

    # Rows repeated under one id and text hold equal sets.
    return found.mapInArrow(run, "cls long, elements array<long>").groupBy("cls").agg(F.first("elements").alias("elements"))


def _parts(lists: pa.ListArray) -> list[np.ndarray]:
    ends = lists.offsets.to_numpy()
    values = lists.flatten().to_numpy()
    return np.split(values, ends[1:-1] - ends[0]) if len(lists) else []


def _confirmed(pairs: DataFrame, sets: DataFrame, percent: int) -> DataFrame:
    """The pairs (a, b) whose full sets reach the threshold."""
    both = pairs.join(sets.select(F.col("cls").alias("b"), F.col("elements").alias("eb")), "b").join(sets.select(F.col("cls").alias("a"), F.col("elements").alias("ea")), "a")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            keep = []
            for x, y in zip(_parts(batch.column(2)), _parts(batch.column(3)), strict=True):
                same = len(np.intersect1d(x, y, assume_unique=True))
                keep.append(100 * same >= percent * (len(x) + len(y) - same))
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1)], ["a", "b"]).filter(pa.array(keep, pa.bool_()))

    kind = pairs.schema["a"].dataType.simpleString()
    return both.select("a", "b", "ea", "eb").mapInArrow(run, f"a {kind}, b {kind}").distinct()


def union_find(edges: DataFrame) -> DataFrame:
    """(node, root): the smallest node reachable, for every node of the edges (a, b).

    Each task first joins its own edges by union-find; then stars are merged in rounds (every node
    to the least of its neighbours, larger neighbours first, then smaller ones) until none moves."""
    kind = edges.schema["a"].dataType.simpleString()

    def local(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        up: dict = {}

        def root(x):
            while up.setdefault(x, x) != x:
                up[x] = x = up[up[x]]
            return x

        for b in batches:
            for x, y in zip(b.column(0).to_pylist(), b.column(1).to_pylist(), strict=True):
                x, y = root(x), root(y)
                if x != y:
                    up[max(x, y)] = min(x, y)
        nodes = [x for x in up if root(x) != x]
        yield pa.RecordBatch.from_arrays([pa.array(nodes, edges_type), pa.array([root(x) for x in nodes], edges_type)], ["a", "b"])

    edges_type = to_arrow_type(edges.schema["a"].dataType)
    stars = written(edges.select("a", "b").mapInArrow(local, f"a {kind}, b {kind}").distinct(), "near-stars")
    state = None
    while not stars.isEmpty():
        # large: every larger neighbour of a node to the least of the node's neighbourhood
        both = stars.union(stars.select(F.col("b").alias("a"), F.col("a").alias("b")))
        least = both.groupBy("a").agg(F.least(F.min("b"), F.first("a")).alias("m"))
        large = both.join(least, "a").filter(F.col("b") > F.col("a")).select(F.col("b").alias("a"), F.col("m").alias("b")).filter("a <> b").distinct()
        large = written(large, "near-large")
        # small: each node's smaller neighbours, and itself, to the least of them
        least = large.groupBy("a").agg(F.min("b").alias("m"))
        small = large.join(least, "a").select(F.explode(F.array("a", "b")).alias("a"), F.col("m").alias("b")).filter("a <> b").distinct()
        old, stars = stars, written(small, "near-stars")
        drop(old, large)
        now = stars.agg(F.count("*").alias("n"), F.sum(F.xxhash64("a", "b").cast("decimal(38,0)")).alias("s"), F.countDistinct("a").alias("d")).first()
        if now == state and now.n == now.d:
            break
        state = now
    return stars.select(F.col("a").alias("node"), F.col("b").alias("root"))


def _prefix_pairs(apart: DataFrame, sets: DataFrame, percent: int) -> DataFrame:
    """Pairs (a, b) of two components that can reach the threshold, by the prefix principle.

    In one order of all shingles, two sets that do share one among the first n - ceil(t n) + 1 of
    each.  Rare shingles come first, so what many texts share is hardly ever looked up; a shingle
    that one set alone holds needs no look-up at all.  Where one component holds most of a
    shingle's sets, only the others look for partners."""
    tokens = sets.select("cls", F.explode("elements").alias("shingle"))
    many = tokens.groupBy("shingle").agg(F.count("*").alias("df")).filter("df > 1")
    shared = tokens.join(many, "shingle").join(apart, "cls")
    one = Window.partitionBy("cls")  # a class's own shingles
    ranked = shared.select("*", F.row_number().over(one.orderBy("df", "shingle")).alias("at"), F.count("*").over(one).alias("n_shared"))
    prefix = F.col("n") - F.ceil(F.col("n") * percent / F.lit(100)) + 1
    place = (F.col("n") - F.col("n_shared") + F.col("at")).alias("p")
    prefixes = written(ranked.select("shingle", "cls", "n", "root", place).filter(F.col("p") <= prefix), "near-prefixes")
    per = prefixes.groupBy("shingle", "root").agg(F.count("*").alias("c")).groupBy("shingle").agg(F.count("*").alias("roots"), F.max_by("root", F.struct("c", "root")).alias("most"))
    # Written, so that the join below is between two exchanges that Spark can split.
    per = written(per.filter("roots > 1").select("shingle", "most"), "near-shared")
    mine = prefixes.join(per, "shingle").filter("root <> most")
    theirs = prefixes.select("shingle", F.col("cls").alias("cls2"), F.col("n").alias("m"), F.col("p").alias("p2"), F.col("root").alias("root2"))
    # From the first shingle that both hold on, no more can be common than what either has left.
    enough = (1 + F.least(F.col("n") - F.col("p"), F.col("m") - F.col("p2"))) * (100 + percent) >= percent * (F.col("n") + F.col("m"))
    fits = (F.least("n", "m") * 100 >= F.greatest("n", "m") * percent) & enough
    return mine.join(theirs, "shingle").filter((F.col("root") != F.col("root2")) & fits).select(F.least("cls", "cls2").alias("a"), F.greatest("cls", "cls2").alias("b")).distinct()


def _classes(docs: DataFrame, percent: int) -> tuple[DataFrame, DataFrame, DataFrame]:
    """Signed rows; classes (cls, rep, d0, d1, n); (node, root) of classes linked by their sets."""
    signed = written(signatures(docs, percent), "near-signatures")
    named = signed.filter((F.col("n_shingles") > 0) & F.col("doc_id").isNotNull())
    # Sets of one digest have the same size and buckets, so any row's will do.  The number is
    # written with its row, so it stays what it is whatever is computed again.
    classes = named.groupBy("d0", "d1").agg(F.min("doc_id").alias("rep"), F.first("n_shingles").alias("n"), F.first("bands").alias("bands"))
    classes = written(classes.withColumn("cls", F.monotonically_increasing_id()), "near-classes")
    rows = classes.select("cls", "n", F.explode("bands").alias("key"))
    shared = written(rows.groupBy("key").agg(F.count("*").alias("held")).filter("held > 1"), "near-buckets")
    rows = written(rows.join(shared, "key").select("key", "cls", "n", "held"), "near-rows")
    degree = rows.groupBy("cls").agg(F.sum("held").alias("degree"))
    lead = F.max_by(F.struct("cls", "n"), F.struct("degree", F.xxhash64("cls"), "cls"))
    leaders = written(rows.join(degree, "cls").groupBy("key").agg(lead.alias("lead")), "near-leaders")
    fits = F.least("n", "m") * 100 >= F.greatest("n", "m") * percent
    order = lambda x, y: (F.least(x, y).alias("a"), F.greatest(x, y).alias("b"))
    first = (
        rows.join(leaders.select("key", F.col("lead.cls").alias("lead"), F.col("lead.n").alias("m")), "key").filter((F.col("cls") != F.col("lead")) & fits).select(*order("cls", "lead")).distinct()
    )
    first = written(first, "near-first")
    names = classes.select("cls", "rep", "d0", "d1")
    some = first.select(F.explode(F.array("a", "b")).alias("cls")).distinct()
    sets = written(_sets(docs, names.join(some, "cls", "left_semi")), "near-sets")
    links = written(_confirmed(first, sets, percent), "near-links")
    parts = union_find(links)

    # What the leaders left apart.
    held = rows.join(parts.withColumnRenamed("node", "cls"), "cls", "left").select("key", "cls", "n", F.coalesce("root", "cls").alias("root"))
    split = held.groupBy("key").agg(F.min("root").alias("r0"), F.max("root").alias("r1")).filter("r0 <> r1").select("key")
    apart = written(held.join(split, "key").groupBy("cls").agg(F.first("n").alias("n"), F.first("root").alias("root")), "near-apart")
    drop(leaders, shared, sets)
    if not apart.isEmpty():
        more = written(_sets(docs, names.join(apart, "cls", "left_semi")), "near-sets")
        second = written(_prefix_pairs(apart, more, percent).join(first, ["a", "b"], "left_anti"), "near-second")
        found = written(_confirmed(second, more, percent), "near-links")
        drop(more, second)
        if not found.isEmpty():
            parts = union_find(links.union(found))
        drop(found)
    drop(rows, first, links, apart)
    return signed, names, parts


def _repeated(signed: DataFrame) -> DataFrame:
    """(doc_id, texts) of the ids that stand in several rows; texts: whether in different ones."""
    seen = signed.filter(F.col("doc_id").isNotNull()).groupBy("doc_id").agg(F.count("*").alias("c"), *[f(x).alias(f"{n}{x}") for x in ("d0", "d1") for n, f in (("l", F.min), ("g", F.max))])
    return written(seen.filter("c > 1").select("doc_id", ((F.col("ld0") != F.col("gd0")) | (F.col("ld1") != F.col("gd1"))).alias("texts")), "near-repeated")


def components_of(docs: DataFrame, percent: int = PERCENT) -> DataFrame:
    """One row per document: n_shingles, component_id, kept."""
    signed, names, parts = _classes(docs, percent)
    mixed = _repeated(signed).filter("texts").select("doc_id")
    rooted = names.join(parts.withColumnRenamed("node", "cls"), "cls", "left").select("d0", "d1", "rep", F.coalesce("root", "cls").alias("root"))
    several = not mixed.isEmpty()
    if several:  # an id with several texts joins their components
        rooted = written(rooted, "near-rooted")
        meet = written(signed.filter("n_shingles > 0").join(mixed, "doc_id", "left_semi").join(rooted, ["d0", "d1"]).select("doc_id", "root").distinct(), "near-meet")
        least = meet.groupBy("doc_id").agg(F.min("root").alias("b"))
        joined = union_find(meet.join(least, "doc_id").filter("root <> b").select(F.col("root").alias("a"), "b"))
        rooted = rooted.join(joined.select(F.col("node").alias("root"), F.col("root").alias("top")), "root", "left").select("d0", "d1", "rep", F.coalesce("top", "root").alias("root"))
    least = rooted.groupBy("root").agg(F.min("rep").alias("n_root"))
    named = written(rooted.join(least, "root").select("d0", "d1", "n_root"), "near-roots")
    # The empty set has a digest too, but no class.
    out = signed.drop("bands").join(named, ["d0", "d1"], "left")
    own = F.when((F.col("n_shingles") > 0) & F.col("doc_id").isNotNull(), F.col("n_root")).otherwise(F.col("doc_id"))
    if several:  # an empty text of such an id goes with the id's other texts
        theirs = signed.filter("n_shingles > 0").join(mixed, "doc_id", "left_semi").join(named, ["d0", "d1"]).groupBy("doc_id").agg(F.min("n_root").alias("n_other"))
        out = out.join(theirs, "doc_id", "left")
        own = F.coalesce("n_other", own)
    return out.select("doc_id", "n_shingles", own.alias("component_id")).withColumn("kept", F.coalesce(F.col("doc_id") == F.col("component_id"), F.lit(True)))


def _with_digests(docs: DataFrame) -> DataFrame:
    """The documents with their sets' sizes and digests (u_n, u_d0, u_d1)."""
    schema = ", ".join([*(f"`{f.name}` {f.dataType.simpleString()}" for f in docs.schema), "u_n long, u_d0 long, u_d1 long"])
    at = docs.columns.index("text")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        known = Words()
        for b in batches:
            sets = [shingles(t or "", known) for t in b.column(at).to_pylist()]
            digests = np.array([_digest(s) for s in sets], np.int64).reshape(-1, 2)
            yield pa.RecordBatch.from_arrays([*b.columns, pa.array(list(map(len, sets)), pa.int64()), pa.array(digests[:, 0]), pa.array(digests[:, 1])], [*b.schema.names, "u_n", "u_d0", "u_d1"])

    return docs.mapInArrow(run, schema)


def distinct_documents(docs: DataFrame, percent: int = PERCENT) -> DataFrame:
    """The documents that stay: one of each group (one row of it), and all that are in none."""
    signed, names, parts = _classes(docs, percent)
    repeated = _repeated(signed).select("doc_id")
    rooted = names.join(parts.withColumnRenamed("node", "cls"), "cls", "left").select("d0", "d1", "rep", F.coalesce("root", "cls").alias("root"))
    stays = written(rooted.join(rooted.groupBy("root").agg(F.min(F.struct("rep", "d0", "d1")).alias("s")), "root").select("d0", "d1", F.col("s.rep").alias("s_id"), F.col("s.d0").alias("s0"), F.col("s.d1").alias("s1")), "near-stays")
    other = ~((F.col("doc_id") == F.col("s_id")) & (F.col("d0") == F.col("s0")) & (F.col("d1") == F.col("s1")))
    named = signed.filter((F.col("n_shingles") > 0) & F.col("doc_id").isNotNull()).join(stays, ["d0", "d1"])
    gone = written(named.filter(other).select("doc_id", "d0", "d1").distinct(), "near-gone")
    if repeated.isEmpty():
        return docs.join(gone.select("doc_id"), "doc_id", "left_anti").select(*docs.columns)
    plain = docs.join(gone.join(repeated, "doc_id", "left_anti").select("doc_id"), "doc_id", "left_anti").join(repeated, "doc_id", "left_anti")
    # Rows of ids that repeat are told apart by their texts, and equal ones by all their columns.
    rows = _with_digests(docs.join(repeated, "doc_id", "left_semi").select(*docs.columns))
    rows = rows.join(gone.select("doc_id", F.col("d0").alias("u_d0"), F.col("d1").alias("u_d1")), ["doc_id", "u_d0", "u_d1"], "left_anti")
    one = Window.partitionBy("doc_id", "u_d0", "u_d1").orderBy(F.xxhash64(*[f"`{c}`" for c in docs.columns]))
    rows = rows.withColumn("u_at", F.row_number().over(one)).filter("u_n = 0 or u_at = 1")
    return plain.select(*docs.columns).unionByName(rows.select(*docs.columns))
