"""SentencePiece encoding and decoding over a relational lattice.

Texts are cut into units that no piece crosses (a space begins one, a line end is one).  The
distinct units of all documents become rows; their substrings of up to the longest piece's
length are exploded and equi-joined to the piece table; the edges found are grouped by unit and
folded with the higher-order `aggregate` into the unit's segmentation.  The given piece file is of
the merging kind (BPE): its library's result is not the path of the greatest sum of scores, so the
fold takes the edges by their pieces' merge order and joins two neighbouring parts where an edge
spans both.  The state is a bit mask of part limits.  One pass is exact because every piece of such
a file is what merging makes of its own characters; `check_pieces` tests that.  `viterbi` folds the
same lattice to the greatest sum, for files of the unigram kind.

Documents go to blocks of about `BLOCK_DOCS` documents or `BLOCK_BYTES` of text, whichever are more
blocks, by a hash of doc_id and text; a block's units meet those of other blocks in buckets, their
masks come back by block, and its documents are put together there.  Units longer than `MAX_UNIT`
and runs of spaces are merged by a heap in the block's task instead, with the same result.

Defined cases: a null text counts as empty and an empty text has no pieces; characters without a
piece become their UTF-8 bytes' pieces; repeated rows are encoded row by row; an empty table gives
an empty table; extra columns are not read.  A literal U+2581 decodes to a space, as in the library.
"""

from __future__ import annotations

import functools
import hashlib
import heapq
import re
import zlib
from array import array
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import small_batches, text_of

BLOCK_DOCS, BLOCK_BYTES, MAX_UNIT, SPACE = 4096, 1 << 24, 60, "▁"
BUCKETS, SUPER = 256, 256  # of units; blocks whose units meet
UNIT = re.compile(f"\n|{SPACE}*[^{SPACE}\n]+|{SPACE}+")


class PieceTable:
    """Pieces of a SentencePiece file: ids, merge order, and byte pieces."""

    def __init__(self, path: str):
        import sentencepiece

        sp = sentencepiece.SentencePieceProcessor(model_file=path)
        self.ids, self.score, self.bytes = {}, {}, [sp.unk_id()] * 256
        self.pieces = [sp.id_to_piece(i) for i in range(sp.get_piece_size())]
        self.byte_of = {}
        for i, p in enumerate(self.pieces):
            if sp.is_byte(i):
                self.bytes[int(p[1:-1], 16)] = i
                self.byte_of[i] = int(p[1:-1], 16)
            elif not (sp.is_control(i) or sp.is_unknown(i) or sp.is_unused(i)):
                self.ids[p], self.score[p] = i, sp.get_score(i)
        self.longest = max(map(len, self.ids))
        #: Neighbouring characters inside some piece; no merge crosses any others.
        self.joints = {p[i : i + 2] for p in self.ids for i in range(len(p) - 1)}

    def rows(self) -> list[tuple[str, float]]:
        """(piece, merge order) of the pieces that a merge makes."""
        return [(p, -s) for p, s in self.score.items() if len(p) > 1]

    def merge(self, unit: str) -> list[int]:
        """Part limits of a unit by best-first merging with a heap, for units of any length."""
        n = len(unit)
        after, before, ends = list(range(1, n + 1)), list(range(-1, n - 1)), [True] * (n + 1)
        heap: list[tuple[float, int, int, int]] = []

        def offer(a: int) -> None:
            if a >= 0 and (m := after[a]) < n and (s := self.score.get(unit[a : after[m]])) is not None:
                heapq.heappush(heap, (-s, a, m, after[m]))

        for a in range(n):
            offer(a)
        while heap:
            _, a, m, b = heapq.heappop(heap)
            if ends[a] and ends[m] and after[a] == m and after[m] == b:
                ends[m] = False
                after[a] = b
                if b < n:
                    before[b] = a
                offer(a)
                offer(before[a])
        return [i for i in range(n + 1) if ends[i]]

    def ids_of(self, unit: str, limits: list[int]) -> list[int]:
        out: list[int] = []
        for a, b in zip(limits, limits[1:], strict=False):
            i = self.ids.get(unit[a:b])
            out += [i] if i is not None else [self.bytes[x] for x in unit[a:b].encode("utf-8", "surrogatepass")]
        return out

    def decode(self, ids: list[int]) -> str:
        """The text of a whole document's ids."""
        return self._joined(ids).replace(SPACE, " ")[1:]

    def _joined(self, ids: list[int]) -> str:
        out = bytearray()
        for i in ids:
            if (x := self.byte_of.get(i)) is not None:
                out.append(x)
            else:
                out += self.pieces[i].encode()
        return out.decode("utf-8", "replace")


@functools.lru_cache
def piece_table(path: str) -> PieceTable:
    return PieceTable(path)


def check_pieces(path: str) -> list[str]:
    """Pieces that the one-pass fold might miss: merging their characters doesn't make them, or a
    piece with an inner space; runs of spaces are left out, as they never enter the lattice."""
    t = piece_table(path)
    return [p for p in t.ids if p.strip(SPACE) and (SPACE in p[1:] or (len(p) > 1 and len(t.merge(p)) != 2))]


def units_of(text: str) -> list[str]:
    if not text:
        return []
    if text[0] == " " or "  " in text or " \n" in text or "\n" in text and "\n " in text or SPACE in text:
        return UNIT.findall(SPACE + text.replace(" ", SPACE))
    # Single spaces between words: the same cut without the pattern.
    cut = (SPACE + text.replace(" ", " " + SPACE)).replace("\n", " \n ").split(" ")
    return [u for u in cut if u] if "\n" in text else cut


def cores(units, joints: set[str]) -> dict[str, str]:
    """Of each regular unit, the part that merging must settle: all of it, or all but a last
    character that no piece joins to the one before it."""
    two = SPACE * 2
    return {u: u if u[-2:] in joints or len(u) < 2 else u[:-1] for u in units if len(u) <= MAX_UNIT and u[:2] != two and u != "\n"}


def lattice(units: DataFrame, path: str, keys: list[str] | None = None, carried: tuple[str, ...] = ()) -> DataFrame:
    """(keys, n, edges) of the units' rows, of up to MAX_UNIT characters: their length and the pieces of two or more characters in
    them, in merge order, each as one number: order << 16 | start << 8 | size.

    `keys` name a unit (by default it is its own name); they go with its edges, so they should be
    small.  Columns `carried` are for rows without a unit, which are kept; so is a unit without edges."""
    spark, t = units.sparkSession, piece_table(path)
    keys = keys or ["unit"]
    # Orders are the ranks of distinct scores, so equal scores stay ties; fixed by the piece file.
    place = {s: i for i, s in enumerate(sorted({s for _, s in t.rows()}))}
    pieces = spark.createDataFrame([("", 0), *((p, place[s] << 16) for p, s in t.rows())], "piece string, code long")
    # All spans of a unit of each length, once; every row has one more, -1, that joins the empty
    # piece and brings no edge.
    spans = [(n, [-1, *(a * 256 + k for a in range(n - 1) for k in range(2, min(t.longest, n - a) + 1))]) for n in range(MAX_UNIT + 1)]
    by_length = spark.createDataFrame(spans, "n int, spans array<int>")
    sized = units.select(*keys, *carried, F.col("unit").alias("own"), F.coalesce(F.char_length("unit"), F.lit(0)).alias("n"))
    own = sized.join(F.broadcast(by_length), "n").select(*keys, *carried, "own", "n", F.explode("spans").alias("span"))
    piece = F.when(F.col("span") < 0, "").otherwise(F.substring(F.col("own"), F.shiftright("span", 8) + 1, F.col("span").bitwiseAND(F.lit(255))))
    found = own.select(*keys, *carried, "n", "span", piece.alias("piece")).join(F.broadcast(pieces), "piece")
    # A task's units fit its memory as objects (a bucket's are bounded), so they need no sorting.
    spark.conf.set("spark.sql.objectHashAggregate.sortBased.fallbackThreshold", "400000")
    edge = F.when(F.col("span") >= 0, F.col("code") + F.col("span"))
    return found.groupBy(*keys, "n").agg(*[F.first(c, ignorenulls=True).alias(c) for c in carried], F.sort_array(F.collect_list(edge)).alias("edges"))


def merged_mask() -> F.Column:
    """Fold of a unit's edges in merge order into the mask of its part limits (bit i: before character i)."""
    one = F.lit(1).cast("long")
    left = lambda x, k: F.call_function("shiftleft", x, k.cast("int"))
    right = lambda x, k: F.call_function("shiftright", x, k.cast("int"))

    def step(mask, e):
        size, start = e.bitwiseAND(F.lit(255)), right(e, F.lit(8)).bitwiseAND(F.lit(255))
        window, ends = right(mask, start).bitwiseAND(left(one, size + 1) - 1), left(one, size) + 1
        inner = left(left(one, size - 1) - 1, start + 1)
        return F.when((window.bitwiseAND(ends) == ends) & (F.bit_count(window) == 3), mask.bitwiseAND(F.bitwise_not(inner))).otherwise(mask)

    return F.aggregate("edges", left(one, F.col("n") + 1) - 1, step)


def viterbi(units: DataFrame, path: str, missing: float = -1e6) -> DataFrame:
    """(unit, score): the greatest sum of piece scores over a unit's lattice, for piece files of
    the unigram kind; a character without a piece scores `missing`.  Single characters are edges too."""
    spark, t = units.sparkSession, piece_table(path)
    pieces = spark.createDataFrame(list(t.score.items()), "piece string, score double")
    n = F.char_length("unit")
    starts = units.filter(n >= 1).select("unit", F.explode(F.sequence(F.lit(0), n - 1)).alias("start"))
    spans = starts.select("unit", "start", F.explode(F.sequence(F.lit(1), F.least(F.lit(t.longest), n - F.col("start")))).alias("size"))
    spans = spans.withColumn("piece", F.substring(F.col("unit"), F.col("start") + 1, F.col("size")))
    found = spans.join(F.broadcast(pieces), "piece", "left").filter((F.col("size") == 1) | F.col("score").isNotNull())
    edge = F.struct((F.col("start") + F.col("size")).alias("end"), "start", F.coalesce("score", F.lit(missing)).alias("score"))
    grouped = found.groupBy("unit").agg(F.collect_list(edge).alias("edges"))

    def step(best, end):
        reach = F.transform(F.filter("edges", lambda e: e["end"] == end), lambda e: F.get(best, e["start"]) + e["score"])
        return F.concat(best, F.array(F.array_max(reach)))

    return grouped.select("unit", F.aggregate(F.sequence(F.lit(1), F.char_length("unit")), F.array(F.lit(0.0)), step, lambda best: F.element_at(best, -1)).alias("score"))


def _pack(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """The documents of a batch by block, compressed together."""
    import zstandard

    press = zstandard.ZstdCompressor(level=4)
    for b in batches:
        of: dict[int, list[int]] = {}
        for i, k in enumerate(b.column(0).to_pylist()):
            of.setdefault(k, []).append(i)
        texts = [t.encode("utf-8", "surrogatepass") for t in b.column(2).to_pylist()]
        rows = [(k, b.column(1).take(pa.array(i)), [len(texts[j]) for j in i], press.compress(b"".join(texts[j] for j in i))) for k, i in of.items()]
        yield pa.RecordBatch.from_arrays(
            [pa.array([r[0] for r in rows], pa.int32()), pa.array([r[1].to_pylist() for r in rows], pa.list_(b.column(1).type)), pa.array([r[2] for r in rows], pa.list_(pa.int32())), pa.array([r[3] for r in rows], pa.binary())],
            ["block", "ids", "sizes", "packed"],
        )


def _unpacked(group: pa.Table) -> Iterator[tuple[list, list[str]]]:
    import zstandard

    open_ = zstandard.ZstdDecompressor()
    for ids, sizes, packed in zip(group.column("ids"), group.column("sizes"), group.column("packed"), strict=True):
        raw, at, texts = open_.decompress(packed.as_py(), max_output_size=sum(sizes.as_py()) or 1), 0, []
        for n in sizes.as_py():
            texts.append(raw[at : at + n].decode("utf-8", "surrogatepass"))
            at += n
        yield ids.as_py(), texts


def _by_bucket(units: set[str]) -> list[list[str]]:
    """Units sorted within buckets."""
    out: list[list[str]] = [[] for _ in range(BUCKETS)]
    crc = zlib.crc32
    for u in units:
        out[crc(u.encode("utf-8", "surrogatepass")) % BUCKETS].append(u)
    for part in out:
        part.sort()
    return out


def _settle(known, t: PieceTable, units: list[str], masks: np.ndarray) -> None:
    """Puts the id bytes of units with given masks into `known`, all at once.

    Parts that are pieces are the unit's own characters, so they join to it; only units with a
    character that has no piece are looked at one by one."""
    rows, limits = np.nonzero(np.unpackbits(masks.view(np.uint8).reshape(len(masks), 8), axis=1, bitorder="little"))
    inner = np.flatnonzero(rows[1:] == rows[:-1])
    parts = [units[r][a:b] for r, a, b in zip(rows[inner].tolist(), limits[inner].tolist(), limits[inner + 1].tolist(), strict=True)]
    get = t.ids.get
    ids = np.array([get(p, -1) for p in parts], np.int32)
    ends = 4 * np.cumsum(np.bincount(rows[inner], minlength=len(units)))
    raw, a = ids.tobytes(), 0
    for unit, b in zip(units, ends.tolist(), strict=True):
        known[unit] = raw[a:b]
        a = b
    for r in np.unique(rows[inner][ids < 0]).tolist():
        known.add(units[r], limits[rows == r].tolist())


def encode(docs: DataFrame, path: str, keep_ids: bool = False, block_docs: int = BLOCK_DOCS) -> DataFrame:
    """One row per document: pieces, bytes written as byte pieces, the digest of the ids (32-bit
    little-endian), whether decoding gives the text back, and the ids themselves if kept.

    Between blocks and units only packed lists move: a block sends each bucket its sorted units,
    and gets back their masks in that order.  SUPER blocks form a unit's largest neighbourhood, so
    a bucket's group stays bounded however many documents there are."""
    spark = docs.sparkSession
    small_batches(spark)
    sizes = docs.agg(F.count("*").alias("n"), F.coalesce(F.sum(F.octet_length("text")), F.lit(0)).alias("b")).first()
    blocks = max(1, -(-sizes.n // block_docs), -(-sizes.b // BLOCK_BYTES))
    kind = docs.schema["doc_id"].dataType.simpleString()
    keyed = docs.select(F.pmod(F.xxhash64("doc_id", "text"), F.lit(blocks)).cast("int").alias("block"), "doc_id", text_of().alias("p_text"))
    packed = keyed.mapInArrow(_pack, f"block int, ids array<{kind}>, sizes array<int>, packed binary").repartition("block")

    def emit(group: pa.Table) -> pa.Table:
        import zstandard

        press = zstandard.ZstdCompressor(level=9)
        block = group.column("block")[0].as_py()
        found: set[str] = set()
        for _, texts in _unpacked(group):
            for t in texts:
                found.update(units_of(t))
        parts = _by_bucket(set(cores(found, piece_table(path).joints).values()))
        full = [i for i, p in enumerate(parts) if p]
        lists = [press.compress("\n".join(parts[i]).encode("utf-8", "surrogatepass")) for i in full]
        return pa.table({"home": pa.array([block // SUPER * BUCKETS + i for i in full], pa.int32()), "block": pa.array([block] * len(full), pa.int32()), "units": pa.array(lists, pa.binary())})

    def meet(group: pa.Table) -> pa.Table:
        """Distinct units of a bucket, numbered, and a row without a unit that says where each is
        wanted: packed numbers block << 32 | place in the block's list, by unit number."""
        import zstandard

        open_, wanted = zstandard.ZstdDecompressor(), {}
        for block, packed in zip(group.column("block").to_pylist(), group.column("units").to_pylist(), strict=True):
            for at, unit in enumerate(open_.decompressobj().decompress(packed).decode("utf-8", "surrogatepass").split("\n")):
                wanted.setdefault(unit, array("q")).append(block << 32 | at)
        home, n = group.column("home")[0].as_py(), len(wanted)
        sizes = np.array([len(x) for x in wanted.values()], np.int32)
        flat = b"".join(x.tobytes() for x in wanted.values())
        said = zstandard.ZstdCompressor(level=4).compress(np.int32(n).tobytes() + sizes.tobytes() + flat)
        return pa.table({"home": pa.array([home] * (n + 1), pa.int32()), "number": pa.array(range(-1, n), pa.int32()), "unit": pa.array([None, *wanted], pa.string()), "places": pa.array([said] + [None] * n, pa.binary())})

    def back(group: pa.Table) -> pa.Table:
        """The masks of a bucket's units, packed for each block in the order of its list."""
        import zstandard

        number = group.column("number").to_numpy()
        said = group.slice(int(np.flatnonzero(number < 0)[0]), 1)
        raw = zstandard.ZstdDecompressor().decompressobj().decompress(said.column("places")[0].as_py())
        n = int(np.frombuffer(raw, np.int32, 1)[0])
        sizes, places = np.frombuffer(raw, np.int32, n, 4), np.frombuffer(raw[4 + 4 * n :], np.int64)
        of = np.zeros(n, np.int64)
        of[number[number >= 0]] = group.column("mask").fill_null(0).to_numpy()[number >= 0]
        order = np.argsort(places)
        places, masks = places[order], np.repeat(of, sizes)[order]
        block = places >> 32
        cuts = np.flatnonzero(np.diff(block)) + 1
        firsts, press = block[np.r_[0, cuts]], zstandard.ZstdCompressor(level=4)
        return pa.table({"block": pa.array(firsts.astype(np.int32)), "home": pa.array([said.column("home")[0].as_py()] * len(firsts), pa.int32()), "masks": pa.array([press.compress(m.tobytes()) for m in np.split(masks, cuts)], pa.binary())})

    lists = packed.groupBy("block").applyInArrow(emit, "home int, block int, units binary").repartition("home")
    # By home again, as Spark can't know that it still is: the grouping below then needs no exchange.
    met = lists.groupBy("home").applyInArrow(meet, "home int, number int, unit string, places binary").repartition("home")
    masked = lattice(met, path, ["home", "number"], ("places",)).select("home", "number", "places", merged_mask().alias("mask"))
    settled = masked.groupBy("home").applyInArrow(back, "block int, home int, masks binary")

    def join(key, left: pa.Table, right: pa.Table) -> pa.Table:
        import zstandard

        t, open_ = piece_table(path), zstandard.ZstdDecompressor()
        wrong: set[str] = set()

        class Table(dict):
            def __missing__(self, unit: str) -> bytes:
                return self.add(unit, t.merge(unit))

            def add(self, unit: str, limits: list[int]) -> bytes:
                ids = t.ids_of(unit, limits)
                if t._joined(ids) != unit:
                    wrong.add(unit)
                self[unit] = raw = array("i", ids).tobytes()
                return raw

        # Units by number of first appearance; documents as arrays of numbers.
        number: dict[str, int] = {}
        held = []
        for ids, texts in _unpacked(left):
            for i, text in zip(ids, texts, strict=True):
                held.append((i, array("I", [number.setdefault(u, len(number)) for u in units_of(text)])))
        known = Table()
        core = cores(number, t.joints)
        parts = _by_bucket(set(core.values()))
        for home, packed in zip(right.column("home").to_pylist(), right.column("masks").to_pylist(), strict=True):
            _settle(known, t, parts[home % BUCKETS], np.frombuffer(open_.decompressobj().decompress(packed), np.int64))
        del parts, right
        table = [known[u] if (c := core.get(u, u)) is u or c == u else known[c] + known[u[-1]] for u in number]
        bad = {i for u, i in number.items() if u in wrong or (core.get(u, u) in wrong)}
        del number, core, known
        low, high = min(t.byte_of, default=0), max(t.byte_of, default=-1)
        names = ["doc_id", "n_pieces", "n_bytes_pieces", "ids_sha256", "round_trip"] + ["ids"] * keep_ids
        cols: list[list] = [[] for _ in names]
        for i, found in held:
            raw = b"".join([table[k] for k in found])
            x = np.frombuffer(raw, np.int32)
            row = [i, len(x), int(((x >= low) & (x <= high)).sum()), hashlib.sha256(raw).hexdigest(), not bad or bad.isdisjoint(found)]
            for col, v in zip(cols, [*row, raw], strict=False):
                col.append(v)
        kinds = pa.int64(), pa.int64(), pa.string(), pa.bool_()
        arrays = [pa.array(cols[0], left.schema.field("ids").type.value_type), *(pa.array(c, k) for c, k in zip(cols[1:5], kinds, strict=True))]
        if keep_ids:
            ends = np.cumsum([0, *(len(raw) // 4 for raw in cols[5])], dtype=np.int32)
            arrays.append(pa.ListArray.from_arrays(pa.array(ends), pa.array(np.frombuffer(b"".join(cols[5]), np.int32))))
        return pa.Table.from_arrays(arrays, names)

    schema = f"doc_id {kind}, n_pieces long, n_bytes_pieces long, ids_sha256 string, round_trip boolean" + ", ids array<int>" * keep_ids
    return packed.groupBy("block").cogroup(settled.groupBy("block")).applyInArrow(join, schema)


def decode(encoded: DataFrame, path: str, column: str = "ids") -> DataFrame:
    """(doc_id, text) of encoded documents."""
    kind = encoded.schema["doc_id"].dataType.simpleString()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        t = piece_table(path)
        for b in batches:
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array([t.decode(x) for x in b.column(1).to_pylist()], pa.string())], ["doc_id", "text"])

    return encoded.select("doc_id", column).mapInArrow(run, f"doc_id {kind}, text string")

