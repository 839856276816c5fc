"""Secrets in texts: three patterns, and guess costs of values in credential contexts.

The guess cost of a value is the cheapest segmentation into dictionary words, dates, repeats,
keyboard walks, sequences and brute-force spans, found by dynamic programming over its characters,
with every part of a longer walk, sequence or repeat as a span of its own; a value
that would take `MIN_LOG10` decimal digits of guesses or more is a secret.  Values are taken from
the assignment pattern, and from its names and a wider list of credential names with all printable
characters up to the closing quote or white space.  Texts are scanned whole.

Defined cases: a null text counts as empty; without spans the digest is that of the empty string;
equal starts are ordered by kind as listed; repeated rows give equal rows; an empty table gives
an empty table; extra columns are not read by `scan` and are all returned by `redact`.
"""

from __future__ import annotations

import functools
import hashlib
import json
import math
import re
from collections.abc import Iterator
from pathlib import Path

import pyarrow as pa
from pyspark.sql import DataFrame

from .common import small_batches, text_of

KINDS = ("assign", "access", "hex", "guess")
MIN_LOG10 = 8.0


def _either_case(word: str) -> str:
    return "".join(f"[{c.upper()}{c}]" if c.isalpha() else c for c in word)


#: Names in either case of the ASCII letters only; `_?` stays as it is.
BASE = "|".join(map(_either_case, ("password", "passwd", "secret", "token", "api_?key")))
ASSIGN = re.compile(f"(?:{BASE})" + r"""["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""")
ACCESS = re.compile("AKIA[A-Z0-9]+")
HEX = re.compile("[0-9a-f]{32,}")  # as runs of 32 or more: a shorter run has no part of 32
#: The value is in one of three groups: within double quotes, within single ones, or bare.
WIDER = re.compile(
    f"(?:{BASE}|(?<![A-Za-z0-9])(?:" + "|".join(map(_either_case, ("pwd", "pass", "passphrase", "passcode", "credentials?", "auth", "bearer", "private_?key", "access_?key", "client_?key")))
    + r"""))["']?\x20*[:=]\x20*(?:"+((?:\\[!-~]|[!#-~]){8,})|'+((?:\\[!-~]|[!-&(-~]){8,})|([!#-&(-~][!-~]{7,}))"""
)

# -- guess costs -------------------------------------------------------------------------------

#: Frequent passwords, the commonest first (fixed values).
PASSWORDS = (
    "123456 password 12345678 qwerty 123456789 12345 1234 111111 1234567 dragon 123123 baseball abc123 football monkey letmein "
    "696969 shadow master 666666 qwertyuiop 123321 mustang 1234567890 michael 654321 superman 1qaz2wsx 7777777 121212 000000 "
    "qazwsx 123qwe killer trustno1 jordan jennifer zxcvbnm asdfgh hunter buster soccer harley batman andrew tigger sunshine "
    "iloveyou 2000 charlie robert thomas hockey ranger daniel starwars klaster 112233 george computer michelle jessica pepper "
    "1111 zxcvbn 555555 11111111 131313 freedom 777777 pass maggie 159753 aaaaaa ginger princess joshua cheese amanda summer love "
    "ashley nicole chelsea biteme matthew access yankees 987654321 dallas austin thunder taylor matrix secret admin welcome "
    "changeme example default test guest root user login token"
).split()
ROWS = ("1234567890-=", "qwertyuiop[]", "asdfghjkl;'", "zxcvbnm,./")
LEET = str.maketrans("401357@$", "aoiestas")
SEGMENT = math.log10(2)  # paid for each segment, so that splitting isn't free
#: At every place, since dates may overlap.
DATES = (re.compile(r"(?=((?:19|20)\d\d([-_./]?)(?:0[1-9]|1[0-2])\2(?:0[1-9]|[12]\d|3[01])))"), re.compile(r"(?=((?:0[1-9]|[12]\d|3[01])([-_./]?)(?:0[1-9]|1[0-2])\2(?:19|20)\d\d))"))
YEAR = re.compile(r"(?=((?:19|20)\d\d))")
DATE_COST, YEAR_COST = math.log10(365 * 120), math.log10(120)
WALK, SEQUENCE, TURN = 47, 26, 0.6


@functools.lru_cache
def ranks(path: str | None = None) -> dict[str, int]:
    """Word ranks: the list above, then the vocabulary of a public tokenizer in its own order.

    The path names a vocabulary with word ends (`</w>`); its size is fixed by the file."""
    words = list(PASSWORDS)
    if path:
        vocab = json.loads(Path(path).read_text())["model"]["vocab"]
        words += [w[:-4] for w, _ in sorted(vocab.items(), key=lambda x: x[1]) if w.endswith("</w>") and len(w) > 6 and w[:-4].isalnum()]
    out: dict[str, int] = {}
    for w in words:
        out.setdefault(w, len(out) + 1)
    return out


@functools.lru_cache
def _near() -> dict[str, str]:
    """Keys that touch on a keyboard of four staggered rows."""
    place = {c: (y, x) for y, row in enumerate(ROWS) for x, c in enumerate(row)}
    touch = {(0, -1), (0, 1), (1, -1), (1, 0), (-1, 0), (-1, 1)}
    return {a: "".join(b for b, (v, u) in place.items() if (v - y, u - x) in touch) for a, (y, x) in place.items()}


@functools.lru_cache
def _same_row() -> dict[tuple[str, str], int]:
    return {(row[i], row[i + d]): d for row in ROWS for i in range(len(row)) for d in (1, -1) if 0 <= i + d < len(row)}


def _walks(low: str) -> Iterator[tuple[int, int]]:
    """Maximal keyboard walks of three keys or more."""
    near, n, a = _near(), len(low), 0
    while a < n - 2:
        b = a
        while b + 1 < n and low[b + 1] in near.get(low[b], ""):
            b += 1
        if b - a >= 2:
            yield a, b + 1
        a = max(b, a + 1)


def _sequences(low: str) -> Iterator[tuple[int, int]]:
    """Maximal stretches of letters or digits that go up or down by one."""
    n = len(low)
    for step in (1, -1):
        a = 0
        while a < n - 2:
            b = a
            while b + 1 < n and ord(low[b + 1]) - ord(low[b]) == step and low[b].isalnum():
                b += 1
            if b - a >= 2:
                yield a, b + 1
            a = max(b, a + 1)


def _runs(low: str) -> Iterator[tuple[int, int]]:
    """Maximal keyboard walks and sequences."""
    yield from _walks(low)
    yield from _sequences(low)


def _turns(low: str, a: int, b: int) -> list[int]:
    """For a walk from a to b, how often its direction has changed up to each of its steps."""
    steps = [_same_row().get((low[i], low[i + 1]), 0) for i in range(a, b - 1)]
    out = [0]
    for last, step in zip(steps, steps[1:], strict=False):
        out.append(out[-1] + (step != last))
    return out


def _repeats(text: str) -> Iterator[tuple[int, int, int]]:
    """Maximal stretches (start, end, period) in which every character is that of a period before:
    two whole blocks of up to 8 characters or more, three of a single one."""
    n = len(text)
    for p in range(1, min(8, n // 2) + 1):
        a = 0
        while a + p < n:
            b = a + p
            while b < n and text[b] == text[b - p]:
                b += 1
            if b - a >= max(3, 2 * p):
                yield a, b, p
            a = max(a + 1, b - p + 1)


class _Edges:
    """The edges into each place of a stretch, from every start that is a multiple of `period`
    before it: best[a] + lead(a) + log10(scale * (b - a) / period) + tail(b).

    The logarithm grows the slower the longer the edge is, so a start that an earlier one
    undercuts at some place is undercut at every later one, and need not be looked at again."""

    def __init__(self, start: int, end: int, least: int, period: int, scale: float, lead, tail):
        self.start, self.end, self.least, self.period = start, end, least, period
        self.scale, self.lead, self.tail = scale / period, lead, tail
        self.open: list[list[tuple[float, int]]] = [[] for _ in range(period)]

    def into(self, b: int, best: list[float]) -> float:
        a = b - self.least
        held = self.open[b % self.period]
        if a >= self.start:
            held.append((best[a] + self.lead(a), a))
        found, kept = math.inf, []
        for base, a in held:  # the earliest first; only cheaper ones after it stay
            cost = base + math.log10(self.scale * (b - a))
            if cost < found:
                found = cost
                kept.append((base, a))
        self.open[b % self.period] = kept
        return found + self.tail(b)


def log10_guesses(value: str, words: dict[str, int]) -> float:
    """The least cost, in decimal digits, of a segmentation of the value."""
    return _cost(value, words, max(map(len, words), default=0))


def word_cost(some: str, words: dict[str, int]) -> float | None:
    """Cost of a dictionary word, its letters' case and digits for letters included."""
    low = some.lower()
    rank = words.get(low)
    if rank is None and (rank := words.get(low.translate(LEET))) is not None:
        rank *= 4
    if rank is None:
        return None
    return math.log10(rank + 1) + (0.0 if some.islower() or not some.isalpha() else 0.3 if some.istitle() or some.isupper() else 0.3 * len(some))


def _stretches(value: str, low: str, words: dict[str, int], longest: int, inside: bool) -> list[_Edges]:
    none = lambda _: 0.0
    out = []
    for a, b in _walks(low):
        turns = _turns(low, a, b)
        out.append(_Edges(a, b, 3, 1, WALK, lambda x, a=a, t=turns: -TURN * t[x - a], lambda y, a=a, t=turns: TURN * (1 + t[y - a - 2])))
    out += [_Edges(a, b, 3, 1, SEQUENCE, none, none) for a, b in _sequences(low)]
    if not inside:
        for a, b, p in _repeats(value):
            blocks = [_cost(value[x : x + p], words, longest, True) for x in range(a, a + p)]
            out.append(_Edges(a, b, max(3, 2 * p), p, 1, lambda x, a=a, p=p, c=blocks: c[(x - a) % p], none))
    return out


def _cost(value: str, words: dict[str, int], longest: int, inside: bool = False) -> float:
    n, low = len(value), value.lower()
    if len(low) != n:  # a letter whose small form has two characters
        low = "".join(c.lower() if len(c.lower()) == 1 else c for c in value)
    plain = low.translate(LEET)
    ends: dict[int, list[tuple[int, float]]] = {}
    for pattern, cost in ((DATES[0], DATE_COST), (DATES[1], DATE_COST), (YEAR, YEAR_COST)):
        for m in pattern.finditer(value):
            ends.setdefault(m.end(1), []).append((m.start(1), cost))
    waiting = sorted(_stretches(value, low, words, longest, inside), key=lambda s: -s.start)
    active: list[_Edges] = []
    best, brute = [0.0] * (n + 1), [math.inf] * (n + 1)
    for b in range(1, n + 1):
        brute[b] = min(brute[b - 1], best[b - 1] + SEGMENT) + 1.0  # ten guesses a character
        found = brute[b]
        for a in range(max(0, b - longest), b - 2):
            if low[a:b] in words or plain[a:b] in words:
                found = min(found, best[a] + SEGMENT + word_cost(value[a:b], words))
        for a, cost in ends.get(b, ()):
            found = min(found, best[a] + SEGMENT + cost)
        while waiting and waiting[-1].start < b:
            active.append(waiting.pop())
        if active:
            active = [s for s in active if s.end >= b]
            for s in active:
                if b - s.start >= s.least:
                    found = min(found, SEGMENT + s.into(b, best))
        best[b] = found
    return best[n]


# -- scanning ----------------------------------------------------------------------------------


def find(text: str, words: dict[str, int], min_log10: float = MIN_LOG10) -> list[tuple[int, int, str, int, float]]:
    """(start, end, kind, start of the secret itself, cost) by start and kind."""
    out = []
    guesses: dict[int, tuple[int, float]] = {}  # by start; a longer value stands for a shorter one
    if ":" in text or "=" in text:
        for m in ASSIGN.finditer(text):
            if len(m[1]) >= 8:
                out.append((m.start(), m.end(), "assign", m.start(1), 0.0))
                if (cost := log10_guesses(m[1], words)) >= min_log10:
                    guesses[m.start(1)] = m.end(1), cost
        for m in WIDER.finditer(text):
            value, at = m[m.lastindex], m.start(m.lastindex)
            if m.lastindex == 3 or not text.startswith(text[at - 1], m.end()):  # no closing quote
                value = value.rstrip("\"',.;)")
            if len(value) >= 8 and (cost := log10_guesses(value, words)) >= min_log10:
                guesses[at] = max((at + len(value), cost), guesses.get(at, (0, 0.0)))
    out += [(a, b, "guess", a, cost) for a, (b, cost) in guesses.items()]
    if "AKIA" in text:
        out += [(m.start(), m.end(), "access", m.start(), 0.0) for m in ACCESS.finditer(text) if len(m[0]) >= 16]
    out += [(m.start(), m.end(), "hex", m.start(), 0.0) for m in HEX.finditer(text)]
    return sorted(set(out), key=lambda x: (x[0], KINDS.index(x[2]), x[1]))


def scan(docs: DataFrame, vocabulary: str | None = None, min_log10: float = MIN_LOG10) -> DataFrame:
    """One row per document: counts by kind, the digest of the base spans, and all spans."""
    small_batches(docs.sparkSession)
    schema = f"doc_id {docs.schema['doc_id'].dataType.simpleString()}, n_assign long, n_access long, n_hex long, n_guess long, base_sha256 string, spans string, log10_guesses double"
    names = [x.split()[0] for x in schema.split(", ")]
    types = [pa.int64()] * 4 + [pa.string()] * 2 + [pa.float64()]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        words = ranks(vocabulary)
        for b in batches:
            rows = []
            for text in b.column(1).to_pylist():
                spans = find(text, words, min_log10)
                said = [(k, f"{k}:{s}:{e}") for s, e, k, *_ in spans]
                base = ",".join(x for k, x in said if k != "guess")
                kinds = [k for k, _ in said]
                rows.append((*map(kinds.count, KINDS), hashlib.sha256(base.encode()).hexdigest(), ",".join(x for _, x in said), max((x[4] for x in spans), default=0.0)))
            cols = zip(*rows, strict=True) if rows else [[]] * 7
            yield pa.RecordBatch.from_arrays([b.column(0), *(pa.array(c, t) for c, t in zip(cols, types, strict=True))], names)

    return docs.select("doc_id", text_of().alias("s_text")).mapInArrow(run, schema)


def blank(text: str, words: dict[str, int], min_log10: float = MIN_LOG10, mark: str = "[SECRET]") -> str:
    """The text with each secret replaced; overlapping ones by one mark, credential names stay."""
    out, at = [], 0
    for a, b in sorted((x[3], x[1]) for x in find(text, words, min_log10)):
        if a >= at:
            out += [text[at:a], mark]
        at = max(at, b)
    return "".join([*out, text[at:]])


def redact(docs: DataFrame, vocabulary: str | None = None, min_log10: float = MIN_LOG10) -> DataFrame:
    """The documents with secrets replaced in `text` (and `n_chars` set anew where it exists)."""
    small_batches(docs.sparkSession)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        words = ranks(vocabulary)
        for b in batches:
            at = b.schema.get_field_index("text")
            texts = [t and blank(t, words, min_log10) for t in b.column(at).to_pylist()]
            b = b.set_column(at, b.schema.field(at), pa.array(texts, b.schema.field(at).type))
            if (at := b.schema.get_field_index("n_chars")) >= 0:
                b = b.set_column(at, b.schema.field(at), pa.array([None if t is None else len(t) for t in texts], b.schema.field(at).type))
            yield b

    return docs.mapInArrow(run, docs.schema)
