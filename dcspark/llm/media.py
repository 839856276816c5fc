"""Texts as PNG media columns: written, read back with checksum tests, unfiltered and hashed.

A text's UTF-8 bytes, filled with zero bytes to a positive multiple of 64, are the 8-bit grey
samples of an image 64 wide.  The picture is a standard PNG: signature, IHDR, IDAT (zlib), IEND,
each chunk with its CRC; every row takes that of the five filters whose result has the least sum of
absolute values, ties to the lower type.  Reading tests every CRC, inflates, and undoes the filters
with numpy: along diagonals, on which no sample needs another, and over many pictures at once.
The hash takes the signs of the low frequencies of a 32 x 32 cosine transform.

Defined cases: a null or empty text is 64 zero bytes; repeated rows give equal rows; an empty
table gives an empty table; extra columns are not read.  A damaged picture raises ValueError.
"""

from __future__ import annotations

import hashlib
import struct
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from .common import small_batches, text_of

WIDTH, SIDE, LOW, LEVEL = 64, 32, 8, 6
AT_ONCE = 1 << 20  # samples filtered or unfiltered at once; one larger picture is taken alone
SIGNATURE = b"\x89PNG\r\n\x1a\n"

_k = np.arange(SIDE)
#: Rows 0..LOW of the orthogonal cosine transform.
DCT = np.cos(np.pi * (2 * _k[None, :] + 1) * _k[: LOW + 1, None] / (2 * SIDE))


def _chunk(kind: bytes, body: bytes) -> bytes:
    return struct.pack(">I", len(body)) + kind + body + struct.pack(">I", zlib.crc32(body, zlib.crc32(kind)))


def _paeth(left: np.ndarray, up: np.ndarray, corner: np.ndarray) -> np.ndarray:
    """The neighbour nearest to left + up - corner, ties in that order."""
    a, b = np.abs(up - corner), np.abs(left - corner)
    c = np.abs(left + up - 2 * corner)
    return np.where((a <= b) & (a <= c), left, np.where(b <= c, up, corner))


def filtered(samples: np.ndarray, first: np.ndarray) -> np.ndarray:
    """(height, width + 1) rows, each under its best filter; `first` marks the top rows of pictures."""
    x = samples.astype(np.int16)
    left, up, corner = np.zeros((3, *x.shape), np.int16)
    left[:, 1:] = x[:, :-1]
    up[1:] = x[:-1]
    up[first] = 0
    corner[:, 1:] = up[:, :-1]
    tries = np.stack([x, x - left, x - up, x - ((left + up) >> 1), x - _paeth(left, up, corner)]).astype(np.uint8)
    kinds = np.minimum(tries, -tries).sum(2, dtype=np.int64).argmin(0)
    rows = np.empty((len(x), x.shape[1] + 1), np.uint8)
    rows[:, 0] = kinds
    rows[:, 1:] = tries[kinds, np.arange(len(x))]
    return rows


def _picture(rows: np.ndarray, level: int = LEVEL) -> bytes:
    head = struct.pack(">IIBBBBB", rows.shape[1] - 1, len(rows), 8, 0, 0, 0, 0)
    return SIGNATURE + _chunk(b"IHDR", head) + _chunk(b"IDAT", zlib.compress(rows.tobytes(), level)) + _chunk(b"IEND", b"")


def png_encode(samples: np.ndarray, filter_type: int | None = 0, level: int = LEVEL) -> bytes:
    """A grey 8-bit PNG of a (height, width) array; filter types 0 (none), 1 (left) and 2 (up), or
    None for the best of all five in each row."""
    if filter_type is None:
        first = np.zeros(len(samples), bool)
        first[:1] = True
        return _picture(filtered(samples, first), level)
    height, width = samples.shape
    rows = np.empty((height, width + 1), np.uint8)
    rows[:, 0] = filter_type
    rows[:, 1:] = samples
    if filter_type == 1:
        rows[:, 2:] -= samples[:, :-1]
    elif filter_type == 2:
        rows[1:, 1:] -= samples[:-1]
    elif filter_type:
        raise ValueError(f"cannot write filter type {filter_type}")
    return _picture(rows, level)


def unfiltered(pictures: list[np.ndarray]) -> list[np.ndarray]:
    """The samples of pictures of one width, from their rows with filter types.

    Every picture stands in a margin of zeros; sample (y, x) needs (y, x-1), (y-1, x) and
    (y-1, x-1) only, so all samples with one y + x, of all pictures, are taken together."""
    if any(len(p) and p[:, 0].max() > 4 for p in pictures):
        raise ValueError("unknown filter type")
    order = sorted((i for i, p in enumerate(pictures) if len(p)), key=lambda i: -len(pictures[i]))
    out: list[np.ndarray] = [p[:, 1:] for p in pictures]
    if not order or not any(pictures[i][:, 0].any() for i in order):
        return out
    width = out[order[0]].shape[1]
    height = np.array([len(pictures[i]) for i in order])
    line = width + 1
    base = np.concatenate([[0], np.cumsum((height + 1) * line)])
    flat = np.zeros(base[-1], np.int16)
    for i, a, b in zip(order, base[:-1], base[1:], strict=True):
        flat[a:b].reshape(-1, line)[1:, 1:] = out[i]
    kinds = np.concatenate([pictures[i][:, 0] for i in order])
    tops = np.concatenate([[0], np.cumsum(height)[:-1]])
    for d in range(int(height[0]) + width - 1):
        some = int(np.searchsorted(-(height + width - 1), -d))  # pictures that reach the diagonal
        x = np.arange(max(0, d - int(height[0]) + 1), min(width - 1, d) + 1)
        y = d - x
        inside = y < height[:some, None]
        kind = kinds[(tops[:some, None] + y)[inside]]
        at = (base[:some, None] + (y + 1) * line + x + 1)[inside]
        at, kind = at[kind > 0], kind[kind > 0]
        if len(at):
            left, up, corner = flat[at - 1], flat[at - line], flat[at - line - 1]
            guess = np.choose(kind - 1, (left, up, (left + up) >> 1, _paeth(left, up, corner)))
            flat[at] = (flat[at] + guess) & 255
    for i, a, b in zip(order, base[:-1], base[1:], strict=True):
        out[i] = flat[a:b].reshape(-1, line)[1:, 1:].astype(np.uint8)
    return out


def _unfilter(rows: np.ndarray) -> np.ndarray:
    return unfiltered([rows])[0]


def png_decode(media: bytes) -> np.ndarray:
    """The samples of a grey 8-bit PNG without interlacing."""
    return _unfilter(png_rows(media))


def png_rows(media: bytes) -> np.ndarray:
    """The inflated rows with their filter types, after all checksum tests."""
    if media[:8] != SIGNATURE:
        raise ValueError("not a PNG")
    at, head, data, ended = 8, None, [], False
    while at < len(media) and not ended:
        (size,), kind = struct.unpack(">I", media[at : at + 4]), media[at + 4 : at + 8]
        body, crc = media[at + 8 : at + 8 + size], media[at + 8 + size : at + 12 + size]
        if len(crc) < 4 or struct.unpack(">I", crc)[0] != zlib.crc32(body, zlib.crc32(kind)):
            raise ValueError(f"checksum of chunk {kind!r} fails")
        if kind == b"IHDR":
            head = struct.unpack(">IIBBBBB", body)
        elif kind == b"IDAT":
            data.append(body)
        ended = kind == b"IEND"
        at += 12 + size
    if head is None or not ended or head[2:] != (8, 0, 0, 0, 0):
        raise ValueError("not a whole grey 8-bit PNG")
    width, height = head[:2]
    rows = np.frombuffer(zlib.decompress(b"".join(data)), np.uint8)
    if rows.size != height * (width + 1):
        raise ValueError("sample count differs from the header")
    return rows.reshape(height, width + 1)


def _shrunk(samples: np.ndarray) -> np.ndarray:
    """SIDE x SIDE means of blocks; short axes are repeated first."""
    out = samples.astype(np.float64)
    for axis in (0, 1):
        n = out.shape[axis]
        if n < SIDE:
            out, n = np.repeat(out, -(-SIDE // n), axis), n * -(-SIDE // n)
        at = (np.arange(SIDE + 1) * n) // SIDE
        shape = [1, 1]
        shape[axis] = SIDE
        out = np.add.reduceat(out, at[:-1], axis) / np.diff(at).reshape(shape)
    return out


def dct_hash(samples: np.ndarray) -> str:
    """64 bits as 16 hex digits: which of the low frequencies 1..8 x 1..8 exceed their median."""
    low = (DCT @ _shrunk(samples) @ DCT.T)[1:, 1:]
    return np.packbits(low > np.median(low)).tobytes().hex()


def encode_texts(texts: list[str]) -> list[bytes]:
    """The pictures of texts, filtered together."""
    raw = [t.encode("utf-8", "surrogatepass") for t in texts]
    full = [r + bytes((-len(r)) % WIDTH or (0 if r else WIDTH)) for r in raw]
    ends = np.cumsum([0, *(len(f) // WIDTH for f in full)])
    first = np.zeros(ends[-1], bool)
    first[ends[:-1]] = True
    rows = filtered(np.frombuffer(b"".join(full), np.uint8).reshape(-1, WIDTH), first)
    return [_picture(rows[a:b]) for a, b in zip(ends[:-1], ends[1:], strict=True)]


def encode_text(text: str) -> bytes:
    return encode_texts([text])[0]


_FIELDS = "n_bytes long, payload_bytes long, payload_sha256 string, tail_crc32 long, media_bytes long, media_sha256 string, feature string"


def _parts(texts: list[str]) -> Iterator[list[str]]:
    some, held = [], 0
    for t in texts:
        some.append(t)
        held += len(t) + WIDTH
        if held >= AT_ONCE:
            yield some
            some, held = [], 0
    if some:
        yield some


def _rows(texts: list[str], keep: bool) -> Iterator[tuple]:
    sha = hashlib.sha256
    for some in _parts(texts):
        pictures = encode_texts(some)
        for text, media, samples in zip(some, pictures, unfiltered([png_rows(m) for m in pictures]), strict=True):
            payload = samples.tobytes()
            out = (len(text.encode("utf-8", "surrogatepass")), len(payload), sha(payload).hexdigest(), zlib.crc32(payload[-WIDTH:]), len(media), sha(media).hexdigest(), dct_hash(samples))
            yield (*out, media) if keep else out


def media_features(docs: DataFrame, key: str = "doc_id", keep_media: bool = False) -> DataFrame:
    """One row per document with the figures of its picture, and the picture itself if kept."""
    small_batches(docs.sparkSession)
    names = [x.split()[0] for x in _FIELDS.split(", ")] + ["media"] * keep_media
    schema = f"`{key}` {docs.schema[key].dataType.simpleString()}, {_FIELDS}" + ", media binary" * keep_media

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        types = {n: pa.int64() if n in ("n_bytes", "payload_bytes", "tail_crc32", "media_bytes") else pa.binary() if n == "media" else pa.string() for n in names}
        for b in batches:
            # In parts, so that the pictures of a batch of long texts are never held all at once.
            at = 0
            for part in _parts(b.column(1).to_pylist()):
                cols = list(zip(*_rows(part, keep_media), strict=True))
                yield pa.RecordBatch.from_arrays([b.column(0).slice(at, len(part)), *(pa.array(c, types[n]) for c, n in zip(cols, names, strict=True))], [key, *names])
                at += len(part)

    return docs.select(key, text_of().alias("m_text")).mapInArrow(run, schema)
