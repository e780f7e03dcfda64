"""Vectorised text kernels shared by the text operators: tokens, spans and rolling hashes over Arrow batches.

Everything here works on the UTF-8 bytes of a slice of documents at once, so the cost per word is a few numpy
passes rather than a Python step.  A slice is cut by bytes (``slices``), never by truncating a text: one very long
document is a slice of its own.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc

SLICE_BYTES = 1 << 20
_P = np.uint64(0x9E3779B97F4A7C15 | 1)
_P_INV = np.uint64(pow(int(_P), -1, 1 << 64))
_CACHE: dict[str, np.ndarray] = {}

#: 0 = blank or control, 1 = letter, digit, underscore or any byte of a non-ASCII character, 2 = ASCII punctuation.
BYTE_CLASS = np.full(256, 1, np.uint8)
BYTE_CLASS[:128] = 2
BYTE_CLASS[:33] = 0
BYTE_CLASS[127] = 0
for _c in b"0123456789_ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz":
    BYTE_CLASS[_c] = 1


def mix64(x: np.ndarray) -> np.ndarray:
    """Finaliser of a 64-bit hash (splitmix): spreads every input bit over all output bits."""
    x = np.asarray(x, np.uint64)
    x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


def _powers(n: int) -> tuple[np.ndarray, np.ndarray]:
    have = _CACHE.get("p")
    if have is None or len(have) < n:
        size = max(n, SLICE_BYTES + 1)
        up, down = np.full(size, _P, np.uint64), np.full(size, _P_INV, np.uint64)
        up[0] = down[0] = 1
        up, down = np.multiply.accumulate(up), np.multiply.accumulate(down)
        if size > 8 * SLICE_BYTES:  # a giant text: don't keep its tables
            return up, down
        _CACHE["p"], _CACHE["q"] = up, down
    return _CACHE["p"], _CACHE["q"]


def span_hashes(data: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
    """A 64-bit hash of data[start:end] for every span, equal exactly when computed for equal bytes anywhere."""
    if not len(starts):
        return np.zeros(0, np.uint64)
    up, down = _powers(len(data) + 1)
    total = np.zeros(len(data) + 1, np.uint64)
    np.cumsum((data.astype(np.uint64) + np.uint64(1)) * up[: len(data)], out=total[1:])
    return mix64((total[ends] - total[starts]) * down[starts] + (ends - starts).astype(np.uint64))


def column(batch: pa.RecordBatch, name: str) -> pa.Array:
    col = batch.column(batch.schema.get_field_index(name))
    return col.combine_chunks() if isinstance(col, pa.ChunkedArray) else col


def slices(texts: pa.Array, limit: int = SLICE_BYTES) -> Iterator[tuple[int, int]]:
    """Row ranges of about ``limit`` bytes."""
    n = len(texts)
    if not n:
        return
    ends = np.cumsum(np.asarray(pc.fill_null(pc.binary_length(texts), 0), np.int64))
    lo = 0
    while lo < n:
        base = ends[lo - 1] if lo else 0
        hi = max(lo + 1, int(np.searchsorted(ends, base + limit, side="right")))
        yield lo, min(hi, n)
        lo = hi


def buffer_of(texts: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """Bytes of all texts with one zero byte after each, and the offset at which each starts (n + 1 values)."""
    n = len(texts)
    values = pc.fill_null(texts.cast(pa.large_string()), "")
    joined = pc.binary_join_element_wise(values, pa.scalar("", pa.large_string()), pa.scalar("\0", pa.large_string()))
    off = np.frombuffer(joined.buffers()[1], np.int64, n + 1, joined.offset * 8)
    raw = joined.buffers()[2]
    data = np.frombuffer(raw, np.uint8) if raw is not None else np.zeros(0, np.uint8)
    return data[off[0] : off[-1]], off - off[0]


class Tokens:
    """Tokens of a slice: hash, class (1 word, 2 punctuation), byte span, and the first token of each document."""

    def __init__(self, texts: pa.Array, words_only: bool = True, lower: bool = True):
        if lower:
            texts = pc.utf8_lower(texts)
        self.data, self.offsets = buffer_of(texts)
        kind = BYTE_CLASS[self.data]
        edge = np.flatnonzero(np.diff(kind, prepend=np.uint8(0), append=np.uint8(0)))
        starts, ends = edge[:-1], edge[1:]
        k = kind[starts] if len(starts) else np.zeros(0, np.uint8)
        keep = (k == 1) if words_only else (k > 0)
        self.starts, self.ends, self.kind = starts[keep], ends[keep], k[keep]
        self.hash = span_hashes(self.data, self.starts, self.ends)
        self.first = np.searchsorted(self.starts, self.offsets)
        self.count = np.diff(self.first)

    @property
    def doc(self) -> np.ndarray:
        return np.repeat(np.arange(len(self.count)), self.count)


def ngram_hashes(tokens: np.ndarray, doc: np.ndarray, n: int, skip: int = 0) -> tuple[np.ndarray, np.ndarray]:
    """Hashes of n tokens in a row inside a document (or of a pair with ``skip`` tokens between) and their documents."""
    step = 1 + skip
    reach = (n - 1) * step
    if len(tokens) <= reach:
        return np.zeros(0, np.uint64), np.zeros(0, np.int64)
    m = len(tokens) - reach
    h = np.full(m, np.uint64(0x51ED270B * n + 0x2545F491 * skip), np.uint64)
    for i in range(n):
        h = mix64(h * np.uint64(0xD6E8FEB86659FD93) + tokens[i * step : i * step + m])
    same = doc[:m] == doc[reach:]
    return h[same], doc[:m][same]


def minhash_bits(shingles: np.ndarray, first: np.ndarray, seeds: np.ndarray) -> np.ndarray:
    """One bit of the minimum under each seed: an array documents x seeds of 0/1.  ``first``: n + 1 offsets, none empty."""
    out = np.empty((len(first) - 1, len(seeds)), np.uint8)
    if not len(out):
        return out
    cuts = first[:-1]
    top = np.uint64(32)
    for j, a in enumerate(seeds):
        low = np.minimum.reduceat(((shingles * a) >> top).astype(np.uint32), cuts)
        out[:, j] = (mix64(low.astype(np.uint64) + a) >> np.uint64(17)).astype(np.uint8) & np.uint8(1)
    return out


def seeds(n: int, salt: int = 1) -> np.ndarray:
    """n odd multipliers."""
    return mix64(np.arange(1, n + 1, dtype=np.uint64) * np.uint64(0x632BE59BD9B4E019) + np.uint64(salt)) | np.uint64(1)
