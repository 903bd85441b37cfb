"""Vectorised text kernels over Arrow string buffers.

Texts arrive as UTF-8 bytes. Words are runs of word bytes (every byte of a multi-byte character is
at least 0x80, so byte classes equal the character classes used here). Work goes piece by piece of
half a megabyte, so memory follows the piece and not the batch; a longer text is cut between words
for tokenising only.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa

PIECE_BYTES = 1 << 19

# Hash multipliers (odd 64-bit constants)
_BASE = 0x9E3779B97F4A7C15
_MIX_A = np.uint64(0xBF58476D1CE4E5B9)
_MIX_B = np.uint64(0x94D049BB133111EB)
_STEP = np.uint64(0xD6E8FEB86659FD93)

_LOWER = np.arange(256, dtype=np.uint8)
_LOWER[65:91] += 32
#: Bytes of [^\x20\x09-\x0D]
NONSPACE = np.ones(256, bool)
NONSPACE[[0x20, *range(0x09, 0x0E)]] = False
#: Bytes of [^\x00-\x2F\x3A-\x60\x7B-\x7F] after lower-casing A-Z
ALNUM = np.zeros(256, bool)
ALNUM[0x30:0x3A] = True
ALNUM[0x61:0x7B] = True
ALNUM[0x80:] = True


def mix(x: np.ndarray) -> np.ndarray:
    """A 64-bit finaliser: every input bit reaches every output bit."""
    x = x ^ (x >> np.uint64(30))
    x = x * _MIX_A
    x = x ^ (x >> np.uint64(27))
    x = x * _MIX_B
    return x ^ (x >> np.uint64(31))


class _Powers:
    """Powers of the base and of its inverse modulo 2**64, grown on demand."""

    def __init__(self) -> None:
        self.up = self.down = np.ones(1, np.uint64)

    def get(self, n: int) -> tuple[np.ndarray, np.ndarray]:
        if len(self.up) < n:
            with np.errstate(over="ignore"):
                self.up = np.cumprod(np.r_[np.uint64(1), np.full(n, _BASE, np.uint64)])
                self.down = np.cumprod(np.r_[np.uint64(1), np.full(n, pow(_BASE, -1, 1 << 64), np.uint64)])
        return self.up, self.down


_powers = _Powers()


@dataclass
class Words:
    """Words of some texts in order: text index, byte span in the buffer, 64-bit hash."""

    doc: np.ndarray
    start: np.ndarray
    end: np.ndarray
    hash: np.ndarray
    counts: np.ndarray  # by text

    @property
    def first(self) -> np.ndarray:
        """Index of each text's first word, with the total appended."""
        return np.r_[0, np.cumsum(self.counts)]

    def position(self) -> np.ndarray:
        return np.arange(len(self.doc)) - self.first[self.doc]


def binary_buffers(arr: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """Bytes and offsets (length + 1) of a binary Arrow array; null counts as empty."""
    if isinstance(arr, pa.ChunkedArray):
        arr = arr.combine_chunks()
    if pa.types.is_string(arr.type) or pa.types.is_large_string(arr.type):
        arr = arr.cast(pa.large_binary() if pa.types.is_large_string(arr.type) else pa.binary())
    if arr.null_count:
        arr = arr.fill_null(b"")
    kind = np.int64 if pa.types.is_large_binary(arr.type) else np.int32
    _, offsets, data = arr.buffers()
    if len(arr) == 0 or offsets is None:
        return np.zeros(0, np.uint8), np.zeros(len(arr) + 1, np.int64)
    o = np.frombuffer(offsets, kind)[arr.offset : arr.offset + len(arr) + 1].astype(np.int64)
    b = np.frombuffer(data, np.uint8)[o[0] : o[-1]] if data is not None else np.zeros(0, np.uint8)
    return b, o - o[0]


def pieces(arr: pa.Array, limit: int = PIECE_BYTES) -> Iterator[tuple[int, int, np.ndarray, np.ndarray]]:
    """Runs of whole texts of about limit bytes: first index, end index, bytes, offsets."""
    buf, off = binary_buffers(arr)
    i, n = 0, len(off) - 1
    while i < n:
        j = int(np.searchsorted(off, off[i] + limit, side="right")) - 1
        j = min(max(j, i + 1), n)
        yield i, j, buf[off[i] : off[j]], off[i : j + 1] - off[i]
        i = j


def _segments(word: np.ndarray, off: np.ndarray, limit: int) -> Iterator[tuple[int, int]]:
    """Cuts of a buffer at non-word bytes, each of about limit bytes."""
    a, n = 0, len(word)
    while a < n:
        b = min(n, a + limit)
        while b < n and word[b]:
            step = np.flatnonzero(~word[b : b + limit])
            b = min(n, b + (int(step[0]) if len(step) else limit))
        yield a, b
        a = b


def words(buf: np.ndarray, off: np.ndarray, kind: np.ndarray = NONSPACE) -> Words:
    """Words of the texts in buf, with A-Z lower-cased before the class test and the hash."""
    low = _LOWER[buf]
    w = kind[low]
    edge = np.zeros(len(w) + 1, bool)
    edge[off] = True
    before, after = np.r_[False, w[:-1]] if len(w) else w, np.r_[w[1:], False] if len(w) else w
    start = np.flatnonzero(w & (~before | edge[:-1]))
    end = np.flatnonzero(w & (~after | edge[1:])) + 1
    doc = np.searchsorted(off[1:], start, side="right")
    out = np.empty(len(start), np.uint64)
    with np.errstate(over="ignore"):
        for a, b in _segments(w, off, PIECE_BYTES):
            i, j = np.searchsorted(start, [a, b])
            if i == j:
                continue
            up, down = _powers.get(b - a + 1)
            total = np.zeros(b - a + 1, np.uint64)
            np.cumsum((low[a:b].astype(np.uint64) + np.uint64(1)) * up[: b - a], out=total[1:])
            out[i:j] = mix((total[end[i:j] - a] - total[start[i:j] - a]) * down[start[i:j] - a])
    return Words(doc, start, end, out, np.bincount(doc, minlength=len(off) - 1).astype(np.int64))


def hash_words(texts: list[bytes], kind: np.ndarray = NONSPACE) -> list[np.ndarray]:
    """Word hashes of a few texts, for fitting vocabularies and templates."""
    off = np.r_[0, np.cumsum([len(t) for t in texts])].astype(np.int64)
    w = words(np.frombuffer(b"".join(texts), np.uint8), off, kind)
    return np.split(w.hash, w.first[1:-1]) if texts else []


def grams(w: Words, k: int) -> tuple[np.ndarray, np.ndarray]:
    """Hashes of all k consecutive words inside one text: index of the first word, hash."""
    n = len(w.hash) - k + 1
    if n <= 0:
        return np.zeros(0, np.int64), np.zeros(0, np.uint64)
    at = np.flatnonzero(w.doc[: n] == w.doc[k - 1 :])
    with np.errstate(over="ignore"):
        h = np.full(len(at), np.uint64(k))
        for i in range(k):
            h = mix(h * _STEP + w.hash[at + i])
    return at, h


def lookup(keys: np.ndarray, values: np.ndarray) -> np.ndarray:
    """Index of each value in the sorted array keys, or -1."""
    if not len(keys):
        return np.full(len(values), -1, np.int64)
    at = np.minimum(np.searchsorted(keys, values), len(keys) - 1)
    return np.where(keys[at] == values, at, -1)


def ragged(values: pa.Array, counts: np.ndarray) -> pa.ListArray:
    """A list column from flat values and the length of each list."""
    return pa.ListArray.from_arrays(pa.array(np.r_[0, np.cumsum(counts)].astype(np.int32)), values)


def ranges(counts: np.ndarray) -> np.ndarray:
    """0..c-1 for each count, joined."""
    total = int(counts.sum())
    return np.arange(total) - np.repeat(np.cumsum(counts) - counts, counts)
