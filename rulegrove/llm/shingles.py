"""Word shingles of many texts at once as 64-bit hashes, with their counts: numpy over the bytes of a block of texts.

Words are runs of bytes other than ASCII white space. A text with fewer words
than a shingle has, but at least one, makes one shingle of all its words.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa

# Odd multipliers of the rolling hash and of the mixing function (SplitMix64).
BASE, STEP = np.uint64(0x9E3779B97F4A7C15 | 1), np.uint64(0xD1342543DE82EF95)
MIX1, MIX2 = np.uint64(0xBF58476D1CE4E5B9), np.uint64(0x94D049BB133111EB)
WHITE = np.zeros(256, bool)
WHITE[[9, 10, 11, 12, 13, 32]] = True
WORDS = 5


def mix(x: np.ndarray) -> np.ndarray:
    """SplitMix64's finaliser."""
    x = (x ^ (x >> np.uint64(30))) * MIX1
    x = (x ^ (x >> np.uint64(27))) * MIX2
    return x ^ (x >> np.uint64(31))


def powers(base: np.uint64, n: int) -> np.ndarray:
    out = np.full(n, base, np.uint64)
    if n:
        out[0] = 1
    return np.multiply.accumulate(out)


_inverse = np.uint64(pow(int(BASE), -1, 1 << 64))
_tables: dict[str, np.ndarray] = {"up": powers(BASE, 1 << 16), "down": powers(_inverse, 1 << 16)}


def table(kind: str, n: int) -> np.ndarray:
    if len(_tables[kind]) < n:
        _tables[kind] = powers(BASE if kind == "up" else _inverse, n)
    return _tables[kind][:n]


def bytes_of(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """The bytes of a column of texts, and where each text starts, with the end."""
    wide = pa.types.is_large_string(column.type)
    _, offsets, data = column.buffers()
    at = np.frombuffer(offsets, np.int64 if wide else np.int32)[column.offset : column.offset + len(column) + 1].astype(np.int64)
    raw = np.frombuffer(data, np.uint8) if data is not None else np.zeros(0, np.uint8)
    return raw[at[0] : at[-1]], at - at[0]


def word_hashes(data: np.ndarray, at: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """A hash of each word, and the number of its text."""
    white = WHITE[data]
    cut = np.zeros(len(data) + 1, bool)
    cut[at] = True
    before = np.ones(len(data), bool)
    before[1:] = white[:-1]
    starts = np.flatnonzero(~white & (before | cut[:-1]))
    after = np.ones(len(data), bool)
    after[:-1] = white[1:]
    ends = np.flatnonzero(~white & (after | cut[1:])) + 1
    sums = np.zeros(len(data) + 1, np.uint64)
    np.cumsum((data.astype(np.uint64) + np.uint64(1)) * table("up", len(data)), out=sums[1:])
    return mix((sums[ends] - sums[starts]) * table("down", len(data) + 1)[starts]), np.searchsorted(at, starts, "right") - 1


def shingle_counts(column: pa.Array, words: int = WORDS) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(text number, shingle hash, count) of the distinct shingles, sorted by text and hash."""
    data, at = bytes_of(column)
    if not len(data):
        return np.zeros(0, np.int64), np.zeros(0, np.uint64), np.zeros(0, np.int64)
    w, doc = word_hashes(data, at)
    if not len(w):
        return np.zeros(0, np.int64), np.zeros(0, np.uint64), np.zeros(0, np.int64)
    n = len(w) - words + 1
    rolled, texts = np.zeros(0, np.uint64), np.zeros(0, np.int64)
    if n > 0:
        total = np.zeros(n, np.uint64)
        for k in range(words):
            total = total * STEP + w[k : k + n]
        whole = doc[:n] == doc[words - 1 :]
        rolled, texts = mix(total[whole]), doc[:n][whole]
    lengths = np.bincount(doc, minlength=len(at) - 1)
    for d in np.flatnonzero((lengths > 0) & (lengths < words)):
        short = w[doc == d]
        total = np.zeros(1, np.uint64)
        for x in short:
            total = total * STEP + x
        rolled, texts = np.append(rolled, mix(total + np.uint64(len(short)))), np.append(texts, d)
    order = np.lexsort((rolled, texts))
    rolled, texts = rolled[order], texts[order]
    first = np.ones(len(rolled), bool)
    first[1:] = (rolled[1:] != rolled[:-1]) | (texts[1:] != texts[:-1])
    place = np.flatnonzero(first)
    return texts[place], rolled[place], np.diff(np.append(place, len(rolled)))
