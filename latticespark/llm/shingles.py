"""Word and shingle hashes of whole Arrow batches, computed on the text buffers without a Python object per word.

Words are the runs of bytes other than 0x20 and 0x09-0x0D, with A-Z lower-cased; no separator is part of a multi-byte character, so
bytes and characters give the same words. A word's hash is the sum of random byte values times random position values, mixed.
"""

from __future__ import annotations

import re
from collections.abc import Iterator

import numpy as np
import pyarrow as pa

SHINGLE = 5
PIECE = 2 << 20
MULT = np.uint64(0x9E3779B97F4A7C15)


def mix(x: np.ndarray) -> np.ndarray:
    x = (x ^ (x >> np.uint64(31))) * np.uint64(0xBF58476D1CE4E5B9)
    return x ^ (x >> np.uint64(29))


def _place_values(at: np.ndarray) -> np.ndarray:
    return mix(mix(at.astype(np.uint64) * MULT + np.uint64(77))) | np.uint64(1)


_SEPARATOR = np.zeros(256, bool)
_SEPARATOR[[32, *range(9, 14)]] = True
_LOWER = np.arange(256)
_LOWER[65:91] += 32
_BYTE_VALUES = mix(mix((_LOWER.astype(np.uint64) + np.uint64(1)) * MULT))
_PLACES = _place_values(np.arange(1 << 12))


WORD = re.compile(r"[^\x20\x09-\x0D]+")
_UPPER = {c: c + 32 for c in range(65, 91)}


def words_of(text: str | None) -> list[str]:
    """The words of one text, as ``word_hashes`` takes them."""
    return WORD.findall((text or "").translate(_UPPER))


def buffers(texts: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """(bytes, offsets) of a string array; nulls are empty."""
    if isinstance(texts, pa.ChunkedArray):
        texts = texts.combine_chunks()
    texts = texts.fill_null("").cast(pa.large_string())
    offsets = np.frombuffer(texts.buffers()[1], np.int64)[texts.offset : texts.offset + len(texts) + 1]
    raw = texts.buffers()[2]
    data = np.frombuffer(raw, np.uint8) if raw is not None and raw.size else np.empty(0, np.uint8)
    return data[offsets[0] : offsets[-1]] if len(offsets) else data, offsets - (offsets[0] if len(offsets) else 0)


def word_hashes(data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Hashes of all words in order, and for each text the place of its first word (one more entry ends the last text)."""
    if not len(data):
        return np.empty(0, np.uint64), np.zeros(len(offsets), np.int64)
    blank = _SEPARATOR[data]
    before, after = np.empty_like(blank), np.empty_like(blank)
    before[0] = after[-1] = True
    before[1:], after[:-1] = blank[:-1], blank[1:]
    inner = offsets[1:-1]
    inner = inner[(inner > 0) & (inner < len(data))]
    before[inner], after[inner - 1] = True, True
    starts = np.flatnonzero(~blank & before)
    ends = np.flatnonzero(~blank & after) + 1
    if not len(starts):
        return np.empty(0, np.uint64), np.zeros(len(offsets), np.int64)
    size = ends - starts
    letters = data[~blank]
    first = np.cumsum(size) - size
    at = np.arange(len(letters)) - np.repeat(first, size)
    places = _PLACES[at] if size.max() <= len(_PLACES) else _place_values(at)
    sums = np.add.reduceat(_BYTE_VALUES[letters] * places, first)
    return mix(mix(sums + size.astype(np.uint64) * MULT)), np.searchsorted(starts, offsets)


def shingle_hashes(words: np.ndarray, first: np.ndarray, k: int = SHINGLE) -> tuple[np.ndarray, np.ndarray]:
    """Hashes of all k-word shingles inside each text, in order, and the place of each text's first one.

    A text of fewer words has its whole sequence as the only one, a text without words none.
    """
    n = np.diff(first)
    count = np.where(n >= k, n - k + 1, np.minimum(n, 1))
    begin = np.concatenate([[0], np.cumsum(count)])
    start = np.repeat(first[:-1] - begin[:-1], count) + np.arange(begin[-1])
    out = np.zeros(len(start), np.uint64)
    padded = np.concatenate([words, np.zeros(k, np.uint64)])
    for i in range(k):
        out = mix(out * MULT + padded[start + i] + np.uint64(i + 1))
    for t in np.flatnonzero((n < k) & (n > 0)):
        x = np.zeros(1, np.uint64)
        for i in range(n[t]):
            x = mix(x * MULT + words[first[t] + i] + np.uint64(i + 1))
        out[begin[t]] = x[0]
    return out, begin


def pieces(texts: pa.Array) -> Iterator[tuple[int, int, np.ndarray, np.ndarray]]:
    """(first text, end, word hashes, word places) of runs of texts of about ``PIECE`` bytes; a longer text is a run by itself."""
    data, offsets = buffers(texts)
    a, n = 0, len(offsets) - 1
    while a < n:
        b = max(a + 1, int(np.searchsorted(offsets, offsets[a] + PIECE, "right")) - 1)
        b = min(b, n)
        own = offsets[a : b + 1] - offsets[a]
        words, first = word_hashes(data[offsets[a] : offsets[b]], own)
        yield a, b, words, first
        a = b
