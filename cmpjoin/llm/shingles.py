"""Sets of hashed word shingles, for a whole Arrow column at a time.

Words are `[^\\x20\\x09-\\x0D]+` with A-Z in lower case. A word's hash is a polynomial over its bytes, each byte standing for a random 64-bit value; a shingle's hash folds the hashes of its words in order. A text with fewer words than a shingle has its whole word sequence as the only shingle.

Defined cases: null counts as the empty text, which has the empty set, as has any text without words.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa

WORDS = 5
#: Bytes of text hashed together, unless a single text is longer.
TOGETHER = 1 << 16
FACTOR = 0x9E3779B97F4A7C15
_LETTERS = np.random.Generator(np.random.PCG64(20)).integers(1, 1 << 64, 256, np.uint64)
_LETTERS[65:91] = _LETTERS[97:123]
_INSIDE = np.ones(256, bool)
_INSIDE[[9, 10, 11, 12, 13, 32]] = False
_LETTERS[~_INSIDE] = 0


def mix(h: np.ndarray) -> np.ndarray:
    """Spread of a 64-bit value by shifts and odd factors."""
    h = h ^ (h >> np.uint64(30))
    h = h * np.uint64(0xBF58476D1CE4E5B9)
    h ^= h >> np.uint64(27)
    h *= np.uint64(0x94D049BB133111EB)
    h ^= h >> np.uint64(31)
    return h


def _powers(n: int) -> np.ndarray:
    out = np.full(n, np.uint64(0xD1342543DE82EF95), np.uint64)
    out[0] = 1
    return np.cumprod(out, dtype=np.uint64)


_POWERS = _powers(256)


def utf8(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """All bytes of a string column and where each text begins in them, with the end; null is empty."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    if column.null_count:
        column = column.fill_null("")
    column = column.cast(pa.large_string())
    offsets = np.frombuffer(column.buffers()[1], np.int64)[column.offset : column.offset + len(column) + 1]
    data = np.frombuffer(column.buffers()[2], np.uint8) if column.buffers()[2] is not None else np.empty(0, np.uint8)
    return data, offsets


def word_hashes(data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Hash of each word of adjacent texts, and the number of words before each text, with the total."""
    data, offsets = data[offsets[0] : offsets[-1]], offsets - offsets[0]
    inside = _INSIDE.take(data)
    fresh = inside.copy()
    fresh[1:] &= ~inside[:-1]
    first = offsets[:-1][offsets[:-1] < len(data)]
    fresh[first] = inside[first]  # texts touch, words do not go on across them
    start = np.flatnonzero(fresh)
    if not len(start):
        return np.empty(0, np.uint64), np.zeros(len(offsets), np.int64)
    span = np.diff(np.append(start, len(data)))  # from each word's first byte to the next word's; white space counts nothing
    longest = int(span.max())
    power = _POWERS if longest <= len(_POWERS) else _powers(longest)
    place = np.arange(start[0], len(data), dtype=np.int32 if len(data) < 1 << 31 else np.int64)
    place -= np.repeat(start.astype(place.dtype), span)
    value = _LETTERS.take(data[start[0] :])
    value *= power.take(place)
    return mix(np.add.reduceat(value, start - start[0])), np.searchsorted(start, offsets)


def _windows(w: np.ndarray, width: int, at: np.ndarray) -> np.ndarray:
    """Hashes of the shingles that begin at the given words."""
    h = np.full(len(at), width, np.uint64)
    for k in range(width):
        h *= np.uint64(FACTOR)
        h += w[at + k]
        h ^= h >> np.uint64(29)
    return mix(h)


def distinct_sorted(h: np.ndarray) -> np.ndarray:
    h = np.sort(h)
    return h[np.concatenate([[True], h[1:] != h[:-1]])] if len(h) else h


def shingle_sets(column: pa.Array, words: int = WORDS):
    """Sorted distinct 64-bit shingle hashes of each text, one array after another."""
    data, offsets = utf8(column)
    at = 0
    while at < len(offsets) - 1:
        end = max(at + 1, int(np.searchsorted(offsets, offsets[at] + TOGETHER, "right")) - 1)
        w, upto = word_hashes(data, offsets[at : end + 1])
        size = np.diff(upto)
        many = np.maximum(size - words + 1, 0)
        begin = np.cumsum(many) - many
        starts = np.arange(int(many.sum())) + np.repeat(upto[:-1] - begin, many)
        h = _windows(w, words, starts)
        for k in range(end - at):
            if many[k]:
                yield distinct_sorted(h[begin[k] : begin[k] + many[k]])
            else:
                yield _windows(w, int(size[k]), upto[k : k + 1]) if size[k] else np.empty(0, np.uint64)
        at = end


def shingle_hashes(text: str, words: int = WORDS) -> np.ndarray:
    return next(shingle_sets(pa.array([text], pa.string()), words))
