"""Vectorised hashing of words and word shingles over Arrow batches."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa

# A multiplicative generator and its inverse modulo 2**64, a mixing constant pair.
_STEP = np.uint64(0x9E3779B97F4A7C15)
_BACK = np.uint64(pow(0x9E3779B97F4A7C15, -1, 1 << 64))
_MIX1, _MIX2 = np.uint64(0xBF58476D1CE4E5B9), np.uint64(0x94D049BB133111EB)
CHUNK_BYTES = 1 << 20
_WORD_FACTORS = [np.uint64(pow(0x9E3779B97F4A7C15, j, 1 << 64)) for j in range(1, 65)]  # shingles of at most 64 words

_table = np.random.default_rng(7).integers(1, 1 << 63, 256, dtype=np.uint64) | np.uint64(1)
_lower = np.arange(256)
_lower[65:91] += 32
LOWER_HASH = _table[_lower]
BLANKS = np.zeros(256, bool)
BLANKS[[0x20, *range(0x09, 0x0E)]] = True


def mix(x: np.ndarray) -> np.ndarray:
    """A bijective finaliser, so that low and high bits are both usable."""
    x = (x ^ (x >> np.uint64(30))) * _MIX1
    x = (x ^ (x >> np.uint64(27))) * _MIX2
    return x ^ (x >> np.uint64(31))


def _powers(step: np.uint64) -> np.ndarray:
    p = np.full(CHUNK_BYTES + 1, step, np.uint64)
    p[0] = 1
    return np.multiply.accumulate(p)


class _Powers:
    """Powers of the generator and of its inverse, for one block of bytes."""

    up: np.ndarray | None = None
    down: np.ndarray | None = None

    @classmethod
    def get(cls) -> tuple[np.ndarray, np.ndarray]:
        if cls.up is None:
            cls.up, cls.down = _powers(_STEP), _powers(_BACK)
        return cls.up, cls.down


def text_bytes(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """(bytes, offsets) of a string column; null texts are empty."""
    if column.null_count:
        column = column.fill_null("")
    column = column.cast(pa.large_binary())
    offsets = np.frombuffer(column.buffers()[1], np.int64)[column.offset : column.offset + len(column) + 1]
    data = column.buffers()[2]
    data = np.frombuffer(data, np.uint8) if data is not None and data.size else np.zeros(0, np.uint8)
    return data, offsets


def chunks(offsets: np.ndarray) -> Iterator[tuple[int, int]]:
    """Ranges of whole documents of about CHUNK_BYTES; a longer document is alone."""
    first, n = 0, len(offsets) - 1
    while first < n:
        last = max(first + 1, int(np.searchsorted(offsets, offsets[first] + CHUNK_BYTES, "right")) - 1)
        yield first, min(last, n)
        first = min(last, n)


def _long_word(b: np.ndarray) -> np.ndarray:
    """The hash of one word of any length, in pieces of CHUNK_BYTES."""
    up, _ = _Powers.get()
    total, shift = np.zeros(1, np.uint64), np.ones(1, np.uint64)
    for at in range(0, len(b), CHUNK_BYTES):
        piece = LOWER_HASH[b[at : at + CHUNK_BYTES]]
        total += shift * np.sum(piece * up[: len(piece)], dtype=np.uint64)
        shift = shift * up[CHUNK_BYTES]
    return mix(total + np.uint64(len(b)))


def _block_hashes(b: np.ndarray, at: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(hash of each word, its first byte) of at most CHUNK_BYTES; no word crosses the places ``at``."""
    n = len(b)
    inside = ~BLANKS[b]
    first_byte = np.zeros(n + 1, bool)
    first_byte[at] = True
    starts = inside.copy()
    starts[1:] &= ~inside[:-1] | first_byte[1:n]
    ends = inside.copy()
    ends[:-1] &= ~inside[1:] | first_byte[1:n]
    s, e = np.flatnonzero(starts), np.flatnonzero(ends) + 1
    up, down = _Powers.get()
    total = np.zeros(n + 1, np.uint64)
    np.cumsum(LOWER_HASH[b] * up[:n], out=total[1:])
    return mix((total[e] - total[s]) * down[s] + (e - s).astype(np.uint64)), s


def _cuts(b: np.ndarray) -> Iterator[tuple[int, int]]:
    """Ranges of at most CHUNK_BYTES that end after a blank; a longer word is a range of its own."""
    at, n = 0, len(b)
    while at < n:
        end = min(n, at + CHUNK_BYTES)
        if end < n:
            blanks = np.flatnonzero(BLANKS[b[at:end]])
            if len(blanks):
                end = at + int(blanks[-1]) + 1
            else:
                while end < n and not BLANKS[b[end]]:
                    more = np.flatnonzero(BLANKS[b[end : end + CHUNK_BYTES]])
                    end = end + int(more[0]) if len(more) else min(n, end + CHUNK_BYTES)
        yield at, end
        at = end


def word_hashes(data: np.ndarray, bounds: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(hash of each word, words before each document) of documents bounds[i]:bounds[i+1], A-Z lowered.

    A document longer than CHUNK_BYTES comes alone and is hashed block by block.
    """
    low, high = int(bounds[0]), int(bounds[-1])
    b = data[low:high]
    at = bounds - low
    if not len(b):
        return np.zeros(0, np.uint64), np.zeros(len(at), np.int64)
    if len(b) <= CHUNK_BYTES:
        h, s = _block_hashes(b, at)
        return h, np.searchsorted(s, at)
    if len(at) != 2:
        raise ValueError("a chunk of more than one document holds at most CHUNK_BYTES")
    parts = [_block_hashes(b[f:t], np.array([0, t - f]))[0] if t - f <= CHUNK_BYTES else _long_word(b[f:t]) for f, t in _cuts(b)]
    h = np.concatenate(parts)
    return h, np.array([0, len(h)])


def _one_document(h: np.ndarray, width: int) -> np.ndarray:
    """Distinct shingle hashes, sorted, of one document of ``width`` words or more, block by block."""
    n = len(h) - width + 1
    total = np.empty(n, np.uint64)
    for f in range(0, n, CHUNK_BYTES):
        t = min(n, f + CHUNK_BYTES)
        part = np.zeros(t - f, np.uint64)
        for j in range(width):
            part += mix(h[f + j : t + j] * _WORD_FACTORS[j] + np.uint64(j + 1))
        total[f:t] = mix(part)
    total.sort()
    new = np.ones(n, bool)
    np.not_equal(total[1:], total[:-1], out=new[1:])
    return total[new]


def shingles(data: np.ndarray, bounds: np.ndarray, width: int) -> tuple[np.ndarray, np.ndarray]:
    """Distinct shingle hashes of each document, sorted inside it, and their offsets.

    A document of fewer words than ``width`` has its whole sequence as one shingle.
    """
    h, before = word_hashes(data, bounds)
    n_words = np.diff(before)
    if len(n_words) == 1 and n_words[0] >= width:
        total = _one_document(h, width)
        return total, np.array([0, len(total)])
    n_docs = len(n_words)
    full = np.maximum(n_words - width + 1, 0)
    short = (n_words > 0) & (full == 0)
    count = full + short
    doc = np.repeat(np.arange(n_docs), count)
    if not len(doc):
        return np.zeros(0, np.uint64), np.zeros(n_docs + 1, np.int64)
    place = np.arange(len(doc)) - np.repeat(np.cumsum(count) - count, count) + before[doc]
    left = before[doc + 1] - place  # words from here to the end of the document
    padded = np.concatenate([h, np.zeros(width, np.uint64)])
    total = np.zeros(len(doc), np.uint64)
    for j in range(width):
        total += np.where(left > j, mix(padded[place + j] * _WORD_FACTORS[j] + np.uint64(j + 1)), np.uint64(0))
    total = mix(total)
    order = np.lexsort((total, doc))
    total, doc = total[order], doc[order]
    new = np.ones(len(doc), bool)
    new[1:] = (doc[1:] != doc[:-1]) | (total[1:] != total[:-1])
    total, doc = total[new], doc[new]
    return total, np.searchsorted(doc, np.arange(n_docs + 1))
