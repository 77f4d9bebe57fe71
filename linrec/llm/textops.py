"""Vectorised text primitives on Arrow string batches.

Texts are handled as UTF-8 bytes in one contiguous buffer per slice of a batch.
Words are maximal runs of bytes of a class, so word classes that only name ASCII
characters (all bytes from 0x80 on belong to one side) need no decoding.  Every
loop works on bounded blocks, so memory follows the block, not the text.
"""

from __future__ import annotations

import ctypes
import ctypes.util
import gc
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
import xxhash

_libc = ctypes.CDLL(name) if (name := ctypes.util.find_library("c")) and "libc.so.6" in name else None
_MASK = (1 << 64) - 1
_ODD = 0x9E3779B97F4A7C15
_BLOCK = 1 << 18
#: Words of more bytes are hashed one by one.
LONG_WORD = 1 << 10


#: A-Z to a-z, every other byte to itself.
LOWER = np.arange(256, dtype=np.uint8)
LOWER[65:91] += 32


def byte_class(inside) -> np.ndarray:
    """A table of 256 booleans from a predicate on byte values."""
    return np.fromiter((inside(b) for b in range(256)), bool, 256)


#: Everything but space, tab, line feed, vertical tab, form feed, carriage return.
NOT_SPACE = byte_class(lambda b: b != 0x20 and not 0x09 <= b <= 0x0D)
#: Digits, ASCII letters and every byte of a non-ASCII character.
WORD = byte_class(lambda b: 0x30 <= b <= 0x39 or 0x41 <= b <= 0x5A or 0x61 <= b <= 0x7A or b >= 0x80)

#: 1 for bytes of words, 2 for other visible bytes, 0 for blanks and control characters.
TOKEN = np.where(WORD, 1, np.where(byte_class(lambda b: b > 0x20 and b != 0x7F), 2, 0)).astype(np.uint8)


def mix(h: np.ndarray) -> np.ndarray:
    """A 64-bit finaliser (xor-shift and multiply) on an unsigned array."""
    h = h ^ (h >> np.uint64(30))
    h = h * np.uint64(0xBF58476D1CE4E5B9)
    h = h ^ (h >> np.uint64(27))
    h = h * np.uint64(0x94D049BB133111EB)
    return h ^ (h >> np.uint64(31))


def seed_of(n: int) -> np.uint64:
    """The n-th of a fixed sequence of well spread 64-bit seeds."""
    return mix(np.array([(0xA0761D6478BD642F * (n + 1)) & _MASK], np.uint64))[0]


def release() -> None:
    """Hands freed memory back to the system."""
    gc.collect()
    pa.default_memory_pool().release_unused()
    if _libc is not None:
        _libc.malloc_trim(0)


def trimmed(f):
    """A batch function that hands freed memory back when its partition ends, as workers live on between tasks."""

    def run(batches):
        try:
            yield from f(batches)
        finally:
            release()

    return run


def slices(batch: pa.RecordBatch, column: str, max_bytes: int = 2 << 20) -> Iterator[pa.RecordBatch]:
    """Cuts a batch by rows so that the texts of each part hold ``max_bytes`` or are one row."""
    text = batch.column(batch.schema.get_field_index(column))
    size = np.asarray(pc.fill_null(pc.binary_length(text), 0)).astype(np.int64)
    ends = np.cumsum(size)
    start, n = 0, len(size)
    while start < n:
        before = ends[start - 1] if start else 0
        stop = max(start + 1, int(np.searchsorted(ends, before + max_bytes, "right")))
        yield batch.slice(start, stop - start)
        start = stop


def buffer_of(text: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """The bytes of all texts in one array, and the offset of each; a null has no bytes."""
    text = pc.fill_null(text, "")
    if pa.types.is_large_string(text.type):
        off = np.frombuffer(text.buffers()[1], np.int64, len(text) + 1, text.offset * 8)
    else:
        off = np.frombuffer(text.buffers()[1], np.int32, len(text) + 1, text.offset * 4).astype(np.int64)
    if not len(text) or off[-1] == off[0]:
        return np.zeros(0, np.uint8), off - off[0]
    return np.frombuffer(text.buffers()[2], np.uint8, int(off[-1] - off[0]), int(off[0])), off - off[0]


def lanes(low: np.ndarray, first: np.ndarray, size: np.ndarray) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """The bytes of words, eight at a time: (words that have a j-th lane, that lane of each as an integer), j from 0.

    ``low`` ends with eight bytes more than the words need; a last lane is filled up
    with zeros.
    """
    wide = np.ndarray((len(low) - 7,), "<u8", low, strides=(1,))
    on, j = np.arange(len(first)), 0
    while len(on):
        rest = np.minimum(size[on] - 8 * j, 8)
        keep = np.uint64(_MASK) >> (np.uint64(64) - np.uint64(8) * rest.astype(np.uint64))
        yield on, wide[first[on] + 8 * j] & keep
        on, j = on[rest == 8], j + 1
        on = on[size[on] > 8 * j]


def padded(low: np.ndarray) -> np.ndarray:
    """Bytes with the eight more that ``lanes`` may look at."""
    return np.concatenate([low, np.zeros(8, np.uint8)])


def word_hashes(low: np.ndarray, first: np.ndarray, last: np.ndarray) -> np.ndarray:
    """A 64-bit hash of each word's bytes: its length and its lanes, each followed by a mixer (a bijection, so words of one length up to eight bytes never collide)."""
    size = last - first
    h = mix(size.astype(np.uint64) * np.uint64(_ODD))
    short = np.where(size <= LONG_WORD, size, 0)
    for on, lane in lanes(padded(low), first, short):
        h[on] = mix(h[on] ^ lane)
    for i in np.flatnonzero(size > LONG_WORD):
        h[i] = xxhash.xxh3_64_intdigest(low[first[i] : last[i]], seed=_ODD)
    return h


def words(data: np.ndarray, offsets: np.ndarray, inside: np.ndarray, fold: bool = True) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Words of each text: (offset of each text's words, hash of each word, first byte of each word, byte after each).

    A word is a maximal run of bytes of one text in the class ``inside``, or, where
    that numbers several classes from 1, in one of them; with ``fold`` A-Z count
    as a-z.  The hash depends on the bytes alone.
    """
    hashes, firsts, lasts = [], [], []
    cuts = offsets[1:-1]
    at, n = 0, len(data)
    while at < n:
        stop = min(at + _BLOCK, n)
        if stop < n:
            # back to the last place where no word is cut
            seps = np.flatnonzero(inside[data[at:stop]] == 0)
            lo, hi = np.searchsorted(cuts, [at + 1, stop], "left")
            best = max(int(seps[-1]) + at + 1 if len(seps) else at, int(cuts[hi - 1]) if hi > lo else at)
            stop = best if best > at else _long_word_end(data, at, cuts, inside)
        block = data[at:stop]
        on = inside[block]
        before = np.zeros_like(on)
        before[1:] = on[:-1]
        lo, hi = np.searchsorted(cuts, [at, stop], "left")
        inner = cuts[lo:hi] - at
        before[inner] = 0
        start = np.flatnonzero((on != 0) & (on != before))
        after = np.zeros_like(on)
        after[:-1] = on[1:]
        after[inner[inner > 0] - 1] = 0
        end = np.flatnonzero((on != 0) & (on != after)) + 1
        if len(start):
            hashes.append(word_hashes(LOWER[block] if fold else block, start, end))
            firsts.append(start + at)
            lasts.append(end + at)
        at = stop
    h = np.concatenate(hashes) if hashes else np.zeros(0, np.uint64)
    first = np.concatenate(firsts) if firsts else np.zeros(0, np.int64)
    last = np.concatenate(lasts) if lasts else np.zeros(0, np.int64)
    return np.searchsorted(first, offsets, "left"), h, first, last


def _long_word_end(data: np.ndarray, at: int, cuts: np.ndarray, inside: np.ndarray) -> int:
    """The end of a word that fills a whole block."""
    stop, n = at + _BLOCK, len(data)
    cut = int(cuts[i]) if (i := np.searchsorted(cuts, stop, "left")) < len(cuts) else n
    while stop < cut:
        part = inside[data[stop : min(stop + _BLOCK, cut)]] == 0
        if part.any():
            return stop + int(np.argmax(part))
        stop += len(part)
    return cut


def shingles(word: np.ndarray, size: int) -> np.ndarray:
    """Hashes of all runs of ``size`` words of one text; fewer words make one run; none make none."""
    if not len(word):
        return word
    size = min(size, len(word))
    out = np.full(len(word) - size + 1, np.uint64(size), np.uint64)
    for j in range(size):
        out = out * np.uint64(_ODD) + word[j : len(word) - size + 1 + j]
    return mix(out)
