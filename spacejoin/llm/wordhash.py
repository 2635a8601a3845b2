"""Vectorised word and n-gram hashing straight on Arrow string buffers.

A batch of texts is one byte buffer plus offsets. Words are maximal runs of
bytes other than space and 0x09-0x0D. A word is hashed by lanes of eight bytes,
each mixed with its place before they are added up, so no Python object per word
is ever made and no arrangement of two letters cancels out.

Hashes only name candidates. Where words have to be equal, ``exact_words``
numbers them by their bytes and ``grouped`` compares what shares a key.
"""

from __future__ import annotations

import ctypes
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa

try:
    _LIBC = ctypes.CDLL("libc.so.6")
    _LIBC.malloc_trim  # noqa: B018  other C libraries lack it
except (OSError, AttributeError):
    _LIBC = None

U64 = np.uint64
_BASE = 0x9E3779B97F4A7C15 | 1
_INVERSE = pow(_BASE, -1, 1 << 64)
_GOLDEN = U64(0x9E3779B97F4A7C15)

SEPARATOR = np.zeros(256, dtype=bool)
SEPARATOR[[0x20, 9, 10, 11, 12, 13]] = True


def mix64(x: np.ndarray) -> np.ndarray:
    """A bijective finaliser of 64-bit integers (two multiply-xorshift rounds)."""
    x = x ^ (x >> U64(30))
    x = x * U64(0xBF58476D1CE4E5B9)
    x ^= x >> U64(27)
    x *= U64(0x94D049BB133111EB)
    x ^= x >> U64(31)
    return x


LOWER = np.arange(256, dtype=np.uint8)
LOWER[ord("A") : ord("Z") + 1] += 32
_LANE_MASK = np.array([(1 << 8 * k) - 1 for k in range(9)], U64)
_powers: tuple[np.ndarray, np.ndarray] = (np.ones(1, U64), np.ones(1, U64))


def _power_tables(n: int) -> tuple[np.ndarray, np.ndarray]:
    global _powers
    if len(_powers[0]) < n:
        size = max(n, (1 << 20) + 1)
        up, down = np.full(size, _BASE, U64), np.full(size, _INVERSE, U64)
        up[0] = down[0] = 1
        _powers = (np.cumprod(up), np.cumprod(down))
    return _powers[0][:n], _powers[1][:n]


def string_buffers(texts: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """(bytes, offsets) of a string array; null counts as the empty text."""
    if isinstance(texts, pa.ChunkedArray):
        texts = texts.combine_chunks()
    if texts.null_count:
        texts = texts.fill_null("")
    large = pa.types.is_large_string(texts.type) or pa.types.is_large_binary(texts.type)
    _, offsets, data = texts.buffers()
    if len(texts) == 0 or offsets is None:
        return np.zeros(0, np.uint8), np.zeros(len(texts) + 1, np.int64)
    offs = np.frombuffer(offsets, np.int64 if large else np.int32)
    offs = offs[texts.offset : texts.offset + len(texts) + 1].astype(np.int64)
    raw = np.frombuffer(data, np.uint8) if data is not None else np.zeros(0, np.uint8)
    return raw[offs[0] : offs[-1]], offs - offs[0]


def give_back() -> None:
    """Return freed memory to the system: a worker lives on, idle, beside those of later stages."""
    pa.default_memory_pool().release_unused()
    if _LIBC is not None:
        _LIBC.malloc_trim(0)


def blocks(data: np.ndarray, offs: np.ndarray, size: int = 1 << 20) -> Iterator[tuple[int, int, np.ndarray, np.ndarray]]:
    """Cut a batch between texts into runs of about ``size`` bytes: (first, last, bytes, offsets)."""
    first, n = 0, len(offs) - 1
    while first < n:
        last = int(np.searchsorted(offs, offs[first] + size, side="right")) - 1
        last = min(n, max(last, first + 1))
        yield first, last, data[offs[first] : offs[last]], offs[first : last + 1] - offs[first]
        first = last
    give_back()


def word_bounds(data: np.ndarray, offs: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(starts, ends, index of each text's first word, with one more at the end)."""
    if len(data) == 0:
        none = np.zeros(0, np.int64)
        return none, none, np.zeros(len(offs), np.int64)
    inside = ~SEPARATOR[data]
    edge = np.zeros(len(data) + 1, dtype=bool)
    edge[offs] = True
    start, end = inside.copy(), inside.copy()
    start[1:] &= ~inside[:-1] | edge[1:-1]
    end[:-1] &= ~inside[1:] | edge[1:-1]
    starts = np.flatnonzero(start)
    return starts, np.flatnonzero(end) + 1, np.searchsorted(starts, offs)


def word_hashes(data: np.ndarray, starts: np.ndarray, ends: np.ndarray, seed: int = 0) -> np.ndarray:
    """64-bit hash of each byte run."""
    size = ends - starts
    padded = np.concatenate([data, np.zeros(8, np.uint8)])
    lanes = np.ndarray((len(data) + 1,), "<u8", padded, strides=(1,))
    out = mix64((lanes[starts] & _LANE_MASK[np.minimum(size, 8)]) + (size.astype(U64) + U64(seed)) * _GOLDEN)
    long = np.flatnonzero(size > 8)
    if len(long):
        more = (size[long] - 1) >> 3
        nth = ragged(np.ones(len(long), np.int64), more)
        lane = lanes[np.repeat(starts[long], more) + 8 * nth]
        lane &= _LANE_MASK[np.minimum(np.repeat(size[long], more) - 8 * nth, 8)]
        lane = mix64(lane + mix64((nth.astype(U64) + U64(seed)) * _GOLDEN))
        out[long] = mix64(out[long] + np.add.reduceat(lane, np.cumsum(more) - more))
    return out


def exact_words(data: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(number of each word, hash of each word): words of the buffer have one number if and only if they have the same bytes."""
    offs = np.concatenate([[0], np.cumsum(ends - starts)])
    kind, width = (pa.binary(), np.int32) if offs[-1] < 1 << 31 else (pa.large_binary(), np.int64)
    packed = data[~SEPARATOR[data]]
    words = pa.Array.from_buffers(kind, len(starts), [None, pa.py_buffer(offs.astype(width)), pa.py_buffer(packed)])
    coded = words.dictionary_encode()
    flat, cuts = string_buffers(coded.dictionary)
    ids = coded.indices.to_numpy(zero_copy_only=False)
    return ids, word_hashes(flat, cuts[:-1], cuts[1:])[ids]


def grouped(make: Callable[[int], np.ndarray], equal: Callable[[np.ndarray, np.ndarray], np.ndarray]) -> tuple[np.ndarray, np.ndarray]:
    """Exact groups of things: (order that puts equal things side by side, whether each but the first equals the one before).

    ``make(seed)`` hashes all things and ``equal(x, y)`` compares things by their
    numbers. Seeds are tried until no two different things share a key.
    """
    seed = 0
    while True:
        keys = make(seed)
        order = np.argsort(keys)
        ordered = keys[order]
        again = ordered[1:] == ordered[:-1]
        if equal(order[:-1][again], order[1:][again]).all():
            return order, again
        seed += 1


def equal_grams(ids: np.ndarray, x: np.ndarray, y: np.ndarray, k: int) -> np.ndarray:
    """Whether the k words from x on are those from y on."""
    same = np.ones(len(x), bool)
    for j in range(k):
        same &= ids[x + j] == ids[y + j]
    return same


def ngram_hashes(words: np.ndarray, k: int, seed: int = 0) -> np.ndarray:
    """Hash of every k consecutive entries (length ``len(words) - k + 1``), across text borders too."""
    n = len(words) - k + 1
    if n <= 0:
        return np.zeros(0, U64)
    if k <= 12:
        out = np.zeros(n, U64)
        for j in range(k):
            out = out * U64(0xD1342543DE82EF95) + words[j : j + n]
        return mix64(out + U64(seed * 2 + 1))
    up, down = _power_tables(len(words) + 1)
    sums = np.zeros(len(words) + 1, U64)
    np.cumsum(words * up[:-1], out=sums[1:])
    return mix64((sums[k:] - sums[:-k]) * down[:n] + U64(seed * 2 + 1))


def ragged(starts: np.ndarray, lengths: np.ndarray) -> np.ndarray:
    """Indices of consecutive ranges laid end to end."""
    total = int(lengths.sum())
    if total == 0:
        return np.zeros(0, np.int64)
    shift = np.repeat(starts - (np.cumsum(lengths) - lengths), lengths)
    return shift + np.arange(total)
