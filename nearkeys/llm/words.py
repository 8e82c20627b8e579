"""Hashes of words and word shingles for whole Arrow batches, in numpy.

Words are maximal runs without blank, tab, newline, vertical tab, form feed and carriage return; those
are single bytes in UTF-8, so words are found on the bytes.  A word is hashed in two independent lanes of
64 bits: its bytes, eight at a time, are xor-ed into a state that is multiplied and shifted, so no
pattern of letters cancels out; long words go through XXH3.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute  # noqa: F401  pa.compute is a module of its own
import xxhash

U = np.uint64
#: Longer words are hashed one by one.
ROUND_BYTES = 64
#: Per lane: odd factors for a block of bytes and for the number of bytes, and of a shingle's words.
LANES = ((U(0x9E3779B97F4A7C15), U(0xD6E8FEB86659FD93)), (U(0xC2B2AE3D27D4EB4F), U(0xA0761D6478BD642F)))
MULTIPLIERS = (U(0x2545F4914F6CDD1D), U(0xDA942042E4DD58B5))

_lower = np.arange(256, dtype=np.uint8)
_lower[65:91] = np.arange(97, 123)
_space = np.zeros(256, bool)
_space[[0x20, *range(0x09, 0x0E)]] = True
_masks = np.array([(1 << 8 * n) - 1 for n in range(9)], np.uint64)


def mix(x: np.ndarray) -> np.ndarray:
    """A bijection of 64-bit words whose bits all depend on all bits."""
    x = (x ^ (x >> U(30))) * U(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> U(27))) * U(0x94D049BB133111EB)
    return x ^ (x >> U(31))


class Words:
    """Word hashes of a slice of documents; ``first[i]:first[i + 1]`` are those of document i."""

    __slots__ = ("hashes", "second", "first", "start", "end", "data", "prefixes")

    def __init__(self, hashes, second, first, start, end, data, prefixes):
        self.hashes, self.second, self.first, self.start, self.end, self.data, self.prefixes = hashes, second, first, start, end, data, prefixes

    @property
    def counts(self) -> np.ndarray:
        return np.diff(self.first)


def text_buffers(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """Bytes and offsets of a string column; a null row is empty."""
    if pa.types.is_large_string(column.type) or pa.types.is_large_binary(column.type):
        width = np.int64
    else:
        width = np.int32
    if column.null_count:
        column = pa.compute.fill_null(column, "" if pa.types.is_string(column.type) or pa.types.is_large_string(column.type) else b"")
    _, offsets, data = column.buffers()
    offsets = np.frombuffer(offsets, width, len(column) + 1, column.offset * width().itemsize).astype(np.int64) if len(column) else np.zeros(1, np.int64)
    return (np.frombuffer(data, np.uint8) if data is not None else np.zeros(0, np.uint8)), offsets


def _word_hashes(data: np.ndarray, start: np.ndarray, end: np.ndarray, lanes: int, prefixes: tuple[int, ...]) -> tuple[list[np.ndarray], np.ndarray]:
    """Hashes of the byte runs ``start[i]:end[i]`` in each lane, and of their first bytes."""
    padded = np.concatenate((data, np.zeros(8, np.uint8)))
    eight = np.ndarray((len(data) + 1,), "<u8", padded, strides=(1,))
    size = end - start
    out = [size.astype(np.uint64) * count for _, count in LANES[:lanes]]
    rows, at, left = slice(None), start, size
    heads = np.zeros((len(prefixes), len(start)), np.uint64)
    for j in range(ROUND_BYTES // 8):
        block = eight[at] & _masks[np.minimum(left, 8)]
        if not j:
            for k, n in enumerate(prefixes):
                heads[k] = np.where(size > n, mix((block & _masks[n]) * LANES[0][0] + U(n)), U(0))
        for lane, (factor, _) in zip(out, LANES):
            lane[rows] = mix((lane[rows] ^ block) * factor)
        go = np.flatnonzero(left > 8)
        if not len(go):
            break
        rows = go if isinstance(rows, slice) else rows[go]
        at, left = at[go] + 8, left[go] - 8
    for i in np.flatnonzero(size > ROUND_BYTES).tolist():
        both = xxhash.xxh3_128_intdigest(data[start[i] : end[i]])
        for j, lane in enumerate(out):
            lane[i] = U(both >> 64 * j & 2**64 - 1)
    return out, heads


def words(data: np.ndarray, offsets: np.ndarray, *, fold_case: bool, solid: np.ndarray | None = None, prefixes: tuple[int, ...] = (), lanes: int = 1) -> Words:
    """Words of documents that lie back to back in ``data`` between ``offsets``.

    ``solid`` marks the bytes that words consist of, if not all but white space; ``prefixes`` asks for hashes
    of the first so many (at most 8) bytes of each word too (0 where the word is no longer than that);
    ``lanes=2`` for the second hash.
    """
    lo = int(offsets[0])
    data = data[lo : int(offsets[-1])]
    offsets = offsets - lo
    if not len(data):
        none = np.zeros(0, np.int64)
        return Words(np.zeros(0, np.uint64), np.zeros(0, np.uint64), np.zeros(len(offsets), np.int64), none, none, data, np.zeros((len(prefixes), 0), np.uint64))
    solid = ~_space[data] if solid is None else solid[data]
    edge = np.zeros(len(data) + 1, bool)
    edge[offsets] = True
    start = np.flatnonzero(solid & np.concatenate(([True], ~solid[:-1] | edge[1:-1])))
    end = np.flatnonzero(solid & np.concatenate((~solid[1:] | edge[1:-1], [True]))) + 1
    hashes, heads = _word_hashes(_lower[data] if fold_case else data, start, end, lanes, prefixes)
    return Words(hashes[0], hashes[-1], np.searchsorted(start, offsets), start, end, data, heads)


def batch_words(column: pa.Array, *, fold_case: bool, lanes: int = 1, most: int = 4 << 20) -> Iterator[tuple[int, int, Words]]:
    """``(row, end row, words)`` for slices of about ``most`` bytes (one document at least)."""
    data, offsets = text_buffers(column)
    row = 0
    while row < len(column):
        stop = max(row + 1, int(np.searchsorted(offsets, offsets[row] + most, "right")) - 1)
        yield row, stop, words(data, offsets[row : stop + 1], fold_case=fold_case, lanes=lanes)
        row = stop


def rolling(hashes: np.ndarray, width: int, multiplier: np.uint64 = MULTIPLIERS[0]) -> np.ndarray:
    """Hash of every run of ``width`` words, by position of its first (runs may cross documents)."""
    n = len(hashes) - width + 1
    if n <= 0:
        return np.zeros(0, np.uint64)
    h = hashes[:n].copy()
    for j in range(1, width):
        h = h * multiplier + hashes[j : j + n]
    return mix(h)


def shingles(w: Words, width: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Shingle hashes in document order, their second lane, and the offset of each document's first.

    A document with fewer words than ``width``, but some, has one shingle: its whole sequence.
    """
    counts = w.counts
    n = np.where(counts >= width, counts - width + 1, np.minimum(counts, 1))
    first = np.concatenate(([0], np.cumsum(n)))
    long = counts >= width
    at = np.flatnonzero(np.repeat(long, n))
    take = at + np.repeat(w.first[:-1][long] - first[:-1][long], n[long])
    out = []
    for hashes, multiplier in zip((w.hashes, w.second), MULTIPLIERS):
        lane = np.empty(int(first[-1]), np.uint64)
        lane[at] = rolling(hashes, width, multiplier)[take]
        for i in np.flatnonzero((counts > 0) & ~long):
            x = int(counts[i])
            for v in hashes[w.first[i] : w.first[i + 1]].tolist():
                x = (x * int(multiplier) + v) % 2**64
            lane[first[i]] = mix(np.array([x], np.uint64))[0]
        out.append(lane)
    return out[0], out[1], first


def distinct_sets(values: np.ndarray, second: np.ndarray, first: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Each document's shingles sorted and without repeats, in both lanes, and the new offsets."""
    doc = np.repeat(np.arange(len(first) - 1), np.diff(first))
    order = np.argsort(values, kind="stable")
    order = order[np.argsort(doc[order], kind="stable")]
    v, s, d = values[order], second[order], doc[order]
    if ((v[1:] == v[:-1]) & (s[1:] != s[:-1]) & (d[1:] == d[:-1])).any():  # the first lane alone cannot tell some apart
        order = np.lexsort((second, values, doc))
        v, s, d = values[order], second[order], doc[order]
    keep = np.ones(len(v), bool)
    keep[1:] = (v[1:] != v[:-1]) | (s[1:] != s[:-1]) | (d[1:] != d[:-1])
    v, s, d = v[keep], s[keep], d[keep]
    return v, s, np.searchsorted(d, np.arange(len(first)))
