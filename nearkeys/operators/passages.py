"""Sketches of every passage of a text, looked up in a block index of the asked keys, in one Arrow pass.

Windows slide by one word, so that a passage is seen wherever it stands.  Their sketches are differences of
running bit counts; counts are kept modulo 256, which is exact for windows of fewer than 256 words.
"""

from __future__ import annotations

import hashlib
import re
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from nearkeys.functions.bits import parts
from nearkeys.functions.signatures import BLANKS, tokens

#: Words whose running counts are held at a time; asked keys in one index; words whose hash is remembered.
CHUNK_WORDS, MAX_KEYS, MAX_WORDS = 16_384, 1_000_000, 1_000_000
TABLE_BITS = 16


class _Hashes(dict):
    def __missing__(self, word: str) -> int:
        if len(self) >= MAX_WORDS:
            self.clear()
        h = self[word] = int.from_bytes(hashlib.md5(word.encode()).digest()[:8], "big")
        return h


def _keys(counts: np.ndarray, length: np.ndarray | int) -> np.ndarray:
    half = np.asarray(length, np.uint8) // 2
    return np.packbits(counts > (half[:, None] if half.ndim else half), axis=1, bitorder="little").view(np.uint64).ravel()


def windows(texts: list[str | None], lengths: list[int], known: dict | None = None) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """``(rows, keys)``: SimHash of every window of each length in lower-case texts; a shorter text is one window."""
    known, blank = _Hashes() if known is None else known, re.compile(BLANKS)
    if max(lengths) > 255:
        raise ValueError("windows of at most 255 words")

    def chunk(rows: list[int], hashes: list[list[int]]) -> Iterator[tuple[np.ndarray, np.ndarray]]:
        sizes = np.array([len(h) for h in hashes])
        flat = np.concatenate([np.array(h, np.uint64) for h in hashes])
        bits = np.unpackbits(flat.view(np.uint8).reshape(-1, 8), axis=1, bitorder="little")
        run = np.zeros((len(flat) + 1, 64), np.uint8)
        np.cumsum(bits, axis=0, dtype=np.uint8, out=run[1:])
        ids, stop = np.array(rows), np.cumsum(sizes)
        first = stop - sizes
        owner, left = np.repeat(ids, sizes), np.repeat(stop, sizes) - np.arange(len(flat))
        for length in lengths:
            if len(flat) >= length:
                at = np.flatnonzero(left[: len(flat) - length + 1] >= length)
                yield owner[at], _keys(run[length:] - run[:-length], length)[at]
        short = np.flatnonzero(sizes < max(lengths))
        if len(short):
            yield ids[short], _keys(run[stop[short]] - run[first[short]], sizes[short])

    rows, hashes, total = [], [], 0
    for row, text in enumerate(texts):
        h = [known[w] for w in blank.split(text) if w] if text else []
        if not h:
            continue
        rows.append(row)
        hashes.append(h)
        total += len(h)
        if total >= CHUNK_WORDS:
            yield from chunk(rows, hashes)
            rows, hashes, total = [], [], 0
    if rows:
        yield from chunk(rows, hashes)


class BlockIndex:
    """Exact-block index of a batch of keys; ``near`` gives all pairs within k bits."""

    def __init__(self, keys: np.ndarray, k: int):
        self.k, self.parts = k, []
        for part in parts(64, k, "exact_block"):
            ((shift, length),) = part.segments
            # buckets by at most 16 bits of the block: more candidates for long blocks, the same answers
            mask = np.uint64((1 << min(length, TABLE_BITS)) - 1)
            bucket = (keys >> np.uint64(shift)) & mask
            count = np.bincount(bucket.astype(np.int64), minlength=int(mask) + 1)
            self.parts.append((np.uint64(shift), mask, count, np.cumsum(count) - count, keys[np.argsort(bucket, kind="stable")]))

    def near(self, asked: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """``(position in asked, key, dist)``; a pair can come once for each block."""
        out = []
        for shift, mask, count, start, keys in self.parts:
            bucket = ((asked >> shift) & mask).astype(np.int64)
            n = count[bucket]
            hit = np.flatnonzero(n)
            n = n[hit]
            at = np.repeat(hit, n)
            place = np.arange(len(at)) - np.repeat(np.cumsum(n) - n, n) + np.repeat(start[bucket[hit]], n)
            other = keys[place]
            dist = np.bitwise_count(asked[at] ^ other)
            good = dist <= self.k
            out.append((at[good], other[good], dist[good]))
        return tuple(np.concatenate(x) for x in zip(*out))


def _near_passages(docs: DataFrame, keys: np.ndarray, lengths: list[int], k: int) -> DataFrame:
    def run(batches):
        index, known = BlockIndex(keys, k), _Hashes()
        for batch in batches:
            found: dict[tuple[int, int], int] = {}
            for rows, asked in windows(batch.column("text").to_pylist(), lengths, known):
                at, key, dist = index.near(asked)
                for pair, d in zip(zip(rows[at].tolist(), key.view(np.int64).tolist()), dist.tolist()):
                    found[pair] = min(d, found.get(pair, d))
            take = pa.array([row for row, _ in found], pa.int64())
            yield pa.RecordBatch.from_arrays([batch.column("doc_id").take(take), pa.array([key for _, key in found], pa.int64()), pa.array(list(found.values()), pa.int32())], ["doc_id", "item_key", "dist"])

    return docs.mapInArrow(run, f"doc_id {docs.schema['doc_id'].dataType.simpleString()}, item_key long, dist int")


def item_keys(items: DataFrame, *, words: int) -> DataFrame:
    """``(item_id, item_key)``: every window of ``words`` words of an item; a shorter item is one window."""

    def run(batches):
        for batch in batches:
            for rows, keys in windows(batch.column("text").to_pylist(), [words]):
                yield pa.RecordBatch.from_arrays([batch.column("item_id").take(pa.array(rows)), pa.array(keys.view(np.int64))], ["item_id", "item_key"])

    rows = items.select("item_id", F.lower("text").alias("text"))
    return rows.mapInArrow(run, f"item_id {items.schema['item_id'].dataType.simpleString()}, item_key long").distinct()


def contamination(docs: DataFrame, items: DataFrame, *, k: int, words: int = 24) -> DataFrame:
    """``(item_id, doc_id, dist)``: documents with a passage whose sketch lies within k bits of an item's passage.

    Passages of both sides start at every word.  They have ``words`` words, and in documents also the length
    of each item that is shorter; so an item, or ``words`` words of it, that stands anywhere in a document
    is found at distance 0.  Item keys go to the tasks in batches of about ``MAX_KEYS`` at most.
    """
    asked = item_keys(items, words=words)
    n = F.least(F.size(tokens("text")), F.lit(words)).alias("n")
    lengths = sorted({r["n"] for r in items.select(n).distinct().collect() if r["n"] and r["n"] > 0} | {words})
    texts = docs.select("doc_id", F.lower("text").alias("text"))
    distinct = asked.select("item_key").distinct()
    batches = max(1, -(-distinct.count() // MAX_KEYS))
    found = None
    for i in range(batches):
        part = distinct.filter(F.pmod(F.xxhash64("item_key"), F.lit(batches)) == i)
        keys = np.array([r["item_key"] for r in part.collect()], np.int64).view(np.uint64)
        near = _near_passages(texts, keys, lengths, k)
        found = near if found is None else found.union(near)
    return found.join(asked, "item_key").groupBy("item_id", "doc_id").agg(F.min("dist").alias("dist"))
