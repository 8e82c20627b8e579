"""Rank-synchronous pair merging on ragged numpy arrays.

A batch of pre-tokens is one flat array of symbols with the offset of each sequence.  Each round
finds every sequence's lowest-rank adjacent pair (leftmost on ties), merges all of those at once and
sets finished sequences aside, so a batch takes as many rounds as its longest merge chain.
"""

from __future__ import annotations

import heapq

import numpy as np

NO_RANK = np.int64(2**31 - 1)
LONG_SEQUENCE = 192


class PairTable:
    """Open-addressed map from a symbol pair to (rank, merged symbol), probed for whole arrays."""

    def __init__(self, left: np.ndarray, right: np.ndarray, rank: np.ndarray, merged: np.ndarray):
        key = (left.astype(np.uint64) << np.uint64(32)) | right.astype(np.uint64)
        bits = max(4, int(np.ceil(np.log2(max(1, len(key)) * 2.5))))
        self.shift = np.uint64(64 - bits)
        self.mask = (1 << bits) - 1
        self.keys = np.full(1 << bits, 2**64 - 1, dtype=np.uint64)
        self.rank = np.full(1 << bits, NO_RANK, dtype=np.int64)
        self.merged = np.zeros(1 << bits, dtype=np.int64)
        todo, slot = np.arange(len(key)), self._slot(key)
        while len(todo):
            free = self.keys[slot] == 2**64 - 1
            spot, first = np.unique(slot[free], return_index=True)
            won = np.flatnonzero(free)[first]
            at = todo[won]
            self.keys[spot], self.rank[spot], self.merged[spot] = key[at], rank[at], merged[at]
            rest = np.ones(len(todo), bool)
            rest[won] = False
            todo, slot = todo[rest], (slot[rest] + 1) & self.mask
        self.pairs = None

    def _slot(self, key: np.ndarray) -> np.ndarray:
        return ((key * np.uint64(0x9E3779B97F4A7C15)) >> self.shift).astype(np.int64)

    def find(self, left: np.ndarray, right: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Rank (``NO_RANK`` if the pair does not merge) and merged symbol of each pair."""
        key = (left.astype(np.uint64) << np.uint64(32)) | right.astype(np.uint64)
        slot = self._slot(key)
        seen = self.keys[slot]
        todo = np.flatnonzero((seen != key) & (seen != 2**64 - 1))
        while len(todo):
            slot[todo] = (slot[todo] + 1) & self.mask
            seen = self.keys[slot[todo]]
            todo = todo[(seen != key[todo]) & (seen != 2**64 - 1)]
        hit = self.keys[slot] == key
        return np.where(hit, self.rank[slot], NO_RANK), self.merged[slot]

    def one(self, left: int, right: int) -> tuple[int, int] | None:
        if self.pairs is None:
            used = self.keys != 2**64 - 1
            self.pairs = dict(zip(self.keys[used].tolist(), zip(self.rank[used].tolist(), self.merged[used].tolist())))
        return self.pairs.get((left << 32) | right)


def _merge_long(table: PairTable, symbols: list[int]) -> list[int]:
    """One long sequence, by a heap of (rank, position) over a linked list: O(n log n)."""
    n = len(symbols)
    nxt, prev, sym, alive = list(range(1, n + 1)), list(range(-1, n - 1)), list(symbols), [True] * n
    heap = []

    def push(i: int) -> None:
        j = nxt[i]
        if j < n and (hit := table.one(sym[i], sym[j])):
            heapq.heappush(heap, (hit[0], i, sym[i], sym[j], hit[1]))

    for i in range(n - 1):
        push(i)
    while heap:
        _, i, a, b, merged = heapq.heappop(heap)
        j = nxt[i] if alive[i] else n
        if j >= n or not alive[i] or sym[i] != a or sym[j] != b:
            continue
        sym[i], alive[j] = merged, False
        nxt[i] = nxt[j]
        if nxt[i] < n:
            prev[nxt[i]] = i
        if prev[i] >= 0:
            push(prev[i])
        push(i)
    return [s for s, a in zip(sym, alive) if a]


def merge(table: PairTable, symbols: np.ndarray, lengths: np.ndarray, last_pair: np.ndarray | None = None) -> tuple[np.ndarray, np.ndarray]:
    """Merge every sequence to its end; ``(symbols, lengths)`` of the survivors, in input order.

    ``last_pair`` (two columns) receives the pair that each sequence of ``LONG_SEQUENCE`` symbols at most merged last.
    """
    n = len(lengths)
    out_len = np.array(lengths, dtype=np.int64)
    starts = np.cumsum(out_len) - out_len
    out: list[tuple[np.ndarray, np.ndarray, np.ndarray]] = []
    for s in np.flatnonzero(out_len > LONG_SEQUENCE):
        got = np.array(_merge_long(table, symbols[starts[s] : starts[s] + out_len[s]].tolist()), dtype=np.int64)
        out.append((np.array([s]), np.array([len(got)]), got))
    short = (out_len <= LONG_SEQUENCE) & (out_len > 0)
    ids = np.flatnonzero(short)
    sym = np.asarray(symbols, dtype=np.int64)[np.repeat(short, out_len)]
    length = out_len[ids]
    if len(ids):
        first = np.cumsum(length) - length
        last = np.zeros(len(sym), bool)
        last[first + length - 1] = True
        rank = np.full(len(sym), NO_RANK)
        made = np.zeros(len(sym), dtype=np.int64)
        pairs = np.flatnonzero(~last)
        rank[pairs], made[pairs] = table.find(sym[pairs], sym[pairs + 1])
        while len(ids):
            best = np.minimum.reduceat((rank << 32) | np.arange(len(sym)), first)
            going = (best >> 32) != NO_RANK
            if not going.all():
                stop = np.repeat(~going, length)
                out.append((ids[~going], length[~going], sym[stop]))
                go = ~stop
                sym, rank, made, last = sym[go], rank[go], made[go], last[go]
                ids, length = ids[going], length[going]
                if not len(ids):
                    break
                first = np.cumsum(length) - length
                best = np.minimum.reduceat((rank << 32) | np.arange(len(sym)), first)
            at = best & 0xFFFFFFFF
            if last_pair is not None:
                last_pair[ids] = np.stack((sym[at], sym[at + 1]), axis=1)
            sym[at] = made[at]
            last[at] = last[at + 1]
            keep = np.ones(len(sym), bool)
            keep[at + 1] = False
            moved = at - np.arange(len(at))
            sym, rank, made, last = sym[keep], rank[keep], made[keep], last[keep]
            length = length - 1
            first = np.cumsum(length) - length
            rank[moved] = NO_RANK
            here = moved[~last[moved]]
            before = moved[moved > first] - 1
            for p in (here, before):
                rank[p], made[p] = table.find(sym[p], sym[p + 1])
    if not out:
        return np.zeros(0, dtype=np.int64), out_len
    which = np.concatenate([o[0] for o in out])
    size = np.concatenate([o[1] for o in out])
    flat = np.concatenate([o[2] for o in out])
    out_len[which] = size
    target = np.cumsum(out_len) - out_len
    index = np.repeat(target[which] - (np.cumsum(size) - size), size) + np.arange(len(flat))
    result = np.empty(len(flat), dtype=np.int64)
    result[index] = flat
    return result, out_len
