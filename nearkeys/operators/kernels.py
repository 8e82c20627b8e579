"""numpy kernels of packed shards: directories, key layouts, clusters, candidate checks.

A shard holds the keys of one part whose configurations share a prefix, sorted by configuration (and
by weight or cluster inside).  All words are unsigned 64-bit.  Checks run over flat arrays of
(query, position) pairs, in chunks of bounded size.
"""

from __future__ import annotations

import math
from dataclasses import dataclass, field
from itertools import combinations

import numpy as np

U = np.uint64
CHUNK = 1 << 22
#: Probes of one range times its keys (or clusters) from which they are compared as a table; cells of such a table.
DENSE, CELLS = 1 << 12, 1 << 18
#: What starting one such table costs, in cells; lookups in a second block that are made at once; answers of a shard that
#: are handed on at once.
TABLE, LOOKUPS, ANSWERS = 1 << 14, 1 << 21, 1 << 20
NONE = np.iinfo(np.int64).max
LAYOUTS = ("aligned64", "unaligned", "split", "split_xor")
DIRECTORIES = ("binary_search", "unary_select", "table", "elias_fano")


def popcount(x: np.ndarray) -> np.ndarray:
    return np.bitwise_count(x).astype(np.int64)


def ones(n: int) -> np.uint64:
    return U((1 << n) - 1)


def block(key: np.ndarray, shift: int, length: int) -> np.ndarray:
    return (key >> U(shift)) & ones(length)


def elide(key: np.ndarray, shift: int, length: int) -> np.ndarray:
    """The bits outside the block, moved together."""
    low = key & ones(shift)
    high = (key >> U(shift + length)) << U(shift) if shift + length < 64 else np.zeros_like(key)
    return low | high


def restore(rest: np.ndarray, config: np.ndarray, shift: int, length: int) -> np.ndarray:
    low = rest & ones(shift)
    high = (rest >> U(shift)) << U(shift + length) if shift + length < 64 else np.zeros_like(rest)
    return low | (config << U(shift)) | high


def pack_bits(values: np.ndarray, width: int) -> bytes:
    """``width`` bits a value, end to end."""
    if not width or not len(values):
        return b""
    bits = (values[:, None] >> np.arange(width, dtype=np.uint64)) & U(1)
    return np.packbits(bits.astype(np.uint8).ravel(), bitorder="little").tobytes()


def unpack_bits(data: bytes, width: int, at: np.ndarray) -> np.ndarray:
    """The values at positions ``at`` of a packed array: nine bytes around each are shifted into place."""
    if not width:
        return np.zeros(len(at), np.uint64)
    raw = np.frombuffer(data + b"\0" * 9, np.uint8)
    bit = at.astype(np.int64) * width
    byte, off = bit >> 3, (bit & 7).astype(np.uint64)
    out = np.zeros(len(at), np.uint64)
    for j in range(8):
        out |= raw[byte + j].astype(np.uint64) << U(8 * j)
    out >>= off
    spill = off > 0
    out[spill] |= raw[byte[spill] + 8].astype(np.uint64) << (U(64) - off[spill])
    return out & ones(width) if width < 64 else out


# --- directories -------------------------------------------------------------------------------


#: Ones between two samples, and the bits over which such a block may spread before its places are listed.
SAMPLE_ONES, SPREAD_BITS = 32, 2048
_B = [U(int(x * 8, 16)) for x in ("55", "33", "0f", "01")]
_place = np.array([[([i for i in range(8) if byte >> i & 1] + [0] * 8)[r] for r in range(8)] for byte in range(256)], np.int64)


def choose_directory(n: int, span: int) -> str:
    """Table where configurations are so few that their answers take fewer bits than keys; Elias-Fano where they
    are far more than keys; else the unary vector with select."""
    if span * max(1.0, math.log2(max(2, n))) <= n:
        return "table"
    return "elias_fano" if span > 16 * max(n, 1) else "unary_select"


def bisect(value, lo: np.ndarray, hi: np.ndarray, target: np.ndarray, *, right: bool = False) -> np.ndarray:
    """Where ``target[i]`` belongs in the sorted ``value(lo[i]) ... value(hi[i] - 1)``; all searches halve at once."""
    lo, hi = lo.copy(), hi.copy()
    while len(open_ := np.flatnonzero(lo < hi)):
        mid = (lo[open_] + hi[open_]) >> 1
        got = value(mid)
        up = got <= target[open_] if right else got < target[open_]
        lo[open_[up]] = mid[up] + 1
        hi[open_[~up]] = mid[~up]
    return lo


class Select:
    """A bit vector that finds the one of any rank in constant time.

    The place of every ``SAMPLE_ONES``-th one is kept.  Where the ones after it lie close together, at most
    ``SPREAD_BITS / 64`` words are counted on from there; where they do not, all their places are listed.
    """

    def __init__(self, data: bytes):
        words, blocks, listed = (int(x) for x in np.frombuffer(data, np.int64, 3))
        at = 24
        self.words = np.frombuffer(data, np.uint64, words, at)
        at += 8 * words
        self.samples = np.frombuffer(data, np.uint32, blocks, at)
        at += 4 * blocks
        self.where = np.frombuffer(data, np.int32, blocks, at)
        self.listed = np.frombuffer(data, np.uint32, listed, at + 4 * blocks)

    @staticmethod
    def build(ones_at: np.ndarray, bits: int) -> bytes:
        """From the ascending places of the ones among ``bits`` bits."""
        flags = np.zeros(-(-max(bits, 1) // 64) * 64, np.uint8)
        flags[ones_at] = 1
        padded = np.concatenate((ones_at, np.repeat(ones_at[-1:], -len(ones_at) % SAMPLE_ONES))).reshape(-1, SAMPLE_ONES)
        wide = padded[:, -1] - padded[:, 0] > SPREAD_BITS if len(padded) else np.zeros(0, bool)
        where = np.where(wide, (np.cumsum(wide) - 1) * SAMPLE_ONES, -1)
        listed = padded[wide].ravel()
        head = np.array([len(flags) // 64, len(padded), len(listed)], np.int64).tobytes()
        return head + np.packbits(flags, bitorder="little").tobytes() + padded[:, 0].astype(np.uint32).tobytes() + where.astype(np.int32).tobytes() + listed.astype(np.uint32).tobytes()

    def __call__(self, rank: np.ndarray) -> np.ndarray:
        """Place of the one with ``rank`` ones before it."""
        block_, left = rank // SAMPLE_ONES, rank % SAMPLE_ONES
        where = self.where[block_]
        out = np.empty(len(rank), np.int64)
        wide = where >= 0
        out[wide] = self.listed[where[wide] + left[wide]]
        open_ = np.flatnonzero(~wide)
        first = self.samples[block_[open_]].astype(np.int64)
        word, left = first >> 6, left[open_]
        bits = self.words[word] & (U(2**64 - 1) << (first & 63).astype(np.uint64))
        while len(open_):
            n = popcount(bits)
            here = left < n
            out[open_[here]] = word[here] * 64 + self._in_word(bits[here], left[here])
            go = ~here
            open_, left, word = open_[go], (left - n)[go], word[go] + 1
            bits = self.words[word]
        return out

    def following(self, at: np.ndarray) -> np.ndarray:
        """Place of the next one after each place; there must be one."""
        word, out = at >> 6, np.empty(len(at), np.int64)
        # two shifts, as one by 64 is undefined
        bits, open_ = self.words[word] & ((U(2**64 - 1) << (at & 63).astype(np.uint64)) << U(1)), np.arange(len(at))
        while len(open_):
            here = bits != 0
            x = bits[here]
            out[open_[here]] = word[here] * 64 + popcount((x & (~x + U(1))) - U(1))
            go = ~here
            open_, word = open_[go], word[go] + 1
            bits = self.words[word]
        return out

    @staticmethod
    def _in_word(bits: np.ndarray, left: np.ndarray) -> np.ndarray:
        """The same inside one word: counts of its bytes, summed up, show the byte; a table shows the bit."""
        n = bits - ((bits >> U(1)) & _B[0])
        n = (n & _B[1]) + ((n >> U(2)) & _B[1])
        n = ((n + (n >> U(4))) & _B[2]) * _B[3]
        up_to = n.view(np.uint8).reshape(-1, 8).astype(np.int64)
        byte = (up_to <= left[:, None]).sum(axis=1)
        before = np.where(byte > 0, up_to[np.arange(len(byte)), byte - 1], 0)
        value = (bits >> (8 * byte).astype(np.uint64)) & U(255)
        return 8 * byte + _place[value.astype(np.int64), left - before]


def unary(starts: np.ndarray, n: int) -> bytes:
    """A one for each configuration (and one more at the end) before a zero for each of its keys."""
    return Select.build(starts + np.arange(len(starts)), len(starts) + n)


class Directory:
    """Ranges of configurations (relative to the shard's first) in a sorted shard."""

    def __init__(self, kind: str, data: bytes, n: int, span: int):
        self.kind, self.n, self.span = kind, n, span
        if kind == "binary_search":
            self.configs = np.frombuffer(data, np.uint64)
        elif kind == "table":
            self.starts = np.frombuffer(data, np.uint32).astype(np.int64)
        elif kind == "unary_select":
            self.select = Select(data)
        else:
            self.width, low = (int(x) for x in np.frombuffer(data, np.int64, 2))
            self.low, self.select = data[16 : 16 + low], Select(data[16 + low :])

    @staticmethod
    def build(kind: str, configs: np.ndarray, span: int) -> bytes:
        """``configs``: sorted, relative to the shard's first."""
        n = len(configs)
        if kind == "binary_search":
            return configs.astype(np.uint64).tobytes()
        if kind == "table":
            return np.searchsorted(configs, np.arange(span + 1, dtype=np.uint64)).astype(np.uint32).tobytes()
        if kind == "unary_select":
            return unary(np.searchsorted(configs, np.arange(span + 1, dtype=np.uint64)), n)
        if kind == "elias_fano":
            # the low bits of each key's configuration in full, the high bits as a unary vector over their values
            width = max(0, int(math.log2(span / n))) if n and span > n else 0
            low = pack_bits(configs & ones(width), width)
            high = np.searchsorted(configs >> U(width), np.arange((span >> width) + 1, dtype=np.uint64))
            return np.array([width, len(low)], np.int64).tobytes() + low + unary(high, n)
        raise ValueError(kind)

    def _unary_ranges(self, c: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        at = self.select(c)
        return at - c, self.select.following(at) - (c + 1)

    def ranges(self, config: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        if not len(config):
            return np.zeros(0, np.int64), np.zeros(0, np.int64)
        if self.kind == "binary_search":
            return np.searchsorted(self.configs, config, "left"), np.searchsorted(self.configs, config, "right")
        c = config.astype(np.int64)
        if self.kind == "table":
            return self.starts[c], self.starts[c + 1]
        if self.kind == "unary_select":
            return self._unary_ranges(c)
        start, stop = self._unary_ranges((config >> U(self.width)).astype(np.int64))
        low = config & ones(self.width)

        def value(at: np.ndarray) -> np.ndarray:
            return unpack_bits(self.low, self.width, at)

        return bisect(value, start, stop, low), bisect(value, start, stop, low, right=True)

    def decode(self) -> np.ndarray:
        """Configuration of every key, in order."""
        if self.kind == "binary_search":
            return self.configs
        if self.kind == "table":
            return np.repeat(np.arange(self.span, dtype=np.uint64), np.diff(self.starts))
        width = self.width if self.kind == "elias_fano" else 0
        start, stop = self._unary_ranges(np.arange(self.span >> width))
        high = np.repeat(np.arange(len(start), dtype=np.uint64), stop - start)
        return high if not width else (high << U(width)) | unpack_bits(self.low, width, np.arange(self.n))


class EliasFanoKeys:
    """Sorted whole keys at about n log(2^m / n) + 2 n bits: low bits packed, high bits in unary."""

    def __init__(self, keys: np.ndarray, m: int):
        keys = np.sort(keys)
        self.n, self.m = len(keys), m
        self.width = max(0, m - max(1, int(math.log2(max(1, self.n)))))
        self.low = pack_bits(keys & ones(self.width), self.width)
        high = (keys >> U(self.width)).astype(np.int64)
        bits = np.zeros((self.n + (1 << (m - self.width)) + 7) // 8 * 8, np.uint8)
        bits[high + np.arange(self.n)] = 1
        self.high = np.packbits(bits, bitorder="little").tobytes()

    @classmethod
    def load(cls, n: int, width: int, low: bytes, high: bytes) -> EliasFanoKeys:
        out = cls.__new__(cls)
        out.n, out.width, out.low, out.high = n, width, low, high
        return out

    @property
    def bits_per_key(self) -> float:
        return 8 * (len(self.low) + len(self.high)) / max(1, self.n)

    def decode(self) -> np.ndarray:
        marks = np.flatnonzero(np.unpackbits(np.frombuffer(self.high, np.uint8), bitorder="little"))[: self.n]
        return ((marks - np.arange(self.n)).astype(np.uint64) << U(self.width)) | unpack_bits(self.low, self.width, np.arange(self.n))


# --- clusters ----------------------------------------------------------------------------------


def default_tau(k: int) -> int | None:
    """Least cluster size by k (fixed values); none for k <= 3, where clusters do not pay."""
    return None if k <= 3 else 32 if k <= 5 else 64 if k <= 7 else 128


def _mix(x: np.ndarray, seed: int) -> np.ndarray:
    x = (x ^ U(seed * 0x9E3779B97F4A7C15 % 2**64)) * U(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> U(27))) * U(0x94D049BB133111EB)
    return x ^ (x >> U(31))


def greedy_clusters(keys: np.ndarray, tau: int, most: int, *, seed: int = 42, pivot_rule: str = "farthest") -> tuple[np.ndarray, list[tuple[int, int, int]]]:
    """Order of ``keys`` by cluster, and (pivot, radius, size) of each cluster in selection order.

    The next pivot is one of the keys farthest from the last (ties by a seeded hash); a cluster takes
    all keys left within the least radius that holds ``tau`` of them, or all with radius ``most``.
    Rules ``random`` and ``medoid_sample`` choose pivots otherwise, for comparison.
    """
    left, tie = np.arange(len(keys)), _mix(keys, seed)
    order, clusters, last = [], [], None
    while len(left):
        now = keys[left]
        if pivot_rule == "medoid_sample":
            some = now[np.argsort(tie[left])[:32]]
            pivot = some[np.bitwise_count(some[:, None] ^ some[None]).sum(axis=1, dtype=np.int64).argmin()]
        elif pivot_rule == "random" or last is None:
            pivot = now[tie[left].argmin()]
        else:
            far = popcount(now ^ last)
            best = np.flatnonzero(far == far.max())
            pivot = now[best[tie[left[best]].argmin()]]
        dist = popcount(now ^ pivot)
        within = np.cumsum(np.bincount(dist, minlength=most + 1))
        radius = int(np.argmax(within >= tau)) if within[-1] >= tau else most
        inside = dist <= radius
        order.append(left[inside])
        clusters.append((int(pivot), radius, int(inside.sum())))
        left, last = left[~inside], pivot
    return np.concatenate(order) if order else left, clusters


# --- shards ------------------------------------------------------------------------------------


@dataclass
class Spec:
    """What a packed index is made of; ``shift, length`` of each part, and one choice per dimension."""

    m: int
    k: int
    errors: int
    segments: list[tuple[int, int]]
    prefix_bits: list[int]
    layout: str = "split_xor"
    directory: str | None = None
    prune: str | None = None
    tau: int | None = None
    pivot: int = 0
    tight: bool = False
    seed: int = 42
    pivot_rule: str = "farthest"


def build_shard(keys: np.ndarray, part: int, prefix: int, spec: Spec) -> dict:
    """One packed row from the (unsorted, distinct) keys of a part and prefix."""
    shift, length = spec.segments[part]
    low_bits = length - spec.prefix_bits[part]
    config = block(keys, shift, length)
    weight = popcount(keys ^ U(spec.pivot))
    order = np.lexsort((keys, weight, config)) if spec.prune == "weight" else np.lexsort((keys, config))
    keys, config, weight = keys[order], config[order], weight[order]
    base, span = prefix << low_bits, 1 << low_bits
    pivots = []
    if spec.prune == "bounded" and spec.tau:
        edges = np.flatnonzero(np.concatenate(([True], config[1:] != config[:-1], [True])))
        for a, b in zip(edges[:-1].tolist(), edges[1:].tolist()):
            if b - a < spec.tau:
                continue
            own, clusters = greedy_clusters(keys[a:b], spec.tau, spec.m - length, seed=spec.seed, pivot_rule=spec.pivot_rule)
            keys[a:b] = keys[a:b][own]
            at = a
            for p, radius, size in clusters:
                pivots.append((p, radius, at, size, a))
                at += size
        weight = popcount(keys ^ U(spec.pivot))
    kind = spec.directory or choose_directory(len(keys), span)
    rest, width = elide(keys, shift, length), spec.m - length
    lo = hi = b""
    if spec.layout == "aligned64":
        lo = keys.tobytes()
    elif spec.layout == "unaligned":
        lo = pack_bits(rest, width)
    elif spec.layout in ("split", "split_xor"):
        low = rest & ones(32)
        high = rest >> U(32)
        lo = (low ^ high if spec.layout == "split_xor" else low).astype(np.uint32).tobytes()
        hi = pack_bits(high, max(0, width - 32))
    else:
        raise ValueError(spec.layout)
    table = np.array(pivots, dtype=[("pivot", "u8"), ("radius", "u1"), ("start", "u4"), ("size", "u4"), ("group", "u4")])
    return {
        "part": part, "prefix": prefix, "n": len(keys), "cfg_base": base - 2**64 if base >> 63 else base, "cfg_span": span, "dir_kind": kind,
        "dir": Directory.build(kind, config - U(base), span), "layout": spec.layout, "lo": lo, "hi": hi,
        "wdir": weight.astype(np.uint8).tobytes() if spec.prune == "weight" else None, "pivots": table.tobytes() if spec.prune == "bounded" else None,
    }


PIVOT = np.dtype([("pivot", "u8"), ("radius", "u1"), ("start", "u4"), ("size", "u4"), ("group", "u4")])


class Shard:
    """A packed row opened for checks."""

    def __init__(self, row: dict, spec: Spec):
        self.row, self.spec, self.part = row, spec, row["part"]
        self.shift, self.length = spec.segments[self.part]
        self.base, self.span, self.n = row["cfg_base"] & (2**64 - 1), row["cfg_span"], row["n"]
        self.directory = Directory(row["dir_kind"], row["dir"], self.n, self.span)
        self.weights = np.frombuffer(row["wdir"], np.uint8).astype(np.int64) if row["wdir"] is not None else None
        self.pivots = np.frombuffer(row["pivots"], PIVOT) if row["pivots"] is not None else None
        if row["layout"] == "aligned64":
            self.keys = np.frombuffer(row["lo"], np.uint64)
        elif row["layout"] in ("split", "split_xor"):
            self.lo = np.frombuffer(row["lo"], np.uint32)

    def first_word(self, q: np.ndarray) -> np.ndarray:
        rest = elide(q, self.shift, self.length)
        low = rest & ones(32)
        return (low ^ (rest >> U(32)) if self.row["layout"] == "split_xor" else low).astype(np.uint32)

    def words(self, start: int, stop: int) -> np.ndarray:
        """What a first look compares of the keys in a range: the first word, or all that the layout keeps."""
        if self.row["layout"] == "aligned64":
            return self.keys[start:stop]
        if self.row["layout"] == "unaligned":
            return unpack_bits(self.row["lo"], self.spec.m - self.length, np.arange(start, stop))
        return self.lo[start:stop]

    def query_words(self, q: np.ndarray) -> np.ndarray:
        """The same of queries."""
        if self.row["layout"] == "aligned64":
            return q
        return elide(q, self.shift, self.length) if self.row["layout"] == "unaligned" else self.first_word(q)

    def key_at(self, at: np.ndarray, config: np.ndarray) -> np.ndarray:
        if self.row["layout"] == "aligned64":
            return self.keys[at]
        width = self.spec.m - self.length
        if self.row["layout"] == "unaligned":
            rest = unpack_bits(self.row["lo"], width, at)
        else:
            high = unpack_bits(self.row["hi"], max(0, width - 32), at)
            low = self.lo[at].astype(np.uint64)
            rest = (low ^ high if self.row["layout"] == "split_xor" else low) | (high << U(32))
        return restore(rest, config, self.shift, self.length)


@dataclass
class Counts:
    """Work per query."""

    searches: np.ndarray
    ranges: np.ndarray = field(default=None)
    checks: np.ndarray = field(default=None)
    first_pass: np.ndarray = field(default=None)
    pivots: np.ndarray = field(default=None)
    skipped: np.ndarray = field(default=None)
    exits: np.ndarray = field(default=None)

    @classmethod
    def zero(cls, n: int) -> Counts:
        return cls(*(np.zeros(n, np.int64) for _ in range(7)))


def _probe(shard: Shard, q: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(query, configuration relative to the shard, errors spent) of all lookups that fall in this shard."""
    low_bits = int(shard.span).bit_length() - 1
    config = block(q, shard.shift, shard.length)
    apart = (config >> U(low_bits)) ^ U(shard.base >> low_bits)
    spent = popcount(apart)
    low = config & ones(low_bits)
    who, what, cost = [], [], []
    for e in range(shard.spec.errors + 1):
        ok = np.flatnonzero(spent <= shard.spec.errors - e)
        if not len(ok):
            continue
        masks = np.array([sum(1 << i for i in c) for c in combinations(range(low_bits), e)], np.uint64)
        who.append(np.repeat(ok, len(masks)))
        what.append((low[ok][:, None] ^ masks[None]).ravel())
        cost.append(np.repeat(spent[ok] + e, len(masks)))
    if not who:
        return np.zeros(0, np.int64), np.zeros(0, np.uint64), np.zeros(0, np.int64)
    return np.concatenate(who), np.concatenate(what), np.concatenate(cost)


def _bounded(shard: Shard, q: np.ndarray, who: np.ndarray, start: np.ndarray, stop: np.ndarray, budget: np.ndarray, counts: Counts):
    """Replace ranges that have clusters by the clusters to scan: skip far ones, end after a close one."""
    pv = shard.pivots
    if not len(pv):
        return who, start, stop, np.arange(len(who))
    first = np.searchsorted(pv["group"], start, "left")
    last = np.searchsorted(pv["group"], start, "right")
    plain = first == last
    n = (last - first)[~plain]
    owner = np.repeat(np.flatnonzero(~plain), n)
    at = np.arange(n.sum()) - np.repeat(np.cumsum(n) - n, n) + np.repeat(first[~plain], n)
    radius = pv["radius"][at].astype(np.int64)
    room = budget[owner]
    # under a tight budget the errors spent in the block leave the distance as well
    dist = popcount(pv["pivot"][at] ^ q[who[owner]]) - (shard.spec.k - room)
    exits = dist <= radius - room
    # clusters after the first exit of their range are never looked at
    rank = np.arange(len(at))
    first_exit = np.full(len(start), NONE)
    np.minimum.at(first_exit, owner[exits], rank[exits])
    seen = rank <= first_exit[owner]
    skip = dist >= radius + room + 1
    last_of = np.repeat(np.cumsum(n) - 1, n)
    counts.pivots += np.bincount(who[owner[seen]], minlength=len(q))
    counts.skipped += np.bincount(who[owner[seen & skip]], minlength=len(q))
    counts.exits += np.bincount(who[owner[exits & seen & (rank < last_of)]], minlength=len(q))
    take = seen & ~skip
    s = pv["start"][at[take]].astype(np.int64)
    e = s + pv["size"][at[take]]
    keep = np.flatnonzero(plain)
    origin = np.concatenate((keep, owner[take]))
    return who[origin], np.concatenate((start[keep], s)), np.concatenate((stop[keep], e)), origin


def _groups(*by: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """An order that brings equal rows together, and where each group starts in it (and the last one ends)."""
    order = np.lexsort(by)
    change = np.zeros(max(0, len(order) - 1), bool)
    for x in by:
        change |= x[order[1:]] != x[order[:-1]]
    return order, np.concatenate(([0], np.flatnonzero(change) + 1, [len(order)])) if len(order) else np.zeros(1, np.int64)


def _nonzero(cells: np.ndarray) -> np.ndarray:
    """Places of the true cells of a table; where they are few, eight cells at a time."""
    flat = cells.ravel()
    if np.count_nonzero(flat) > len(flat) >> 6:
        return np.flatnonzero(flat)
    whole = len(flat) & ~7
    at = np.flatnonzero(flat[:whole].view(np.uint64))
    at = (at[:, None] * 8 + np.arange(8)).ravel()
    at = at[flat[at]]
    return at if whole == len(flat) else np.concatenate((at, whole + np.flatnonzero(flat[whole:])))


def _product(qwords: np.ndarray, words: np.ndarray, limit: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(row, column) of all pairs that differ in ``limit`` bits of the row at most; tables stay in the processor's cache."""
    rows, columns, wide = [], [], min(len(words), CELLS >> 4)
    tall = max(1, CELLS // max(1, wide))
    for i in range(0, len(qwords), tall):
        for j in range(0, len(words), wide):
            near = np.bitwise_count(qwords[i : i + tall, None] ^ words[None, j : j + wide]) <= limit[i : i + tall, None]
            at = _nonzero(near)
            if len(at):
                r = at // near.shape[1]
                rows.append(r + i)
                columns.append(at - r * near.shape[1] + j)
    return (np.concatenate(rows), np.concatenate(columns)) if rows else (np.zeros(0, np.int64), np.zeros(0, np.int64))


def _bounded_table(shard: Shard, q: np.ndarray, budget: np.ndarray, first: int, last: int) -> tuple[np.ndarray, ...]:
    """Clusters ``first`` to ``last`` of one range against its probes, as :func:`_bounded`: the table of clusters to scan,
    and pivots, skips and exits of each probe."""
    pv = shard.pivots[first:last]
    room, radius = budget.astype(np.int16)[:, None], pv["radius"].astype(np.int16)[None]
    dist = np.bitwise_count(q[:, None] ^ pv["pivot"][None]).astype(np.int16) - (np.int16(shard.spec.k) - room)
    exits = dist <= radius - room
    stop = np.where(exits.any(axis=1), exits.argmax(axis=1), len(pv))
    seen = np.arange(len(pv))[None] <= stop[:, None]
    skip = seen & (dist >= radius + room + 1)
    return seen & ~skip, seen.sum(axis=1), skip.sum(axis=1), stop < len(pv) - 1


def _inner(spec: Spec, part: int, spent: int) -> tuple[list[int], int, int]:
    """Other blocks of which an answer has few errors in one at least: their numbers, and the least and most errors there.

    An answer that this part reports has more than ``errors`` in every earlier block, so the later ones share what is left;
    the last part has no later ones, but then no earlier block may have more than the others leave to it.
    """
    each, later = spec.errors + 1, len(spec.segments) - part - 1
    if later:
        return [*range(part + 1, len(spec.segments))], 0, (spec.k - spent - part * each) // later
    return ([0], each, spec.k - spent - (part - 1) * each) if part else ([], 0, 0)


def _masks(length: int, least: int, most: int) -> np.ndarray:
    """Words of ``least`` to ``most`` of ``length`` bits."""
    words = (sum(1 << x for x in c) for e in range(least, min(most, length) + 1) for c in combinations(range(length), e))
    return np.array([*words], np.uint64)


def _inner_cost(spec: Spec, part: int, spent: np.ndarray, keys: int) -> tuple[float, float]:
    """Cells of the tables that :func:`_by_inner_blocks` makes for probes of one range, with the cost of starting them,
    and the lookups before."""
    cost = many = 0.0
    tables = dict.fromkeys(range(len(spec.segments)), 0.0)
    for e, n in zip(*np.unique(spent, return_counts=True)):
        blocks, least, most = _inner(spec, part, int(e))
        if not blocks:
            return math.inf, math.inf
        for j in blocks:
            length = spec.segments[j][1]
            lookups = sum(math.comb(length, x) for x in range(least, most + 1))
            tables[j] = max(tables[j], min(2.0**length, float(n) * lookups, keys))
            many += float(n) * lookups
            cost += float(n) * lookups * (keys / 2.0**length + 8)
    return cost + TABLE * sum(tables.values()), many


def _by_inner_blocks(shard: Shard, q: np.ndarray, spent: np.ndarray, keys: np.ndarray):
    """(probe, key number, distance) of the answers among the keys of one range, piece by piece: probes meet only keys
    that agree with them, but for few errors, in another block too."""
    spec, wide = shard.spec, np.uint32 if shard.spec.m <= 32 else np.uint64
    small, asked = keys.astype(wide), q.astype(wide)
    mask = [wide(((1 << length) - 1) << s) for s, length in spec.segments]
    held: list[tuple] = []

    def settle(j: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        row, at = (np.concatenate(x) for x in zip(*held))
        held.clear()
        apart = asked[row] ^ small[at]
        fresh = np.ones(len(row), bool)
        for i in range(shard.part):
            fresh &= np.bitwise_count(apart & mask[i]) > spec.errors
        # an earlier one of the inner blocks may find it as well
        for i in range(shard.part + 1, j):
            fresh &= np.bitwise_count(apart & mask[i]) > most[row]
        return row[fresh], at[fresh], np.bitwise_count(apart[fresh]).astype(np.int64)

    most = np.zeros(len(q), np.uint8)
    by_block: dict[int, list] = {}
    for e in np.unique(spent).tolist():
        blocks, least, up_to = _inner(spec, shard.part, e)
        own = np.flatnonzero(spent == e)
        most[own] = max(up_to, 0)
        for j in blocks:
            masks = _masks(spec.segments[j][1], least, up_to)
            target = block(q[own], *spec.segments[j])[:, None] ^ masks
            by_block.setdefault(j, []).append((target.ravel(), np.repeat(own, len(masks))))
    for j in sorted(by_block):
        target, row = (np.concatenate(x) for x in zip(*by_block[j]))
        place = block(keys, *spec.segments[j])
        if spec.segments[j][1] <= 16:  # numpy sorts short words by radix
            target, place = target.astype(np.uint16), place.astype(np.uint16)
        order, sorted_ = np.argsort(target, kind="stable"), np.argsort(place, kind="stable")
        target, row, place = target[order], row[order], place[sorted_]
        words, own = small[sorted_], asked[row]
        values = np.unique(place)
        a, b = (np.searchsorted(target, values, side) for side in ("left", "right"))
        c, d = (np.searchsorted(place, values, side) for side in ("left", "right"))
        limit, many = np.full(len(row), spec.k, np.uint8), 0
        for a, b, c, d in np.stack((a, b, c, d), axis=1)[b > a].tolist():
            # a stretch of probes at a time, so that its hits are few enough to hold
            for i in range(a, b, max(1, 16 * CELLS // (d - c))):
                stop = min(b, i + max(1, 16 * CELLS // (d - c)))
                r, at = _product(own[i:stop], words[c:d], limit[i:stop])
                if len(r):
                    held.append((row[i:stop][r], sorted_[c:d][at]))
                    many += len(r)
                if many > ANSWERS // 4:
                    many = 0
                    yield settle(j)
        if held:
            yield settle(j)


def check_pieces(shard: Shard, q: np.ndarray, counts: Counts, *, only_checks: bool = False, counting: bool = True):
    """``(query index, key, distance)`` of this shard's answers in pieces, each reported by its first part; the work done
    is added to ``counts``.

    Ranges that many queries ask for are compared as tables of queries and keys, the others pair by pair.  With
    ``only_checks`` the keys to check are counted and not looked at, so there are no answers; without ``counting``
    the first check may use what the block has already spent, so ``first_pass`` is not told, and crowded ranges may be
    searched by a second block, of which no work is told.
    """
    spec = shard.spec
    who, config, spent = _probe(shard, q)
    counts.searches += np.bincount(who, minlength=len(q))
    start, stop = shard.directory.ranges(config)
    some = stop > start
    if not counting:
        # earlier blocks of what this part reports have more than ``errors`` each
        some &= spent + shard.part * (spec.errors + 1) <= spec.k
    who, config, spent, start, stop = (x[some] for x in (who, config, spent, start, stop))
    counts.ranges += np.bincount(who, minlength=len(q))
    budget = spec.k - spent if spec.tight else np.full(len(who), spec.k)
    found, held = [], []
    split = spec.layout in ("split", "split_xor")
    qwords = shard.query_words(q)
    # a whole key spends k, and so does a first word that is to be counted as such; else the block has spent its part
    limit = (np.full(len(who), spec.k) if spec.layout == "aligned64" or (split and counting) else spec.k - spent).astype(np.uint8)

    def answers(qi: np.ndarray, at: np.ndarray, full: np.ndarray) -> None:
        key = shard.key_at(at, full)
        dist = popcount(key ^ q[qi])
        hit = dist <= spec.k
        for s, length in spec.segments[: shard.part]:
            hit &= popcount(block(key ^ q[qi], s, length)) > spec.errors
        found.append((qi[hit], key[hit], dist[hit]))

    def release() -> None:
        if held:
            answers(*(np.concatenate(x) for x in zip(*held)))
            held.clear()

    def ready(least: int = ANSWERS):
        """The answers found so far, if they are many."""
        if found and sum(len(f[0]) for f in found) >= least:
            yield tuple(np.concatenate([f[i] for f in found]) for i in range(3))
            found.clear()

    def table(rows: np.ndarray, a: int, b: int) -> None:
        """Probes ``rows`` of one configuration against the keys from a to b."""
        r, c = _product(qwords[who[rows]], shard.words(a, b), limit[rows])
        held.append((who[rows[r]], c + a, config[rows[r]] + U(shard.base)))
        if split:
            counts.first_pass += np.bincount(held[-1][0], minlength=len(q))
        if sum(len(x[0]) for x in held[-64:]) > CHUNK or len(held) > 4096:
            release()

    def pays(rows: np.ndarray, n: int, share: float = 1.0) -> bool:
        """Whether a second block spares probes ``rows`` most looks at a ``share`` of n keys."""
        cells = share * len(rows) * n
        return not counting and cells > 4 * TABLE and 2 * _inner_cost(spec, shard.part, spent[rows], n)[0] < cells

    def inner(rows: np.ndarray, a: int, b: int):
        keys = shard.key_at(np.arange(a, b), np.full(b - a, config[rows[0]] + U(shard.base)))
        for some in np.array_split(rows, -(-int(_inner_cost(spec, shard.part, spent[rows], b - a)[1]) // LOOKUPS)):
            for row, at, dist in _by_inner_blocks(shard, q[who[some]], spent[some], keys):
                found.append((who[some[row]], keys[at], dist))
                yield from ready()

    origin = np.arange(len(who))
    if spec.prune == "weight" and len(who):
        # weights grow inside a range
        w = popcount(q[who] ^ U(spec.pivot))
        # tight: the block has spent some errors, the rest has the others; the window is the rest's then
        near = popcount((q[who] ^ U(spec.pivot)) & ~(ones(shard.length) << U(shard.shift))) + popcount((config + U(shard.base)) ^ block(np.full(len(who), spec.pivot, np.uint64), shard.shift, shard.length))
        w = near if spec.tight else w
        start, stop = bisect(shard.weights.take, start, stop, w - budget), bisect(shard.weights.take, start, stop, w + budget, right=True)
    elif spec.prune == "bounded" and spec.tau and len(who) and len(shard.pivots):
        order, edges = _groups(start)
        heads = start[order[edges[:-1]]]
        first, last = (np.searchsorted(shard.pivots["group"], heads, side) for side in ("left", "right"))
        crowded = np.flatnonzero(np.diff(edges) * (last - first) >= DENSE)
        for g in crowded.tolist():
            own, clusters = order[edges[g] : edges[g + 1]], shard.pivots[first[g] : last[g]]
            size = clusters["size"].astype(np.int64)
            if pays(own, int(size.sum())) and not only_checks:
                # unless the clusters spare as much, as some of the probes tell
                some = own[:: -(-len(own) // 64)]
                left = (_bounded_table(shard, q[who[some]], budget[some], first[g], last[g])[0] @ size).sum()
                if pays(own, int(size.sum()), left / (len(some) * size.sum())):
                    yield from inner(own, int(start[own[0]]), int(stop[own[0]]))
                    continue
            # probes of a range are of different queries, so each is added to once
            for rows in np.array_split(own, -(-len(own) * len(clusters) // CELLS)):
                take, pivots, skipped, exits = _bounded_table(shard, q[who[rows]], budget[rows], first[g], last[g])
                counts.pivots[who[rows]] += pivots
                counts.skipped[who[rows]] += skipped
                counts.exits[who[rows]] += exits
                counts.checks[who[rows]] += take @ size
                if not only_checks:
                    for j, (a, n) in enumerate(zip(clusters["start"].tolist(), clusters["size"].tolist())):
                        table(rows[take[:, j]], a, a + n)
                    yield from ready()
        origin = np.delete(origin, np.concatenate([order[edges[g] : edges[g + 1]] for g in crowded])) if len(crowded) else origin
        _, start, stop, at = _bounded(shard, q, who[origin], start[origin], stop[origin], budget[origin], counts)
        origin = origin[at]
    size = stop - start
    counts.checks += np.bincount(who[origin], size, len(q)).astype(np.int64)
    if only_checks:
        return
    order, edges = _groups(stop, start)
    work = np.add.reduceat(size[order], edges[:-1]) if len(order) else np.zeros(0, np.int64)
    crowded = np.flatnonzero(work >= DENSE)
    for g in crowded.tolist():
        rows = order[edges[g] : edges[g + 1]]
        a, b = int(start[rows[0]]), int(stop[rows[0]])
        if pays(origin[rows], b - a):
            yield from inner(origin[rows], a, b)
        else:
            table(origin[rows], a, b)
            yield from ready()
    release()
    # the others, in the order of their ranges
    few = np.ones(len(order), bool)
    for g in crowded.tolist():
        few[edges[g] : edges[g + 1]] = False
    order, done = order[few], 0
    up_to = np.cumsum(size[order])
    while done < len(order):
        before = int(up_to[done - 1]) if done else 0
        take = max(1, int(np.searchsorted(up_to, before + CHUNK, "right")) - done)
        rows = order[done : done + take]
        done += take
        n = size[rows]
        pair = np.repeat(origin[rows], n)
        qi, full = who[pair], config[pair] + U(shard.base)
        at = np.arange(n.sum()) - np.repeat(np.cumsum(n) - n, n) + np.repeat(start[rows], n)
        if split:
            passed = popcount(shard.lo[at] ^ qwords[qi]) <= limit[pair]
            qi, at, full = qi[passed], at[passed], full[passed]
            counts.first_pass += np.bincount(qi, minlength=len(q))
        answers(qi, at, full)
        yield from ready()
    yield from ready(0)


def check_shard(shard: Shard, q: np.ndarray, *, only_checks: bool = False, counting: bool = True) -> tuple[np.ndarray, np.ndarray, np.ndarray, Counts]:
    """``(query index, key, distance)`` of all answers of :func:`check_pieces`, and the work done."""
    counts, none = Counts.zero(len(q)), (np.zeros(0, np.int64), np.zeros(0, np.uint64), np.zeros(0, np.int64))
    pieces = [none, *check_pieces(shard, q, counts, only_checks=only_checks, counting=counting)]
    return (*(np.concatenate(x) for x in zip(*pieces)), counts)


def count_candidates(shard: Shard, q: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Per query, the keys that its lookups in this shard report, and those of them that no earlier part reports.

    All queries of a configuration meet its keys in tables, so no pair is ever written down.  Keys must be whole
    (``aligned64``).
    """
    spec = shard.spec
    who, config, _ = _probe(shard, q)
    start, stop = shard.directory.ranges(config)
    order, edges = _groups(start, stop)
    checks, distinct = np.bincount(who, stop - start, len(q)).astype(np.int64), np.zeros(len(q), np.int64)
    masks = [ones(length) << U(s) for s, length in spec.segments[: shard.part]]
    if not masks:
        return checks, checks
    for g in range(len(edges) - 1):
        rows = order[edges[g] : edges[g + 1]]
        a, b = int(start[rows[0]]), int(stop[rows[0]])
        wide = min(b - a, CELLS >> 5)
        for i in range(0, len(rows), max(1, (CELLS >> 2) // max(1, wide))):
            some = who[rows[i : i + max(1, (CELLS >> 2) // max(1, wide))]]
            for j in range(a, b, max(1, wide)):
                apart = q[some, None] ^ shard.keys[None, j : min(b, j + wide)]
                fresh = np.ones(apart.shape, bool)
                for mask in masks:
                    own = apart & mask
                    fresh &= own != 0 if not spec.errors else np.bitwise_count(own) > spec.errors
                # a query probes a configuration once
                distinct[some] += np.count_nonzero(fresh, axis=1)
    return checks, distinct
