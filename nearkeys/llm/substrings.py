"""Repeated passages across documents, found by recompression.

Each round names adjacent pairs (left and right halves of the alphabet, split by a bit of a hash) or runs
of one symbol.  A name is a hash of what it stands for, so equal substrings get equal names in every
task without a dictionary.  A symbol is certain inside a window if everything its making depended on lies
inside, so equal windows hold equal certain symbols; the highest of them is the window's anchor.

1. Zones: runs of windows with one anchor, as (anchor, digest of the zone's text, place).  Anchors in one
   document only are done with.
2. Documents with equal zones share all their windows: the least of them stands for the rest.  Only where
   an anchor has several zones are the windows of those few compared, by digests of their texts.
3. Words covered by a window that starts in a smaller document are removed, by place.

Names and anchors only bring zones together.  What is equal is told by 128-bit XXH3 digests of the words
themselves, joined by one blank; texts are not shipped to be compared byte by byte.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from nearkeys import scratch
from nearkeys.llm.arrow import slices
from nearkeys.llm.rows import numbered
from nearkeys.llm.words import U, Words, batch_words, mix, rolling

WIDTH = 13
ROUNDS = "pppr"  # pairs three times, then runs; other orders give more and shorter zones
#: Keys with more rows than this, and than one in ``MOST_HOT`` of all, are joined by broadcast.
HOT_ROWS, MOST_HOT = 8_192, 50_000
_LEFT, _RIGHT, _RUN = U(0x8CB92BA72F3D8DD7), U(0xC2B2AE3D27D4EB4F), U(0x165667B19E3779F9)
_NONE = U(2**64 - 1)


class Symbols:
    """Symbols of one round: name, document, and the words [ds, de) on which its making depended."""

    __slots__ = ("name", "doc", "ds", "de", "made")

    def __init__(self, name, doc, ds, de, made):
        self.name, self.doc, self.ds, self.de, self.made = name, doc, ds, de, made


def _neighbours(s: Symbols, first: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Start of what the previous symbol depends on, end of what the next one does; beyond the document at its ends."""
    before = first[s.doc] - 1
    after = first[s.doc + 1] + 1
    same = s.doc[1:] == s.doc[:-1]
    before[1:] = np.where(same, s.ds[:-1], before[1:])
    after[:-1] = np.where(same, s.de[1:], after[:-1])
    return before, after


def name_pairs(s: Symbols, first: np.ndarray, round_: int) -> Symbols:
    bit = mix(s.name ^ U(round_ + 1)) >> U(63)
    left = np.zeros(len(bit), bool)
    left[:-1] = (s.doc[1:] == s.doc[:-1]) & (bit[:-1] == 0) & (bit[1:] == 1)
    right = np.concatenate(([False], left[:-1]))
    before, after = _neighbours(s, first)
    ds = np.where((bit == 1) & ~right, before, s.ds)
    de = np.where((bit == 0) & ~left, after, s.de)
    at, keep = np.flatnonzero(left), ~right
    name = s.name.copy()
    name[at] = mix(s.name[at] * _LEFT + s.name[at + 1] * _RIGHT + U(round_))
    de[at] = s.de[at + 1]
    return Symbols(name[keep], s.doc[keep], ds[keep], de[keep], left[keep])


def name_runs(s: Symbols, first: np.ndarray, round_: int) -> Symbols:
    start = np.ones(len(s.name), bool)
    start[1:] = (s.name[1:] != s.name[:-1]) | (s.doc[1:] != s.doc[:-1])
    at = np.flatnonzero(start)
    length = np.diff(np.concatenate((at, [len(start)])))
    before, after = _neighbours(s, first)
    made = length > 1
    name = s.name[at]
    name[made] = mix(name[made] * _RUN + length[made].astype(np.uint64) + U(round_))
    return Symbols(name, s.doc[at], before[at], after[at + length - 1], made)


def windows(w: Words, width: int) -> tuple[np.ndarray, np.ndarray]:
    """First word of every window, and its document."""
    n = np.maximum(w.counts - width + 1, 0)
    doc = np.repeat(np.arange(len(n)), n)
    return np.arange(len(doc)) - np.repeat(np.cumsum(n) - n, n) + w.first[doc], doc


def _least_inside(levels: list[np.ndarray], lo: np.ndarray, hi: np.ndarray) -> np.ndarray:
    """Least name of the symbols ``lo[i]:hi[i]``; ``levels[k]`` holds the minima of 2**k neighbours."""
    k = np.frexp((hi - lo).astype(np.float64))[1] - 1
    table = np.stack(levels)
    return np.minimum(table[k, lo], table[k, hi - (1 << k)])


def anchors(w: Words, starts: np.ndarray, width: int = WIDTH, rounds: str = ROUNDS) -> np.ndarray:
    """Anchor of each window: a function of its words alone."""
    if not len(starts):
        return np.zeros(0, np.uint64)
    n = len(w.hashes)
    s = Symbols(w.hashes, np.repeat(np.arange(len(w.counts)), w.counts), np.arange(n), np.arange(1, n + 1), np.zeros(n, bool))
    made = []
    for r, kind in enumerate(rounds):
        s = (name_pairs if kind == "p" else name_runs)(s, w.first, r)
        made.append((s.ds[s.made], s.de[s.made], s.name[s.made]))
    best, left = np.full(len(starts), _NONE), np.arange(len(starts))
    for ds, de, name in reversed(made):
        if not len(name) or not len(left):
            continue
        # symbols are in order of both ends, so those certain inside a window are neighbours
        begun, done = np.cumsum(np.bincount(ds + 1, minlength=n + 2)), np.cumsum(np.bincount(de, minlength=n + 2))
        lo, hi = begun[starts[left]], done[starts[left] + width]
        some = hi > lo
        lo, hi = lo[some], hi[some]
        levels, step = [name], 1
        while 2 * step <= int((hi - lo).max(initial=0)):
            last = levels[-1]
            levels.append(np.minimum(last, np.concatenate((last[step:], last[-1:].repeat(min(step, len(last)))))))
            step *= 2
        best[left[some]] = _least_inside(levels, lo, hi)
        left = left[~some]
    if len(left):
        best[left] = mix(rolling(w.hashes, width)[starts[left]] ^ _RUN)
    return best


def _squeezed(column: pa.Array) -> pa.Array:
    """Texts as bytes, with one blank between words and none around them."""
    return pa.array([b" ".join(t.split()) if t else b"" for t in column.cast(pa.binary()).to_pylist()], pa.binary())


def _digests(w: Words, first: np.ndarray, last: np.ndarray) -> np.ndarray:
    """128-bit digests of the words ``first[i]`` to ``last[i]``, as rows of two longs; the texts are squeezed."""
    raw, digest = w.data.tobytes(), xxhash.xxh3_128_digest
    return np.frombuffer(b"".join([digest(raw[a:b]) for a, b in zip(w.start[first].tolist(), w.end[last].tolist())]), np.int64).reshape(-1, 2)


def zones(w: Words, starts: np.ndarray, doc: np.ndarray, a: np.ndarray, width: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """First window, first word and last word of each zone."""
    new = np.ones(len(a), bool)
    new[1:] = (a[1:] != a[:-1]) | (doc[1:] != doc[:-1])
    first = np.flatnonzero(new)
    last = np.concatenate((first[1:], [len(a)])) - 1 if len(first) else first
    return first, starts[first], starts[last] + width - 1


def _zone_rows(docs: DataFrame, ids: list[str], width: int) -> DataFrame:
    """``(*ids, anchor, z1, z2, at, n)``: zones with their place, in words from the document's first."""

    def run(batches):
        for batch in (part for whole in batches for part in slices(whole, "text")):
            for row, stop, w in batch_words(_squeezed(batch.column("text")), fold_case=False):
                starts, doc = windows(w, width)
                a = anchors(w, starts, width)
                head, first, last = zones(w, starts, doc, a, width)
                z, own = _digests(w, first, last), pa.array(row + doc[head])
                at = (first - w.first[doc[head]]).astype(np.int32)
                cols = [pa.array(a[head].view(np.int64)), pa.array(z[:, 0]), pa.array(z[:, 1]), pa.array(at), pa.array((last - first + 1).astype(np.int32))]
                yield pa.RecordBatch.from_arrays([*(batch.column(c).take(own) for c in ids), *cols], [*ids, "anchor", "z1", "z2", "at", "n"])

    return docs.select(*ids, "text").mapInArrow(run, ", ".join(f"{c} long" for c in ids) + ", anchor long, z1 long, z2 long, at int, n int")


def _spans(batch: pa.RecordBatch) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """Places and lengths of each row's listed spans (none for null)."""
    column = batch.column("spans")
    first = column.offsets.to_numpy()  # into all values, also of a slice
    items = column.values
    at, n = (items.field(c).to_numpy(zero_copy_only=False) for c in ("at", "n"))
    valid = column.is_valid().to_numpy(zero_copy_only=False)
    for i in range(batch.num_rows):
        a, b = (first[i], first[i + 1]) if valid[i] else (0, 0)
        yield at[a:b].astype(np.int64), n[a:b].astype(np.int64)


def _window_rows(docs: DataFrame, ids: list[str], width: int) -> DataFrame:
    """``(*ids, h1, h2, at)``: the windows inside the listed spans of each text."""

    def run(batches):
        for batch in (part for whole in batches for part in slices(whole, "text")):
            spans = list(_spans(batch))
            for row, stop, w in batch_words(_squeezed(batch.column("text")), fold_case=False):
                first, own = [], []
                for i in range(row, stop):
                    at, n = spans[i]
                    many = n - width + 1
                    inside = np.repeat(at - (np.cumsum(many) - many), many) + np.arange(many.sum())
                    first.append(np.unique(inside) + w.first[i - row])
                    own.append(np.full(len(first[-1]), i))
                first, own = np.concatenate(first), np.concatenate(own)
                h, rows = _digests(w, first, first + width - 1), pa.array(own)
                cols = [pa.array(h[:, 0]), pa.array(h[:, 1]), pa.array((first - w.first[own - row]).astype(np.int32))]
                yield pa.RecordBatch.from_arrays([*(batch.column(c).take(rows) for c in ids), *cols], [*ids, "h1", "h2", "at"])

    return docs.select(*ids, "text", "spans").mapInArrow(run, ", ".join(f"{c} long" for c in ids) + ", h1 long, h2 long, at int")


def _cut_rows(docs: DataFrame, carry: list[str]) -> DataFrame:
    """The columns ``carry`` (``text`` may be one of them) and the words outside ``spans``."""
    fields = docs.select(*carry).schema
    out = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in fields)
    span = pa.list_(pa.struct([("start", pa.int64()), ("end", pa.int64())]))

    def run(batches):
        for batch in (part for whole in batches for part in slices(whole, "text")):
            kept, total, removed, gone = [], [], [], []
            for text, (at, n) in zip(batch.column("text").cast(pa.binary()).to_pylist(), _spans(batch)):
                words = (text or b"").split()  # bytes part at the same six characters
                total.append(len(words))
                edge = []
                if len(at):
                    depth = np.zeros(len(words) + 1, np.int64)
                    np.add.at(depth, at, 1)
                    np.add.at(depth, at + n, -1)
                    inside = np.cumsum(depth[:-1]) > 0
                    edge = np.flatnonzero(np.diff(np.concatenate(([0], inside.astype(np.int8), [0])))).tolist()
                stay = []
                for a, b in zip([0, *edge[1::2]], [*edge[::2], len(words)]):
                    stay += words[a:b]
                kept.append(b" ".join(stay))
                removed.append(len(words) - len(stay))
                gone.append([{"start": a, "end": b} for a, b in zip(edge[::2], edge[1::2])])
            yield pa.RecordBatch.from_arrays(
                [*(batch.column(c) for c in carry), pa.array(kept, pa.binary()).cast(pa.string()), pa.array(total, pa.int64()), pa.array(removed, pa.int64()), pa.array(gone, span)],
                [*carry, "kept", "n_words", "n_removed", "removed"],
            )

    return docs.select(*(c for c in carry if c != "text"), "text", "spans").mapInArrow(run, f"{out}, kept string, n_words long, n_removed long, removed array<struct<start: long, end: long>>")


def _meet(rows: DataFrame, table: DataFrame, on: list[str]) -> DataFrame:
    """``rows`` joined with ``table``, which has one row per key and the number ``c`` of its rows.

    Rows of the most frequent keys do not move: by their counts there are fewer than ``MOST_HOT`` such keys,
    so these are broadcast.  Adaptive execution drops that branch where there are none.
    """
    least = max(HOT_ROWS, rows.count() // MOST_HOT)
    hot, cold = table.filter(F.col("c") > least).drop("c"), table.filter(F.col("c") <= least).drop("c")
    moved = rows.join(F.broadcast(hot.select(*on)), on, "left_anti").join(cold, on)
    return moved.unionByName(rows.join(F.broadcast(hot), on))


def remove_repeats(docs: DataFrame, *, id_col: str = "doc_id", text_col: str = "text", width: int = WIDTH, carry: list[str] | None = None) -> DataFrame:
    """Cut words that lie in a window of ``width`` words which also starts in a document with a smaller id.

    Windows are judged on the input.  Returns the columns ``carry`` (the id by default) and ``kept`` (the
    words that stay, joined by one blank), ``n_words``, ``n_removed`` and ``removed`` (spans of words).  Words
    are runs without blank and \\t to \\r, compared unchanged.  Null and empty texts have none; long texts are
    taken whole; a row with a null id neither cuts nor is cut; rows that share an id do not cut each other,
    and each is cut by what smaller ids hold; an empty table gives an empty result; columns outside
    ``carry`` are not read, whatever their names.
    """
    carry = [id_col] if carry is None else carry
    # the text is carried once, also where the caller wants it back
    names = ["text" if c == text_col else f"c{i}" for i, c in enumerate(carry)]
    others = [(c, n) for c, n in zip(carry, names) if n != "text"]
    rows, unique = numbered(docs.select(F.col(id_col).cast("long").alias("id"), F.col(text_col).alias("text"), *(F.col(c).alias(n) for c, n in others)))
    texts = rows.filter("id is not null").select("rid", "id", "text")
    # where ids are unique, one column is both the row's number and its id
    ids, own = (["rid"], "rid") if unique else (["rid", "id"], "id")
    found = scratch.table(_zone_rows(texts, ids, width), "zones", compression="lz4")
    ends = found.groupBy("anchor").agg(F.count("*").alias("c"), F.min(own).alias("lo"), F.max(own).alias("hi"), *(f(c).alias(f"{f.__name__}_{c}") for f in (F.min, F.max) for c in ("z1", "z2")))
    shared = scratch.table(ends.filter("lo <> hi").select("anchor", "c", F.expr("min_z1 <> max_z1 or min_z2 <> max_z2").alias("several")), "shared")
    seen = scratch.table(_meet(found, shared, ["anchor"]), "seen", compression="lz4")
    scratch.drop(found, shared)
    # one document stands for all that share a zone
    zone = ["anchor", "z1", "z2"]
    least = scratch.table(seen.groupBy(*zone).agg(F.min(own).alias("least"), F.count("*").alias("c")), "least", compression="lz4")
    marked = _meet(seen, least, zone).select(*ids, "at", "n", (F.col(own) > F.col("least")).alias("cut"), "several").filter("cut or several")
    marked = scratch.table(marked, "marked")
    scratch.drop(seen, least)
    asked = marked.filter("not cut").groupBy("rid").agg(F.collect_list(F.struct("at", "n")).alias("spans"))
    some = scratch.table(_window_rows(texts.join(asked, "rid"), ids, width), "windows", compression="lz4")
    first = some.groupBy("h1", "h2").agg(F.min(own).alias("lo"), F.max(own).alias("hi"), F.count("*").alias("c")).filter("lo <> hi").drop("hi")
    first = scratch.table(first, "starts", compression="lz4")
    hits = _meet(some, first, ["h1", "h2"]).filter(F.col(own) > F.col("lo")).select("rid", "at", F.lit(width).alias("n"))
    spans = marked.filter("cut").select("rid", "at", "n").union(hits)
    cuts = scratch.table(spans.groupBy("rid").agg(F.collect_list(F.struct("at", "n")).alias("spans")), "cuts")
    scratch.drop(marked, some, first)
    full = rows.select("rid", "text", *(n for _, n in others)).join(cuts, "rid", "left")
    out = _cut_rows(full, names)
    return out.select(*(F.col(n).alias(c) for c, n in zip(carry, names)), "kept", "n_words", "n_removed", "removed")
