"""Packing of tokenised documents into fixed-length sequences.

First-fit decreasing with a tournament tree over bin capacities, run independently in randomised
groups of documents.  A group is a run of documents of one shuffle partition, dealt by a hash of the
id; groups hold a bounded number of tokens, so memory does not depend on the corpus.
"""

from __future__ import annotations

import functools
import zlib

import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from nearkeys.llm.arrow import slices
from nearkeys.llm.bpe import WordIds

GROUP_TOKENS = 2_000_000
SCHEMA = "doc_id long, start long, length long, ids_crc32 long, doc_tokens long, sequence_id long, offset long"


class CapacityTree:
    """Tournament tree: each node holds the largest free capacity below it."""

    def __init__(self, bins: int, capacity: int):
        self.leaves = 1
        while self.leaves < max(1, bins):
            self.leaves *= 2
        self.free = [capacity] * (2 * self.leaves)

    def place(self, size: int) -> int:
        """First bin with room for ``size``, whose capacity shrinks by it."""
        free, node = self.free, 1
        if free[1] < size:
            raise ValueError("no bin has room")
        while node < self.leaves:
            node *= 2
            if free[node] < size:
                node += 1
        bin_ = node - self.leaves
        free[node] -= size
        while node > 1:
            node //= 2
            free[node] = max(free[2 * node], free[2 * node + 1])
        return bin_


def first_fit_decreasing(sizes: list[int], capacity: int) -> list[list[int]]:
    """Items of each bin, as indexes into ``sizes``, largest first."""
    tree, bins = CapacityTree(len(sizes), capacity), []
    for i in sorted(range(len(sizes)), key=lambda i: -sizes[i]):
        at = tree.place(sizes[i])
        if at == len(bins):
            bins.append([])
        bins[at].append(i)
    return bins


def pack_group(lengths: list[int], capacity: int) -> list[list[tuple[int, int, int]]]:
    """Sequences of pieces (item, start, length) that cover every item once.

    Full-length pieces come first; remainders go by first-fit decreasing.  The emptiest bins are then
    dissolved: their pieces are cut to fill the gaps of the others, and the few tokens that are left
    form sequences whose lengths are powers of two, so nothing needs padding.
    """
    out, rest = [], []
    for i, n in enumerate(lengths):
        full = n // capacity
        out += [[(i, k * capacity, capacity)] for k in range(full)]
        if n > full * capacity:
            rest.append((i, full * capacity, n - full * capacity))
    bins = [[rest[j] for j in b] for b in first_fit_decreasing([r[2] for r in rest], capacity)]
    fill = [sum(p[2] for p in b) for b in bins]
    order = sorted(range(len(bins)), key=lambda b: -fill[b])
    keep = sum(fill) // capacity
    loose = [p for b in order[keep:] for p in bins[b]]
    loose.sort(key=lambda p: -p[2])

    def take(most: int) -> list[tuple[int, int, int]]:
        got = []
        while most and loose:
            i, s, n = loose.pop()
            cut = min(n, most)
            got.append((i, s, cut))
            if cut < n:
                loose.append((i, s + cut, n - cut))
            most -= cut
        return got

    for b in order[:keep]:
        out.append(bins[b] + take(capacity - fill[b]))
    left = sum(p[2] for p in loose)
    while left:
        size = 1 << (left.bit_length() - 1)
        out.append(take(size))
        left -= size
    return out


@functools.cache
def _ids(tokenizer: str) -> WordIds:
    return WordIds(tokenizer)


def pack(
    docs: DataFrame, *, id_col: str = "doc_id", text_col: str = "text", tokenizer: str = "word_bpe_49k.json",
    end_id: int = 1, capacity: int = 2048, group_tokens: int = GROUP_TOKENS,
) -> DataFrame:
    """One row per piece: document, place in it, CRC-32 of its ids, sequence and place there.

    The text moves once, dealt by a hash of id and text, and is tokenised, packed and cut in the task that
    receives it; groups are runs in the order of another hash, so they are random whatever the ids are.  A null or empty text is a document of the end id alone.  Repeated rows are packed as
    separate documents; null ids stay null; an empty table gives no rows; other columns are not read.
    Long texts are cut over many sequences.  Rows are sorted before grouping, so a rerun task makes the same
    pieces.
    """

    def run(batches):
        encode, end = _ids(tokenizer), end_id.to_bytes(4, "little")
        base, made = TaskContext.get().partitionId() << 36, 0
        ids, raw, total = [], [], 0

        def flush():
            nonlocal made
            cols = [[] for _ in range(7)]
            sequences = pack_group([len(r) // 4 for r in raw], capacity)
            for seq in sequences:
                offset = 0
                for i, start, n in seq:
                    piece = memoryview(raw[i])[4 * start : 4 * (start + n)]
                    for c, v in zip(cols, (ids[i], start, n, zlib.crc32(piece), len(raw[i]) // 4, base + made, offset)):
                        c.append(v)
                    offset += n
                made += 1
            return pa.RecordBatch.from_arrays([pa.array(c, pa.int64()) for c in cols], [c.split()[0] for c in SCHEMA.split(", ")])

        for batch in batches:
            for part in slices(batch, "text"):
                new = [b + end for b in encode(part.column("text").to_pylist())]
                ids += part.column("id").to_pylist()
                raw += new
                total += sum(map(len, new)) // 4
                if total >= group_tokens:
                    yield flush()
                    ids, raw, total = [], [], 0
        if ids:
            yield flush()

    rows = docs.select(F.col(id_col).cast("long").alias("id"), F.col(text_col).alias("text"))
    rows = rows.withColumn("deal", F.xxhash64("id", "text"))
    dealt = rows.repartition("deal").sortWithinPartitions(F.xxhash64("deal", F.lit("group")), "id", "text").select("id", "text")
    return dealt.mapInArrow(run, SCHEMA)
