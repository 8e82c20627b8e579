"""Exact Jaccard self-join of word n-gram sets, by a matrix of token groups.

1. Documents with equal sets form a class; one row per class goes on.  Sets are told apart by their
   size and two 64-bit sums over independent word hashes.
2. Classes that share a min-hash are compared with the least of them; verified links form groups of
   similar documents.
3. The matrix: for each group, the union of its members' prefix tokens.  Tokens are ordered by how
   many classes have them (then by hash), so those of one class alone come first, and two sets of the wanted similarity share one of their first
   n - ceil(t n) + 1 tokens in any common order, so rows of the matrix with one group need no look.
4. A query document meets a group that shares such a token.  Its overlap with the token union of the
   group (in bounded blocks of members) bounds its overlap with every member; only where the bound
   reaches the threshold are members opened, and one link to a group suffices.
5. Components of the verified links.

Candidates are found by one lane of 64-bit shingle hashes and counted by two; before a link is made the
shingles themselves are compared, word by word.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from nearkeys import scratch
from nearkeys.llm.rows import numbered
from nearkeys.llm.words import U, batch_words, distinct_sets, mix, shingles
from nearkeys.operators.components import connected_components

SKETCH_BITS = 2048
#: Tokens are counted in so many parts (PART_BITS of their upper bits).
PART_BITS = 10
COUNT_PARTS = 1 << PART_BITS
#: The counts of a small input are broadcast: those in one document come first in the order, then those that have a bit
#: in the table, then the list.  An input with more tokens than half the bits of the table gets its counts back by a shuffle.
REPEATED_BITS = 1 << 25
HEAVY_TOKENS = 1 << 18
#: Documents travel with the counts of their tokens in chunks of about so many tokens.
CHUNK_TOKENS = 1 << 19
BLOCK_MEMBERS = 64
QUERY_BLOCK = 256
#: A token in more groups than this is joined by bands of set sizes.
CROWDED_GROUPS = 256
SEEDS = (U(0x1B873593CC9E2D51), U(0x85EBCA6BC2B2AE35), U(0x27D4EB2F165667C5))
IDENTITY = "rid long, n long, s1 long, s2 long"
SIGNATURE = "rid long, n long, keys array<long>, bits array<long>, prefix array<long>"


def _sets(column, width: int, fold_case: bool):
    """Distinct shingle sets of a text column, slice by slice: (row, end row, values, second lane, first)."""
    for row, stop, w in batch_words(column, fold_case=fold_case, lanes=2):
        yield row, stop, *distinct_sets(*shingles(w, width))


def _runs(batches, column: str):
    """``(value, its rows as a list of batches)`` for rows that are sorted by a column."""
    now, held = None, []
    for batch in batches:
        values = batch.column(column).to_numpy()
        edges = np.flatnonzero(np.concatenate(([True], values[1:] != values[:-1], [True]))).tolist() if len(values) else []
        for lo, hi in zip(edges, edges[1:]):
            if held and values[lo] != now:
                yield now, held
                held = []
            now = int(values[lo])
            held.append(batch.slice(lo, hi - lo))
    if held:
        yield now, held


def _binaries(data: np.ndarray, ends: np.ndarray) -> pa.Array:
    """The pieces of ``data`` between ``ends``, as bytes."""
    return pa.Array.from_buffers(pa.binary(), len(ends) - 1, [None, pa.py_buffer((data.itemsize * ends).astype(np.int32)), pa.py_buffer(data)])


def _token_parts(v: np.ndarray) -> list[pa.Array]:
    """The parts that count some tokens, and for each the upper 42 bits of its own in order, four bytes each, as the part names the first ten."""
    v = np.sort(v)
    ends = np.append(np.searchsorted(v, np.arange(COUNT_PARTS, dtype=np.uint64) << U(64 - PART_BITS)), len(v))
    part = np.flatnonzero(np.diff(ends))
    return [pa.array(part, pa.int32()), _binaries((v >> U(32 - PART_BITS)).astype(np.uint32), np.append(ends[part], len(v)))]


def _frequent(docs: DataFrame, width: int, fold_case: bool) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """How often tokens occur, over all rows: a bit table of the repeated ones, and the most frequent, sorted, with the logarithm of their count.

    Counts do not depend on how rows are dealt; both answers are of fixed size.
    """

    def run(batches):
        for batch in batches:
            for _, _, v, _, _ in _sets(batch.column("text"), width, fold_case):
                yield pa.RecordBatch.from_arrays(_token_parts(v), ["part", "keys"])

    size = REPEATED_BITS // COUNT_PARTS

    def count(batches):
        for part, held in _runs(batches, "part"):
            keys = np.sort(np.frombuffer(b"".join(x for batch in held for x in batch.column("keys").to_pylist()), np.uint32))
            first = np.flatnonzero(np.concatenate(([True], keys[1:] != keys[:-1])))
            n, keys = np.diff(np.append(first, len(keys))), keys[first]
            bits = np.zeros(size, np.uint8)
            bits[keys[n >= 2] // (2**32 // size)] = 1
            top = np.flatnonzero(n >= 16)
            top = top[np.argsort(-n[top], kind="stable")[: HEAVY_TOKENS // COUNT_PARTS]]
            heavy = (part << 32) + keys[top].astype(np.int64)
            yield pa.RecordBatch.from_pydict({"part": pa.array([part], pa.int32()), "bits": [np.packbits(bits, bitorder="little").tobytes()], "heavy": [heavy], "n": [n[top].astype(np.int64)]})

    dealt = docs.select("text").mapInArrow(run, "part int, keys binary").repartition("part").sortWithinPartitions("part")
    found = dealt.mapInArrow(count, "part int, bits binary, heavy array<long>, n array<long>").toArrow().combine_chunks()
    bits = np.zeros((COUNT_PARTS, size // 8), np.uint8)
    for part, row in zip(found.column("part").to_pylist(), found.column("bits")):
        bits[part] = np.frombuffer(row.as_buffer(), np.uint8)
    heavy, n = (np.concatenate([np.zeros(0, np.int64), *(x.values.to_numpy() for x in found.column(c))]) for c in ("heavy", "n"))
    order = np.argsort(heavy)
    return bits.ravel(), heavy[order].view(np.uint64), np.minimum(63, np.log2(n[order].astype(float) + 1)).astype(np.uint64)


def _levels(docs: DataFrame, width: int, fold_case: bool) -> DataFrame:
    """Of rows (chunk, rid, text): for each chunk and part a byte for each of the chunk's tokens there, in their order.

    It is the logarithm of the number of rows that have the token, over all chunks, so 0 for those of one row.
    """

    def send(batches):
        for chunk, held in _runs(batches, "chunk"):
            v = np.concatenate([x[2] for batch in held for x in _sets(batch.column("text"), width, fold_case)])
            part, keys = _token_parts(v)
            yield pa.RecordBatch.from_arrays([pa.array(np.full(len(part), chunk)), part, keys], ["chunk", "part", "keys"])

    def count(batches):
        for part, held in _runs(batches, "part"):
            blobs = [x for batch in held for x in batch.column("keys").to_pylist()]
            keys = np.frombuffer(b"".join(blobs), np.uint32)
            order = np.argsort(keys)
            at = keys[order]
            n = np.diff(np.append(np.flatnonzero(np.concatenate(([True], at[1:] != at[:-1]))), len(at)))
            level = np.empty(len(keys), np.uint8)
            level[order] = np.repeat(np.minimum(63, np.log2(n)).astype(np.uint8), n)
            ends = np.concatenate(([0], np.cumsum([len(x) // 4 for x in blobs])))
            chunk = pa.concat_arrays([batch.column("chunk") for batch in held])
            yield pa.RecordBatch.from_arrays([chunk, pa.array(np.full(len(blobs), part, np.int32)), _binaries(level, ends)], ["chunk", "part", "levels"])

    sent = docs.select("chunk", "text").repartition("chunk").sortWithinPartitions("chunk").mapInArrow(send, "chunk long, part int, keys binary")
    return sent.repartition("part").sortWithinPartitions("part").mapInArrow(count, "chunk long, part int, levels binary")


def _signature(ids, v: np.ndarray, first: np.ndarray, grade: np.ndarray, num: int, den: int) -> pa.RecordBatch:
    """Rows of SIGNATURE for the distinct sets of a slice; ``grade`` holds the logarithms of its tokens' frequencies."""
    n = np.diff(first)
    doc = np.repeat(np.arange(len(n)), n)
    full = n > 0
    keys = np.zeros((len(n), len(SEEDS)), np.uint64)
    if full.any():
        for j, seed in enumerate(SEEDS):
            keys[full, j] = np.minimum.reduceat(mix(v * seed + U(j)), first[:-1][full])
    odd = np.bincount(doc * SKETCH_BITS + (v & U(SKETCH_BITS - 1)).astype(np.int64), minlength=len(n) * SKETCH_BITS) & 1
    bits = np.packbits(odd.astype(np.uint8)).view(np.int64)
    rank = mix(v) >> U(6) | grade.astype(np.uint64) << U(58)
    order = np.lexsort((rank, doc))
    place = np.arange(len(v)) - first[doc]
    need = -(-num * n // den)
    keep = place < (n - need + 1)[doc]
    prefix = v[order][keep].view(np.int64)
    ends = np.concatenate(([0], np.cumsum(np.bincount(doc[keep], minlength=len(n))))).astype(np.int32)
    width = SKETCH_BITS // 64
    return pa.RecordBatch.from_arrays(
        [
            ids, pa.array(n, pa.int64()),
            pa.ListArray.from_arrays(np.arange(0, 3 * len(n) + 1, 3, dtype=np.int32), pa.array(keys.ravel().view(np.int64))),
            pa.ListArray.from_arrays(np.arange(0, width * len(n) + 1, width, dtype=np.int32), pa.array(bits)),
            pa.ListArray.from_arrays(ends, pa.array(prefix)),
        ],
        [f.split()[0] for f in SIGNATURE.split(", ")],
    )


def signatures(docs: DataFrame, *, width: int, num: int, den: int, fold_case: bool, tokens: int | None = None) -> DataFrame:
    """Set size, min-hashes, odd sketch and prefix tokens of each row (rid, text).

    ``tokens``, the sum of the set sizes, is counted if it is not given.  Up to half the bits of the table, all repeated tokens
    fit into a quarter of them, so the table is broadcast; beyond that each row's counts come to it by a shuffle.
    """
    if tokens is None:
        tokens = _set_sizes(docs, width, fold_case).agg(F.coalesce(F.sum("n"), F.lit(0))).first()[0]
    if 2 * tokens > REPEATED_BITS:
        return _counted_signatures(docs, -(-tokens // CHUNK_TOKENS), width=width, num=num, den=den, fold_case=fold_case)
    share = docs.sparkSession.sparkContext.broadcast(_frequent(docs, width, fold_case))

    def run(batches):
        repeated, heavy, level = share.value
        for batch in batches:
            ids = batch.column("rid")
            for row, stop, v, _, first in _sets(batch.column("text"), width, fold_case):
                slot = v // U(2**64 // REPEATED_BITS)
                grade = repeated[slot >> U(3)] >> (slot & U(7)).astype(np.uint8) & np.uint8(1)
                grade = grade.astype(np.uint64)
                if len(heavy):
                    key = v >> U(32 - PART_BITS)
                    at = np.minimum(np.searchsorted(heavy, key), len(heavy) - 1)
                    grade = np.where(heavy[at] == key, level[at], grade)
                yield _signature(ids.slice(row, stop - row), v, first, grade, num, den)

    return docs.select("rid", "text").mapInArrow(run, SIGNATURE)


def _counted_signatures(docs: DataFrame, chunks: int, *, width: int, num: int, den: int, fold_case: bool) -> DataFrame:
    """Signatures whose prefixes follow exact counts, however many tokens there are: the rows of a chunk meet their counts in one task."""
    docs = docs.select(F.pmod(F.xxhash64("rid"), F.lit(chunks)).alias("chunk"), "rid", "text")
    # written, so that the shuffles of counting are gone before the texts travel again
    levels = scratch.table(_levels(docs, width, fold_case), "levels").withColumns({"rid": F.lit(None).cast("long"), "text": F.lit(None).cast("string")})
    rows = levels.unionByName(docs.withColumns({"part": F.lit(COUNT_PARTS), "levels": F.lit(None).cast("binary")}))
    rows = rows.repartition("chunk").sortWithinPartitions("chunk", "part")

    def run(batches):
        for chunk, held in _runs(batches, "chunk"):
            texts = [batch.filter(batch.column("levels").is_null()) for batch in held]
            level = np.frombuffer(b"".join(x for batch in held for x in batch.column("levels").drop_null().to_pylist()), np.uint8)
            slices = [(batch.column("rid").slice(row, stop - row), v, first) for batch in texts for row, stop, v, _, first in _sets(batch.column("text"), width, fold_case)]
            v = np.concatenate([np.zeros(0, np.uint64), *(x[1] for x in slices)])
            if len(level) != len(v):
                raise RuntimeError(f"chunk {chunk} has {len(v)} tokens and {len(level)} counts")
            grade = np.empty(len(v), np.uint8)
            grade[np.argsort(v)] = level
            done = 0
            for ids, own, first in slices:
                yield _signature(ids, own, first, grade[done : done + len(own)], num, den)
                done += len(own)

    return rows.select("chunk", "rid", "text", "levels").mapInArrow(run, SIGNATURE)


def _identities(docs: DataFrame, width: int, fold_case: bool) -> DataFrame:
    """Set size and set identity of each row (rid, text)."""

    def run(batches):
        for batch in batches:
            ids = batch.column("rid")
            for row, stop, v, second, first in _sets(batch.column("text"), width, fold_case):
                sums = []
                for lane in (v, second):
                    total = np.concatenate((np.zeros(1, np.uint64), np.cumsum(mix(lane ^ SEEDS[0]))))
                    sums.append((total[first[1:]] - total[first[:-1]]).view(np.int64))
                yield pa.RecordBatch.from_arrays([ids.slice(row, stop - row), pa.array(np.diff(first), pa.int64()), pa.array(sums[0]), pa.array(sums[1])], ["rid", "n", "s1", "s2"])

    return docs.select("rid", "text").mapInArrow(run, IDENTITY)


def _set_sizes(docs: DataFrame, width: int, fold_case: bool) -> DataFrame:
    def run(batches):
        for batch in batches:
            for _, _, _, _, first in _sets(batch.column("text"), width, fold_case):
                yield pa.RecordBatch.from_arrays([pa.array(np.diff(first), pa.int64())], ["n"])

    return docs.select("text").mapInArrow(run, "n long")


class _Text:
    """A document's shingles: hashes in two lanes, and the words themselves once they are asked for."""

    __slots__ = ("v", "second", "text", "width", "fold", "own")

    def __init__(self, v, second, text: bytes, width: int, fold: bool):
        self.v, self.second, self.text, self.width, self.fold, self.own = v, second, text, width, fold, None

    def shingles(self) -> set:
        if self.own is None:
            w = (self.text.lower() if self.fold else self.text).split()  # bytes fold A-Z only and part at the same six characters
            self.own = set(zip(*(w[j:] for j in range(self.width)))) if len(w) >= self.width else {tuple(w)}
        return self.own

    def linked(self, other: _Text, num: int, den: int) -> bool:
        a, b = self.v, other.v
        if den * min(len(a), len(b)) < num * max(len(a), len(b)):
            return False
        both = np.concatenate((a, b))
        order = np.argsort(both, kind="stable")
        both, second = both[order], np.concatenate((self.second, other.second))[order]
        shared = int(np.count_nonzero((both[1:] == both[:-1]) & (second[1:] == second[:-1])))
        if den * shared < num * (len(both) - shared):
            return False
        x, y = self.shingles(), other.shingles()
        shared = len(x & y)
        return den * shared >= num * (len(x) + len(y) - shared)


def verify_pairs(pairs: DataFrame, docs: DataFrame, *, width: int, num: int, den: int, fold_case: bool) -> DataFrame:
    """Those pairs (a, b) whose texts reach the threshold.  The pairs of one ``a`` are dealt to blocks of bounded size."""
    text = docs.select("rid", "text")
    sizes = pairs.groupBy("a").agg(F.ceil(F.count("*") / QUERY_BLOCK).cast("int").alias("parts"))
    dealt = pairs.join(sizes, "a").select("a", "b", F.expr("cast(pmod(xxhash64(b), parts) as int)").alias("part"))
    heads = sizes.join(text.select(F.col("rid").alias("a"), F.col("text").alias("ta")), "a").select("a", "ta", F.explode(F.sequence(F.lit(0), F.col("parts") - 1)).alias("part"))
    rows = dealt.join(text.select(F.col("rid").alias("b"), F.col("text").alias("tb")), "b")
    rows = rows.join(heads, ["a", "part"]).select("a", "b", "ta", "tb")

    def run(batches):
        last, own = None, None
        for batch in batches:
            a, ta, tb = batch.column("a").to_pylist(), batch.column("ta").cast(pa.binary()), batch.column("tb").cast(pa.binary())
            keep = np.zeros(batch.num_rows, bool)
            for row, stop, v, second, first in _sets(tb, width, fold_case):
                for i in range(row, stop):
                    if a[i] != last:
                        last = a[i]
                        _, _, v0, second0, _ = next(_sets(ta.slice(i, 1), width, fold_case))
                        own = _Text(v0, second0, ta[i].as_py(), width, fold_case)
                    x, y = first[i - row], first[i - row + 1]
                    keep[i] = own.linked(_Text(v[x:y], second[x:y], tb[i].as_py(), width, fold_case), num, den)
            yield pa.RecordBatch.from_arrays([batch.column("a"), batch.column("b")], ["a", "b"]).filter(pa.array(keep))

    return rows.mapInArrow(run, "a long, b long")


def _open_groups(meet: DataFrame, groups: DataFrame, docs: DataFrame, *, width: int, num: int, den: int, fold_case: bool) -> DataFrame:
    """Links of query documents with groups: ``meet`` (q, grp), ``groups`` (grp, block, rid)."""
    asked = meet.join(groups.select("grp", "block").distinct(), "grp").withColumn("part", F.pmod(F.xxhash64("q"), F.lit(1 << 30)))
    sizes = asked.groupBy("grp", "block").agg(F.ceil(F.count("*") / QUERY_BLOCK).cast("int").alias("parts"))
    asked = asked.join(sizes, ["grp", "block"]).withColumn("part", F.expr("cast(part % parts as int)"))
    members = groups.join(sizes, ["grp", "block"]).withColumn("part", F.explode(F.sequence(F.lit(0), F.col("parts") - 1)))
    cols = ["grp", "block", "part"]
    rows = asked.select(*cols, F.lit(1).alias("role"), F.col("q").alias("rid")).union(members.select(*cols, F.lit(0).alias("role"), "rid"))
    rows = rows.join(docs.select("rid", "text"), "rid").select(*cols, "role", "rid", "text")
    rows = rows.repartition(*cols).sortWithinPartitions(*cols, "role", "rid")

    def run(batches):
        now, sets, union = None, [], None
        for batch in batches:
            keys = list(zip(*(batch.column(c).to_pylist() for c in (*cols, "role", "rid"))))
            text, out = batch.column("text").cast(pa.binary()), []
            for row, stop, v, second, first in _sets(text, width, fold_case):
                for i in range(row, stop):
                    *key, role, rid = keys[i]
                    x, y = first[i - row], first[i - row + 1]
                    if key != now:
                        now, sets, union = key, [], None
                    if role == 0:
                        sets.append((rid, _Text(v[x:y].copy(), second[x:y].copy(), text[i].as_py(), width, fold_case)))
                        continue
                    own = v[x:y]
                    if union is None:
                        union = np.unique(np.concatenate([s.v for _, s in sets])) if sets else np.zeros(0, np.uint64)
                    at = np.minimum(np.searchsorted(union, own), max(len(union) - 1, 0))
                    bound = int(np.count_nonzero(union[at] == own)) if len(union) else 0
                    if den * bound < num * len(own):
                        continue
                    asker = _Text(own, second[x:y], text[i].as_py(), width, fold_case)
                    hit = next((m for m, s in sets if m != rid and s.linked(asker, num, den)), None)
                    if hit is not None:
                        out.append((min(rid, hit), max(rid, hit)))
            yield pa.RecordBatch.from_arrays([pa.array([x[k] for x in out], pa.int64()) for k in (0, 1)], ["a", "b"])

    return rows.mapInArrow(run, "a long, b long")


def row_components(docs: DataFrame, *, width: int, num: int, den: int, fold_case: bool) -> tuple[DataFrame, DataFrame]:
    """Of rows ``(rid, id, text)``: ``(rid, n, rep)`` with one row ``rep`` for all of an equal set, and the
    components ``(id, component)`` of those representatives that have links.  Rows with a null id link with nothing."""
    spec = {"width": width, "num": num, "den": den, "fold_case": fold_case}
    known = docs.filter("id is not null")
    sets = scratch.table(_identities(known, width, fold_case), "sets")
    classes = scratch.table(sets.filter("n > 0").groupBy("n", "s1", "s2").agg(F.min("rid").alias("rep")), "classes")
    member = scratch.table(sets.join(classes, ["n", "s1", "s2"], "left").select("rid", "n", F.coalesce("rep", "rid").alias("rep")), "members")
    heads = known.join(classes.select(F.col("rep").alias("rid")), "rid", "left_semi")
    tokens = classes.agg(F.coalesce(F.sum("n"), F.lit(0))).first()[0]
    with scratch.scope() as made:
        reps = scratch.table(signatures(heads, tokens=tokens, **spec), "heads")
    scratch.drop(sets, classes, *(path for path in made if path != reps.scratch_path))

    # documents that share a min-hash, against the least of them
    keyed = reps.select("rid", "n", F.posexplode("keys").alias("j", "key"))
    least = keyed.groupBy("j", "key").agg(F.min("rid").alias("a"), F.min_by("n", "rid").alias("na"), F.count("*").alias("c")).filter("c > 1")
    star = keyed.join(least, ["j", "key"]).filter(f"rid <> a and {den} * least(n, na) >= {num} * greatest(n, na)")
    star = scratch.table(star.select("a", F.col("rid").alias("b")).distinct(), "star")
    links = scratch.table(verify_pairs(star, known, **spec), "links")
    scratch.drop(star)
    groups = scratch.table(connected_components(links).select(F.col("id").alias("rid"), "component"), "groups")

    # the matrix of prefix tokens and groups
    sizes = groups.groupBy("component").agg(F.count("*").alias("size"))
    placed = reps.join(groups, "rid", "left").withColumn("grp", F.coalesce("component", "rid")).select("rid", "n", "prefix", "grp")
    cells = placed.select("rid", "n", "grp", F.posexplode("prefix").alias("pos", "token")).withColumn("left", F.expr("cast(n - pos as int)")).drop("pos")
    shared = cells.groupBy("token").agg(F.min("grp").alias("lo"), F.max("grp").alias("hi"), F.count("*").alias("c")).filter("lo <> hi")
    shared = scratch.table(shared.select("token", (F.col("c") > CROWDED_GROUPS).alias("crowded")), "tokens")
    open_cells = scratch.table(cells.join(shared, "token"), "cells")
    scratch.drop(shared)
    sized = open_cells.join(sizes.select(F.col("component").alias("grp"), "size"), "grp", "left").fillna(1, ["size"])
    # the first token that two sets share leaves each with as many as their overlap at least
    rows = sized.groupBy("token", "crowded", "grp").agg(F.max("size").alias("size"), F.min("n").alias("least_n"), F.max("n").alias("most_n"), F.max("left").alias("most_left"))

    # groups of a crowded token lie in all bands of sizes that could link with them, so it meets those alone
    def band(n: str) -> str:
        return f"cast(floor(ln({n}) / ln({den / num!r})) as int)" if num < den else f"cast({n} as int)"

    reach = F.expr(f"sequence({band(f'greatest(1, ceil({num} * least_n / {den}))')}, {band(f'floor({den} * most_n / {num})')})")
    rows = rows.withColumn("band", F.explode(F.when(F.col("crowded"), reach).otherwise(F.array(F.lit(-1)))))
    meet = sized.select("token", F.col("rid").alias("q"), F.col("n").alias("nq"), F.col("grp").alias("gq"), F.col("size").alias("sq"), "left", F.when(F.col("crowded"), F.expr(band("n"))).otherwise(F.lit(-1)).alias("band"))
    meet = meet.join(rows, ["token", "band"])
    meet = meet.filter("sq < size or (sq = size and gq < grp)").filter(f"{den} * nq >= {num} * least_n and {den} * most_n >= {num} * nq")
    meet = meet.filter(f"{den + num} * least(left, most_left) >= {num} * (nq + greatest(least_n, ceil({num} * nq / {den})))")
    meet = scratch.table(meet.select("q", "grp", "size", "nq").distinct(), "meet")

    # a group of one is a pair of documents: the odd sketches bound their difference from below
    bits = reps.select("rid", "n", "bits")
    single = meet.filter("size = 1").select(F.col("grp").alias("a"), F.col("q").alias("b"))
    single = single.join(bits.select(F.col("rid").alias("b"), F.col("bits").alias("xb"), F.col("n").alias("nb")), "b")
    single = single.join(bits.select(F.col("rid").alias("a"), F.col("bits").alias("xa"), F.col("n").alias("na")), "a")
    apart = F.aggregate(F.zip_with("xa", "xb", lambda x, y: F.bit_count(x.bitwiseXOR(y))), F.lit(0), lambda s, v: s + v)
    single = scratch.table(single.filter(apart * (den + num) <= (den - num) * (F.col("na") + F.col("nb"))).select("a", "b"), "singles")
    more = scratch.table(verify_pairs(single, known, **spec), "links")
    wide = groups.select(F.col("component").alias("grp"), "rid", F.pmod(F.xxhash64("rid"), F.lit(1 << 30)).alias("h"))
    wide = wide.join(sizes.select(F.col("component").alias("grp"), "size"), "grp")
    wide = wide.select("grp", F.expr(f"cast(h % ceil(size / {BLOCK_MEMBERS}) as int)").alias("block"), "rid")
    opened = _open_groups(meet.filter("size > 1").select("q", "grp"), wide, known, **spec)
    opened = scratch.table(opened, "links")
    scratch.drop(open_cells, meet, single, reps)
    return member, links.union(more).union(opened)


def ngram_jaccard_join(
    docs: DataFrame, *, id_col: str = "doc_id", text_col: str = "text", width: int = 4, num: int = 85, den: int = 100, fold_case: bool = True
) -> DataFrame:
    """``(doc_id, n_shingles, component_id)`` per row: components of all pairs with Jaccard >= num/den.

    Null and empty texts have no shingles and link with nothing; a text with fewer words than ``width`` has
    one shingle, its whole sequence; long texts are taken whole.  Rows that share an id are one node and link
    when any of their texts do, so they have one component; each has the size of its own set.  A null id
    links with nothing and its component is null.  Equal sets link.  An empty table gives an empty result;
    other columns are not read.
    """
    docs = docs.select(F.col(id_col).cast("long").alias("id"), F.col(text_col).alias("text"))
    rows, unique = numbered(docs)
    member, links = row_components(rows, width=width, num=num, den=den, fold_case=fold_case)
    if unique:
        final = connected_components(links).select(F.col("id").alias("rep"), "component")
        out = member.join(final, "rep", "left").select(F.col("rid").alias("doc_id"), F.col("n").alias("n_shingles"), F.coalesce("component", "rep").alias("component_id"))
    else:
        # rows of one id are one node: each is linked with the first of them
        ids = rows.filter("id is not null").select("id", "rid")
        first = ids.groupBy("id").agg(F.min("rid").alias("a"))
        same = ids.join(first, "id").select("a", F.col("rid").alias("b"))
        final = connected_components(links.union(same).union(member.select(F.col("rep").alias("a"), F.col("rid").alias("b"))))
        final = scratch.table(ids.join(final.select(F.col("id").alias("rid"), "component"), "rid", "left").select("rid", "id", F.coalesce("component", "rid").alias("component")), "nodes")
        named = final.join(final.groupBy("component").agg(F.min("id").alias("component_id")), "component")
        out = member.join(named, "rid").select(F.col("id").alias("doc_id"), F.col("n").alias("n_shingles"), "component_id")
    nobody = F.lit(None).cast("long")
    return out.union(_set_sizes(docs.filter("id is null"), width, fold_case).select(nobody.alias("doc_id"), F.col("n").alias("n_shingles"), nobody.alias("component_id")))


def keep_first(docs: DataFrame, *, id_col: str = "doc_id", text_col: str = "text", width: int = 5, num: int = 80, den: int = 100, fold_case: bool = True) -> DataFrame:
    """The rows of ``docs`` that stay when each group of similar rows keeps one, that with the least id.

    Here every row is a document of its own, also where ids repeat: rows that share an id but are not
    alike all stay, and of equal rows one does.  Null, empty and wordless texts and rows with a null id are
    alike with nothing and stay.  All columns are kept as they are; an empty table gives an empty result.
    """
    own = docs.select(F.col(id_col).cast("long").alias("id"), F.col(text_col).alias("text"), F.struct(*docs.columns).alias("row"))
    rows, unique = numbered(own)
    member, links = row_components(rows.select("rid", "id", "text"), width=width, num=num, den=den, fold_case=fold_case)
    final = connected_components(links).select(F.col("id").alias("rep"), "component")
    group = member.join(final, "rep", "left").select("rid", F.coalesce("component", "rep").alias("grp"))
    if unique:
        heads = group.filter("rid = grp").select("rid")
    else:
        # numbers do not follow ids, so the least id of each group is looked up
        named = group.join(rows.select("rid", "id"), "rid")
        heads = named.groupBy("grp").agg(F.min_by("rid", F.struct("id", "rid")).alias("rid")).select("rid")
    kept = rows.filter("id is not null").join(heads, "rid", "left_semi").select("row.*")
    return kept.union(rows.filter("id is null").select("row.*"))
