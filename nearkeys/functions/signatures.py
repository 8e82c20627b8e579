"""Sketches of texts, sets and vectors as 64-bit keys.

Feature hashes are the first 64 bits of an MD5, and all sums are sums of integers, so every engine and
every order of rows gives the same bits.  SimHash sums up each row in one Arrow pass and shuffles 32 sums of it (two bit
counters a long); the odd sketch explodes once and keeps one word per object and task.
"""

from __future__ import annotations

import hashlib
import math

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from nearkeys.functions.bits import literal

BLANKS = r"[ \n\t\r]+"
SCALE = 1 << 20
_SOLID = ~np.isin(np.arange(256), np.frombuffer(b" \n\t\r", np.uint8))


def strip_html(html: Column | str) -> Column:
    """Text of a page: script and style bodies, tags and runs of white space become blanks."""
    html = F.col(html) if isinstance(html, str) else html
    bare = F.regexp_replace(html, r"(?s)<(script|style)[^>]*>.*?</(script|style)>", " ")
    return F.regexp_replace(F.regexp_replace(bare, r"<[^>]*>", " "), r"[ \n\t\r]+", " ")


def tokens(text: Column | str, *, stem: bool = False) -> Column:
    """Lower-case words between blanks; ``stem`` cuts a few common endings of long words."""
    text = F.col(text) if isinstance(text, str) else text
    words = F.array_remove(F.split(F.lower(text), BLANKS), "")
    if stem:
        words = F.transform(words, lambda w: F.when(F.length(w) > 6, F.regexp_replace(w, "(ing|edly|ed|ly|es|s)$", "")).otherwise(w))
    return words


def shingles(words: Column, w: int) -> Column:
    """Word w-grams joined by blanks; fewer words than w give none."""
    n = F.size(words)
    grams = F.transform(F.sequence(F.lit(1), F.greatest(n - w + 1, F.lit(1))), lambda i: F.array_join(F.slice(words, i, w), " "))
    return F.when(n >= w, grams).otherwise(F.array().cast("array<string>"))


def feature_hash(feature: Column) -> Column:
    return F.conv(F.substring(F.md5(feature.cast("string").cast("binary")), 1, 16), 16, -10).cast("long")


#: Words that are hashed and summed at once; sums of a byte a bit hold this many words.
HASHED, WORDS, BYTE = 1 << 20, 1 << 17, 255
#: MD5 (RFC 1321): messages hashed side by side, the state at the start, and each step's turn and constant.
MD5_ROWS = 1 << 13
_MD5_START = [np.uint32(x) for x in (0x67452301, 0xEFCDAB89, 0x98BADCFE, 0x10325476)]
_MD5_TURNS = [np.uint32(x) for turns in ((7, 12, 17, 22), (5, 9, 14, 20), (4, 11, 16, 23), (6, 10, 15, 21)) for x in turns * 4]
_MD5_SINES = [np.uint32(abs(math.sin(i + 1)) * 2**32) for i in range(64)]


def md5_heads(values) -> np.ndarray:
    """The first eight bytes of each value's MD5, in a row each; values (an Arrow array without nulls) of one block are
    hashed side by side, the few longer ones by the library."""
    import pyarrow as pa

    values = values.cast(pa.binary())
    edge = np.frombuffer(values.buffers()[1], np.int32, len(values) + 1, 4 * values.offset).astype(np.int64) if len(values) else np.zeros(1, np.int64)
    data = np.frombuffer(values.buffers()[2] or b"", np.uint8)
    out = np.empty((len(values), 2), np.uint32)
    for i in range(0, len(values), MD5_ROWS):
        size = np.diff(edge[i : i + MD5_ROWS + 1])
        size = np.where(size < 56, size, 0)
        n = len(size)
        inside = np.arange(size.sum()) - np.repeat(np.cumsum(size) - size, size)
        blocks = np.zeros((n, 64), np.uint8)
        blocks.ravel()[np.repeat(np.arange(n) * 64, size) + inside] = data[np.repeat(edge[i : i + n], size) + inside]
        blocks[np.arange(n), size] = 0x80
        blocks[:, 56:58] = (size * 8).astype("<u2").view(np.uint8).reshape(n, 2)
        word = np.ascontiguousarray(blocks.view("<u4").T)
        a, b, c, d = (np.full(n, x, np.uint32) for x in _MD5_START)
        for step, (turn, sine) in enumerate(zip(_MD5_TURNS, _MD5_SINES)):
            if step < 16:
                f, at = d ^ (b & (c ^ d)), step
            elif step < 32:
                f, at = c ^ (d & (b ^ c)), (5 * step + 1) % 16
            elif step < 48:
                f, at = b ^ c ^ d, (3 * step + 5) % 16
            else:
                f, at = c ^ (b | ~d), 7 * step % 16
            f += a
            f += sine
            f += word[at]
            turned = f << turn
            f >>= np.uint32(32) - turn
            turned |= f
            turned += b
            a, b, c, d = d, turned, b, c
        out[i : i + n, 0], out[i : i + n, 1] = a + _MD5_START[0], b + _MD5_START[1]
    heads = out.astype("<u4").view(np.uint8)
    for i in np.flatnonzero(np.diff(edge) >= 56).tolist():
        heads[i] = np.frombuffer(hashlib.md5(values[i].as_py(), usedforsecurity=False).digest(), np.uint8, 8)
    return heads


def _lanes(words) -> np.ndarray:
    """Hash bits of distinct words, a byte each, as eight longs a word; a row of zeros ends them."""
    # the first byte of a digest holds the highest bits
    heads = np.concatenate((md5_heads(words)[:, ::-1], np.zeros((1, 8), np.uint8)))
    return np.unpackbits(heads, axis=1, bitorder="little").view(np.uint64)


def _sums(lanes: np.ndarray, word: np.ndarray, length: np.ndarray) -> np.ndarray:
    """How often each of 64 bits is set, for objects of ``length`` words each (at least one)."""
    pieces = -(-length // BYTE)
    first = np.cumsum(pieces) - pieces
    start = np.repeat(np.cumsum(length) - length, pieces) + BYTE * (np.arange(pieces.sum()) - np.repeat(first, pieces))
    out, done = np.empty((len(start), 64), np.uint8), 0
    while done < len(start):
        stop = max(done + 1, int(np.searchsorted(start, start[done] + WORDS)))
        end = start[stop] if stop < len(start) else len(word)
        out[done:stop] = np.add.reduceat(lanes[word[start[done] : end]], start[done:stop] - start[done], axis=0).view(np.uint8)
        done = stop
    return np.add.reduceat(out, first, axis=0, dtype=np.int64)


def _words(text):
    """The words between blanks of an Arrow column of texts, end to end, and their number in each row."""
    import pyarrow as pa

    text = pa.compute.fill_null(text, "").cast(pa.string())
    edge = np.frombuffer(text.buffers()[1], np.int32, len(text) + 1, 4 * text.offset).astype(np.int64)
    data = np.frombuffer(text.buffers()[2] or b"", np.uint8)[edge[0] : edge[-1]]
    edge -= edge[0]
    solid = _SOLID[data]
    cut = np.zeros(len(data) + 1, bool)
    cut[edge] = True
    starts, ends = cut[:-1].copy(), cut[1:].copy()
    starts[1:] |= ~solid[:-1]
    ends[:-1] |= ~solid[1:]
    at, end = np.flatnonzero(starts & solid), np.flatnonzero(ends & solid) + 1
    offsets = np.zeros(len(at) + 1, np.int32)
    np.cumsum(end - at, out=offsets[1:])
    words = pa.Array.from_buffers(pa.binary(), len(at), [None, pa.py_buffer(offsets), pa.py_buffer(data[solid])])
    return words, np.diff(np.searchsorted(at, edge))


def bit_counts(df: DataFrame, object_id: str, features: Column) -> DataFrame:
    """``(object_id, n, s0 ... s31)`` of each row: its features, and how many of them set bits i and, times 2^32, i + 32.

    Features are an array, of which nulls do not count, or a text, whose words between ``BLANKS`` do.  Each distinct one
    of about ``HASHED`` in a row is hashed once.
    """
    import pyarrow as pa
    import pyarrow.compute  # noqa: F401

    rows = df.select(F.col(object_id).alias("object_id"), features.alias("features"))
    if texts := isinstance(rows.schema["features"].dataType, T.StringType):
        rows = rows.withColumn("features", F.col("features").cast("string"))
    else:
        rows = rows.withColumn("features", F.col("features").cast("array<string>"))
    names = ["n", *(f"s{i}" for i in range(32))]

    def count(batch: pa.RecordBatch) -> pa.RecordBatch:
        column = batch.column("features")
        if texts:
            words, length = _words(column)
        else:
            words, length = column.flatten(), pa.compute.fill_null(pa.compute.list_value_length(column), 0).to_numpy(zero_copy_only=False).astype(np.int64)
        coded = words.dictionary_encode()
        word = pa.compute.fill_null(coded.indices, len(coded.dictionary)).to_numpy(zero_copy_only=False)
        sums, n = np.zeros((len(length), 64), np.int64), length
        some = np.flatnonzero(length)
        if len(some):
            sums[some] = _sums(_lanes(coded.dictionary), word, length[some])
        if coded.null_count:
            n = n - np.bincount(np.repeat(np.arange(len(n)), n)[word == len(coded.dictionary)], minlength=len(n))
        packed = sums[:, :32] + (sums[:, 32:] << 32)
        return pa.RecordBatch.from_arrays([batch.column("object_id"), pa.array(n), *(pa.array(np.ascontiguousarray(s)) for s in packed.T)], ["object_id", *names])

    def run(batches):
        for batch in batches:
            # a word takes about eight bytes of a text
            size, most = (pa.compute.binary_length, 8 * HASHED) if texts else (pa.compute.list_value_length, HASHED)
            size = pa.compute.fill_null(size(batch.column("features")), 0).to_numpy(zero_copy_only=False).astype(np.int64)
            up_to, done = np.cumsum(size), 0
            while done < len(size):
                stop = max(done + 1, int(np.searchsorted(up_to, up_to[done] - size[done] + most, "right")))
                yield count(batch.slice(done, stop - done))
                done = stop

    schema = T.StructType([rows.schema["object_id"], *(T.StructField(name, T.LongType()) for name in names)])
    return rows.mapInArrow(run, schema)


def simhash(df: DataFrame, object_id: str, features: Column, *, weight: Column | None = None) -> DataFrame:
    """``(object_id, key, empty)``: bit i is set if the weighted sum of +-1 feature-hash bits is positive.

    ``features`` is an array, or a text, whose words between blanks are its features.  Repeated features count each
    time.  ``weight`` is an integer column expression over ``feature``, for arrays only.  A null or empty feature set has
    key 0 and ``empty`` true.
    """
    if weight is None:
        partial = bit_counts(df, object_id, features)
    else:
        rows = df.select(F.col(object_id).alias("object_id"), F.explode_outer(features).alias("feature"))
        rows = rows.withColumn("n", F.when(F.col("feature").isNull(), F.lit(0)).otherwise(weight).cast("long"))
        rows = rows.select("object_id", "n", F.coalesce(feature_hash(F.col("feature")), F.lit(0)).alias("h"))
        low = F.lit(1).cast("long")

        def two(i: int) -> Column:
            a = F.shiftrightunsigned("h", i).bitwiseAND(low)
            b = F.shiftrightunsigned("h", i + 32).bitwiseAND(low)
            return (a + F.shiftleft(b, 32)) * F.col("n")

        partial = rows.select("object_id", "n", *(two(i).alias(f"s{i}") for i in range(32)))
    sums = partial.groupBy("object_id").agg(F.sum("n").alias("n"), *(F.sum(f"s{i}").alias(f"s{i}") for i in range(32)))
    bits = [
        F.when(part * 2 > F.col("n"), literal(1 << (i + shift))).otherwise(literal(0))
        for i in range(32)
        for shift, part in ((0, F.col(f"s{i}").bitwiseAND(literal(2**32 - 1))), (32, F.shiftrightunsigned(f"s{i}", 32)))
    ]
    key = bits[0]
    for bit in bits[1:]:
        key = key.bitwiseOR(bit)
    return sums.select("object_id", key.alias("key"), (F.col("n") == 0).alias("empty"))


def odd_sketch(df: DataFrame, object_id: str, features: Column, *, bits: int = 64) -> DataFrame:
    """``(object_id, key, empty)``: bit p is the parity of the distinct features hashed to p."""
    rows = df.select(F.col(object_id).alias("object_id"), F.explode_outer(F.array_distinct(features)).alias("feature"))
    spot = F.expr(f"shiftleft(1L, cast(pmod(h, {bits}) as int))")
    rows = rows.select("object_id", feature_hash(F.col("feature")).alias("h"))
    return rows.groupBy("object_id").agg(F.coalesce(F.bit_xor(spot), F.lit(0)).alias("key"), (F.count("h") == 0).alias("empty"))


def bbit_minhash(df: DataFrame, object_id: str, features: Column, *, b: int = 1) -> DataFrame:
    """``(object_id, key, empty)``: the low b bits of 64/b min-hashes side by side."""
    t = 64 // b
    rows = df.select(F.col(object_id).alias("object_id"), F.explode_outer(features).alias("feature"))
    rows = rows.select("object_id", feature_hash(F.col("feature")).alias("h"))

    def order(j: int) -> Column:  # a bijection of the hash for each j: odd factor within 31 bits, no overflow
        salt = int(hashlib.md5(f"minhash:{j}".encode()).hexdigest()[:8], 16)
        low = F.col("h").bitwiseAND(literal(2**31 - 1)).bitwiseXOR(literal(salt & (2**31 - 1)))
        return (low * literal((salt >> 1) | 1)).bitwiseAND(literal(2**31 - 1))

    mins = rows.groupBy("object_id").agg(F.count("h").alias("n"), *(F.min(order(j)).alias(f"m{j}") for j in range(t)))
    key = None
    for j in range(t):
        piece = F.shiftleft(F.coalesce(F.col(f"m{j}"), F.lit(0)).bitwiseAND(literal((1 << b) - 1)), b * j)
        key = piece if key is None else key.bitwiseOR(piece)
    return mins.select("object_id", key.alias("key"), (F.col("n") == 0).alias("empty"))


def planes(bits: int, dim: int) -> np.ndarray:
    """+-1 planes from MD5, equal everywhere."""
    return np.array([[1 if int(hashlib.md5(f"{j}:{d}".encode()).hexdigest()[0], 16) >= 8 else -1 for d in range(dim)] for j in range(bits)], np.int64)


def project(df: DataFrame, object_id: str, vector: str, weights: np.ndarray) -> DataFrame:
    """``(object_id, key, empty)``: sign bits of integer projections, in one Arrow pass.

    Components are scaled by 2^20 and floored, so sums do not depend on their order.  Null vectors, or
    vectors of another length than the weights, have key 0 and ``empty`` true.
    """
    import pyarrow as pa
    import pyarrow.compute  # noqa: F401

    rows = df.select(F.col(object_id).alias("object_id"), F.col(vector).cast("array<double>").alias("v"))

    def run(batches):
        bits = np.left_shift(np.uint64(1), np.arange(len(weights), dtype=np.uint64))
        for batch in batches:
            column = batch.column("v")
            length = pa.compute.fill_null(pa.compute.list_value_length(column), -1)
            fits = length.to_numpy(zero_copy_only=False) == weights.shape[1]
            key = np.zeros(len(fits), np.uint64)
            if fits.any():
                x = column.filter(pa.array(fits)).flatten().to_numpy(zero_copy_only=False).reshape(-1, weights.shape[1])
                sums = np.floor(np.nan_to_num(x) * SCALE).astype(np.int64) @ weights.T
                key[fits] = ((sums > 0) * bits).sum(axis=1, dtype=np.uint64)
            yield pa.RecordBatch.from_arrays([batch.column("object_id"), pa.array(key.view(np.int64)), pa.array(~fits)], ["object_id", "key", "empty"])

    return rows.mapInArrow(run, f"object_id {rows.schema['object_id'].dataType.simpleString()}, key long, empty boolean")


def hyperplane(df: DataFrame, object_id: str, vector: str, *, bits: int = 64, dim: int = 64) -> DataFrame:
    """Locality-sensitive key of a vector: on which side of each random plane it lies."""
    return project(df, object_id, vector, planes(bits, dim))


def learn_projection(df: DataFrame, vector: str, label: str, *, bits: int = 64, sample: int = 2_000, epochs: int = 20, rate: float = 0.05, margin: int = 20, seed: int = 42) -> np.ndarray:
    """Integer projection whose keys are close for equal labels, by a hinge loss on sampled pairs.

    Fitted on the driver on at most ``sample`` rows (the least by hash); apply with :func:`project`.
    """
    got = df.select(F.col(vector).alias("v"), F.col(label).alias("y")).dropna().orderBy(F.xxhash64("v")).limit(sample).toPandas()
    if got.empty:
        raise ValueError("no labelled vectors to learn from")
    x, y = np.stack(got["v"]).astype(float), got["y"].to_numpy()
    rng = np.random.default_rng(seed)
    w = rng.standard_normal((bits, x.shape[1])) / np.sqrt(x.shape[1])
    by = {c: np.flatnonzero(y == c) for c in np.unique(y)}
    for _ in range(epochs):
        a = rng.permutation(len(x))
        b = np.where(rng.random(len(x)) < 0.5, [rng.choice(by[y[i]]) for i in a], rng.integers(0, len(x), len(x)))
        ta, tb = np.tanh(x[a] @ w.T), np.tanh(x[b] @ w.T)
        dist = (bits - (ta * tb).sum(axis=1)) / 2
        same = y[a] == y[b]
        active = np.where(same, dist > margin - 1, dist < margin + 1)
        g = np.where(same, -1.0, 1.0) * active / len(x)
        w -= rate * bits * (((g[:, None] * tb * (1 - ta**2)).T @ x[a]) + ((g[:, None] * ta * (1 - tb**2)).T @ x[b]))
    return np.round(w / np.abs(w).max() * 1024).astype(np.int64)


def learned(df: DataFrame, object_id: str, vector: str, label: str, **options) -> DataFrame:
    return project(df, object_id, vector, learn_projection(df, vector, label, **options))


def row_features(df: DataFrame, columns: dict[str, Column]) -> Column:
    """``column=value`` features of a record; null values give no feature."""
    return F.filter(F.array(*(F.concat(F.lit(f"{n}="), c.cast("string")) for n, c in columns.items())), lambda x: x.isNotNull())


def estimate(dist: Column, kind: str, *, m: int = 64, samples: int | None = None, b: int = 1) -> Column:
    """Similarity that a distance suggests: cosine (simhash, hyperplane) or Jaccard (odd, bbit)."""
    share = dist / F.lit(float(m))
    if kind in ("simhash", "hyperplane", "learned"):
        return F.cos(F.lit(np.pi) * share)
    if kind == "odd":
        gone = -F.lit(m / 2.0) * F.log(1 - 2 * share)
        if samples:
            return F.when(share < 0.5, F.greatest(F.lit(0.0), 1 - gone / (2 * samples)))
        return F.when(share < 0.5, gone)
    if kind == "bbit":
        floor_ = 2.0**-b
        return F.greatest(F.lit(0.0), (1 - dist / F.lit(m / b) - floor_) / (1 - floor_))
    raise ValueError(kind)


def jaccard(a: Column, b: Column) -> Column:
    """Exact similarity of two feature sets; two empty sets are alike."""
    union = F.size(F.array_union(a, b))
    return F.when(union == 0, 1.0).otherwise(F.size(F.array_intersect(a, b)) / F.greatest(union, F.lit(1)))


def cosine(a: Column, b: Column) -> Column:
    def dot(x: Column, y: Column) -> Column:
        return F.aggregate(F.zip_with(x, y, lambda p, q: p.cast("double") * q.cast("double")), F.lit(0.0), lambda s, v: s + v)

    return dot(a, b) / F.sqrt(dot(a, a) * dot(b, b))


