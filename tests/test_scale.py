"""Queries that grew beyond memory or time on larger tables; each check fails on the code before."""

import tracemalloc
from contextlib import contextmanager

import numpy as np
import pytest

import __spark_entry__
from nearkeys import relational
from nearkeys import workloads as W
from nearkeys.operators.kernels import Shard, Spec, build_shard, check_shard

SF = "/root/testdata/sf0.001"


@contextmanager
def _setting(spark, key, value):
    before = spark.conf.get(key, None)
    spark.conf.set(key, value)
    try:
        yield
    finally:
        spark.conf.unset(key) if before is None else spark.conf.set(key, before)


@pytest.mark.parametrize("name", ["stream_lookup", "stream_lookup_all"])
def test_stream_lookups_broadcast_no_probes(spark, name):
    """With all probes of a batch broadcast, 200,000 events ended a driver of 750 MB."""
    with _setting(spark, "spark.sql.maxBroadcastTableSize", "1k"):
        got = __spark_entry__.queries()[name](spark, SF)
        assert got.count() > 0


def test_stream_lookup_indexes_all_events_and_keeps_undated_ones(spark, tmp_path):
    ts = "if(id = 3, null, timestamp_ntz'2024-01-01' + make_interval(0, 0, 0, 0, int(id))) as ts"
    rows = spark.range(1, 9).selectExpr("id as event_id", ts, "id % 4 as user_id", "'kind' as event_type", "double(id) * 10 as value", "cast(null as string) as props")
    rows.write.parquet(f"{tmp_path}/events.parquet")
    got = {(r.query_id, r.dist) for r in relational.stream_lookup(spark, str(tmp_path)).collect()}
    assert {(i, 0) for i in range(1, 9)} <= got


def _dense(prune, layout="split_xor"):
    rng = np.random.default_rng(5)
    keys = np.unique(rng.integers(0, 2**32, 4000, dtype=np.uint64) & np.uint64(0x1F3F7F3F))
    queries = rng.choice(keys, 500, replace=False) ^ (np.uint64(1) << rng.integers(0, 32, 500).astype(np.uint64))
    spec = Spec(m=32, k=6, errors=1, segments=[(0, 8), (8, 8), (16, 8), (24, 8)], prefix_bits=[0] * 4, layout=layout, prune=prune, tau=16)
    return keys, queries, spec


@pytest.mark.parametrize("prune", [None, "weight", "bounded"])
def test_checks_are_counted_without_a_look_at_the_keys(prune):
    keys, queries, spec = _dense(prune)
    for part in range(4):
        row = build_shard(keys.copy(), part, 0, spec)
        want = check_shard(Shard(row, spec), queries)[3]
        got = check_shard(Shard(row | {"lo": b"", "hi": b""}, spec), queries, only_checks=True)[3]
        assert got.checks.tolist() == want.checks.tolist() and want.checks.sum() > 10_000


def test_dense_table_counts_what_the_searches_count(spark):
    methods = ["original", "weight_clusters", "bounded_clusters"]
    got = {r.method: (r.queries, r.checks) for r in W.average_checks(spark, SF, "uniform", [6], methods, m=32).collect()}
    for name in methods:
        own = W.METHODS[name] | ({"tau": 64} if name == "bounded_clusters" else {})
        rows = W.solve(spark, SF, "uniform", 6, m=32, counting=True, **own).select("checks").collect()
        assert got[name] == (len(rows), sum(r.checks for r in rows))


def test_dense_ranges_are_compared_in_small_tables():
    """Pair by pair, four million pairs at once took 40 bytes and more each."""
    rng = np.random.default_rng(6)
    keys = np.unique(rng.integers(0, 2**32, 40_000, dtype=np.uint64) & np.uint64(0xFFFFFF03))
    queries = rng.choice(keys, 2000, replace=False)
    spec = Spec(m=32, k=6, errors=1, segments=[(0, 8), (8, 8), (16, 8), (24, 8)], prefix_bits=[0] * 4, layout="split_xor", prune="bounded", tau=64)
    shard = Shard(build_shard(keys.copy(), 0, 0, spec), spec)
    tracemalloc.start()
    qi, key, dist, counts = check_shard(shard, queries)
    peak = tracemalloc.get_traced_memory()[1]
    tracemalloc.stop()
    assert peak < 100 << 20 and counts.checks.sum() > 30_000_000
    rows = range(0, 2000, 40)
    got = {(q, int(k), int(d)) for q, k, d in zip(qi.tolist(), key.tolist(), dist.tolist()) if q in rows}
    want = set()
    for q in rows:
        apart = keys ^ queries[q]
        near = (np.bitwise_count(apart) <= 6) & (np.bitwise_count(apart & np.uint64(255)) <= 1)
        want |= {(q, int(k), int(d)) for k, d in zip(keys[near], np.bitwise_count(apart[near]))}
    assert got == want and len(want) > 50


def test_exact_block_candidates_are_counted_without_a_row_each(spark):
    """Short blocks make most pairs candidates: the query's plan joins shards and batches, not keys and probes."""
    from nearkeys.operators import multiindex

    for k in (7, 9):
        got = __spark_entry__.queries()[f"candidates_exact_block_k{k}"](spark, SF)
        assert "config" not in got._jdf.queryExecution().optimizedPlan().toString()
        dictionary, queries = W.query_pair(spark, SF, "documents")
        rows = multiindex.candidates(dictionary, queries, k=k, variant="exact_block").select("query_id", "key_id").collect()
        want = {r.query_id: (0, 0) for r in queries.collect()}
        for q in want:
            found = [r.key_id for r in rows if r.query_id == q]
            want[q] = (len(found), len(set(found)))
        assert {r.query_id: (r.checks, r.distinct_candidates) for r in got.collect()} == want and sum(c for c, _ in want.values()) > 100


@pytest.mark.parametrize("errors", [0, 1])
def test_counted_candidates_equal_brute_force(errors, monkeypatch):
    from nearkeys.operators import kernels

    monkeypatch.setattr(kernels, "CELLS", 1 << 9)  # tables of several pieces
    keys, queries, spec = _dense(None, "aligned64")
    spec.errors = errors
    spent = np.array([[np.bitwise_count((keys ^ q) & (np.uint64(255) << np.uint64(s))) for s, _ in spec.segments] for q in queries]) <= errors
    for part in range(4):
        checks, distinct = kernels.count_candidates(Shard(build_shard(keys.copy(), part, 0, spec), spec), queries)
        assert checks.tolist() == spent[:, part].sum(axis=1).tolist()
        assert distinct.tolist() == (spent[:, part] & ~spent[:, :part].any(axis=1)).sum(axis=1).tolist()


def test_simhash_sums_each_row_without_a_row_for_each_word(spark):
    """Words were exploded and hashed one by one, most of the time of a query on documents."""
    from pyspark.sql import functions as F

    from nearkeys.functions import signatures as S
    from tests.test_whole import _simhash

    long = " ".join(f"w{i}" for i in range(700)) + " the" * 300 + " " + "x" * 55 + " " + "y" * 56 + "\t" + "ß" * 40
    texts = [(1, "a b"), (1, "c  a\n"), (2, long.upper()), (3, ""), (4, None), (5, " \n\t\r "), (6, "\x0bone\x0b two three   é"), (None, "a"), (7, None), (7, "\rend")]
    df = spark.createDataFrame(texts, "id long, text string").repartition(2)
    want = {}
    for i, text in texts:
        words = "".join(" " if c in " \n\t\r" else c for c in (text or "").lower()).split(" ")
        want.setdefault(i, []).extend(w for w in words if w)
    want = {i: (_simhash(w) - (_simhash(w) >> 63 << 64), not w) for i, w in want.items()}
    for features in (F.lower("text"), S.tokens("text"), F.concat(S.tokens("text"), F.array(F.lit(None).cast("string")))):
        got = S.simhash(df, "id", features)
        assert "Generate" not in got._jdf.queryExecution().optimizedPlan().toString()
        assert {r.object_id: (r.key, r.empty) for r in got.collect()} == want
    ones = S.simhash(df, "id", S.tokens("text"), weight=F.lit(1))
    assert {r.object_id: (r.key, r.empty) for r in ones.collect()} == want


def test_simhash_sums_texts_beyond_one_slice(spark, monkeypatch):
    from pyspark.sql import functions as F

    from nearkeys.functions import signatures as S

    docs = W.read(spark, SF, "documents")
    want = sorted(map(tuple, S.simhash(docs, "doc_id", S.tokens("text"), weight=F.lit(1)).collect()))
    monkeypatch.setattr(S, "HASHED", 100)
    assert sorted(map(tuple, S.simhash(docs, "doc_id", F.lower("text")).collect())) == want


def test_words_are_hashed_and_summed_in_pieces(monkeypatch):
    import hashlib

    import pyarrow as pa

    from nearkeys.functions import signatures as S

    rng = np.random.default_rng(7)
    words = [b"", *(bytes(rng.integers(0, 256, n, dtype=np.uint8)) for n in range(1, 140))]
    monkeypatch.setattr(S, "MD5_ROWS", 17)
    monkeypatch.setattr(S, "WORDS", 300)
    heads = S.md5_heads(pa.array([b"left out", *words], pa.binary()).slice(1))
    assert [bytes(x) for x in heads] == [hashlib.md5(w).digest()[:8] for w in words]
    length = np.array([1, 254, 255, 256, 2000, 3, 510, 511])
    word = rng.integers(0, len(words), length.sum())
    got, at = S._sums(S._lanes(pa.array(words, pa.binary())), word, length), 0
    hashes = [int.from_bytes(bytes(x), "big") for x in heads]
    for row, n in zip(got.tolist(), length.tolist()):
        assert row == [sum(hashes[w] >> i & 1 for w in word[at : at + n]) for i in range(64)]
        at += n


def _cells(monkeypatch):
    """Counts the cells of the tables that are compared from here on."""
    from nearkeys.operators import kernels

    seen, product = [0], kernels._product

    def counted(qwords, words, limit):
        seen[0] += len(qwords) * len(words)
        return product(qwords, words, limit)

    monkeypatch.setattr(kernels, "_product", counted)
    return seen


@pytest.mark.parametrize("prune", [None, "weight", "bounded"])
@pytest.mark.parametrize("k, tight", [(6, False), (6, True), (7, False), (4, False)])
def test_crowded_ranges_are_searched_by_a_second_block(monkeypatch, prune, k, tight):
    """Each key of a crowded range was compared with each of its probes."""
    from nearkeys.functions.bits import parts
    from nearkeys.operators import kernels

    monkeypatch.setattr(kernels, "TABLE", 1)
    monkeypatch.setattr(kernels, "DENSE", 1 << 8)
    monkeypatch.setattr(kernels, "LOOKUPS", 1 << 8)
    monkeypatch.setattr(kernels, "ANSWERS", 1 << 12)
    rng = np.random.default_rng(8)
    keys = np.unique(rng.integers(0, 2**32, 40_000, dtype=np.uint64) & np.uint64(0x0F3F3F7F))
    queries = rng.choice(keys, 200, replace=False) ^ (np.uint64(1) << rng.integers(0, 32, 200).astype(np.uint64))
    index = parts(32, k, "one_error")
    spec = Spec(m=32, k=k, errors=1, segments=[p.segments[0] for p in index], prefix_bits=[0] * len(index), layout="split_xor", prune=prune, tau=16, tight=tight)
    seen, checks, many, got = _cells(monkeypatch), 0, 0, []
    for part in range(len(index)):
        shard = Shard(build_shard(keys.copy(), part, 0, spec), spec)
        checks += check_shard(shard, queries, only_checks=True)[3].checks.sum()
        pieces = list(kernels.check_pieces(shard, queries, kernels.Counts.zero(len(queries)), counting=False))
        got += [x for qi, key, dist in pieces for x in zip(qi.tolist(), key.tolist(), dist.tolist())]
        many += len(pieces)
    apart = np.bitwise_count(keys[None] ^ queries[:, None])
    qi, at = np.nonzero(apart <= k)
    assert sorted(got) == sorted(zip(qi.tolist(), keys[at].tolist(), apart[qi, at].tolist())) and len(got) > 1_000
    # weight windows cut ranges so that few probes share one, and longer blocks take more lookups
    if prune != "weight" and k > 4:
        assert many > len(index) and seen[0] * 3 < checks * 2


@pytest.mark.parametrize("variant, k", [("exact_block", 3), ("one_error", 2), ("one_error", 9), ("r_error", 8)])
def test_a_second_block_loses_no_answer_of_long_keys(monkeypatch, variant, k):
    from nearkeys.functions.bits import parts
    from nearkeys.operators import kernels

    monkeypatch.setattr(kernels, "TABLE", 1)
    rng = np.random.default_rng(9)
    index = parts(64, k, variant)
    common = rng.integers(0, 2**64, dtype=np.uint64)
    # all keys share the first block, and are near each other elsewhere
    noise = rng.integers(0, 2**64, (3, 3000), dtype=np.uint64)
    keys = np.unique(common ^ (noise[0] & noise[1] & noise[2] & ~np.uint64(index[0].mask)))
    queries = rng.choice(keys, 300, replace=False) ^ np.uint64(1)
    spec = Spec(m=64, k=k, errors=index[0].errors, segments=[p.segments[0] for p in index], prefix_bits=[0] * len(index), layout="aligned64", directory="binary_search")
    inner, used = kernels._by_inner_blocks, []
    monkeypatch.setattr(kernels, "_by_inner_blocks", lambda *x: used.append(1) or inner(*x))
    got = []
    for part in range(len(index)):
        shard = Shard(build_shard(keys.copy(), part, 0, spec), spec)
        qi, key, dist, _ = check_shard(shard, queries, counting=False)
        got += zip(qi.tolist(), key.tolist(), dist.tolist())
    apart = np.bitwise_count(keys[None] ^ queries[:, None])
    qi, at = np.nonzero(apart <= k)
    assert sorted(got) == sorted(zip(qi.tolist(), keys[at].tolist(), apart[qi, at].tolist())) and len(got) >= 300
    assert used or k > 3
