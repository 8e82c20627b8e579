"""Queries that do the whole job, against brute force in plain Python on small tables."""

import hashlib
import random

import numpy as np
import pytest

import __spark_entry__
from nearkeys import relational
from nearkeys import workloads as W
from nearkeys.functions.bits import parts
from nearkeys.operators import passages

SF = "/root/testdata/sf0.001"


def _simhash(words):
    sums = [0] * 64
    for w in words:
        h = int(hashlib.md5(w.encode()).hexdigest()[:16], 16)
        for i in range(64):
            sums[i] += 1 if h >> i & 1 else -1
    return sum(1 << i for i, s in enumerate(sums) if s > 0)


def _windows(words, n):
    return [words[i : i + n] for i in range(max(1, len(words) - n + 1))] if words else []


@pytest.fixture(scope="module")
def planted(spark, tmp_path_factory):
    rng = random.Random(3)
    make = lambda n, tag: [f"{tag}{rng.randrange(500)}" for _ in range(n)]
    items = {i: make(n, f"i{i}x") for i, n in enumerate((10, 17, 23, 24, 25, 31, 45))}
    docs, at = {}, 0
    for i, item in items.items():
        for offset in (0, 1, 3, 8, 13):
            docs[at] = make(offset, "d") + item + make(30 + offset, "d")
            docs[at + 1] = make(40 + offset, "d") + item
            at += 2
    docs |= {900: items[6][21:], 901: make(12, "d") + items[6][5:29] + make(9, "d"), 902: items[3][:12], 903: [], 904: make(200, "d")}
    path = str(tmp_path_factory.mktemp("planted"))
    text = lambda x: {i: "  ".join(w).title() + "\n" for i, w in x.items()}
    spark.createDataFrame([*text(docs).items(), (905, None)], "doc_id long, text string").repartition(3).write.parquet(f"{path}/documents.parquet")
    spark.createDataFrame([*text(items).items(), (50, ""), (51, None)], "item_id long, text string").write.parquet(f"{path}/benchmark.parquet")
    return path, docs, items


def test_contamination_finds_items_at_every_offset(spark, planted, monkeypatch):
    path, docs, items = planted
    monkeypatch.setattr(passages, "MAX_KEYS", 20)  # several batches of keys
    got = {(r.item_id, r.doc_id): r.dist for r in relational.contamination_sliding(spark, path).collect()}
    whole = {(i, d) for i, item in items.items() for d, words in docs.items() if item in _windows(words, len(item))}
    assert len(whole) == 70 and all(got[p] == 0 for p in whole) and got[6, 900] == got[6, 901] == 0
    asked = {i: {_simhash(w) for w in _windows(item, 24)} for i, item in items.items()}
    lengths = {min(24, len(item)) for item in items.values()}
    want = {}
    for d, words in docs.items():
        keys = {_simhash(w) for n in lengths for w in _windows(words, n)}
        for i in items:
            dist = min(((a ^ b).bit_count() for a in keys for b in asked[i]), default=64)
            if dist <= 3:
                want[i, d] = dist
    assert got == want
    before = {(r.item_id, r.doc_id) for r in relational.contamination_benchmark(spark, path).collect()}
    assert before < set(got) and whole - before


def test_stream_lookup_indexes_the_keys_of_all_events(spark):
    got = sorted(tuple(r) for r in relational.stream_lookup_all(spark, SF).collect())
    events = [(r.event_id, r.key) for r in relational._events(spark, SF).collect()]
    dist = lambda a, b: ((a ^ b) & (2**64 - 1)).bit_count()
    assert got == sorted((i, key, key, dist(a, key)) for i, a in events for key in {b for _, b in events} if dist(a, key) <= 3)
    tenth = {key for i, key in events if i % 10 == 0}
    assert {i for i, *_ in got} == {i for i, _ in events} and any(key not in tenth for _, key, *_ in got)


@pytest.mark.parametrize("variant", ["exact_block", "block_subset", "one_error"])
def test_lineitem_candidates_of_a_tenth_of_the_keys(spark, variant):
    got = {r.query_id: (r.checks, r.distinct_candidates) for r in __spark_entry__.queries()[f"lineitem_uniform_{variant}"](spark, SF).collect()}
    every = [r.key for r in W.keys(spark, SF, "uniform").collect()]
    digest = {k: int(hashlib.md5(str(k).encode()).hexdigest()[:8], 16) for k in every}
    asked = [k for k in every if digest[k] % 10 == 0]
    kept = np.array([k for k in every if digest[k] % 10 or digest[k] // 10 % 2], np.int64)
    want = {}
    for q in asked:
        apart = (kept ^ np.int64(q)).view(np.uint64)
        hits = [np.bitwise_count(apart & np.uint64(p.mask)) <= p.errors for p in parts(64, 5, variant)]
        want[q] = (int(np.sum(hits)), int(np.any(hits, axis=0).sum()))
    assert got == want and len(asked) > 500
