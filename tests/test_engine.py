"""Engines in Spark against the exhaustive scan, plans, streams and the entry points, on the smallest tables."""

import itertools
import subprocess
import sys
from pathlib import Path

import pytest
from pyspark.sql import functions as F

import __spark_entry__
from nearkeys import scratch
from nearkeys import workloads as W
from nearkeys.operators import brute, multiindex, packed
from nearkeys.operators.components import connected_components
from nearkeys.plans import planner

SF = "/root/testdata/sf0.001"


def _rows(df):
    return sorted(map(tuple, df.collect()))


@pytest.fixture(scope="module")
def pair(spark):
    return W.query_pair(spark, SF, "documents")


@pytest.mark.parametrize("k", [0, 1, 4, 9])
def test_engines_equal_the_scan(spark, pair, k):
    keys, queries = pair
    want = _rows(brute.search(keys, queries, k=k))
    for options in ({"variant": "exact_block"}, {"variant": "one_error"}, {"variant": "r_error", "r": 2}, {"variant": "one_error", "dedup": "drop"}, {"prune": "weight"}, {"layout": "split_xor"}):
        assert _rows(multiindex.search(keys, queries, k=k, **options)) == want
    if k <= 4:
        assert _rows(multiindex.search(keys, queries, k=k, variant="block_subset")) == want
    for prune in (None, "bounded"):
        assert _rows(packed.search(keys, queries, k=k, variant="one_error", prune=prune, tau=4)) == want


def test_narrow_keys_and_empty_sides(spark):
    keys = spark.createDataFrame([(i, i) for i in (0, 1, 7, 255, 65535, 65534)], "key_id long, key long")
    queries = spark.createDataFrame([(1, 0, "member"), (2, 0, "member"), (3, 65535, "member")], "query_id long, qkey long, kind string")
    want = _rows(brute.search(keys, queries, k=3))
    assert _rows(multiindex.search(keys, queries, k=3, m=16)) == want == _rows(packed.search(keys, queries, k=3, m=16))
    assert _rows(multiindex.search(keys.limit(0), queries, k=3)) == [] == _rows(multiindex.search(keys, queries.limit(0), k=3))
    assert _rows(packed.search(keys.limit(0), queries, k=3)) == []


def test_search_is_an_equi_join(pair):
    names = planner.join_nodes(multiindex.search(*pair, k=5))
    assert names and not any("NestedLoop" in n or "Cartesian" in n for n in names)


def test_bucketed_postings_do_not_move(spark, pair):
    from nearkeys.functions.bits import parts

    index = parts(64, 3, "one_error")
    multiindex.save_postings(multiindex.postings(pair[0], index), "nearkeys_test_postings", buckets=4)
    before = spark.conf.get("spark.sql.autoBroadcastJoinThreshold")
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "-1")
    try:
        plan = spark.table("nearkeys_test_postings").join(multiindex.probes(pair[1], index).hint("shuffle_hash"), ["part", "config"])
        assert plan._jdf.queryExecution().executedPlan().toString().count("Exchange hashpartitioning") == 1
    finally:
        spark.conf.set("spark.sql.autoBroadcastJoinThreshold", before)
        spark.sql("DROP TABLE nearkeys_test_postings")


def test_hot_configurations_are_split(spark, monkeypatch):
    """Keys that share whole blocks: pairs stay the same when their configurations are cut by a second block."""
    keys = spark.range(600).selectExpr("id * 37 % 1024 as key").distinct().selectExpr("key as key_id", "key")
    want = _rows(multiindex.self_pairs(keys, k=2))
    monkeypatch.setattr(multiindex, "HOT_KEYS", 3)
    assert _rows(multiindex.self_pairs(keys, k=2)) == want and len(want) > 1000
    rows = [r.key for r in keys.collect()]
    assert len(want) == sum((a ^ b).bit_count() <= 2 for a, b in itertools.combinations(rows, 2))


def test_batches_observation_cogroup_and_verify(spark, pair):
    from nearkeys.plans.metrics import verify

    keys, queries = pair
    truth = brute.search(keys, queries, k=4)
    want = _rows(truth)
    batches = [queries.filter("kind = 'member'"), queries.filter("kind <> 'member'")]
    got = multiindex.search_batches(keys, batches, k=4)
    assert sorted(r[1:] for r in _rows(got)) == want and not spark.sparkContext._jsc.sc().getPersistentRDDs().size()
    answers, work = multiindex.observed_search(keys, queries, k=4)
    assert _rows(answers) == want and work["checks"] == multiindex.candidates(keys, queries, k=4).count() and work["near"] >= len(want)
    assert _rows(packed.search_cogrouped(keys, queries, k=4)) == want
    assert verify(answers, truth).first().asDict() == {"answers": len(want), "truth": len(want), "missing": 0, "extra": 0, "recall": 1.0, "precision": 1.0}
    part = verify(truth.filter("dist > 0"), truth).first()
    assert part.missing == sum(r[3] == 0 for r in want) > 0 and part.precision == 1.0 > part.recall
    empty = verify(truth.limit(0), truth.limit(0)).first()
    assert empty.recall == empty.precision == 1.0


def test_hamming_join_keeps_rows_and_columns(spark):
    left = spark.createDataFrame([(1, 5, "a"), (2, 5, "b"), (3, None, "c"), (4, 64, "d")], "id long, key long, dist string")
    right = spark.createDataFrame([(7, 4), (8, 5), (9, None), (10, -1)], "other long, rkey long")
    got = multiindex.hamming_join(left, right, k=1, left_key="key", right_key="rkey")
    assert [tuple(r) for r in sorted(got.collect())] == [(1, 5, "a", 7, 4, 1), (1, 5, "a", 8, 5, 0), (2, 5, "b", 7, 4, 1), (2, 5, "b", 8, 5, 0)]


def test_directory_and_gaps_over_several_ranges(spark, pair):
    keys, _ = pair
    want = {}
    for p, config, start, stop in _rows(multiindex.directory(keys, k=5)):
        want.setdefault(p, []).append((config, start, stop))
    for rows in want.values():
        assert rows[0][1] == 0 and all(a[2] == b[1] for a, b in zip(rows, rows[1:])) and rows[-1][2] == keys.count()
    gaps = {(p, c): g for p, c, g in _rows(multiindex.configuration_gaps(keys, k=5))}
    for p, rows in want.items():
        configs = [c for c, _, _ in rows]
        assert [gaps[p, c] for c in configs] == [b - a for a, b in zip(configs, configs[1:])] + [None]


def test_segments_with_shared_keys(spark, pair, tmp_path):
    from nearkeys.functions.bits import parts
    from nearkeys.sources.tables import SegmentedIndex

    keys, queries = pair
    want = _rows(brute.search(keys, queries, k=3))
    index = SegmentedIndex(spark, f"file://{tmp_path}", parts(64, 3, "one_error"))
    assert index.search(queries, k=3).collect() == []
    index.append(keys.filter("key % 2 = 0"))
    index.append(keys)
    assert _rows(index.search(queries, k=3)) == want
    index.compact()
    assert _rows(index.search(queries, k=3)) == want and index.keys().count() == keys.count()


def test_stored_keys_come_back(spark, monkeypatch):
    monkeypatch.setattr(packed, "KEY_RUN", 50)
    values = [0, 1, -1, 2**63 - 1, -(2**63), *(i * 2**45 + i for i in range(-200, 200))]
    keys = spark.createDataFrame([(v, v) for v in values], "key_id long, key long")
    stored = packed.store_keys(keys)
    assert sorted(r.key for r in packed.stored_keys(stored).collect()) == sorted(set(values))
    assert packed.store_keys(keys.limit(0)).collect() == []


def test_kept_tables_follow_their_files(spark, tmp_path):
    def write(n):
        spark.createDataFrame([(i, f"some words {i} of text") for i in range(n)], "item_id long, text string").write.mode("overwrite").parquet(f"{tmp_path}/benchmark.parquet")
        return W.owners(spark, str(tmp_path), "benchmark").count()

    assert [write(3), write(7)] == [3, 7]


def test_every_window_closes_and_late_rows_are_dropped(spark):
    from nearkeys import relational

    n = spark.read.parquet(f"{SF}/events.parquet").count()
    assert relational.stream_tumbling(spark, SF).groupBy().sum("n").first()[0] == n
    assert relational.stream_sliding(spark, SF).groupBy().sum("n").first()[0] == 2 * n
    assert relational.stream_session(spark, SF).groupBy().sum("n").first()[0] == n
    late, dropped = relational.stream_late_dropped(spark, SF).first()
    assert late == dropped > 0
    assert relational.stream_late_data(spark, SF).groupBy().sum("n").first()[0] == n - late


def test_texts_of_a_stream_have_the_batch_keys(spark):
    from nearkeys.streaming.search import text_keys

    turns = spark.read.parquet(f"{SF}/conversations.parquet").selectExpr("conv_id * 1000 + turn as id", "text").union(spark.createDataFrame([(-1, None), (-2, "")], "id long, text string"))
    want = {r.object_id: r.key for r in W.sketches(spark, SF, "conversations").collect()}
    got = {r.id: (r.key, r.empty) for r in text_keys(turns, id_col="id", text_col="text").collect()}
    assert got.pop(-1) == got.pop(-2) == (0, True) and {i: k for i, (k, _) in got.items()} == want


def test_components(spark):
    links = [(1, 2), (2, 3), (9, 8), (8, 7), (7, 9), (5, 5), (3, 2), (None, 4)] + [(100 + i, 101 + i) for i in range(40)]
    got = dict(_rows(connected_components(spark.createDataFrame(links, "a long, b long"))))
    assert got == {1: 1, 2: 1, 3: 1, 7: 7, 8: 7, 9: 7} | {100 + i: 100 for i in range(41)}
    assert connected_components(spark.createDataFrame([], "a long, b long")).count() == 0


def test_scratch_follows_the_session(spark):
    t = scratch.table(spark.range(3).toDF("x"), "t")
    assert t.count() == 3 and t.scratch_path.startswith(scratch.root(spark))
    scratch.drop(t)
    with pytest.raises(Exception):
        spark.read.parquet(t.scratch_path).count()


def test_stream_equals_batch(spark):
    from nearkeys import relational

    e = relational._events(spark, SF)
    keys = e.filter("event_id % 10 = 0").select(F.col("key").alias("key_id"), "key").distinct()
    want = _rows(multiindex.search(keys, e.select(F.col("event_id").alias("query_id"), F.col("key").alias("qkey")), k=3))
    assert _rows(relational.stream_lookup(spark, SF)) == want and want


def test_online_index_equals_pairs(spark):
    from nearkeys import relational

    got = {(min(a, b), max(a, b), d) for a, b, d in _rows(relational.stream_online_index(spark, SF))}
    e = relational._events(spark, SF).select("event_id", "key").collect()
    want = {(min(x.event_id, y.event_id), max(x.event_id, y.event_id), ((x.key ^ y.key) & (2**64 - 1)).bit_count()) for x, y in itertools.combinations(e, 2)}
    assert got == {w for w in want if w[2] <= 1}


def test_entry_and_registry(spark):
    assert __spark_entry__.entry(spark).count() > 0
    names = __spark_entry__.queries()
    assert set(__spark_entry__.oracle_sql()) <= set(names) and len(names) > 200


def test_engine_stands_without_the_pipeline_operators():
    """Nothing outside the subpackage imports it, and the entry module works when it is gone."""
    home = Path(__file__).resolve().parents[1]
    for path in (home / "nearkeys").rglob("*.py"):
        if "llm" not in path.relative_to(home).parts:
            assert "nearkeys.llm" not in path.read_text()
    code = "import sys; sys.modules['corpus_pipeline'] = None; import __spark_entry__ as e; n = e.queries(); assert 'compact_k3' in n and not any(x.startswith('op1') for x in n)"
    subprocess.run([sys.executable, "-c", code], cwd=home, check=True)
