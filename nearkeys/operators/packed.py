"""Packed engine: sorted shards as binary rows, searched by numpy kernels inside Spark tasks.

A shard is one row of at most about ``SHARD_KEYS`` keys, cut by the leading bits of the configuration
(and by hash segments where one prefix is hot), so memory per task is constant.  Queries are routed
to shards by arithmetic on their own prefix and its few neighbours, and meet them in an equi-join.
"""

from __future__ import annotations

import math

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from nearkeys.functions.bits import literal, parts
from nearkeys.operators.kernels import Counts, EliasFanoKeys, Shard, Spec, build_shard, check_pieces, check_shard, count_candidates, default_tau

SHARD_KEYS = 1 << 16
QUERY_BATCH = 4096
#: Queries in a batch of a search, where each makes so few lookups in a shard that their number stays below the second.
MOST_QUERIES, MOST_LOOKUPS = 1 << 16, 1 << 18
SHARD_SCHEMA = (
    "part int, prefix long, seg int, n int, cfg_base long, cfg_span long, dir_kind string, dir binary, layout string, lo binary, hi binary, wdir binary, pivots binary"
)
COSTS = ("searches", "ranges", "checks", "first_pass", "pivots", "skipped", "exits", "results")


def plan(n: int, *, k: int, m: int = 64, variant: str = "one_error", r: int | None = None, layout: str = "split_xor", directory: str | None = None, prune: str | None = None, tau: int | None = None, **more) -> Spec:
    """The choices of an index over n keys; prefixes are as long as shards of ``SHARD_KEYS`` keys need."""
    index = parts(m, k, variant, r=r)
    if any(len(p.segments) > 1 for p in index):
        raise ValueError("packed shards hold contiguous blocks; block subsets run in the SQL engine")
    segments = [p.segments[0] for p in index]
    cut = max(0, math.ceil(math.log2(max(1, n / SHARD_KEYS))))
    # kinds that spell out every configuration need a bounded span
    least = [max(0, length - (16 if directory in ("table", "unary_select") else 62)) for _, length in segments]
    prefix = [min(length, max(cut, least[i])) for i, (_, length) in enumerate(segments)]
    if prune == "bounded" and tau is None:
        tau = default_tau(k)
    return Spec(m=m, k=k, errors=index[0].errors, segments=segments, prefix_bits=prefix, layout=layout, directory=directory, prune=prune, tau=tau, **more)


def _prefix(key: Column, spec: Spec) -> list[Column]:
    out = []
    for (shift, length), p in zip(spec.segments, spec.prefix_bits):
        low = shift + length - p
        moved = F.shiftrightunsigned(key, low) if low < 64 else F.lit(0).cast("long")
        out.append(moved.bitwiseAND(literal((1 << p) - 1)) if p else F.lit(0).cast("long"))
    return out


def build(keys: DataFrame, spec: Spec) -> DataFrame:
    """Shard rows of a dictionary.  One shuffle, by (part, prefix, segment)."""
    rows = F.array(*(F.struct(F.lit(i).alias("part"), p.alias("prefix")) for i, p in enumerate(_prefix(F.col("key"), spec))))
    posted = keys.select(F.explode(rows).alias("p"), "key").select("p.part", "p.prefix", "key")
    sizes = posted.groupBy("part", "prefix").agg(F.ceil(F.count("*") / SHARD_KEYS).cast("int").alias("segs"))
    dealt = posted.join(sizes, ["part", "prefix"]).select("part", "prefix", F.pmod(F.xxhash64("key"), F.col("segs")).cast("int").alias("seg"), "key")

    def make(table: pa.Table) -> pa.Table:
        part, prefix, seg = (table.column(c)[0].as_py() for c in ("part", "prefix", "seg"))
        row = build_shard(table.column("key").to_numpy().view(np.uint64), part, prefix, spec) | {"seg": seg}
        types = {"int": pa.int32(), "long": pa.int64(), "string": pa.string(), "binary": pa.binary()}
        fields = [f.split() for f in SHARD_SCHEMA.split(", ")]
        return pa.Table.from_pylist([row], pa.schema([(n, types[t]) for n, t in fields]))

    return dealt.groupBy("part", "prefix", "seg").applyInArrow(make, SHARD_SCHEMA)


def _search_batch(spec: Spec) -> int:
    """Queries in a batch of a search: the more meet a shard at once, the fewer tables of them are made."""
    lookups = max(sum(math.comb(length - p, e) for e in range(spec.errors + 1)) for (_, length), p in zip(spec.segments, spec.prefix_bits))
    return max(QUERY_BATCH, min(MOST_QUERIES, MOST_LOOKUPS // lookups))


def route(queries: DataFrame, spec: Spec, batch: int = QUERY_BATCH) -> DataFrame:
    """``(part, prefix, batch, qids, qkeys)``: queries at every shard prefix that their lookups can reach.

    A query goes to its own prefix and those within the admitted errors; flips of the other bits are
    made in the kernel.  Batches of about ``batch`` queries keep rows bounded.
    """
    from itertools import combinations

    options = []
    for i, (p, bits) in enumerate(zip(_prefix(F.col("qkey"), spec), spec.prefix_bits)):
        for e in range(min(spec.errors, bits) + 1):
            options += [F.struct(F.lit(i).alias("part"), p.bitwiseXOR(literal(sum(1 << x for x in c))).alias("prefix")) for c in combinations(range(bits), e)]
    rows = queries.select("query_id", "qkey", F.explode(F.array(*options)).alias("p")).select("p.part", "p.prefix", "query_id", "qkey")
    size = rows.groupBy("part", "prefix").agg(F.ceil(F.count("*") / batch).cast("int").alias("batches"))
    rows = rows.join(size, ["part", "prefix"]).withColumn("batch", F.pmod(F.xxhash64("qkey"), F.col("batches")).cast("int"))
    return rows.groupBy("part", "prefix", "batch").agg(F.collect_list(F.struct("query_id", "qkey")).alias("q"))


def _met(shards: DataFrame, queries: DataFrame, spec: Spec, *more: str, batch: int = QUERY_BATCH) -> DataFrame:
    """Each shard beside each batch of queries that can reach it: the shard's fields, ``qids`` and ``qkeys``, and columns ``more``."""
    fields = [f.split()[0] for f in SHARD_SCHEMA.split(", ")]
    more = [c for c in more if c not in fields]
    return shards.join(route(queries, spec, batch), ["part", "prefix"]).select(*fields, F.col("q.query_id").alias("qids"), F.col("q.qkey").alias("qkeys"), *more)


def _rows(batch: pa.RecordBatch):
    """(ids, keys, shard row) of every row; queries stay in Arrow buffers, only the shard's own fields become Python objects."""
    ids_of, keys_of = batch.column("qids"), batch.column("qkeys")
    rows = batch.select([c for c in batch.schema.names if c not in ("qids", "qkeys", "batch")])
    for i in range(batch.num_rows):
        yield ids_of[i].values, keys_of[i].values.to_numpy(zero_copy_only=False).view(np.uint64), rows.slice(i, 1).to_pylist()[0]


def _run(shards: DataFrame, queries: DataFrame, spec: Spec, counting: bool, only_checks: bool = False) -> DataFrame:
    met = _met(shards, queries, spec, "batch", batch=QUERY_BATCH if counting else _search_batch(spec))
    kind = queries.schema["query_id"].dataType.simpleString()

    def run(batches):
        for batch in batches:
            for ids, q, row in _rows(batch):
                if not counting:
                    for qi, key, dist in check_pieces(Shard(row, spec), q, Counts.zero(len(q)), counting=False):
                        yield pa.RecordBatch.from_arrays([ids.take(pa.array(qi)), pa.array(key.view(np.int64)), pa.array(dist, pa.int32())], ["query_id", "key_id", "dist"])
                    continue
                qi, _, _, counts = check_shard(Shard(row, spec), q, only_checks=only_checks)
                if only_checks:
                    yield pa.RecordBatch.from_arrays([pa.array([int(counts.checks.sum())], pa.int64())], ["checks"])
                else:
                    cols = [getattr(counts, c) for c in COSTS[:-1]] + [np.bincount(qi, minlength=len(q))]
                    yield pa.RecordBatch.from_arrays([ids, *(pa.array(c, pa.int64()) for c in cols)], ["query_id", *COSTS])

    spark = met.sparkSession
    # shards differ in their answers, so where there are many they are dealt to some tasks a core
    tasks = min(sum(1 << p for p in spec.prefix_bits) // 4, 4 * spark.sparkContext.defaultParallelism)
    if not counting and tasks > int(spark.conf.get("spark.sql.shuffle.partitions")):
        met = met.repartition(tasks, "part", "prefix", "seg", "batch")
    if counting:
        return met.mapInArrow(run, "checks long" if only_checks else f"query_id {kind}, " + ", ".join(f"{c} long" for c in COSTS))
    # the id of a key is the key, so it crosses once
    return met.mapInArrow(run, f"query_id {kind}, key_id long, dist int").select("query_id", "key_id", F.col("key_id").alias("key"), "dist")


def search(keys: DataFrame, queries: DataFrame, *, shards: DataFrame | None = None, spec: Spec | None = None, **options) -> DataFrame:
    """``(query_id, key_id, key, dist)``; equal to the exhaustive scan whatever the options."""
    spec = spec or plan(keys.count(), **options)
    return _run(build(keys, spec) if shards is None else shards, queries, spec, False)


def search_cogrouped(keys: DataFrame, queries: DataFrame, *, spec: Spec | None = None, **options) -> DataFrame:
    """The same answers, with each shard and each query batch cogrouped instead of joined.

    A group is one shard and one batch, so its size does not depend on the corpus.
    """
    spec = spec or plan(keys.count(), **options)
    shards, asked = build(keys, spec), route(queries, spec)
    on = ["part", "prefix", "seg", "batch"]
    # renamed, as either side holds columns of both tables
    left = shards.join(asked.select("part", "prefix", "batch").toDF("part", "prefix", "batch"), ["part", "prefix"])
    right = asked.toDF(*asked.columns).join(shards.select("part", "prefix", "seg").toDF("part", "prefix", "seg"), ["part", "prefix"])
    kind = queries.schema["query_id"].dataType.simpleString()

    def check(shard: pa.Table, batch: pa.Table) -> pa.Table:
        ids = batch.column("q").combine_chunks().flatten()
        ids, q = ids.field("query_id"), ids.field("qkey").to_numpy(zero_copy_only=False).view(np.uint64)
        qi, key, dist, _ = check_shard(Shard(shard.to_pylist()[0], spec), q)
        key = pa.array(key.view(np.int64))
        return pa.table([ids.take(pa.array(qi)), key, key, pa.array(dist, pa.int32())], ["query_id", "key_id", "key", "dist"])

    return left.groupBy(*on).cogroup(right.groupBy(*on)).applyInArrow(check, f"query_id {kind}, key_id long, key long, dist int")


KEY_RUN = 1 << 16


def store_keys(keys: DataFrame) -> DataFrame:
    """Whole sorted keys at about log(2^64 / n) + 2 bits each: rows ``(first, n, width, low, high)`` of about ``KEY_RUN``
    keys.  Runs are ranges of keys in signed order, cut by a sample; each holds distances from its first key."""
    rows = keys.select("key").dropna().distinct()

    def pack(batches):
        parts_ = [batch.column("key").to_numpy() for batch in batches]
        if sum(map(len, parts_)):
            own = np.sort(np.concatenate(parts_))
            apart = own.view(np.uint64) - own[:1].view(np.uint64)
            run = EliasFanoKeys(apart, max(1, int(apart[-1]).bit_length()))
            yield pa.RecordBatch.from_pylist([{"first": int(own[0]), "n": run.n, "width": run.width, "low": run.low, "high": run.high}])

    return rows.repartitionByRange(max(1, -(-rows.count() // KEY_RUN)), "key").mapInArrow(pack, "first long, n long, width long, low binary, high binary")


def stored_keys(rows: DataFrame) -> DataFrame:
    """The keys of :func:`store_keys`, decoded run by run."""

    def run(batches):
        for batch in batches:
            for row in batch.to_pylist():
                apart = EliasFanoKeys.load(row["n"], row["width"], row["low"], row["high"]).decode()
                yield pa.RecordBatch.from_arrays([pa.array((apart + np.array([row["first"]]).view(np.uint64)).view(np.int64))], ["key"])

    return rows.mapInArrow(run, "key long")


def costs(keys: DataFrame, queries: DataFrame, *, shards: DataFrame | None = None, spec: Spec | None = None, **options) -> DataFrame:
    """Work per query: lookups, non-empty ranges, checks, first-check passes, pivots, skips, exits, results."""
    spec = spec or plan(keys.count(), **options)
    rows = _run(build(keys, spec) if shards is None else shards, queries, spec, True)
    total = rows.groupBy("query_id").agg(*(F.sum(c).alias(c) for c in COSTS))
    return queries.select("query_id").join(total, "query_id", "left").fillna(0, list(COSTS))


def total_checks(queries: DataFrame, *, shards: DataFrame, spec: Spec) -> DataFrame:
    """``(queries, checks)``: how many keys all queries check, told from directories and clusters without a look at the keys."""
    checks = _run(shards, queries, spec, True, only_checks=True).agg(F.coalesce(F.sum("checks"), F.lit(0)).alias("checks"))
    return queries.agg(F.count("*").alias("queries")).join(F.broadcast(checks)).select("queries", F.when(F.col("queries") > 0, F.col("checks")).alias("checks"))


def candidate_counts(queries: DataFrame, *, shards: DataFrame, spec: Spec) -> DataFrame:
    """``(query_id, checks, distinct_candidates)`` from shards of whole keys; a query without candidates has zeros.

    A candidate counts as distinct in the first part that finds it, and pairs are counted where they meet.
    """
    met = _met(shards, queries, spec, "batch").repartition("part", "prefix", "seg", "batch").drop("batch")
    kind = queries.schema["query_id"].dataType.simpleString()

    def run(batches):
        for batch in batches:
            for ids, q, row in _rows(batch):
                checks, distinct = count_candidates(Shard(row, spec), q)
                yield pa.RecordBatch.from_arrays([ids, pa.array(checks, pa.int64()), pa.array(distinct, pa.int64())], ["query_id", "checks", "distinct_candidates"])

    rows = met.mapInArrow(run, f"query_id {kind}, checks long, distinct_candidates long")
    total = rows.groupBy("query_id").agg(F.sum("checks").alias("checks"), F.sum("distinct_candidates").alias("distinct_candidates"))
    return queries.select("query_id").join(total, "query_id", "left").fillna(0, ["checks", "distinct_candidates"])


def space(shards: DataFrame) -> DataFrame:
    """Bytes of each part of an index, and over 8 bytes a key."""
    size = shards.groupBy("part").agg(
        F.sum("n").alias("n"), F.sum(F.length("dir")).alias("directory_bytes"),
        F.sum(F.length("lo") + F.length("hi")).alias("key_bytes"), F.sum(F.coalesce(F.length("wdir"), F.lit(0)) + F.coalesce(F.length("pivots"), F.lit(0))).alias("cluster_bytes"),
    )
    return size.withColumn("space_factor", (F.col("directory_bytes") + F.col("key_bytes") + F.col("cluster_bytes")) / (8 * F.col("n")))


def audit(keys: DataFrame, *, k: int, tau: int, m: int = 64, **options) -> DataFrame:
    """Violations of the cluster invariants, by name: least size, radius, and distance of later keys."""
    spec = plan(keys.count(), k=k, m=m, prune="bounded", tau=tau, layout="aligned64", **options)

    def run(batches):
        for batch in batches:
            for row in batch.to_pylist():
                shard = Shard(row, spec)
                bad = dict.fromkeys(("min_size", "radius", "order"), 0)
                pv = shard.pivots
                for g in np.unique(pv["group"]):
                    own = pv[pv["group"] == g]
                    end = int(own["start"][-1] + own["size"][-1])
                    for i, c in enumerate(own):
                        inside = np.bitwise_count(shard.keys[c["start"] : c["start"] + c["size"]] ^ c["pivot"])
                        later = np.bitwise_count(shard.keys[c["start"] + c["size"] : end] ^ c["pivot"])
                        bad["min_size"] += int(i + 1 < len(own) and c["size"] < tau)
                        bad["radius"] += int((inside > c["radius"]).sum())
                        bad["order"] += int((later <= c["radius"]).sum())
                yield pa.RecordBatch.from_pylist([{"rule": r, "violations": n} for r, n in bad.items()])

    return build(keys, spec).mapInArrow(run, "rule string, violations long").groupBy("rule").agg(F.sum("violations").alias("violations"))
