"""Dictionaries, query sets and experiment workloads on the given tables.

Keys are sketched once per version of a table folder and session and kept as a scratch table, because every
method is compared on the same dictionary.
"""

from __future__ import annotations

import zlib
from dataclasses import replace

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from nearkeys import oracles as O
from nearkeys import scratch
from nearkeys.functions import signatures as S
from nearkeys.functions.bits import parts
from nearkeys.operators import dictionary as D
from nearkeys.operators import multiindex, packed

_memo: dict[tuple, DataFrame] = {}


def read(spark: SparkSession, sf_dir: str, table: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{table}.parquet")


def sketches(spark: SparkSession, sf_dir: str, source: str) -> DataFrame:
    """``(object_id, key, empty)`` of a source."""
    t = lambda name: read(spark, sf_dir, name)
    if source == "documents":
        return S.simhash(t("documents"), "doc_id", F.lower("text"))
    if source == "pages":
        return S.simhash(t("pages"), "page_id", F.lower(S.strip_html("html")))
    if source == "conversations":
        return S.simhash(t("conversations").withColumn("id", F.expr("conv_id * 1000 + turn")), "id", F.lower("text"))
    if source == "benchmark":
        return S.simhash(t("benchmark"), "item_id", F.lower("text"))
    if source == "stemmed":
        return S.simhash(t("documents"), "doc_id", S.tokens("text", stem=True))
    if source == "odd":
        return S.odd_sketch(t("documents").withColumn("w", S.tokens("text")), "doc_id", S.shingles(F.col("w"), 3))
    if source == "bbit":
        return S.bbit_minhash(t("documents"), "doc_id", S.tokens("text"))
    if source == "embeddings":
        return S.hyperplane(t("embeddings"), "vec_id", "embedding")
    if source == "learned":
        return S.learned(t("embeddings"), "vec_id", "embedding", "label")
    if source == "uniform":
        name = F.concat_ws(":", "l_orderkey", "l_partkey", "l_suppkey", "l_linenumber")
        return t("lineitem").select(F.monotonically_increasing_id().alias("object_id"), S.feature_hash(name).alias("key"), F.lit(False).alias("empty"))
    if source in RECORDS:
        id_, columns = RECORDS[source]
        return S.simhash(t(source), id_, S.row_features(t(source), {n: F.expr(x) for n, x in columns.items()}))
    raise ValueError(source)


RECORDS = {
    "part": ("p_partkey", {"brand": "p_brand", "type": "p_type", "size": "p_size", "price": "cast(floor(p_retailprice / 100) as bigint)"}),
    "customer": ("c_custkey", {"nation": "c_nationkey", "segment": "c_mktsegment", "balance": "cast(floor(c_acctbal / 1000) as bigint)"}),
    "supplier": ("s_suppkey", {"nation": "s_nationkey", "balance": "cast(floor(s_acctbal / 1000) as bigint)"}),
    "orders": ("o_orderkey", {"status": "o_orderstatus", "priority": "o_orderpriority", "price": "cast(floor(o_totalprice / 20000) as bigint)", "month": "cast(month(o_orderdate) as bigint)"}),
}


#: Tables behind sources that are not named after theirs.
TABLES = {"odd": "documents", "bbit": "documents", "stemmed": "documents", "learned": "embeddings", "uniform": "lineitem"}


def _version(spark: SparkSession, sf_dir: str, source: str) -> tuple[int, int]:
    """Time and size of a source's table, so that nothing is kept beyond a change of its files."""
    jvm = spark.sparkContext._jvm
    path = jvm.org.apache.hadoop.fs.Path(f"{sf_dir}/{TABLES.get(source, source)}.parquet")
    fs = path.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration())
    return fs.getFileStatus(path).getModificationTime(), fs.getContentSummary(path).getLength()


def _kept(spark: SparkSession, sf_dir: str, source: str, name: str, make) -> DataFrame:
    key = (spark.sparkContext.applicationId, sf_dir, _version(spark, sf_dir, source), source, name)
    if key not in _memo:
        _memo[key] = scratch.table(make(), f"{name.split()[0]}_{source}_{zlib.crc32(name.encode()):08x}")
    return _memo[key]


def owners(spark: SparkSession, sf_dir: str, source: str) -> DataFrame:
    return _kept(spark, sf_dir, source, "owners", lambda: D.owners(sketches(spark, sf_dir, source), source))


def keys(spark: SparkSession, sf_dir: str, source: str, m: int = 64) -> DataFrame:
    return _kept(spark, sf_dir, source, f"keys {m}", lambda: D.dictionary(owners(spark, sf_dir, source), m=m))


def query_pair(spark: SparkSession, sf_dir: str, source: str, *, m: int = 64, one_in: int = 10, perturbed: int | None = None) -> tuple[DataFrame, DataFrame]:
    """The dictionary without held-out keys, and the queries."""
    all_keys = keys(spark, sf_dir, source, m)
    if perturbed is None:
        return D.without_heldout(all_keys, one_in=one_in), D.query_set(all_keys, one_in=one_in)
    queries = D.perturbed_queries(all_keys, perturbed, m=m, one_in=one_in)
    return D.without_heldout(all_keys, one_in=one_in), queries.select(F.col("query").alias("query_id"), "qkey", F.lit("perturbed").alias("kind"), "flips")


def shards(spark: SparkSession, sf_dir: str, source: str, dictionary: DataFrame, spec: packed.Spec, label: str = "") -> DataFrame:
    """Packed index of a source, built once per choice of options; distances with equal blocks share it."""
    built = replace(spec, k=0, errors=0, tight=False)
    return _kept(spark, sf_dir, source, f"shards {label} {built!r}", lambda: packed.build(dictionary, spec))


#: The compared solutions: engine options by name.
METHODS = {
    "exact_block": {"variant": "exact_block", "layout": "aligned64", "directory": "binary_search"},
    "original": {"variant": "one_error", "layout": "aligned64", "directory": "binary_search"},
    "compact": {"variant": "one_error", "layout": "split_xor"},
    "weight_clusters": {"variant": "one_error", "layout": "split_xor", "prune": "weight"},
    "bounded_clusters": {"variant": "one_error", "layout": "split_xor", "prune": "bounded"},
}
#: Published cluster sizes suit 10^9 keys; these dictionaries are a millionth of that.
SMALL_TAU = 8


def solve(spark: SparkSession, sf_dir: str, source: str, k: int, *, m: int = 64, perturbed: int | None = None, counting: bool = False, totals: bool = False, **options) -> DataFrame:
    """Answers (or work counts, or the total of checks) of the packed engine on a source's queries."""
    dictionary, queries = query_pair(spark, sf_dir, source, m=m, perturbed=perturbed)
    if options.get("prune") == "bounded":
        options.setdefault("tau", SMALL_TAU)
    spec = packed.plan(dictionary.count(), k=k, m=m, **options)
    index = shards(spark, sf_dir, source, dictionary, spec, f"{m}")
    if totals:
        return packed.total_checks(queries, shards=index, spec=spec)
    return (packed.costs if counting else packed.search)(dictionary, queries, shards=index, spec=spec)


def average_checks(spark: SparkSession, sf_dir: str, source: str, ks: list[int], methods: list[str], **more) -> DataFrame:
    """``(k, method, queries, checks)``: sums over all queries."""
    out = None
    for k in ks:
        for name in methods:
            own = dict(METHODS[name])
            if own.get("prune") == "bounded" and more.get("m", 64) < 64:
                own["tau"] = packed.default_tau(k)
            row = solve(spark, sf_dir, source, k, totals=True, **own, **more).select(F.lit(k).alias("k"), F.lit(name).alias("method"), "*")
            out = row if out is None else out.union(row)
    return out


def compare_methods(spark: SparkSession, sf_dir: str, source: str, ks: list[int], methods: list[str], *, perturbed: int | None = None) -> DataFrame:
    """One row per (method, k): average work per query, space, and ratios to the original solution."""
    from pyspark.sql import Window

    out = None
    for k in ks:
        for name in methods:
            options = dict(METHODS[name])
            work = solve(spark, sf_dir, source, k, perturbed=perturbed, counting=True, **options)
            dictionary, _ = query_pair(spark, sf_dir, source, perturbed=perturbed)
            if options.get("prune") == "bounded":
                options["tau"] = SMALL_TAU
            spec = packed.plan(dictionary.count(), k=k, **options)
            size = packed.space(shards(spark, sf_dir, source, dictionary, spec, "64")).agg(F.sum("space_factor").alias("space_factor"))
            row = work.agg(*(F.avg(c).alias(f"avg_{c}") for c in packed.COSTS)).crossJoin(F.broadcast(size))
            row = row.select(F.lit(source).alias("source"), F.lit(name).alias("method"), F.lit(k).alias("k"), "*")
            out = row if out is None else out.union(row)
    base = Window.partitionBy("k")
    first = F.max(F.when(F.col("method") == "original", F.col("avg_checks"))).over(base)
    return out.withColumn("checks_to_original", first / F.col("avg_checks"))


def candidate_counts(spark: SparkSession, sf_dir: str, source: str, k: int, variant: str, *, prune: str | None = None, first_finds: bool = False, packed_counts: bool = False, **options) -> DataFrame:
    """``(query_id, checks, distinct_candidates)``; a query without candidates has zeros.

    With ``first_finds`` a candidate counts as distinct in the first part that finds it, so that candidates
    are summed where they are joined and are not shuffled.  With ``packed_counts`` packed shards count them so
    without making a row of each, which suits short blocks, where most pairs are candidates.
    """
    dictionary, queries = query_pair(spark, sf_dir, source, **options)
    if packed_counts:
        spec = packed.plan(dictionary.count(), k=k, variant=variant, layout="aligned64")
        return packed.candidate_counts(queries, shards=shards(spark, sf_dir, source, dictionary, spec, "64"), spec=spec)
    rows = multiindex.candidates(dictionary, queries, k=k, variant=variant, prune=prune)
    first = F.col("part") == multiindex.first_finder(parts(64, k, variant), F.col("key"), F.col("qkey"))
    distinct = F.count_if(first) if first_finds else F.count_distinct("key_id")
    got = rows.groupBy("query_id").agg(F.count("*").alias("checks"), distinct.alias("distinct_candidates"))
    return queries.select("query_id").join(got, "query_id", "left").fillna(0, ["checks", "distinct_candidates"])


def by_kind(spark: SparkSession, sf_dir: str, source: str, k: int) -> DataFrame:
    """Checks and queries for members, held-out keys, and both together."""
    _, queries = query_pair(spark, sf_dir, source)
    rows = candidate_counts(spark, sf_dir, source, k, "one_error").join(queries.select("query_id", "kind"), "query_id")
    return rows.groupingSets([["kind"], []], "kind").agg(F.count("*").alias("queries"), F.sum("checks").alias("checks"))


BY_KIND_SQL = f"""WITH q AS ({O.with_queries('documents')} SELECT query_id, kind FROM queries), c AS ({O.candidate_counts('documents', 5, 'one_error')})
  SELECT kind, count(*) AS queries, sum(checks)::BIGINT AS checks FROM q JOIN c ON c.query_id = q.query_id GROUP BY GROUPING SETS ((kind), ())"""
