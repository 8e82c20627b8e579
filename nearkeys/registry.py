"""Registered queries of the Hamming-ball engine, and their SQL counterparts."""

from __future__ import annotations

from collections.abc import Callable
from functools import partial

from pyspark.sql import DataFrame, SparkSession

from nearkeys import oracles as O
from nearkeys import relational
from nearkeys import workloads as W
from nearkeys.shipping import ship
from nearkeys.operators import brute, multiindex, packed
from nearkeys.operators import dictionary as D
from nearkeys.operators.kernels import default_tau

Query = Callable[[SparkSession, str], DataFrame]
_queries: dict[str, Query] = {}
_oracles: dict[str, str] = {}


def register(name: str, query: Query, sql: str | None = None) -> None:
    if name in _queries:
        raise ValueError(f"{name} is registered twice")

    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        ship(spark)
        return query(spark, sf_dir)

    _queries[name] = run
    if sql is not None:
        _oracles[name] = sql


def entry(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All dictionary keys within three bits of each query, by the one-error index with the compact layout."""
    ship(spark)
    return W.solve(spark, sf_dir, "documents", 3, **W.METHODS["compact"])


def queries() -> dict[str, Query]:
    return dict(_queries)


def oracle_sql() -> dict[str, str]:
    return dict(_oracles)


# --- sketches and dictionaries --------------------------------------------------------------------

for _s in ("documents", "pages", "conversations", "benchmark"):
    register(f"simhash_{_s}", lambda spark, d, s=_s: W.sketches(spark, d, s), O.SIMHASH[_s])
register("simhash_stemmed_documents", lambda spark, d: W.sketches(spark, d, "stemmed"), O.STEMMED)
register("odd_sketch_documents", lambda spark, d: W.sketches(spark, d, "odd"), O.odd_sketch())
register("bbit_documents", lambda spark, d: W.sketches(spark, d, "bbit"), O.bbit())
register("hyperplane_embeddings", lambda spark, d: W.sketches(spark, d, "embeddings"), O.hyperplane())
register("learned_embeddings", lambda spark, d: W.sketches(spark, d, "learned"))
register("dictionary_documents", lambda spark, d: W.keys(spark, d, "documents"), O.dictionary("documents"))
register("dictionary_dense32", lambda spark, d: W.keys(spark, d, "documents", 32), O.dictionary("documents", 32))
register("query_sample", lambda spark, d: D.query_set(W.keys(spark, d, "documents")), f"{O.with_queries('documents')} SELECT * FROM queries")

# --- answers: one truth for every method ------------------------------------------------------------


def _sql_engine(spark: SparkSession, d: str, *, k: int, source: str = "documents", perturbed: int | None = None, **options) -> DataFrame:
    dictionary, asked = W.query_pair(spark, d, source, perturbed=perturbed)
    return multiindex.search(dictionary, asked, k=k, **options)


def _brute(spark: SparkSession, d: str, *, k: int, source: str = "documents", perturbed: int | None = None) -> DataFrame:
    return brute.search(*W.query_pair(spark, d, source, perturbed=perturbed), k=k)


def _packed(spark: SparkSession, d: str, *, k: int, source: str = "documents", **options) -> DataFrame:
    return W.solve(spark, d, source, k, **options)


for _k in range(2, 10):
    _truth = O.answers("documents", _k)
    register(f"brute_k{_k}", partial(_brute, k=_k), _truth)
    register(f"exact_block_k{_k}", partial(_sql_engine, k=_k, variant="exact_block"), _truth)
    register(f"one_error_k{_k}", partial(_sql_engine, k=_k, variant="one_error"), _truth)
    register(f"original_k{_k}", partial(_packed, k=_k, **W.METHODS["original"]), _truth)
    register(f"compact_k{_k}", partial(_packed, k=_k, **W.METHODS["compact"]), _truth)
    if _k <= 5:
        register(f"exact_block_packed_k{_k}", partial(_packed, k=_k, **W.METHODS["exact_block"]), _truth)
        register(f"block_subset_k{_k}", partial(_sql_engine, k=_k, variant="block_subset"), _truth)
    if _k >= 4:
        register(f"weight_clusters_k{_k}", partial(_packed, k=_k, **W.METHODS["weight_clusters"]), _truth)
        register(f"bounded_clusters_k{_k}", partial(_packed, k=_k, **W.METHODS["bounded_clusters"]), _truth)
    if _k >= 5:
        register(f"r_error2_k{_k}", partial(_sql_engine, k=_k, variant="r_error", r=2), _truth)
    if _k in (5, 7, 9):
        for _layout in ("aligned64", "unaligned", "split", "split_xor"):
            register(f"layout_{_layout}_k{_k}", partial(_packed, k=_k, variant="one_error", layout=_layout), _truth)
        for _prune in ("weight", "bounded"):
            register(f"tight_{_prune}_k{_k}", partial(_packed, k=_k, variant="one_error", prune=_prune, tight=True), _truth)
        for _layout in ("split", "split_xor"):
            register(f"first_check_{_layout}_k{_k}", partial(_sql_engine, k=_k, layout=_layout), _truth)
            register(f"layout_{_layout}_descriptors_k{_k}", partial(_packed, k=_k, source="embeddings", perturbed=_k, variant="one_error", layout=_layout), O.answers("embeddings", _k, perturbed=_k))
        for _layout in ("aligned64", "unaligned"):
            register(f"layout_{_layout}_descriptors_k{_k}", partial(_packed, k=_k, source="embeddings", perturbed=_k, variant="one_error", layout=_layout), O.answers("embeddings", _k, perturbed=_k))
        register(f"weight_window_k{_k}", partial(_sql_engine, k=_k, prune="weight"), _truth)
    register(f"embeddings_perturbed_k{_k}", partial(_packed, k=_k, source="embeddings", perturbed=_k, **W.METHODS["compact"]), O.answers("embeddings", _k, perturbed=_k))
for _kind in ("binary_search", "unary_select", "table", "elias_fano"):
    register(f"directory_{_kind}", partial(_packed, k=9, variant="one_error", directory=_kind), O.answers("documents", 9))
    if _kind != "table":
        for _k in (3, 4):
            register(f"directory_{_kind}_k{_k}", partial(_packed, k=_k, variant="one_error", directory=_kind), O.answers("documents", _k))
# improvements of the one-error index on the exact-block one; clusters around a pivot that is not zero
for _k in (3, 5):
    register(f"exact_block_compact_k{_k}", partial(_packed, k=_k, variant="exact_block", layout="split_xor"), O.answers("documents", _k))
    register(f"exact_block_weight_k{_k}", partial(_packed, k=_k, variant="exact_block", layout="split_xor", prune="weight"), O.answers("documents", _k))
    register(f"exact_block_bounded_k{_k}", partial(_packed, k=_k, variant="exact_block", layout="split_xor", prune="bounded"), O.answers("documents", _k))
register("weight_pivot_k6", partial(_packed, k=6, variant="one_error", prune="weight", pivot=0x0F0F0F0F0F0F0F0F), O.answers("documents", 6))
# published cluster sizes, on keys dense enough to have such groups
for _k in (4, 6):
    register(f"bounded_default_tau_k{_k}", partial(_packed, k=_k, source="uniform", m=32, tau=default_tau(_k), **W.METHODS["bounded_clusters"]), O.answers("uniform", _k, m=32))
for _rule in ("farthest", "random", "medoid_sample"):
    register(f"pivot_{_rule}_k6", partial(_packed, k=6, variant="one_error", prune="bounded", pivot_rule=_rule), O.answers("documents", 6))
for _source, _k in (("odd", 5), ("bbit", 5), ("pages", 4)):
    register(f"{_source}_compact_k{_k}", partial(_packed, k=_k, source=_source, **W.METHODS["compact"]), O.answers(_source, _k))
register("learned_compact_k4", partial(_packed, k=4, source="learned", **W.METHODS["compact"]))

# --- cost measures ----------------------------------------------------------------------------------

for _k in range(2, 10):
    for _name, _variant, _prune in (("exact_block", "exact_block", None), ("block_subset", "block_subset", None), ("one_error", "one_error", None), ("weight", "one_error", "weight")):
        register(
            f"candidates_{_name}_k{_k}", lambda spark, d, k=_k, v=_variant, p=_prune: W.candidate_counts(spark, d, "documents", k, v, prune=p, packed_counts=v == "exact_block"),
            O.candidate_counts("documents", _k, _variant, prune=_prune is not None),
        )
    register(f"packed_checks_k{_k}", lambda spark, d, k=_k: W.solve(spark, d, "documents", k, counting=True, **W.METHODS["compact"]).select("query_id", "checks"), f"SELECT query_id, checks FROM ({O.candidate_counts('documents', _k, 'one_error')})")
    if _k >= 4:
        register(f"bounded_costs_k{_k}", lambda spark, d, k=_k: W.solve(spark, d, "documents", k, counting=True, **W.METHODS["bounded_clusters"]))


def _first_pass(spark: SparkSession, d: str, *, k: int, layout: str) -> DataFrame:
    from pyspark.sql import functions as F

    from nearkeys.functions.bits import parts

    dictionary, asked = W.query_pair(spark, d, "embeddings", perturbed=k)
    rows = multiindex.candidates(dictionary, asked, k=k)
    passed = multiindex.first_check(parts(64, k, "one_error"), 64, k, layout)
    return rows.agg(F.count("*").alias("candidates"), F.sum(passed.cast("long")).alias("passed")).select(F.lit(k).alias("k"), F.lit(layout).alias("layout"), "candidates", "passed")


for _k in (5, 7, 9):
    for _layout in ("split", "split_xor"):
        register(f"first_pass_{_layout}_k{_k}", partial(_first_pass, k=_k, layout=_layout), O.first_pass("embeddings", _k, _layout, perturbed=_k))


def _directory(spark: SparkSession, d: str) -> DataFrame:
    return multiindex.directory(W.keys(spark, d, "documents"), k=5)


register("directory_offsets", _directory, O.directory("documents", 5))
register("lineitem_uniform_candidates", lambda spark, d: W.candidate_counts(spark, d, "uniform", 5, "exact_block", one_in=200), O.candidate_counts("uniform", 5, "exact_block", one_in=200))
# the query set of the other workloads; without SQL, as a nested loop over this dictionary is too slow
for _variant in ("exact_block", "block_subset", "one_error"):
    register(f"lineitem_uniform_{_variant}", lambda spark, d, v=_variant: W.candidate_counts(spark, d, "uniform", 5, v, first_finds=True))


def _cost_model(spark: SparkSession, d: str) -> DataFrame:
    from nearkeys.plans.planner import table

    return spark.createDataFrame(table(2.0**32), "k int, variant string, indexes long, lookups long, candidates double")


_COST_SQL = """
WITH RECURSIVE ks AS (SELECT unnest(range(2, 10))::INT AS k), n AS (SELECT 4294967296.0::DOUBLE AS n)
SELECT k, 'exact_block' AS variant, (k + 1)::BIGINT AS indexes, (k + 1)::BIGINT AS lookups, round((k + 1) * n / 2 ** (64.0::DOUBLE / (k + 1)), 6) AS candidates FROM ks, n
UNION ALL SELECT k, 'block_subset', ((k + 1) * (k + 2) // 2)::BIGINT, ((k + 1) * (k + 2) // 2)::BIGINT, round(((k + 1) * (k + 2) // 2) * n / 2 ** ((64.0::DOUBLE / (k + 2)) * 2), 6) FROM ks, n
UNION ALL SELECT k, 'one_error', (k // 2 + 1)::BIGINT, (64 + k // 2 + 1)::BIGINT, round((64 + k // 2 + 1) * n / 2 ** (64.0::DOUBLE / (k // 2 + 1)), 6) FROM ks, n
"""
register("cost_model_table", _cost_model, _COST_SQL)


#: Published numbers of keys.
SET_SIZES = {"web_simhash": 450_806_115, "web_odd": 471_510_174, "descriptor_lsh": 949_923_339, "descriptor_learned": 966_592_208}


def _space_model(spark: SparkSession, d: str) -> DataFrame:
    from nearkeys.plans.cost import space_factor

    rows = [(s, k, float(k // 2 + 1), round(space_factor(n, 64, k), 4)) for s, n in SET_SIZES.items() for k in range(2, 10)]
    return spark.createDataFrame(rows, "source string, k int, original double, compact double")


register("space_model_table", _space_model, O.space_model(SET_SIZES))
register("space_measured", lambda spark, d: packed.space(W.shards(spark, d, "documents", W.keys(spark, d, "documents"), packed.plan(W.keys(spark, d, "documents").count(), k=7))))
for _k in (4, 6, 8):
    register(f"cluster_audit_k{_k}", lambda spark, d, k=_k: packed.audit(W.keys(spark, d, "documents"), k=k, tau=W.SMALL_TAU), "SELECT * FROM (VALUES ('min_size', 0::BIGINT), ('radius', 0::BIGINT), ('order', 0::BIGINT)) t(rule, violations)")
register("compare_small_k", lambda spark, d: W.compare_methods(spark, d, "documents", [2, 3], ["exact_block", "original", "compact"]))
register("compare_large_k", lambda spark, d: W.compare_methods(spark, d, "documents", [4, 5, 6, 7, 8, 9], ["original", "compact", "weight_clusters", "bounded_clusters"]))
register("compare_descriptors", lambda spark, d: W.compare_methods(spark, d, "embeddings", [4, 6, 8], ["original", "compact", "weight_clusters", "bounded_clusters"], perturbed=8))

for _source, _perturbed in (("odd", None), ("embeddings", 9), ("learned", 9)):
    register(f"table2_{_source}", lambda spark, d, s=_source, p=_perturbed: W.compare_methods(spark, d, s, [2, 3], ["original", "compact"], perturbed=p))
    register(f"table3_{_source}", lambda spark, d, s=_source, p=_perturbed: W.compare_methods(spark, d, s, [4, 5, 6, 7, 8, 9], ["original", "compact", "weight_clusters", "bounded_clusters"], perturbed=p))
register("fig1_documents", lambda spark, d: W.compare_methods(spark, d, "documents", [2, 3, 4, 5], ["exact_block", "original"]))
register("fig1_embeddings", lambda spark, d: W.compare_methods(spark, d, "embeddings", [2, 3, 4, 5], ["exact_block", "original"], perturbed=5))
register("table4_embeddings", lambda spark, d: W.average_checks(spark, d, "embeddings", [4, 5, 6, 7, 8, 9], ["original", "weight_clusters"], perturbed=9), O.check_sums("embeddings", [4, 5, 6, 7, 8, 9], perturbed=9))
# dense groups and the published cluster sizes: here bounded clusters have something to skip
register("table4_dense", lambda spark, d: W.average_checks(spark, d, "uniform", [4, 5, 6], ["original", "weight_clusters", "bounded_clusters"], m=32))

# --- relational surface, applications, streams --------------------------------------------------------


def _planned(spark: SparkSession, d: str, k: int) -> DataFrame:
    from nearkeys.plans import planner

    return planner.search(*W.query_pair(spark, d, "documents"), k=k)


for _k in (3, 6):
    register(f"planned_k{_k}", partial(_planned, k=_k), O.answers("documents", _k))
register("candidates_by_kind", lambda spark, d: W.by_kind(spark, d, "documents", 5), W.BY_KIND_SQL)
for _name, (_query, _sql) in relational.entries().items():
    register(_name, _query, _sql)
