"""Relational surface around the search: scans, joins, aggregates, windows, functions, sinks and applications.

Every entry is ``name: (query, DuckDB SQL or None)``; :func:`entries` is read by the registry.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from nearkeys import oracles as O
from nearkeys import scratch
from nearkeys import workloads as W
from nearkeys.functions import signatures as S
from nearkeys.functions import udfs
from nearkeys.functions.bits import hamming, literal, parts
from nearkeys.operators import applications as A
from nearkeys.operators import brute, multiindex, packed, passages
from nearkeys.plans.metrics import verify
from nearkeys.sources import tables
from nearkeys.streaming import search as T

K = 5


def _answers(spark: SparkSession, d: str, k: int = K) -> DataFrame:
    return W.solve(spark, d, "documents", k, **W.METHODS["compact"])


def _truth(sql: str, k: int = K) -> str:
    """``sql`` over CTEs keys, queries and a (the answers)."""
    head = O.with_queries("documents")
    return f"{head}, a AS (SELECT query_id, key_id, key, {O._dist()} AS dist FROM keys, queries WHERE {O._dist()} <= {k}) {sql}"


def _keys_sql(sql: str) -> str:
    return f"WITH dict AS ({O.dictionary('documents')}) {sql}"


# --- scans, sinks, projections ----------------------------------------------------------------------


def scan_documents(spark, d):
    return tables.scan(spark, f"{d}/documents.parquet", tables.DOCUMENTS, columns=["doc_id", "lang", "n_chars"]).filter("n_chars > 1000")


def _round_trip(format: str):
    def run(spark, d):
        path = scratch.folder(spark, format)
        tables.write(W.keys(spark, d, "documents"), path, format=format)
        return tables.scan(spark, path, tables.KEYS, format=format)

    return run


def index_bucketed_count(spark, d):
    rows = multiindex.postings(W.keys(spark, d, "documents"), parts(64, K, "one_error"))
    multiindex.save_postings(rows, "nearkeys_postings", buckets=8)
    return spark.table("nearkeys_postings").groupBy("part").agg(F.count("*").alias("n"))


def index_partitioned_count(spark, d):
    path = scratch.folder(spark, "partitioned")
    tables.write_partitioned(multiindex.postings(W.keys(spark, d, "documents"), parts(64, K, "one_error")), path)
    return spark.read.parquet(path).filter("part = 1").agg(F.count("*").alias("n"))


def datasource_index_scan(spark, d):
    from nearkeys.sources.datasource import HammingIndex, spec_text

    keys = W.keys(spark, d, "documents")
    spec = packed.plan(keys.count(), k=7)
    shards = W.shards(spark, d, "documents", keys, spec, "all")
    spark.dataSource.register(HammingIndex)
    return spark.read.format("hamming_index").option("path", shards.scratch_path).option("spec", spec_text(spec)).option("part", 1).load().select("key")


def segments_compacted(spark, d):
    """Keys appended in two deltas, compacted, and read back."""
    keys = W.keys(spark, d, "documents")
    index = tables.SegmentedIndex(spark, scratch.folder(spark, "segments"), parts(64, K, "one_error"))
    index.append(keys.filter("key % 2 = 0"))
    index.append(keys.filter("key % 2 <> 0 or key % 3 = 0"))
    index.compact()
    return index.keys()


def segments_search(spark, d):
    """Answers over two deltas that share keys, without a compaction."""
    keys, queries = W.query_pair(spark, d, "documents")
    index = tables.SegmentedIndex(spark, scratch.folder(spark, "segments"), parts(64, K, "one_error"))
    index.append(keys.filter("key % 2 = 0"))
    index.append(keys.filter("key % 2 <> 0 or key % 3 = 0"))
    return index.search(queries, k=K)


def io_roundtrip_text(spark, d):
    path = scratch.folder(spark, "text")
    W.keys(spark, d, "documents").select(F.concat_ws(" ", "key_id", "key").alias("value")).write.text(path)
    halves = F.split("value", " ")
    return spark.read.text(path).select(*(halves[i].cast("long").alias(c) for i, c in enumerate(("key_id", "key"))))


def elias_fano_keys_roundtrip(spark, d):
    stored = scratch.table(packed.store_keys(W.keys(spark, d, "documents")), "stored")
    return packed.stored_keys(stored)


def elias_fano_keys_space(spark, d):
    """``(n, bits_per_key)`` of the stored keys."""
    stored = packed.store_keys(W.keys(spark, d, "documents"))
    return stored.agg(F.sum("n").alias("n"), (8 * F.sum(F.length("low") + F.length("high") + 24) / F.sum("n")).alias("bits_per_key"))


def verify_methods(spark, d):
    """Completeness of each method's answers against the exhaustive scan."""
    keys, queries = W.query_pair(spark, d, "documents")
    truth = scratch.table(brute.search(keys, queries, k=K), "truth")
    out = None
    for name in W.METHODS:
        found = scratch.table(W.solve(spark, d, "documents", K, **W.METHODS[name]), name)
        row = verify(found, truth).select(F.lit(name).alias("method"), "*")
        out = row if out is None else out.union(row)
    return out


def cogroup_shard_check(spark, d):
    return packed.search_cogrouped(*W.query_pair(spark, d, "documents"), k=K)


def index_persisted_batches(spark, d):
    keys, queries = W.query_pair(spark, d, "documents")
    batches = [queries.filter("kind = 'member'"), queries.filter("kind <> 'member'")]
    return multiindex.search_batches(keys, batches, k=K).select("batch", "query_id", "key", "dist")


def observed_checks(spark, d):
    answers, work = multiindex.observed_search(*W.query_pair(spark, d, "documents"), k=K)
    return answers.agg(F.count("*").alias("answers")).select(F.lit(work["checks"]).cast("long").alias("checks"), "answers")


def pivot_lower_bound(spark, d):
    """Candidates, and those whose distances to a pivot differ by more than their own distance (none may)."""
    rows = multiindex.candidates(*W.query_pair(spark, d, "documents"), k=K)
    pivot = literal(0x0F0F0F0F0F0F0F0F)
    bound = F.abs(hamming(F.col("key"), pivot) - hamming(F.col("qkey"), pivot))
    return rows.agg(F.count("*").alias("pairs"), F.count_if(bound > hamming("key", "qkey")).alias("violations"))


def project_key_fields(spark, d):
    return W.keys(spark, d, "documents").select("key", F.bit_count("key").alias("weight"), F.col("key").bitwiseAND(F.lit(65535).cast("long")).alias("low16"))


def filter_scoped_dictionary(spark, d):
    docs = W.read(spark, d, "documents").filter(F.col("lang").isin("en", "fr") & F.col("n_chars").between(500, 5000) & F.col("text").like("%the%") & ~F.col("source").eqNullSafe(F.lit("src0")))
    return docs.select("doc_id", "lang")


def _hinted(strategy):
    return lambda spark, d: multiindex.search(*W.query_pair(spark, d, "documents"), k=K, strategy=strategy)


def weight_range_join(spark, d):
    keys, queries = W.query_pair(spark, d, "documents")
    w = keys.withColumn("w", F.bit_count("key"))
    # the range becomes an equi-join on the few weights that lie in it
    q = queries.withColumn("w", F.explode(F.sequence(F.bit_count("qkey") - K, F.bit_count("qkey") + K)))
    return w.join(q, "w").filter(hamming("key", "qkey") <= K).select("query_id", "key_id", "key", hamming("key", "qkey").alias("dist"))


def near_dup_semi(spark, d):
    keys = W.keys(spark, d, "documents")
    return keys.join(_pair_keys(keys), "key", "left_semi").select("key")


def novel_anti(spark, d):
    keys = W.keys(spark, d, "documents")
    return keys.join(_pair_keys(keys), "key", "left_anti").select("key")


def _pair_keys(keys: DataFrame) -> DataFrame:
    pairs = multiindex.self_pairs(keys, k=3)
    return pairs.select(F.col("a").alias("key")).union(pairs.select(F.col("b").alias("key"))).distinct()


def answers_left_outer(spark, d):
    _, queries = W.query_pair(spark, d, "documents")
    n = _answers(spark, d).groupBy("query_id").agg(F.count("*").alias("n"))
    return queries.join(n, "query_id", "left").select("query_id", "kind", F.coalesce("n", F.lit(0)).alias("n"))


# --- events -----------------------------------------------------------------------------------------


def _events(spark, d):
    return T.event_keys(W.read(spark, d, "events"))


EVENT_KEYS = """ev AS (SELECT event_id, ts, user_id, event_type,
  (CASE WHEN h >= 9223372036854775808 THEN h::HUGEINT - 18446744073709551616 ELSE h::HUGEINT END)::BIGINT & -256 | low AS key FROM (
  SELECT event_id, ts, user_id, event_type, ('0x' || substr(md5(concat_ws(':', event_type, floor(value / 10)::BIGINT::VARCHAR)), 1, 16))::UBIGINT AS h,
         ('0x' || substr(md5(coalesce(props, '')), 1, 2))::BIGINT AS low FROM events))"""


def interval_near_events(spark, d):
    e = _events(spark, d)
    a = e.select(F.col("event_id").alias("a_id"), F.col("ts").alias("a_ts"), "user_id", F.col("key").alias("a_key"))
    b = e.select(F.col("event_id").alias("b_id"), F.col("ts").alias("b_ts"), "user_id", F.col("key").alias("b_key"))
    rows = a.join(b, "user_id").filter("a_id <> b_id and b_ts <= a_ts and b_ts >= a_ts - interval 12 hours")
    return rows.filter(hamming("a_key", "b_key") <= K).select("a_id", "b_id", hamming("a_key", "b_key").alias("dist"))


def asof_near_event(spark, d):
    """Each event's latest earlier event of the same user and exact key: a window, not a range join."""
    w = Window.partitionBy("user_id", "key").orderBy("ts", "event_id").rowsBetween(Window.unboundedPreceding, -1)
    return _events(spark, d).select("event_id", F.last("event_id").over(w).alias("earlier_id"))


def time_features(spark, d):
    o = W.read(spark, d, "orders").withColumn("ts", F.col("o_orderdate").cast("timestamp"))
    return o.groupBy(F.date_format("ts", "yyyy-MM").alias("month")).agg(F.count("*").alias("n"), F.max(F.datediff(F.last_day("ts"), F.to_date("ts"))).alias("most_left"))


def json_event_keys(spark, d):
    e = W.read(spark, d, "events").select("event_id", F.from_json("props", "map<string,string>").alias("p"))
    return e.select("event_id", F.coalesce(F.size("p"), F.lit(0)).cast("int").alias("n_props"))


# --- aggregates and windows -------------------------------------------------------------------------


def distance_histogram(spark, d):
    return _answers(spark, d).groupBy("dist").agg(F.count("*").alias("n"))


def group_representative(spark, d):
    comp = A.near_duplicate_components(W.keys(spark, d, "documents"), k=3)
    return W.owners(spark, d, "documents").filter("not empty").join(comp, "key").groupBy("component").agg(F.min_by("object_id", "object_id").alias("first"), F.size(F.collect_set("key")).alias("keys"))


def approx_configs(spark, d):
    rows = multiindex.postings(W.keys(spark, d, "documents"), parts(64, K, "one_error"))
    return rows.groupBy("part").agg(F.approx_count_distinct("config").alias("configs"))


def _costs(spark, d):
    _, queries = W.query_pair(spark, d, "documents")
    out = None
    for name in ("exact_block", "one_error"):
        for k in (3, 5):
            rows = W.candidate_counts(spark, d, "documents", k, name).join(queries.select("query_id", "kind"), "query_id").select(F.lit(name).alias("method"), F.lit(k).alias("k"), "kind", "checks")
            out = rows if out is None else out.union(rows)
    return out


def _costs_sql(sql: str) -> str:
    rows = []
    for name in ("exact_block", "one_error"):
        for k in (3, 5):
            each = " + ".join(f"({O._lookup(p)})::INT" for p in parts(64, k, name))
            rows.append(f"SELECT '{name}' AS method, {k} AS k, q.kind, q.query_id, sum({each})::BIGINT AS checks FROM queries q, keys GROUP BY ALL")
    return f"{O.with_queries('documents')}, c AS ({' UNION ALL '.join(rows)}) {sql}"


def cost_cube(spark, d):
    return _costs(spark, d).cube("method", "k", "kind").agg(F.sum("checks").alias("checks"), F.grouping_id().alias("level"))


def cost_rollup(spark, d):
    return _costs(spark, d).rollup("method", "k").agg(F.sum("checks").alias("checks"))


def cost_grouping_sets(spark, d):
    return _costs(spark, d).groupingSets([["method", "kind"], ["k"], []], "method", "k", "kind").agg(F.sum("checks").alias("checks"))


def method_pivot(spark, d):
    return _costs(spark, d).groupBy("k").pivot("method", ["exact_block", "one_error"]).agg(F.sum("checks"))


def method_unpivot(spark, d):
    return method_pivot(spark, d).unpivot("k", ["exact_block", "one_error"], "method", "checks")


def ratio_to_baseline(spark, d):
    sums = _costs(spark, d).groupBy("method", "k").agg(F.sum("checks").alias("checks"))
    w = Window.partitionBy("k").orderBy("method")
    return sums.select("method", "k", F.round(F.first_value("checks").over(w) / F.col("checks"), 6).alias("ratio"))


def nearest_rank(spark, d):
    w = Window.partitionBy("query_id").orderBy("dist", "key")
    v = Window.partitionBy("query_id").orderBy("dist")
    return _answers(spark, d).select("query_id", "key", F.row_number().over(w).alias("n"), F.rank().over(v).alias("rank"), F.dense_rank().over(v).alias("dense"), F.ntile(4).over(w).alias("quarter"))


def config_gaps(spark, d):
    return multiindex.configuration_gaps(W.keys(spark, d, "documents"), k=K)


def weight_range_frame(spark, d):
    per = W.keys(spark, d, "documents").groupBy(F.bit_count("key").alias("w")).agg(F.count("*").alias("n"))
    # at most 65 weights, so one ordered frame over them is bounded
    return per.select("w", F.sum("n").over(Window.partitionBy(F.lit(0)).orderBy("w").rangeBetween(-K, K)).alias("within"))


def topk_global(spark, d):
    return _answers(spark, d).orderBy("dist", "query_id", "key").limit(20).select("query_id", "key", "dist")


def topk_per_query(spark, d):
    w = Window.partitionBy("query_id").orderBy("dist", "key")
    return _answers(spark, d).withColumn("n", F.row_number().over(w)).filter("n <= 3").select("query_id", "key", "n")


def _two(spark, d):
    return (multiindex.search(*W.query_pair(spark, d, "documents"), k=k, variant="one_error").select("query_id", "key") for k in (3, K))


def methods_union(spark, d):
    a, b = _two(spark, d)
    return a.unionByName(b)


def methods_intersect(spark, d):
    a, b = _two(spark, d)
    return b.intersect(a)


def methods_except(spark, d):
    a, b = _two(spark, d)
    return b.exceptAll(a)


# --- functions --------------------------------------------------------------------------------------


def string_features(spark, d):
    t = W.read(spark, d, "part")
    return t.select("p_partkey", F.upper("p_brand").alias("brand"), F.substring("p_name", 1, 4).alias("head"), F.length("p_type").alias("n"), F.levenshtein("p_brand", "p_type").alias("edits"), F.md5(F.concat_ws("|", "p_brand", "p_type").cast("binary")).alias("digest"))


def bit_functions(spark, d):
    k = F.col("key")
    return W.keys(spark, d, "documents").select("key", F.bit_count("key").alias("w"), F.shiftright(k, 7).alias("sr"), F.getbit(k, F.lit(5)).cast("int").alias("b5"), k.bitwiseXOR(F.lit(-1).cast("long")).alias("flip"), F.shiftrightunsigned(k, 40).alias("su"))


def bit_aggregates(spark, d):
    return W.keys(spark, d, "documents").agg(F.bit_and("key").alias("a"), F.bit_or("key").alias("o"), F.bit_xor("key").alias("x"))


def array_probe_expand(spark, d):
    _, queries = W.query_pair(spark, d, "documents")
    return multiindex.probes(queries, parts(64, K, "one_error")).groupBy("query_id").agg(F.count("*").alias("lookups"), F.sum("spent").cast("long").alias("spent"))


def map_term_weights(spark, d):
    w = W.read(spark, d, "benchmark").select("item_id", S.tokens("text").alias("w"))
    counts = w.select("item_id", F.explode("w").alias("t")).groupBy("item_id", "t").agg(F.count("*").alias("n"))
    maps = counts.groupBy("item_id").agg(F.map_from_entries(F.collect_list(F.struct("t", "n"))).alias("m"))
    often = F.map_filter("m", lambda t, n: n > 1)
    return maps.select("item_id", F.size("m").alias("terms"), F.size(often).alias("repeated"), F.aggregate(F.map_values(F.transform_values("m", lambda t, n: n * n)), F.lit(0).cast("long"), lambda s, v: s + v).alias("norm2"))


def null_hygiene(spark, d):
    e = W.read(spark, d, "labels")
    docs = W.read(spark, d, "documents").select("doc_id", "lang")
    rows = docs.join(e, "doc_id", "left")
    return rows.select("doc_id", F.coalesce("quality", F.lit(-1)).alias("quality"), F.when(F.col("toxic").isNull(), "unknown").otherwise("known").alias("state"), F.nullif("lang", F.lit("en")).alias("other_lang"), F.expr("try_cast(lang as int)").alias("as_number"))


def exists_near_dup(spark, d):
    keys = W.keys(spark, d, "documents")
    keys.createOrReplaceTempView("nk_keys")
    multiindex.self_pairs(keys, k=3).createOrReplaceTempView("nk_pairs")
    return spark.sql("SELECT key FROM nk_keys k WHERE EXISTS (SELECT 1 FROM nk_pairs p WHERE p.a = k.key) AND key NOT IN (SELECT b FROM nk_pairs) AND (SELECT count(*) FROM nk_pairs) > 0")


def lateral_probes(spark, d):
    udfs.register(spark)
    W.query_pair(spark, d, "documents")[1].createOrReplaceTempView("nk_queries")
    return spark.sql("SELECT query_id, count(*) AS lookups FROM nk_queries q, LATERAL hamming_probes(q.qkey, 5, 'one_error') p GROUP BY query_id")


def sql_entry_search(spark, d):
    udfs.register(spark)
    keys, queries = W.query_pair(spark, d, "documents")
    index = parts(64, 3, "one_error")
    multiindex.postings(keys, index).createOrReplaceTempView("nk_postings")
    multiindex.probes(queries, index).createOrReplaceTempView("nk_probes")
    return spark.sql("WITH c AS (SELECT DISTINCT query_id, key, qkey FROM nk_postings JOIN nk_probes USING (part, config)) SELECT query_id, key, hamming(key, qkey) AS dist FROM c WHERE hamming(key, qkey) <= :k", {"k": 3})


def udf_hamming(spark, d):
    a = _answers(spark, d).select("query_id", "key", "dist")
    return a.filter((udfs.hamming_pandas("query_id", "key") == F.col("dist")) & (udfs.hamming_arrow("query_id", "key") == F.col("dist")))


def udaf_simhash(spark, d):
    w = W.read(spark, d, "benchmark").select(F.col("item_id").alias("object_id"), F.explode(S.tokens("text")).alias("f"))
    return w.select("object_id", S.feature_hash(F.col("f")).alias("h")).groupBy("object_id").agg(udfs.simhash_agg("h").alias("key"))


def udtf_probes(spark, d):
    udfs.register(spark)
    return spark.sql("SELECT part, count(*) AS n FROM hamming_probes(123456789L, 5, 'one_error') GROUP BY part")


# --- applications -----------------------------------------------------------------------------------



def _components_sql(sql: str) -> str:
    pairs = f"SELECT a.key AS a, b.key AS b FROM dict a JOIN dict b ON a.key < b.key WHERE {O._dist('a.key', 'b.key')} <= 3"
    return f"""WITH RECURSIVE dict AS MATERIALIZED ({O.dictionary('documents')}), pairs AS ({pairs}), e AS (SELECT a, b FROM pairs UNION SELECT b, a FROM pairs),
      reach AS (SELECT DISTINCT a AS id, a AS root FROM e UNION SELECT e.b, r.root FROM reach r JOIN e ON e.a = r.id),
      comp AS (SELECT key, coalesce((SELECT min(root) FROM reach WHERE id = key), key) AS component FROM dict),
      owner AS (SELECT object_id, key FROM ({O.SOURCES['documents']}) WHERE NOT empty) {sql}"""


def near_dup_components(spark, d):
    return A.near_duplicate_components(W.keys(spark, d, "documents"), k=3)


def dedup_keep_first(spark, d):
    return A.keep_first(W.owners(spark, d, "documents"), near_dup_components(spark, d))


def label_vote(spark, d):
    return A.label_vote(W.owners(spark, d, "documents"), W.read(spark, d, "labels"), k=5)


_VOTE_SQL = f"""WITH owner AS (SELECT object_id, key FROM ({O.SOURCES['documents']}) WHERE NOT empty), l AS (SELECT doc_id, quality::BIGINT AS y FROM labels WHERE quality IS NOT NULL)
  SELECT a.object_id, count(*)::BIGINT AS votes, sum(y)::BIGINT AS positive FROM owner a JOIN owner b ON a.object_id <> b.object_id AND bit_count(xor(a.key, b.key)) <= 5 JOIN l ON l.doc_id = b.object_id GROUP BY a.object_id"""


def knn_documents(spark, d):
    return A.nearest(*W.query_pair(spark, d, "documents"), k_nn=3, max_k=9)


def contamination_benchmark(spark, d):
    return A.contamination(W.read(spark, d, "documents"), W.read(spark, d, "benchmark"), k=3)


def contamination_sliding(spark, d):
    """Passages at every word; ``contamination_benchmark`` and its SQL take every eighth."""
    return passages.contamination(W.read(spark, d, "documents"), W.read(spark, d, "benchmark"), k=3)


def _windows_sql(table: str, id_: str) -> str:
    rows = f"SELECT {id_} AS id, list_filter(string_split_regex(lower(text), '[ \\n\\t\\r]+'), lambda w: w <> '') AS ws FROM {table}"
    cut = f"SELECT id, s, ws[s:s + 23] AS p FROM (SELECT id, ws, unnest(range(1, greatest(len(ws) - 24 + 1, 1) + 1, 8)) AS s FROM ({rows}))"
    feats = f"SELECT id::VARCHAR || ':' || s::VARCHAR AS object_id, unnest(p) AS f FROM ({cut})"
    every = f"SELECT DISTINCT object_id FROM ({feats})"
    return f"SELECT DISTINCT split_part(object_id, ':', 1)::BIGINT AS id, key FROM ({O.simhash(feats, every)})"


_CONTAMINATION_SQL = f"""WITH a AS MATERIALIZED ({_windows_sql('documents', 'doc_id')}), b AS MATERIALIZED ({_windows_sql('benchmark', 'item_id')})
  SELECT b.id AS item_id, a.id AS doc_id, min(bit_count(xor(a.key, b.key)))::INT AS dist FROM a JOIN b ON bit_count(xor(a.key, b.key)) <= 3 GROUP BY 1, 2"""


def sketch_error(spark, d):
    return A.sketch_error(W.owners(spark, d, "documents"), W.read(spark, d, "documents"), id_col="doc_id", features=F.array_distinct(S.tokens("text")), kind="simhash", k=6)


def _fuzzy(source: str, k: int = 4):
    return lambda spark, d: multiindex.self_pairs(W.keys(spark, d, source), k=k)


# --- streams ----------------------------------------------------------------------------------------


#: Rows of a replayed file, and files of a micro-batch, at most.
FILE_ROWS, MOST_FILES = 100_000, 64


def _replay(spark, label, batches: list[DataFrame], build, **options) -> DataFrame:
    """Write the batches as files, as many each, and run a stream over them one batch at a time."""
    src = scratch.folder(spark, f"{label}-in")
    most = max((b.count() for b in batches), default=0)
    files = max(1, min(MOST_FILES, most // FILE_ROWS))
    for b in batches:
        b.repartition(files).write.mode("append").parquet(src)
    stream = T.replay(spark, src, batches[0].schema, per_batch=files)
    return T.run_available(build(stream), scratch.folder(spark, f"{label}-out"), scratch.folder(spark, f"{label}-state"), **options)


def _thirds(e: DataFrame, *, undated: bool = False) -> list[DataFrame]:
    """Three batches in event time order, so that a replay has several and nothing is late; events without a time
    are left out, or come first if ``undated``."""
    lo, hi = e.agg(F.min("ts").cast("long"), F.max("ts").cast("long")).first()
    third = F.least(F.lit(2), F.floor((F.col("ts").cast("long") - (lo or 0)) * 3 / F.lit(max(1, (hi or 0) - (lo or 0))))).cast("int")
    third = F.coalesce(third, F.lit(0)) if undated else third
    return [e.filter(third == i) for i in range(3)]


def _stream(spark, d, label, build, *, closing: bool = False, **options):
    e = _events(spark, d)
    return _replay(spark, label, _thirds(e) + ([T.closing_row(e)] if closing else []), build, **options)


def _lookup(spark, d, label):
    """Every event against the keys of all events, which are written once and not made anew in each batch."""
    e = _events(spark, d)
    keys = scratch.table(e.select(F.col("key").alias("key_id"), "key").distinct(), f"{label}-keys")
    return _replay(spark, label, _thirds(e, undated=True), lambda s: s.select("event_id", "key"), each=lambda b: T.lookup_batch(b, keys, k=3))


def stream_lookup(spark, d):
    return _lookup(spark, d, "lookup")


_LOOKUP_SQL = f"WITH {EVENT_KEYS}, k AS (SELECT DISTINCT key FROM ev) SELECT ev.event_id AS query_id, k.key AS key_id, k.key, bit_count(xor(k.key, ev.key))::INT AS dist FROM ev JOIN k ON bit_count(xor(k.key, ev.key)) <= 3"


def stream_lookup_all(spark, d):
    """The same as ``stream_lookup``, by the name it had while that one indexed a tenth of the events."""
    return _lookup(spark, d, "lookup-all")


_LOOKUP_ALL_SQL = _LOOKUP_SQL


def _named(rows: DataFrame) -> DataFrame:
    """Window ends as text, which every engine prints alike."""
    shape = "yyyy-MM-dd HH:mm:ss"
    return rows.withColumn("start", F.date_format("start", shape)).withColumn("end", F.date_format("end", shape))


def stream_tumbling(spark, d):
    return _named(_stream(spark, d, "tumbling", lambda s: T.windowed(s), closing=True))


def stream_sliding(spark, d):
    return _named(_stream(spark, d, "sliding", lambda s: T.windowed(s, size="2 days", slide="1 day"), closing=True))


def stream_session(spark, d):
    return _named(_stream(spark, d, "session", lambda s: T.windowed(s, session_gap="6 hours"), closing=True))


def _named_sql(rows: str, more: str = "") -> str:
    """``rows`` gives s, e, n, x (and ``more``)."""
    return f"SELECT strftime(s, '%Y-%m-%d %H:%M:%S') AS start, strftime(e, '%Y-%m-%d %H:%M:%S') AS \"end\", {more}n, x AS key_xor FROM ({rows})"


_DAYS_SQL = "SELECT date_trunc('day', ts) AS s, date_trunc('day', ts) + INTERVAL 1 DAY AS e, count(*) AS n, bit_xor(key) AS x FROM ev {0} GROUP BY 1, 2"
# windows of two days start on every day since the epoch, so each event lies in two
_TWO_DAYS_SQL = "SELECT s, s + INTERVAL 2 DAY AS e, count(*) AS n, bit_xor(key) AS x FROM (SELECT key, unnest([date_trunc('day', ts), date_trunc('day', ts) - INTERVAL 1 DAY]) AS s FROM ev) GROUP BY 1, 2"
_SESSION_SQL = """SELECT user_id, min(ts) AS s, max(ts) + INTERVAL 6 HOUR AS e, count(*) AS n, bit_xor(key) AS x FROM (
  SELECT *, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS session FROM (
    SELECT *, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) <= INTERVAL 6 HOUR THEN 0 ELSE 1 END AS fresh FROM ev)) GROUP BY user_id, session"""


def _late(e: DataFrame) -> tuple[DataFrame, DataFrame]:
    """Events of the first third of time whose id is a multiple of 20, and the rest."""
    lo, hi = e.agg(F.min("ts").cast("long"), F.max("ts").cast("long")).first()
    late = (F.col("event_id") % 20 == 0) & (F.col("ts").cast("long") < (lo or 0) + ((hi or 0) - (lo or 0)) // 3)
    return e.filter(late), e.filter(~late)


def stream_late_data(spark, d):
    """Daily counts where some events come after the watermark has passed their day: those are dropped."""
    e = _events(spark, d)
    late, rest = _late(e)
    return _named(_replay(spark, "late", [*_thirds(rest), late, T.closing_row(e)], lambda s: T.windowed(s)))


def stream_late_dropped(spark, d):
    """``(late, dropped)``: events of another key each that come too late, and those the stream reports as dropped."""
    e = _events(spark, d)
    late, rest = _late(e)
    reports: list = []
    _replay(spark, "dropped", [*_thirds(rest), late], lambda s: T.once_within(s.withColumn("key", F.col("event_id")), delay="10 minutes"), progress=reports)
    return spark.createDataFrame([(late.count(), T.late_rows(reports))], "late long, dropped long")


_LATE_SQL = "event_id % 20 = 0 AND floor(epoch(ts)) < (SELECT floor(epoch(min(ts))) + (floor(epoch(max(ts))) - floor(epoch(min(ts)))) // 3 FROM events)"


def stream_conversations(spark, d):
    """Turns of conversations as a stream of texts, looked up among the keys of all turns."""
    turns = W.read(spark, d, "conversations").select(F.expr("conv_id * 1000 + turn").alias("id"), "text")
    keys = W.keys(spark, d, "conversations")

    def build(stream):
        return T.lookup(T.text_keys(stream, id_col="id", text_col="text").filter("not empty"), keys, k=3, id_col="id")

    return _replay(spark, "turns", [turns.filter(F.col("id") % 2 == i) for i in range(2)], build)


_TURNS_SQL = f"WITH t AS MATERIALIZED ({O.SIMHASH['conversations']}), k AS (SELECT DISTINCT key FROM t WHERE NOT empty) SELECT object_id AS query_id, k.key AS key_id, k.key, bit_count(xor(k.key, t.key))::INT AS dist FROM t JOIN k ON bit_count(xor(k.key, t.key)) <= 3 WHERE NOT empty"


def stream_once(spark, d):
    return _stream(spark, d, "once", lambda s: T.once_within(s, delay="10 days"))


def stream_interval_join(spark, d):
    return _stream(spark, d, "interval", lambda s: T.interval_join(s, s, k=3, within="6 hours"))


_INTERVAL_SQL = f"WITH {EVENT_KEYS} SELECT a.event_id AS a_id, b.event_id AS b_id, bit_count(xor(a.key, b.key))::INT AS dist FROM ev a JOIN ev b ON a.user_id = b.user_id AND a.event_id <> b.event_id AND b.ts <= a.ts AND b.ts >= a.ts - INTERVAL 6 HOUR WHERE bit_count(xor(a.key, b.key)) <= 3"


def stream_online_index(spark, d):
    return _stream(spark, d, "online", lambda s: T.online_near(s, k=1), store=T.ROCKSDB)


def entries() -> dict:
    truth = O.answers("documents", K)
    one = {
        "scan_documents": "SELECT doc_id, lang, n_chars FROM documents WHERE n_chars > 1000",
        "index_bucketed_count": _keys_sql("SELECT part::INT AS part, count(*) AS n FROM dict, range(0, 3) t(part) GROUP BY part"),
        "index_partitioned_count": _keys_sql("SELECT count(*) AS n FROM dict"),
        "datasource_index_scan": _keys_sql("SELECT key FROM dict"),
        "segments_compacted": O.dictionary("documents"),
        "project_key_fields": _keys_sql("SELECT key, bit_count(key)::INT AS weight, key & 65535 AS low16 FROM dict"),
        "filter_scoped_dictionary": "SELECT doc_id, lang FROM documents WHERE lang IN ('en', 'fr') AND n_chars BETWEEN 500 AND 5000 AND text LIKE '%the%' AND source IS DISTINCT FROM 'src0'",
        "weight_range_join": truth,
        "near_dup_semi": _keys_sql(f"SELECT key FROM dict d WHERE EXISTS (SELECT 1 FROM dict e WHERE e.key <> d.key AND {O._dist('d.key', 'e.key')} <= 3)"),
        "novel_anti": _keys_sql(f"SELECT key FROM dict d WHERE NOT EXISTS (SELECT 1 FROM dict e WHERE e.key <> d.key AND {O._dist('d.key', 'e.key')} <= 3)"),
        "answers_left_outer": _truth("SELECT q.query_id, q.kind, count(a.key) AS n FROM queries q LEFT JOIN a ON a.query_id = q.query_id GROUP BY ALL"),
        "interval_near_events": f"WITH {EVENT_KEYS} SELECT a.event_id AS a_id, b.event_id AS b_id, bit_count(xor(a.key, b.key))::INT AS dist FROM ev a JOIN ev b ON a.user_id = b.user_id AND a.event_id <> b.event_id AND b.ts <= a.ts AND b.ts >= a.ts - INTERVAL 12 HOUR WHERE bit_count(xor(a.key, b.key)) <= {K}",
        "asof_near_event": f"WITH {EVENT_KEYS} SELECT event_id, lag(event_id) OVER (PARTITION BY user_id, key ORDER BY ts, event_id) AS earlier_id FROM ev",
        "time_features": "SELECT strftime(o_orderdate, '%Y-%m') AS month, count(*) AS n, max(date_diff('day', o_orderdate::DATE, last_day(o_orderdate)))::INT AS most_left FROM orders GROUP BY 1",
        "json_event_keys": "SELECT event_id, coalesce(len(json_keys(props)), 0)::INT AS n_props FROM events",
        "distance_histogram": _truth("SELECT dist, count(*) AS n FROM a GROUP BY dist"),
        "group_representative": _components_sql("SELECT component, min(object_id) AS first, count(DISTINCT owner.key)::INT AS keys FROM owner JOIN comp ON comp.key = owner.key GROUP BY component"),
        "approx_configs": None,
        "cost_cube": _costs_sql("SELECT method, k::INT AS k, kind, sum(checks)::BIGINT AS checks, grouping(method, k, kind)::BIGINT AS level FROM c GROUP BY CUBE (method, k, kind)"),
        "cost_rollup": _costs_sql("SELECT method, k::INT AS k, sum(checks)::BIGINT AS checks FROM c GROUP BY ROLLUP (method, k)"),
        "cost_grouping_sets": _costs_sql("SELECT method, k::INT AS k, kind, sum(checks)::BIGINT AS checks FROM c GROUP BY GROUPING SETS ((method, kind), (k), ())"),
        "method_pivot": _costs_sql("SELECT k::INT AS k, sum(checks) FILTER (method = 'exact_block')::BIGINT AS exact_block, sum(checks) FILTER (method = 'one_error')::BIGINT AS one_error FROM c GROUP BY k"),
        "ratio_to_baseline": _costs_sql("SELECT method, k::INT AS k, round(first_value(s) OVER (PARTITION BY k ORDER BY method) / s, 6) AS ratio FROM (SELECT method, k, sum(checks)::DOUBLE AS s FROM c GROUP BY ALL)"),
        "nearest_rank": _truth("SELECT query_id, key, row_number() OVER w::INT AS n, rank() OVER v::INT AS rank, dense_rank() OVER v::INT AS dense, ntile(4) OVER w::INT AS quarter FROM a WINDOW w AS (PARTITION BY query_id ORDER BY dist, key), v AS (PARTITION BY query_id ORDER BY dist)"),
        "config_gaps": f"SELECT part, config, lead(config) OVER (PARTITION BY part ORDER BY config) - config AS gap FROM ({O.directory('documents', K)})",
        "weight_range_frame": _keys_sql(f"SELECT w, (sum(n) OVER (ORDER BY w RANGE BETWEEN {K} PRECEDING AND {K} FOLLOWING))::BIGINT AS within FROM (SELECT bit_count(key)::INT AS w, count(*) AS n FROM dict GROUP BY 1)"),
        "topk_global": _truth("SELECT query_id, key, dist FROM a ORDER BY dist, query_id, key LIMIT 20"),
        "topk_per_query": _truth("SELECT query_id, key, n FROM (SELECT query_id, key, row_number() OVER (PARTITION BY query_id ORDER BY dist, key)::INT AS n FROM a) WHERE n <= 3"),
        "methods_union": _truth("SELECT query_id, key FROM a UNION ALL SELECT query_id, key FROM a WHERE dist <= 3"),
        "methods_intersect": _truth("SELECT query_id, key FROM a WHERE dist <= 3"),
        "methods_except": _truth("SELECT query_id, key FROM a WHERE dist > 3"),
        "string_features": "SELECT p_partkey, upper(p_brand) AS brand, substr(p_name, 1, 4) AS head, length(p_type)::INT AS n, levenshtein(p_brand, p_type)::INT AS edits, md5(p_brand || '|' || p_type) AS digest FROM part",
        "bit_functions": _keys_sql("SELECT key, bit_count(key)::INT AS w, key >> 7 AS sr, ((key >> 5) & 1)::INT AS b5, xor(key, -1) AS flip, (key >> 40) & 16777215 AS su FROM dict"),
        "bit_aggregates": _keys_sql("SELECT bit_and(key) AS a, bit_or(key) AS o, bit_xor(key) AS x FROM dict"),
        "array_probe_expand": f"{O.with_queries('documents')} SELECT query_id, 67::BIGINT AS lookups, 64::BIGINT AS spent FROM queries",
        "map_term_weights": f"SELECT item_id, count(*)::INT AS terms, (count(*) FILTER (n > 1))::INT AS repeated, sum(n * n)::BIGINT AS norm2 FROM (SELECT object_id AS item_id, f, count(*) AS n FROM ({O.words('benchmark', 'item_id', 'text')}) GROUP BY ALL) GROUP BY item_id",
        "null_hygiene": "SELECT d.doc_id, coalesce(quality, -1)::INT AS quality, CASE WHEN toxic IS NULL THEN 'unknown' ELSE 'known' END AS state, nullif(lang, 'en') AS other_lang, TRY_CAST(lang AS INT) AS as_number FROM documents d LEFT JOIN labels l ON l.doc_id = d.doc_id",
        "exists_near_dup": _keys_sql(f"SELECT key FROM dict d WHERE EXISTS (SELECT 1 FROM dict e WHERE e.key > d.key AND {O._dist('d.key', 'e.key')} <= 3) AND NOT EXISTS (SELECT 1 FROM dict e WHERE e.key < d.key AND {O._dist('d.key', 'e.key')} <= 3)"),
        "lateral_probes": f"{O.with_queries('documents')} SELECT query_id, 67::BIGINT AS lookups FROM queries",
        "sql_entry_search": _truth("SELECT query_id, key, dist FROM a", 3),
        "udf_hamming": _truth("SELECT query_id, key, dist FROM a"),
        "udaf_simhash": f"SELECT object_id, key FROM ({O.SIMHASH['benchmark']}) WHERE NOT empty",
        "udtf_probes": "SELECT part::INT AS part, n::BIGINT AS n FROM (VALUES (0, 22), (1, 22), (2, 23)) t(part, n)",
        "near_dup_components": _components_sql("SELECT key, component FROM comp"),
        "dedup_keep_first": _components_sql("SELECT object_id, component, object_id = min(object_id) OVER (PARTITION BY component) AS kept FROM owner JOIN comp ON comp.key = owner.key"),
        "label_vote": _VOTE_SQL,
        "knn_documents": _truth("SELECT query_id, key, dist, rank FROM (SELECT query_id, key, dist, row_number() OVER (PARTITION BY query_id ORDER BY dist, key)::INT AS rank FROM a) WHERE rank <= 3", 9),
        "contamination_benchmark": _CONTAMINATION_SQL,
        "contamination_sliding": None,
        "sketch_error": None,
        "stream_lookup": _LOOKUP_SQL,
        "stream_lookup_all": _LOOKUP_ALL_SQL,
        "stream_tumbling": f"WITH {EVENT_KEYS} {_named_sql(_DAYS_SQL.format(''))}",
        "stream_sliding": f"WITH {EVENT_KEYS} {_named_sql(_TWO_DAYS_SQL)}",
        "stream_session": f"WITH {EVENT_KEYS} {_named_sql(_SESSION_SQL, 'user_id, ')}",
        "stream_late_data": f"WITH {EVENT_KEYS} {_named_sql(_DAYS_SQL.format('WHERE NOT (' + _LATE_SQL + ')'))}",
        "stream_late_dropped": f"SELECT count(*) AS late, count(*) AS dropped FROM events WHERE {_LATE_SQL}",
        "stream_conversations": _TURNS_SQL,
        "stream_interval_join": _INTERVAL_SQL,
        "stream_once": None, "stream_online_index": None,
        "verify_methods": f"WITH t AS ({O.answers('documents', K)}) SELECT method, (SELECT count(*) FROM t) AS answers, (SELECT count(*) FROM t) AS truth, 0::BIGINT AS missing, 0::BIGINT AS extra, 1.0::DOUBLE AS recall, 1.0::DOUBLE AS precision FROM (VALUES ('exact_block'), ('original'), ('compact'), ('weight_clusters'), ('bounded_clusters')) m(method)",
        "cogroup_shard_check": truth,
        "index_persisted_batches": _truth("SELECT CASE WHEN q.kind = 'member' THEN 0 ELSE 1 END AS batch, a.query_id, a.key, a.dist FROM a JOIN queries q ON q.query_id = a.query_id"),
        "observed_checks": f"SELECT (SELECT sum(checks)::BIGINT FROM ({O.candidate_counts('documents', K, 'one_error')})) AS checks, (SELECT count(*) FROM ({truth})) AS answers",
        "method_unpivot": _costs_sql("SELECT k::INT AS k, method, sum(checks)::BIGINT AS checks FROM c GROUP BY ALL"),
        "segments_search": truth,
        "io_roundtrip_text": O.dictionary("documents"),
        "elias_fano_keys_roundtrip": _keys_sql("SELECT key FROM dict"),
        "pivot_lower_bound": f"SELECT sum(checks)::BIGINT AS pairs, 0::BIGINT AS violations FROM ({O.candidate_counts('documents', K, 'one_error')})",
    }
    out = {name: (globals()[name], sql) for name, sql in one.items()}
    out |= {f"io_roundtrip_{f}": (_round_trip(f), O.dictionary("documents")) for f in ("csv", "json", "orc", "parquet")}
    out |= {f"hamming_join_{n}": (_hinted(h), truth) for n, h in (("shuffle_hash", "shuffle_hash"), ("sort_merge", "merge"), ("broadcast", "broadcast"))}
    out["near_dup_pairs"] = (lambda spark, d: multiindex.self_pairs(W.keys(spark, d, "documents"), k=3), O.pairs("documents", 3))
    out["elias_fano_keys_space"] = (elias_fano_keys_space, None)
    out |= {f"fuzzy_{s}": (_fuzzy(s), O.pairs(s, 4)) for s in W.RECORDS}
    # records of few columns lie far apart: radii at which these tables have pairs
    out |= {f"fuzzy_{s}_k{k}": (_fuzzy(s, k), O.pairs(s, k)) for s, k in (("customer", 8), ("supplier", 10))}
    return out
