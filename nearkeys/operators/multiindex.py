"""Block indexes as equi-joins: postings, probes, candidate checks.

Any k errors leave some block (or subset of blocks) with few of them, so a theta join on Hamming
distance becomes an equi-join on (part, configuration) and a filter.  An answer is reported by the
first part that finds it, decided from the two keys alone, so the union of parts needs no shuffle.
"""

from __future__ import annotations

from pyspark import StorageLevel
from pyspark.sql import Column, DataFrame, Observation, Window
from pyspark.sql import functions as F

from nearkeys import scratch
from nearkeys.functions.bits import BlockLayout, Part, block, hamming, literal, parts

#: Configurations with more keys than this, and than one in ``MOST_HOT`` of all postings, are split again.
HOT_KEYS, MOST_HOT = 4_096, 50_000


def postings(keys: DataFrame, index: list[Part]) -> DataFrame:
    """``(part, config, key_id, key)``: each key once a part.  Map-only."""
    rows = F.array(*(F.struct(F.lit(p.number).alias("part"), p.config(F.col("key")).alias("config")) for p in index))
    return keys.select(F.explode(rows).alias("p"), "key_id", "key").select("p.part", "p.config", "key_id", "key")


def save_postings(rows: DataFrame, name: str, *, buckets: int) -> None:
    """Bucketed and sorted table; later joins on (part, config) do not move it."""
    rows.write.bucketBy(buckets, "part", "config").sortBy("part", "config").mode("overwrite").saveAsTable(name)


def probes(queries: DataFrame, index: list[Part]) -> DataFrame:
    """``(part, config, query_id, qkey, spent)``: every configuration within a part's errors.  Map-only."""

    def one(p: Part) -> Column:
        masks = [literal(f) for f in p.flips()] if p.errors < 2 else None
        config = p.config(F.col("qkey"))
        if masks is None:
            # pairs of flips are made from two index sequences rather than from thousands of literals
            n = p.length
            flips = "concat(array(0L), transform(sequence(0, {0}), i -> shiftleft(1L, i)), flatten(transform(sequence(0, {1}), i -> transform(sequence(i + 1, {0}), j -> shiftleft(1L, i) | shiftleft(1L, j)))))"
            if p.errors > 2 or n < 2:
                masks = [literal(f) for f in p.flips()]
            else:
                all_masks = F.expr(flips.format(n - 1, n - 2))
        source = all_masks if masks is None else F.array(*masks)
        return F.transform(source, lambda f: F.struct(F.lit(p.number).alias("part"), config.bitwiseXOR(f).alias("config"), F.bit_count(f).alias("spent")))

    rows = F.flatten(F.array(*(one(p) for p in index)))
    return queries.select("query_id", "qkey", F.explode(rows).alias("p")).select("p.part", "p.config", "query_id", "qkey", "p.spent")


def first_finder(index: list[Part], key: Column, qkey: Column) -> Column:
    """Least part whose lookup finds this pair."""
    apart = key.bitwiseXOR(qkey)
    found = [F.when(F.bit_count(apart.bitwiseAND(literal(p.mask))) <= p.errors, F.lit(p.number)) for p in index]
    return F.coalesce(*found)


def first_check(index: list[Part], m: int, k: int, layout: str) -> Column:
    """The cheap test on 32 bits of the rest: its low word (split), or that word xor-ed with the rest above (split_xor)."""

    def word(p: Part, key: Column) -> Column:
        low = m - p.length
        rest = p.rest(key, m)
        if low <= 32:
            return rest
        lo = block(rest, 0, 32)
        return lo if layout == "split" else lo.bitwiseXOR(F.shiftrightunsigned(rest, 32))

    tests = [F.when(F.col("part") == p.number, hamming(word(p, F.col("key")), word(p, F.col("qkey"))) <= k) for p in index]
    return F.coalesce(*tests, F.lit(True))


def candidates(keys: DataFrame, queries: DataFrame, *, k: int, m: int = 64, variant: str = "one_error", b: int | None = None, r: int | None = None, prune: str | None = None, pivot: int = 0, strategy: str | None = None) -> DataFrame:
    """Pairs that a lookup reports, once for each part: ``(part, query_id, qkey, key_id, key, spent)``.

    ``prune="weight"`` keeps keys whose distance to ``pivot`` differs from the query's by k at most.
    ``strategy`` is a join hint (broadcast, shuffle_hash, merge) for the probe side; by default adaptive
    execution decides by size.
    """
    index = parts(m, k, variant, b=b, r=r)
    asked = probes(queries, index)
    if strategy:
        asked = asked.hint(strategy)
    rows = postings(keys, index).join(asked, ["part", "config"])
    if prune == "weight":
        p = literal(pivot)
        rows = rows.filter(F.abs(F.bit_count(F.col("key").bitwiseXOR(p)) - F.bit_count(F.col("qkey").bitwiseXOR(p))) <= k)
    elif prune:
        raise ValueError("this engine prunes by weight only; bounded clusters live in packed shards")
    return rows


def search(keys: DataFrame, queries: DataFrame, *, k: int, m: int = 64, layout: str = "aligned64", dedup: str = "first_block", **options) -> DataFrame:
    """``(query_id, key_id, key, dist)``: all keys within k bits of each query; equal to the exhaustive scan."""
    variant = options.get("variant", "one_error")
    index = parts(m, k, variant, b=options.get("b"), r=options.get("r"))
    rows = candidates(keys, queries, k=k, m=m, **options)
    if layout in ("split", "split_xor"):
        rows = rows.filter(first_check(index, m, k, layout))
    dist = hamming("key", "qkey")
    rows = rows.filter(dist <= k)
    if dedup == "first_block":
        rows = rows.filter(F.col("part") == first_finder(index, F.col("key"), F.col("qkey")))
    out = rows.select("query_id", "key_id", "key", dist.alias("dist"))
    return out if dedup == "first_block" else out.dropDuplicates(["query_id", "key_id"])


def search_batches(keys: DataFrame, batches: list[DataFrame], *, k: int, m: int = 64, variant: str = "one_error") -> DataFrame:
    """Answers of several query batches, with their number; the postings are kept between them and released at the end."""
    index = parts(m, k, variant)
    rows = postings(keys, index).persist(StorageLevel.MEMORY_AND_DISK)
    dist, out = hamming("key", "qkey"), None
    try:
        for i, queries in enumerate(batches):
            found = rows.join(probes(queries, index), ["part", "config"]).filter(dist <= k)
            found = found.filter(F.col("part") == first_finder(index, F.col("key"), F.col("qkey")))
            done = scratch.table(found.select(F.lit(i).alias("batch"), "query_id", "key_id", "key", dist.alias("dist")), "batch")
            out = done if out is None else out.union(done)
    finally:
        rows.unpersist()
    return out


def observed_search(keys: DataFrame, queries: DataFrame, *, k: int, m: int = 64, variant: str = "one_error") -> tuple[DataFrame, dict[str, int]]:
    """Answers, and the work that went into them (checks, near pairs) as metrics of the same pass."""
    index, seen = parts(m, k, variant), Observation("work")
    dist = hamming("key", "qkey")
    rows = candidates(keys, queries, k=k, m=m, variant=variant)
    rows = rows.observe(seen, F.count("*").alias("checks"), F.count_if(dist <= k).alias("near"))
    rows = rows.filter(dist <= k).filter(F.col("part") == first_finder(index, F.col("key"), F.col("qkey")))
    answers = scratch.table(rows.select("query_id", "key_id", "key", dist.alias("dist")), "observed")
    return answers, seen.get


def hamming_join(left: DataFrame, right: DataFrame, *, k: int, left_key: str, right_key: str, m: int = 64, variant: str = "one_error") -> DataFrame:
    """Join of two tables on key distance <= k; adds ``dist``.  Null keys join nothing.

    Only distinct keys are posted and probed; rows meet the near pairs of keys in two equi-joins, so each
    row moves once however many lookups its key makes.
    """
    a, b = "__left_key", "__right_key"
    keys = left.select(F.col(left_key).alias("key")).dropna().distinct().select(F.col("key").alias("key_id"), "key")
    asked = right.select(F.col(right_key).alias("qkey")).dropna().distinct().select(F.col("qkey").alias("query_id"), "qkey")
    pairs = search(keys, asked, k=k, m=m, variant=variant).select(F.col("key").alias(a), F.col("query_id").alias(b), F.col("dist").alias("__dist"))
    rows = left.withColumn(a, F.col(left_key)).join(pairs, a)
    rows = rows.select(F.struct(*left.columns).alias("__l"), b, "__dist").join(right.select(F.struct(*right.columns).alias("__r"), F.col(right_key).alias(b)), b)
    return rows.select(*(F.col("__l").getField(c).alias(c) for c in left.columns), *(F.col("__r").getField(c).alias(c) for c in right.columns), F.col("__dist").alias("dist"))


def _crowded(rows: DataFrame) -> DataFrame | None:
    """``(part, config, hot)`` of the configurations with very many rows, fewer than ``MOST_HOT`` by their threshold."""
    least = max(HOT_KEYS, rows.count() // MOST_HOT)
    hot = scratch.table(rows.groupBy("part", "config").count().filter(F.col("count") > least).select("part", "config", F.lit(True).alias("hot")), "hot")
    return None if hot.isEmpty() else hot


def _split_hot(rows: DataFrame, hot: DataFrame, index: list[Part], m: int, k: int) -> DataFrame:
    """``rows`` (part, config, key) with ``sub`` and ``rest``: -1 and 0, but in crowded configurations one row for
    each block of the remaining bits.  Those differ in k bits at most too, so near keys share one of k + 1 blocks."""
    marked = rows.join(F.broadcast(hot), ["part", "config"], "left")
    one = F.array(F.struct(F.lit(-1).alias("sub"), F.lit(0).cast("long").alias("rest")))
    cells = None
    for p in index:
        blocks = BlockLayout.even(m - p.length, min(k + 1, m - p.length)).blocks
        many = F.array(*(F.struct(F.lit(j).alias("sub"), block(p.rest(F.col("key"), m), *x).alias("rest")) for j, x in enumerate(blocks)))
        cells = F.when(F.col("part") == p.number, many) if cells is None else cells.when(F.col("part") == p.number, many)
    return marked.withColumn("cell", F.explode(F.when(F.col("hot"), cells).otherwise(one))).select("part", "config", "cell.sub", "cell.rest", "key")


def self_pairs(keys: DataFrame, *, k: int, m: int = 64, variant: str = "exact_block") -> DataFrame:
    """Pairs ``(a, b, dist)`` with a < b of distinct keys within k bits; each pair once, no dedup shuffle."""
    index = parts(m, k, variant)
    rows = postings(keys, index)
    if variant == "exact_block":
        rows, on, hot = rows.select("part", "config", "key"), ["part", "config"], _crowded(rows)
        if hot is not None:
            rows, on = _split_hot(rows, hot, index, m, k), [*on, "sub", "rest"]
        pairs = rows.join(rows.withColumnRenamed("key", "qkey"), on).filter(F.col("key") < F.col("qkey"))
        if hot is not None:
            # a pair is reported by the first block of the rest that its keys share
            first = None
            for p in index:
                x, y = (p.rest(F.col(c), m) for c in ("key", "qkey"))
                blocks = BlockLayout.even(m - p.length, min(k + 1, m - p.length)).blocks
                least = F.coalesce(*(F.when(block(x, *b) == block(y, *b), F.lit(j)) for j, b in enumerate(blocks)))
                first = F.when(F.col("part") == p.number, least) if first is None else first.when(F.col("part") == p.number, least)
            pairs = pairs.filter((F.col("sub") < 0) | (F.col("sub") == first))
    else:
        other = probes(keys.select(F.col("key_id").alias("query_id"), F.col("key").alias("qkey")), index).select("part", "config", "qkey")
        pairs = rows.join(other, ["part", "config"]).filter(F.col("key") < F.col("qkey"))
    dist = hamming("key", "qkey")
    pairs = pairs.filter(dist <= k).filter(F.col("part") == first_finder(index, F.col("key"), F.col("qkey")))
    return pairs.select(F.col("key").alias("a"), F.col("qkey").alias("b"), dist.alias("dist"))


def _ranges(counts: DataFrame) -> DataFrame:
    """Rows (part, config, ...) cut into ranges ``slot`` that ascend with part and configuration; written down, as
    another run of the exchange might cut elsewhere."""
    return scratch.table(counts.repartitionByRange("part", "config").withColumn("slot", F.spark_partition_id()), "ranges")


def directory(keys: DataFrame, *, k: int, m: int = 64, variant: str = "one_error") -> DataFrame:
    """``(part, config, start, stop)``: where each configuration's keys lie in its sorted index.

    Every range of configurations sums up by itself and starts after the sum of those before it, of which
    there is one row a range.
    """
    # signed order is numeric order here: a configuration of under 64 bits is never negative
    placed = _ranges(postings(keys, parts(m, k, variant)).groupBy("part", "config").count())
    sums = placed.groupBy("part", "slot").agg(F.sum("count").alias("n"))
    earlier = Window.partitionBy("part").orderBy("slot").rowsBetween(Window.unboundedPreceding, -1)
    before = sums.select("part", "slot", F.coalesce(F.sum("n").over(earlier), F.lit(0)).alias("before"))
    w = Window.partitionBy("part", "slot").orderBy("config").rowsBetween(Window.unboundedPreceding, 0)
    rows = placed.withColumn("total", F.sum("count").over(w)).join(F.broadcast(before), ["part", "slot"])
    return rows.select("part", "config", (F.col("before") + F.col("total") - F.col("count")).alias("start"), (F.col("before") + F.col("total")).alias("stop"))


def configuration_gaps(keys: DataFrame, *, k: int, m: int = 64, variant: str = "one_error") -> DataFrame:
    """``(part, config, gap)``: distance of each configuration in use to the next one; null for a part's last."""
    placed = _ranges(postings(keys, parts(m, k, variant)).select("part", "config").distinct())
    heads = placed.groupBy("part", "slot").agg(F.min("config").alias("head"))
    bridge = heads.select("part", "slot", F.lead("head").over(Window.partitionBy("part").orderBy("slot")).alias("bridge"))
    following = F.lead("config").over(Window.partitionBy("part", "slot").orderBy("config"))
    rows = placed.withColumn("next", following).join(F.broadcast(bridge), ["part", "slot"])
    return rows.select("part", "config", (F.coalesce("next", "bridge") - F.col("config")).alias("gap"))
