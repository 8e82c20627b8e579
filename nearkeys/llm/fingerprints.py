"""Bottom-k sketches of word shingles, with DataFrame functions only.

A sketch is the sorted array of the k least distinct shingle hashes.  Sketches of parts merge into the
sketch of the whole; two sketches estimate resemblance and containment, one the number of shingles.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from nearkeys import scratch

K = 128
WIDTH = 5
BLANKS = r"[ \t\n\x0B\f\r]+"
#: Ranges of ids are ordered one by one; their first ids (16 bytes each) are broadcast.
RANGE_IDS, MAX_RANGES = 1 << 14, 1 << 16


def word_hashes(text: Column) -> Column:
    words = F.filter(F.split(F.coalesce(text, F.lit("")), BLANKS), lambda w: w != "")
    return F.transform(words, lambda w: F.xxhash64(w))


def bottom_k(hashes: Column, k: int = K, width: int = WIDTH) -> Column:
    """Sketch from a column of word hashes (a stored column: it is read many times).

    Fewer words than ``width``, but some: the whole sequence is the one shingle; none: empty sketch.
    """
    n = F.size(hashes)
    runs = F.transform(F.sequence(F.lit(0), n - width), lambda i: F.xxhash64(*(F.get(hashes, i + j) for j in range(width))))
    few = F.array(F.xxhash64(F.concat_ws(" ", hashes.cast("array<string>"))))
    shingles = F.when(n >= width, runs).when(n > 0, few).otherwise(F.array().cast("array<bigint>"))
    return F.slice(F.array_sort(F.array_distinct(shingles)), 1, k)


def sketch(docs: DataFrame, text: str, name: str, *, k: int = K, width: int = WIDTH) -> DataFrame:
    """``docs`` with the sketch of column ``text``; the word hashes are a projection of their own."""
    hashed = docs.withColumn("__words", word_hashes(F.col(text)))
    return hashed.withColumn(name, bottom_k(F.col("__words"), k, width)).drop("__words")


def merge(a: Column, b: Column, k: int = K) -> Column:
    """Sketch of the union of two shingle sets."""
    return F.slice(F.array_sort(F.array_union(a, b)), 1, k)


def resemblance(a: Column, b: Column, k: int = K) -> Column:
    """Estimate of shared over all shingles; two empty sketches are alike (1), one empty is not (0)."""
    both = merge(a, b, k)
    shared = F.size(F.array_intersect(F.array_intersect(both, a), b))
    return F.when(F.size(a) + F.size(b) == 0, F.lit(1.0)).otherwise(shared / F.greatest(F.size(both), F.lit(1)))


def distinct_shingles(a: Column, k: int = K) -> Column:
    """Number of distinct shingles: exact below k, else from the place of the k-th least hash."""
    least = (F.element_at(a, -1).cast("double") + F.lit(2.0**63)) / F.lit(2.0**64)
    return F.when(F.size(a) < k, F.size(a).cast("double")).otherwise((F.size(a) - 1) / least)


def containment(a: Column, b: Column, k: int = K) -> Column:
    """Estimate of the share of a's shingles that b holds, from the hashes below both sketches' reach."""
    top = F.lit(2**63 - 1)
    reach = F.least(F.when(F.size(a) < k, top).otherwise(F.element_at(a, -1)), F.when(F.size(b) < k, top).otherwise(F.element_at(b, -1)))
    seen = F.filter(a, lambda x: x <= reach)
    return F.when(F.size(seen) == 0, F.lit(1.0)).otherwise(F.size(F.array_intersect(seen, b)) / F.greatest(F.size(seen), F.lit(1)))


def as_text(a: Column) -> Column:
    return F.array_join(F.transform(a, lambda x: F.lpad(F.lower(F.hex(x)), 16, "0")), "")


def merge_parts(parts: DataFrame, by: str, sketch_col: str, *, k: int = K) -> DataFrame:
    """One sketch per group of parts; k values a part and group at most are shuffled."""
    from pyspark.sql import Window

    rows = parts.select(by, F.explode(sketch_col).alias("h")).distinct()
    first = rows.withColumn("r", F.row_number().over(Window.partitionBy(by).orderBy("h"))).filter(F.col("r") <= k)
    return first.groupBy(by).agg(F.array_sort(F.collect_list("h")).alias(sketch_col))


def _following(ids: DataFrame) -> DataFrame:
    """``(doc_id, next_id)`` over distinct ids, ascending; the last is followed by the first.

    Ids are cut into ranges of about equal numbers by a sample of them, whatever their spread; each range is
    ordered by itself, and the first ids of the (at most ``MAX_RANGES``) ranges bridge them.
    """
    from pyspark.sql import Window

    n = ids.count()
    if not n:
        return ids.select("doc_id", F.lit(None).cast("long").alias("next_id"))
    ranges = min(MAX_RANGES, n // RANGE_IDS + 1)
    # written down, as another run of the exchange might cut elsewhere
    cut = scratch.table(ids.repartitionByRange(ranges, "doc_id").select("doc_id", F.spark_partition_id().alias("b")), "ranges")
    heads = cut.groupBy("b").agg(F.min("doc_id").alias("head"))
    bridge = heads.select("b", F.coalesce(F.lead("head").over(Window.orderBy("head")), F.min("head").over(Window.partitionBy(F.lit(0)))).alias("bridge"))
    near = cut.withColumn("next_id", F.lead("doc_id").over(Window.partitionBy("b").orderBy("doc_id")))
    return near.join(F.broadcast(bridge), "b").select("doc_id", F.coalesce("next_id", "bridge").alias("next_id"))


def fingerprint_edits(docs: DataFrame, *, id_col: str = "doc_id", text_col: str = "text", k: int = K, width: int = WIDTH) -> DataFrame:
    """Fingerprints of each text and of its edited text, and their likeness to each other and to the next text's.

    The edited text replaces the last quarter of the code points by as many of the first of the next document
    (ascending id, the first after the last).  A null text is empty.  Repeated ids: each row is judged, and
    the next document is the next greater id with its least text.  A null id has an empty next document;
    a table of one id is its own next.  Long texts are taken whole.  An empty table gives an empty result;
    other columns are not read, whatever their names.
    """
    # "xor 0" keeps the id a computed column on both sides of the chain; a bare column is renamed on one of
    # them, and then Spark does not see that both need the same exchange of the texts
    rows = docs.select(F.col(id_col).cast("long").bitwiseXOR(F.lit(0).cast("long")).alias("doc_id"), F.coalesce(text_col, F.lit("")).alias("text"))
    known = rows.filter("doc_id is not null")
    need = known.groupBy("doc_id").agg(F.max(F.floor(F.length("text") / 4)).alias("need"), F.count("*").alias("copies"))
    chain = _following(need.select("doc_id")).join(need.select("doc_id", "need"), "doc_id")
    wanted = chain.select(F.col("next_id").alias("doc_id"), F.col("doc_id").alias("for_id"), "need")
    repeated = need.filter("copies > 1").limit(1).count() > 0
    following = known.groupBy("doc_id").agg(F.min("text").alias("text")) if repeated else known
    heads = following.join(wanted, "doc_id")
    heads = sketch(heads, "text", "next_sketch", k=k, width=width).select(F.col("for_id").alias("doc_id"), F.expr("substring(text, 1, cast(need as int))").alias("head"), "next_sketch")
    # the same filter on both sides of the chain, so that the texts move once and that exchange is reused
    last_rows = rows.filter("doc_id is null").withColumn("head", F.lit("")).withColumn("next_sketch", F.array().cast("array<bigint>"))
    full = known.join(heads, "doc_id").select("doc_id", "text", "head", "next_sketch").union(last_rows).withColumn("n_chars", F.length("text").cast("long"))
    last = F.floor(F.col("n_chars") / 4).cast("int")
    edited = F.concat(F.expr("substring(text, 1, cast(n_chars - floor(n_chars / 4) as int))"), F.coalesce(F.substring("head", F.lit(1), last), F.lit("")))
    full = full.withColumn("edited", edited)
    full = sketch(sketch(full, "text", "own", k=k, width=width), "edited", "changed", k=k, width=width)
    return full.select(
        "doc_id", "n_chars", F.sha2("edited", 256).alias("edited_sha256"), as_text(F.col("own")).alias("fingerprint"), as_text(F.col("changed")).alias("edited_fingerprint"),
        resemblance(F.col("own"), F.col("changed"), k).alias("near_edited"),
        resemblance(F.col("own"), F.coalesce("next_sketch", F.array().cast("array<bigint>")), k).alias("near_next"),
        distinct_shingles(F.col("own"), k).alias("n_shingles_estimate"),
    )
