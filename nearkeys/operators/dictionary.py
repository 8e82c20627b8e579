"""Dictionaries of distinct keys, their owners, and query sets drawn from them."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from nearkeys.functions.bits import literal, ones


def owners(sketches: DataFrame, source: str) -> DataFrame:
    """Which objects have which key: ``(object_id, source, key, empty)``; null keys are dropped."""
    return sketches.filter("key is not null").select("object_id", F.lit(source).alias("source"), "key", "empty")


def dictionary(sketches: DataFrame, *, m: int = 64, keep_empty: bool = False) -> DataFrame:
    """Distinct keys ``(key_id, key)`` of m bits; the id is the key.  Empty objects are left out by default."""
    rows = sketches if keep_empty or "empty" not in sketches.columns else sketches.filter(~F.col("empty"))
    key = F.col("key") if m == 64 else F.col("key").bitwiseAND(literal(ones(m)))
    return rows.filter("key is not null").select(key.alias("key")).distinct().select(F.col("key").alias("key_id"), "key")


def digest(key: str = "key") -> Column:
    """A 32-bit number from the key's MD5, for samples that every engine can redo."""
    return F.conv(F.substring(F.md5(F.col(key).cast("string").cast("binary")), 1, 8), 16, 10).cast("long")


def query_set(keys: DataFrame, *, one_in: int = 10) -> DataFrame:
    """Queries ``(query_id, qkey, kind)``: a hash sample, half ``heldout`` and half ``member``."""
    d = digest()
    picked = keys.filter(d % one_in == 0)
    kind = F.when(F.floor(d / one_in) % 2 == 0, "heldout").otherwise("member")
    return picked.select(F.col("key_id").alias("query_id"), F.col("key").alias("qkey"), kind.alias("kind"))


def without_heldout(keys: DataFrame, *, one_in: int = 10) -> DataFrame:
    """The dictionary that such queries meet: held-out keys are gone before any index is built."""
    d = digest()
    return keys.filter(~((d % one_in == 0) & (F.floor(d / one_in) % 2 == 0)))


def perturbed_queries(keys: DataFrame, k: int, *, m: int = 64, one_in: int = 10) -> DataFrame:
    """Member queries with 0 to k planted bit flips: ``(query_id, qkey, kind, flips)``; the flips are distinct bits."""
    base = query_set(keys, one_in=one_in).filter("kind = 'member'")
    each = base.select("query_id", "qkey", F.explode(F.sequence(F.lit(0), F.lit(k))).alias("flips"))
    offset = F.col("query_id").cast("string")
    start = F.conv(F.substring(F.md5(F.concat(offset, F.lit(":"), F.col("flips").cast("string")).cast("binary")), 1, 6), 16, 10).cast("long") % m
    step = F.expr(f"aggregate(sequence(1, greatest(flips, 1)), 0L, (s, j) -> s | shiftleft(1L, cast((start + 7 * (j - 1)) % {m} as int)))")
    each = each.withColumn("start", start).withColumn("mask", F.when(F.col("flips") == 0, F.lit(0)).otherwise(step))
    return each.select(F.concat_ws(":", "query_id", "flips").alias("query"), "query_id", F.col("qkey").bitwiseXOR(F.col("mask")).alias("qkey"), "flips")
