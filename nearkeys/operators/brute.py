"""Exhaustive scan: every query against every key, the ground truth of all methods."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from nearkeys.functions.bits import hamming

MAX_QUERIES = 1_000_000


def search(keys: DataFrame, queries: DataFrame, *, k: int) -> DataFrame:
    """``(query_id, key_id, key, dist)`` with distance <= k, by a nested loop over broadcast queries.

    The broadcast side is the query batch, whose length is checked; longer batches must be split.
    """
    n = queries.limit(MAX_QUERIES + 1).count()
    if n > MAX_QUERIES:
        raise ValueError(f"over {MAX_QUERIES} queries; search in batches")
    dist = hamming("key", "qkey")
    rows = keys.select("key_id", "key").join(F.broadcast(queries.select("query_id", "qkey")), dist <= k)
    return rows.select("query_id", "key_id", "key", dist.alias("dist"))
