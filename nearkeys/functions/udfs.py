"""Functions for SQL users: table functions for probes, and Arrow twins of built-in expressions."""

from __future__ import annotations

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import SparkSession
from pyspark.sql import types as T
from pyspark.sql.functions import arrow_udf, pandas_udf, udtf

from nearkeys.functions.bits import parts, signed


@pandas_udf(T.IntegerType())
def hamming_pandas(a: pd.Series, b: pd.Series) -> pd.Series:
    """Distance of two keys; a cross-check of the built-in expression."""
    x = np.bitwise_count(a.to_numpy(np.int64).view(np.uint64) ^ b.to_numpy(np.int64).view(np.uint64))
    return pd.Series(x.astype(np.int32))


@arrow_udf(T.IntegerType())
def hamming_arrow(a: pa.Array, b: pa.Array) -> pa.Array:
    x, y = (v.to_numpy(zero_copy_only=False).astype(np.int64).view(np.uint64) for v in (a, b))
    return pa.array(np.bitwise_count(x ^ y).astype(np.int32))


@pandas_udf(T.LongType())
def simhash_agg(h: pd.Series) -> int:
    """SimHash of feature hashes as a grouped aggregate."""
    x = h.to_numpy(np.int64).view(np.uint64)
    counts = ((x[:, None] >> np.arange(64, dtype=np.uint64)) & np.uint64(1)).sum(axis=0).astype(np.int64)
    key = sum(1 << i for i in range(64) if 2 * counts[i] > len(x))
    return signed(int(key))


@udtf(returnType=T.StructType([T.StructField("part", T.IntegerType()), T.StructField("config", T.LongType()), T.StructField("spent", T.IntegerType())]))
class HammingProbes:
    """Lookups of a key: ``SELECT * FROM hamming_probes(key, k, variant)``."""

    def eval(self, qkey: int, k: int, variant: str):
        if qkey is None:
            return
        q = qkey & (2**64 - 1)
        for p in parts(64, k, variant):
            config = at = 0
            for s, n in p.segments:
                config |= ((q >> s) & ((1 << n) - 1)) << at
                at += n
            for f in p.flips():
                yield p.number, signed(config ^ f), f.bit_count()


def register(spark: SparkSession) -> None:
    """Make the functions callable from SQL."""
    spark.udf.register("hamming_pandas", hamming_pandas)
    spark.udf.register("hamming_arrow", hamming_arrow)
    spark.udf.register("simhash_agg", simhash_agg)
    spark.udtf.register("hamming_probes", HammingProbes)
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION hamming(a BIGINT, b BIGINT) RETURNS INT RETURN bit_count(a ^ b)")
