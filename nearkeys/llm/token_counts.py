"""Token counts of whole texts: rank-synchronous merging of ragged arrays of pre-tokens."""

from __future__ import annotations

import functools

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from nearkeys.llm.arrow import slices


@functools.cache
def _counter(name: str):
    if name.endswith(".model"):
        from nearkeys.llm.pieces import Pieces

        return Pieces(name).count
    from nearkeys.llm.bpe import ByteCounts, WordIds

    if "word" in name.rpartition("/")[2]:
        ids = WordIds(name)
        return lambda texts: [len(b) // 4 for b in ids(texts)]
    return ByteCounts(name)


def count_tokens(
    docs: DataFrame, *, id_col: str = "doc_id", text_col: str = "text", tokenizer: str = "byte_bpe_50k.json", limit: int = 512
) -> DataFrame:
    """``(doc_id, n_bytes, n_tokens, over_limit)`` per row, equal to the library's own count.

    Map-only.  A null text counts as empty (0 bytes, 0 tokens); repeated rows give repeated rows; null
    ids stay null; an empty table gives an empty result; other columns are not read.  ``tokenizer`` is a
    name of the public set or a path that every executor can open.
    """

    def run(batches):
        count = _counter(tokenizer)
        for batch in batches:
            for part in slices(batch, "text"):
                n = count(part.column("text").to_pylist())
                yield pa.RecordBatch.from_arrays([part.column("id"), pa.array(n, pa.int64())], ["id", "n_tokens"])

    # the byte length goes with the id so that Python returns two longs a row
    rows = docs.select(
        F.struct(F.col(id_col).alias("doc_id"), F.octet_length(F.coalesce(F.col(text_col), F.lit(""))).cast("long").alias("n_bytes")).alias("id"),
        F.col(text_col).alias("text"),
    )
    kind = rows.schema["id"].dataType.simpleString()
    out = rows.mapInArrow(run, f"id {kind}, n_tokens long")
    return out.select("id.doc_id", "id.n_bytes", "n_tokens", (F.col("n_tokens") > limit).alias("over_limit"))
