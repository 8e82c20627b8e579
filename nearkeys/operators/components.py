"""Connected components of a link table, by alternating star contractions.

Every step is a DataFrame plan: a minimum per node (partial sums before the shuffle, so a hub with
a third of all links costs one row per task) and an equi-join that adaptive execution may split.
Only two numbers per round reach the driver: the row count and a checksum of the links.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from nearkeys import scratch


def _state(links: DataFrame) -> tuple:
    row = links.agg(
        F.count("*").alias("n"),
        F.coalesce(F.sum(F.xxhash64("u", "v").cast("decimal(38,0)")), F.lit(0)).alias("s"),
    ).first()
    return row["n"], row["s"]


def _both_ways(links: DataFrame) -> DataFrame:
    return links.select("u", "v").union(links.select(F.col("v").alias("u"), F.col("u").alias("v")))


def _large_star(links: DataFrame) -> DataFrame:
    sym = _both_ways(links)
    least = sym.groupBy("u").agg(F.min("v").alias("m")).select("u", F.least("u", "m").alias("m"))
    return (
        sym.join(least, "u").filter(F.col("v") > F.col("u")).select(F.col("v").alias("u"), F.col("m").alias("v"))
        .filter("u <> v").distinct()
    )


def _small_star(links: DataFrame) -> DataFrame:
    down = links.select(F.greatest("u", "v").alias("u"), F.least("u", "v").alias("v"))
    least = down.groupBy("u").agg(F.min("v").alias("m"))
    moved = down.join(least, "u").select(F.col("v").alias("u"), F.col("m").alias("v"))
    kept = least.select("u", F.col("m").alias("v"))
    return moved.union(kept).filter("u <> v").distinct()


def connected_components(links: DataFrame, a: str = "a", b: str = "b", *, max_rounds: int = 40) -> DataFrame:
    """``(id, component)`` for every id that occurs in a link; ``component`` is the least id reachable.

    Self links, repeated links and links in both directions are harmless; rows with a null end are
    no links.  An empty table gives an empty result.  Raises if ``max_rounds`` do not suffice (a path
    of n nodes needs about log n rounds), so a result is never cut short.
    """
    now = links.select(F.col(a).cast("long").alias("u"), F.col(b).cast("long").alias("v"))
    now = scratch.table(now.filter("u is not null and v is not null and u <> v").distinct(), "links")
    state = _state(now)
    for _ in range(max_rounds):
        if state[0] == 0:
            break
        new = scratch.table(_small_star(_large_star(now)), "stars")
        scratch.drop(now)
        now, old, state = new, state, _state(new)
        if state == old:
            break
    else:
        raise RuntimeError(f"components not settled after {max_rounds} rounds")
    leaves = now.select(F.col("u").alias("id"), F.col("v").alias("component"))
    roots = now.select(F.col("v").alias("id"), F.col("v").alias("component")).distinct()
    return leaves.union(roots)
