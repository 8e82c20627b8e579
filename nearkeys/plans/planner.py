"""Choice of method by distance, dictionary size and, where given, the measured histogram of configurations."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from nearkeys.functions.bits import parts
from nearkeys.operators import brute, multiindex, packed
from nearkeys.operators.kernels import default_tau
from nearkeys.plans import cost


#: Keys on which groups are measured, about.
SAMPLE_KEYS = 10_000_000


@dataclass(frozen=True)
class Choice:
    """A method and the options that select it."""

    engine: str
    variant: str
    prune: str | None
    layout: str
    tau: int | None = None


def group_size(keys: DataFrame, *, m: int, k: int, variant: str = "one_error", one_in: int = 1) -> float:
    """Keys in the configuration of an average key: sum of squared counts over n, on a hash sample scaled up."""
    sample = keys.filter(F.pmod(F.xxhash64("key"), F.lit(one_in)) == 0) if one_in > 1 else keys
    rows = multiindex.postings(sample, parts(m, k, variant)).groupBy("part", "config").count()
    got = rows.agg((F.sum(F.col("count") * F.col("count")) / F.sum("count")).alias("mean")).first()["mean"] or 0.0
    return float(got) * one_in


def choose(n: int, m: int, k: int, *, mean_group: float | None = None) -> Choice:
    """Compact layout without clusters up to k = 3; beyond it, bounded clusters where groups are large, else weight clusters.

    ``mean_group`` is the measured group size; without it uniform keys are assumed, which understates it.
    """
    if k >= m:
        return Choice("brute", "", None, "aligned64")
    if k <= 3:
        return Choice("packed", "one_error", None, "split_xor")
    tau = default_tau(k)
    blocks = k // 2 + 1
    size = mean_group if mean_group is not None else n / 2 ** (m / blocks)
    return Choice("packed", "one_error", "bounded" if size > 4 * tau else "weight", "split_xor", tau)


def search(keys: DataFrame, queries: DataFrame, *, k: int, m: int = 64) -> DataFrame:
    """Answers by the method that :func:`choose` picks."""
    n = keys.count()
    pick = choose(n, m, k, mean_group=group_size(keys, m=m, k=k, one_in=max(1, n // SAMPLE_KEYS)) if 3 < k < m else None)
    if pick.engine == "brute":
        return brute.search(keys, queries, k=k)
    return packed.search(keys, queries, k=k, m=m, variant=pick.variant, prune=pick.prune, layout=pick.layout, tau=pick.tau)


def table(n: float, m: int = 64, ks: range = range(2, 10)) -> list[tuple]:
    """Rows (k, variant, indexes, lookups, candidates) of the analytic model."""
    rows = []
    for k in ks:
        for variant in ("exact_block", "block_subset", "one_error"):
            rows.append((k, variant, cost.num_indexes(k, variant), cost.num_lookups(m, k, variant), round(cost.expected_candidates(n, m, k, variant), 6)))
    return rows


def join_nodes(df: DataFrame) -> list[str]:
    """Names of join operators in a physical plan, to show that no nested loop or product is left."""
    import re

    text = df._jdf.queryExecution().executedPlan().toString()
    return re.findall(r"\b(\w*(?:Join|CartesianProduct))\b", text)
