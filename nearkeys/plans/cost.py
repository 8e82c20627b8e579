"""Cost model: indexes, lookups and expected candidates of each method over n uniform keys; space."""

from __future__ import annotations

import math

from nearkeys.functions.bits import BlockLayout, parts


def num_indexes(k: int, variant: str, *, b: int | None = None, r: int = 1) -> int:
    if variant == "exact_block":
        return k + 1
    if variant == "block_subset":
        return math.comb(b or k + 2, k)
    return k // ((1 if variant == "one_error" else r) + 1) + 1


def num_lookups(m: int, k: int, variant: str, *, b: int | None = None, r: int = 1) -> int:
    """Exact lookups per query over all indexes."""
    return sum(len(p.flips()) if p.errors > 1 else 1 + p.errors * p.length for p in parts(m, k, variant, b=b, r=r))


def expected_candidates(n: float, m: int, k: int, variant: str, *, b: int | None = None) -> float:
    """Keys checked per query, summed over the indexes, if keys are uniform."""
    if variant == "exact_block":
        return (k + 1) * n / 2 ** (m / (k + 1))
    if variant == "block_subset":
        b = b or k + 2
        return math.comb(b, k) * n / 2 ** ((m / b) * (b - k))
    if variant == "one_error":
        blocks = k // 2 + 1
        return (m + blocks) * n / 2 ** (m / blocks)
    raise ValueError(variant)


def space_factor(n: float, m: int, k: int, *, layout: str = "split_xor", directory: str = "unary_select", variant: str = "one_error") -> float:
    """Modelled index bits over key bits: entries without their block, and the directory."""
    b = num_indexes(k, variant)
    total = 0.0
    for _, length in BlockLayout.even(m, b).blocks:
        entry = m if layout == "aligned64" else m - length
        if directory == "binary_search":
            extra = length if layout != "aligned64" else 0
        elif directory == "unary_select":
            extra = (2.0**length + n) / n
        elif directory == "table":
            extra = 2.0**length * math.ceil(math.log2(n)) / n
        else:
            extra = math.log2((2.0**length + n) / n) + 2
        total += (entry + extra) / m
    return total
