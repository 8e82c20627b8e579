"""Words of m <= 64 bits as columns: distances, blocks, gathered configurations, probe masks."""

from __future__ import annotations

import itertools
from dataclasses import dataclass

from pyspark.sql import Column
from pyspark.sql import functions as F


def signed(value: int) -> int:
    """The 64-bit pattern of ``value`` as a Spark long."""
    value &= 2**64 - 1
    return value - 2**64 if value >> 63 else value


def ones(length: int) -> int:
    return (1 << length) - 1


def literal(value: int) -> Column:
    return F.lit(signed(value)).cast("long")


def hamming(a: Column | str, b: Column | str) -> Column:
    """Number of differing bits; null if either is null."""
    a, b = (F.col(x) if isinstance(x, str) else x for x in (a, b))
    return F.bit_count(a.bitwiseXOR(b))


def hamming_words(a: Column | str, b: Column | str) -> Column:
    """Distance of keys wider than 64 bits, given as arrays of longs of one length."""
    parts = F.zip_with(a, b, lambda x, y: F.bit_count(x.bitwiseXOR(y)))
    return F.aggregate(parts, F.lit(0), lambda s, v: s + v)


def block(key: Column, shift: int, length: int) -> Column:
    """The block of ``length`` bits that starts at bit ``shift``."""
    if length >= 64:
        return key
    moved = F.shiftrightunsigned(key, shift) if shift else key
    return moved.bitwiseAND(literal(ones(length)))


def gather(key: Column, segments: tuple[tuple[int, int], ...]) -> Column:
    """Blocks side by side in one word, the first lowest."""
    out, at = None, 0
    for shift, length in segments:
        piece = block(key, shift, length)
        piece = F.shiftleft(piece, at) if at else piece
        out = piece if out is None else out.bitwiseOR(piece)
        at += length
    return out


@dataclass(frozen=True)
class BlockLayout:
    """Cuts of an m-bit key; block i is bits ``cuts[i]`` to ``cuts[i + 1]``."""

    cuts: tuple[int, ...]

    @classmethod
    def even(cls, m: int, b: int) -> BlockLayout:
        if not 1 <= b <= m <= 64:
            raise ValueError("need 1 <= blocks <= bits <= 64")
        return cls(tuple(m * i // b for i in range(b + 1)))

    @classmethod
    def custom(cls, lengths: list[int]) -> BlockLayout:
        if not lengths or min(lengths) < 1 or sum(lengths) > 64:
            raise ValueError("block lengths must be positive and sum to 64 at most")
        return cls(tuple(itertools.accumulate(lengths, initial=0)))

    @property
    def bits(self) -> int:
        return self.cuts[-1]

    @property
    def blocks(self) -> tuple[tuple[int, int], ...]:
        return tuple((a, b - a) for a, b in zip(self.cuts, self.cuts[1:]))

    def subsets(self, size: int) -> list[tuple[tuple[int, int], ...]]:
        """All choices of ``size`` blocks, in lexicographic order."""
        return list(itertools.combinations(self.blocks, size))


@dataclass(frozen=True)
class Part:
    """One index: the blocks it is sorted by and the errors its lookup admits there."""

    number: int
    segments: tuple[tuple[int, int], ...]
    errors: int

    @property
    def length(self) -> int:
        return sum(n for _, n in self.segments)

    @property
    def mask(self) -> int:
        return sum(ones(n) << s for s, n in self.segments)

    def config(self, key: Column) -> Column:
        return gather(key, self.segments)

    def rest_segments(self, m: int) -> tuple[tuple[int, int], ...]:
        """The bits outside the blocks, lowest first."""
        out, at = [], 0
        for s, n in sorted(self.segments):
            if s > at:
                out.append((at, s - at))
            at = s + n
        return tuple(out + ([(at, m - at)] if at < m else []))

    def rest(self, key: Column, m: int) -> Column:
        segments = self.rest_segments(m)
        return gather(key, segments) if segments else F.lit(0).cast("long")

    def flips(self) -> list[int]:
        """Masks over a configuration with at most ``errors`` bits, fewest first."""
        return [sum(1 << i for i in c) for e in range(self.errors + 1) for c in itertools.combinations(range(self.length), e)]


def parts(m: int, k: int, variant: str, *, b: int | None = None, r: int | None = None) -> list[Part]:
    """The indexes of a variant for distance k.

    exact_block: k+1 blocks matched exactly.  block_subset: every choice of b-k of b blocks, matched
    exactly.  one_error and r_error: floor(k/(r+1))+1 blocks matched within r errors.
    """
    if k < 0 or k >= m:
        raise ValueError("need 0 <= k < m")
    if variant == "exact_block":
        return [Part(i, (x,), 0) for i, x in enumerate(BlockLayout.even(m, k + 1).blocks)]
    if variant == "block_subset":
        b = b or k + 2
        if b <= k:
            raise ValueError("need more blocks than errors")
        return [Part(i, x, 0) for i, x in enumerate(BlockLayout.even(m, b).subsets(b - k))]
    if variant in ("one_error", "r_error"):
        r = min(k, 1 if variant == "one_error" else 2 if r is None else r)
        return [Part(i, (x,), r) for i, x in enumerate(BlockLayout.even(m, k // (r + 1) + 1).blocks)]
    raise ValueError(f"unknown variant {variant}")
