"""Similarity F of two pages and its bounds, as column expressions."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import Column, functions as F

from .text import _c

#: Guard against the last bit of a quotient; a similarity equal to tau counts as similar.
TOLERANCE = 1e-12


def overlap(a: Column | str, b: Column | str) -> Column:
    return F.size(F.array_intersect(_c(a), _c(b)))


def jaccard_of(shared: Column | str, na: Column | str, nb: Column | str) -> Column:
    """Jaccard from the shared count and both set sizes; null when both sets are empty."""
    s = _c(shared)
    union = _c(na) + _c(nb) - s
    return F.when(union > 0, s / union)


def jaccard(a: Column | str, b: Column | str) -> Column:
    """Jaccard of two shingle sets; null when both are empty."""
    return jaccard_of(overlap(a, b), F.size(_c(a)), F.size(_c(b)))


def is_dup(a: Column | str, b: Column | str, tau: float) -> Column:
    """F: similar at tau or above; never for empty pages."""
    return F.coalesce(jaccard(a, b) >= tau - TOLERANCE, F.lit(False))


@dataclass(frozen=True)
class Similarity:
    """The pair test F as a value: a score over columns of two signatures, similar at the threshold or above.

    A score may not exceed the Jaccard similarity of the shingle sets, by which candidates are found.
    """

    name: str
    columns: tuple[str, ...]
    score: Callable[[Column, Column], Column]

    def similar(self, a: Column, b: Column, tau: float) -> Column:
        return F.coalesce(self.score(a, b) >= tau - TOLERANCE, F.lit(False))


JACCARD = Similarity("jaccard", ("shingles",), lambda a, b: jaccard(a["shingles"], b["shingles"]))


def agreeing(length_ratio: float = 0.9, part_ratio: float = 0.7) -> Similarity:
    """Several heuristics that must agree: Jaccard counts only where lengths, and all sub-lengths, are alike."""

    def alike(x: Column, y: Column, ratio: float) -> Column:
        return F.least(x, y) >= ratio * F.greatest(x, y) - TOLERANCE

    def score(a: Column, b: Column) -> Column:
        parts = F.forall(F.arrays_zip(a["len_vec"].alias("x"), b["len_vec"].alias("y")), lambda p: alike(p["x"], p["y"], part_ratio))
        both = alike(a["len"], b["len"], length_ratio) & parts
        value = jaccard(a["shingles"], b["shingles"])
        return F.when(both, value).when(value.isNotNull(), F.lit(0.0))

    return Similarity(f"jaccard, lengths within {length_ratio}, parts within {part_ratio}", ("shingles", "len", "len_vec"), score)


def size_ratio_ok(na: Column | str, nb: Column | str, tau: float) -> Column:
    """Necessary for Jaccard >= tau: the smaller set has tau of the larger one's size."""
    return F.least(_c(na), _c(nb)) >= tau * F.greatest(_c(na), _c(nb)) - TOLERANCE


def simhash64(values: Column | str, bits: int = 64) -> Column:
    """Sign-bit fingerprint of an array of 64-bit hashes: each bit by majority."""
    v = _c(values)

    def bit(x: Column, i: int) -> Column:
        return F.shiftrightunsigned(x, i).bitwiseAND(F.lit(1)).cast("int")

    def ones(i: int) -> Column:
        return F.aggregate(v, F.lit(0), lambda acc, x: acc + bit(x, i))

    return majority_bits([ones(i) for i in range(bits)], F.size(v))


def majority_bits(ones: list[Column], n: Column) -> Column:
    """A long whose bit i is set where more than half of n had it."""
    out = F.lit(0).cast("long")
    for i, count in enumerate(ones):
        out = out.bitwiseOR(F.when(2 * count > n, F.lit(1 << i if i < 63 else -(1 << 63)).cast("long")).otherwise(F.lit(0).cast("long")))
    return out


def hamming(a: Column | str, b: Column | str) -> Column:
    return F.bit_count(_c(a).bitwiseXOR(_c(b)))


def minhash(values: Column | str, num_hashes: int, seed: int = 1) -> Column:
    """Min-hash sketch: for each seed the least rehash of the set."""
    v = _c(values)

    def rehash(s: int):
        return lambda x: F.xxhash64(x, F.lit(seed * 1_000_003 + s))

    return F.array(*(F.array_min(F.transform(v, rehash(s))) for s in range(num_hashes)))


def combined(rules: list[Column], mode: str = "all") -> Column:
    """Several heuristics as one predicate: all, any, or a majority vote of the rules."""
    if not rules:
        raise ValueError("no rules")
    flags = [F.coalesce(r, F.lit(False)) for r in rules]
    if mode == "vote":
        return 2 * sum((f.cast("int") for f in flags), F.lit(0)) > len(flags)
    out = flags[0]
    for f in flags[1:]:
        out = out & f if mode == "all" else out | f
    if mode not in ("all", "any"):
        raise ValueError(f"unknown mode {mode}")
    return out
