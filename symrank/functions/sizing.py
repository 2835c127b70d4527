"""Widths, sizes and overheads of the compressed bitvectors, as plain functions of (universe m, ones n)."""

from __future__ import annotations

import math

RULES = ("q144", "qfloor", "qfloor1", "balanced")


def word_bits(m: int) -> int:
    """Bits of a position below m."""
    return max(0, (m - 1).bit_length())


def quotient_bits(n: int, rule: str) -> int:
    if rule == "q144":
        return max(0, math.ceil(math.log2(1.44 * n)))
    return n.bit_length() - 1 + (rule == "qfloor1")


def width(m: int, n: int, rule: str | int, least: int = 1) -> int:
    """Remainder bits under a rule; clamped to [least, bits of the universe]."""
    if isinstance(rule, int):
        ell = rule
    elif rule not in RULES:
        raise ValueError(f"unknown width rule {rule!r}")
    elif n <= 0:
        ell = least
    elif rule == "balanced":
        ell = round(math.log2(m * math.log(2) / n))
    else:
        ell = word_bits(m) - quotient_bits(n, rule)
    return max(least, min(ell, max(least, word_bits(m))))


def lg_binomial(m: int, n: int) -> float:
    """Bits that any representation of n ones among m places needs at least."""
    if n <= 0 or n >= m:
        return 0.0
    return (math.lgamma(m + 1) - math.lgamma(n + 1) - math.lgamma(m - n + 1)) / math.log(2)


def buckets(m: int, ell: int) -> int:
    return -(-m // (1 << ell))


def ef_bits(m: int, n: int, ell: int, trim: bool) -> int:
    """Remainders, and the unary bucket sizes over all possible buckets or over those up to the last possible position."""
    upper = n + (buckets(m, ell) if trim else 1 << max(0, word_bits(m) - ell))
    return n * ell + upper


def zs_bits(m: int, ell: int, filled: int) -> int:
    """A bit for each bucket, and a bitmap for each bucket that isn't empty; at width 0 the bits are the vector itself."""
    return buckets(m, ell) + ((filled << ell) if ell else 0)


def pu_sample(n: int, ell: int) -> int:
    """Every how many sizes a running sum is stored."""
    return max(1, math.ceil(math.log2(max(2, n)) / max(1, ell)))


def pu_bits(m: int, n: int, ell: int, filled: int, sample: int | None = None) -> int:
    k = sample or pu_sample(n, ell)
    return n * ell + buckets(m, ell) + filled * ell + -(-filled // k) * math.ceil(math.log2(max(2, n)))


def overhead(m: int, n: int, bits: float) -> float:
    """Bits per one beyond the information-theoretic minimum."""
    return (bits - lg_binomial(m, n)) / n if n else 0.0


def ef_options(m: int, n: int) -> list[tuple[str, bool, int, float]]:
    """(rule, trimmed?, width, overhead) of the four combinations that are compared."""
    out = []
    for rule, trim in (("q144", False), ("qfloor1", False), ("qfloor1", True), ("balanced", True)):
        ell = width(m, n, rule)
        out.append((rule, trim, ell, overhead(m, n, ef_bits(m, n, ell, trim))))
    return out


def zs_width_worst(sigma: int) -> int:
    """2^width near the square root of the alphabet size."""
    return max(0, round(math.log2(max(1, sigma)) / 2))


def zs_width_clustered(sigma: int) -> int:
    return max(0, math.ceil(math.log2(max(1, sigma))))


def zs_width_runs(m: int, runs: int) -> int:
    """2^width near the square root of m over twice the runs of ones."""
    return max(0, round(math.log2(max(1.0, m / (2 * max(1, runs)))) / 2))


def probe_of(ell: int) -> str:
    """In-bucket search by width: short buckets linearly, byte-wide ones in two levels, others by bisection."""
    return "linear" if ell <= 3 else "two_level" if ell <= 8 else "binary"


def dense_from(ell: int) -> int:
    """Remainders from which a bucket is smaller as a bitmap."""
    return -(-(1 << ell) // max(1, ell))
