"""Column expressions on positions, words and sizes; all stay inside generated code."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

Expr = Column | str


def col(c: Expr) -> Column:
    return F.col(c) if isinstance(c, str) else c


def quotient(x: Expr, ell: int) -> Column:
    return F.shiftright(col(x), ell)


def remainder(x: Expr, ell: int) -> Column:
    return col(x).bitwiseAND(F.lit((1 << ell) - 1))


def word_of(x: Expr) -> Column:
    return F.shiftright(col(x), 6)


def bit_of(x: Expr) -> Column:
    """The word with only the bit of position x."""
    return F.call_function("shiftleft", F.lit(1).cast("long"), col(x).bitwiseAND(F.lit(63)).cast("int"))


def low_mask(k: Expr) -> Column:
    """A word with its lowest k bits set, 0 <= k <= 63; arithmetic on 2^63 would overflow."""
    return F.bitwise_not(F.call_function("shiftleft", F.lit(-1).cast("long"), col(k).cast("int")))


def rank_in_word(bits: Expr, k: Expr) -> Column:
    """Ones among the lowest k bits."""
    return F.bit_count(col(bits).bitwiseAND(low_mask(k))).cast("long")


def bit_in_word(bits: Expr, k: Expr) -> Column:
    return F.getbit(col(bits), col(k).cast("int")) == 1


def select_in_word(bits: Expr, k: Expr) -> Column:
    """Place of the k-th one of a word, from 0; null if it has fewer."""
    places = F.filter(F.sequence(F.lit(0), F.lit(63)), lambda i: F.getbit(col(bits), i) == 1)
    return F.try_element_at(places, (col(k) + 1).cast("int")).cast("long")


def unary_pos(i: Expr, q: Expr) -> Column:
    """Where the i-th member of bucket q has its zero in the unary upper part."""
    return col(i) + col(q)


def ef_bits(m: Expr, n: Expr, ell: Expr) -> Column:
    m, n, ell = col(m), col(n), col(ell)
    return n * (ell + 1) + F.floor((m - 1) / F.pow(F.lit(2.0), ell)) + 1


def zs_bits(m: Expr, filled: Expr, ell: Expr) -> Column:
    two = F.pow(F.lit(2.0), col(ell))
    return (F.ceil(col(m) / two) + F.when(col(ell) == 0, 0).otherwise(col(filled) * two)).cast("long")


def pu_bits(m: Expr, n: Expr, filled: Expr, ell: Expr, sample: Expr) -> Column:
    lg = F.ceil(F.log2(F.greatest(F.lit(2), col(n))))
    return (col(n) * col(ell) + F.ceil(col(m) / F.pow(F.lit(2.0), col(ell))) + col(filled) * col(ell) + F.ceil(col(filled) / col(sample)) * lg).cast("long")


def contains_pattern(text: Expr, p: str) -> Column:
    return F.contains(col(text), F.lit(p))


def count_occurrences(text: Expr, p: str) -> Column:
    """Overlapping occurrences of a fixed pattern, by scanning; 0 for null and for texts shorter than it."""
    n, t = len(p), col(text)
    places = F.filter(F.sequence(F.lit(1), F.greatest(F.lit(1), F.length(t) - n + 1)), lambda i: F.substr(t, i, F.lit(n)) == F.lit(p))
    return F.when(F.coalesce(F.length(t), F.lit(0)) < n, F.lit(0)).otherwise(F.size(places)).cast("long")
