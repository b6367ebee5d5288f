"""Series algebra as Catalyst expressions.

A series is a sorted array of its active timestamps, counted from 1.
"""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F


def series_count(s: Column) -> Column:
    """Number of active timestamps."""
    return F.size(s)


def series_prefix(s: Column, n: int | Column) -> Column:
    """The first n active timestamps."""
    return F.slice(s, 1, n)


def series_or(a: Column, b: Column) -> Column:
    """Timestamps active in either."""
    return F.array_sort(F.array_union(a, b))


def series_includes(small: Column, large: Column) -> Column:
    """True where every active timestamp of the first is active in the second."""
    return F.size(F.array_except(small, large)) == 0


def series_jaccard(a: Column, b: Column) -> Column:
    """Shared over all active timestamps; two silent series have 0."""
    union = F.size(F.array_union(a, b))
    return F.when(union > 0, F.size(F.array_intersect(a, b)) / union).otherwise(0.0)


def series_similar(a: Column, b: Column, eps: float) -> Column:
    return series_jaccard(a, b) >= eps


def series_text(s: Column, length: int | Column) -> Column:
    """A string of 0 and 1."""
    n = F.lit(length) if isinstance(length, int) else length
    return F.array_join(F.transform(F.sequence(F.lit(1), n), lambda t: F.when(F.array_contains(s, t.cast("int")), "1").otherwise("0")), "")


def series_of_text(text: Column) -> Column:
    """The inverse of ``series_text``."""
    at = F.sequence(F.lit(1), F.length(text))
    return F.when(F.length(text) == 0, F.array().cast("array<int>")).otherwise(F.filter(at, lambda t: F.substring(text, t, F.lit(1)) == "1"))


def series_words(s: Column, length: int) -> Column:
    """64-bit words, the first timestamp in the lowest bit of the first word."""
    def word(i: int) -> Column:
        mine = F.filter(s, lambda t: ((t - 1) >= 64 * i) & ((t - 1) < 64 * (i + 1)))
        return F.aggregate(mine, F.lit(0).cast("long"), lambda a, t: a.bitwiseOR(F.call_function("shiftleft", F.lit(1).cast("long"), (t - 1 - 64 * i).cast("int"))))

    return F.array(*[word(i) for i in range(-(-length // 64))])


def words_or(a: Column, b: Column) -> Column:
    return F.zip_with(a, b, lambda x, y: x.bitwiseOR(y))


def words_and(a: Column, b: Column) -> Column:
    return F.zip_with(a, b, lambda x, y: x.bitwiseAND(y))


def words_count(a: Column) -> Column:
    return F.aggregate(F.transform(a, F.bit_count), F.lit(0), lambda x, y: x + y)


def periodogram_at(s: Column, length: int, cycles: Column) -> Column:
    """Spectral power at so many cycles per series, as cosine and sine sums."""
    turn = lambda t: 2 * F.pi() * cycles * t / F.lit(length)
    total = lambda f: F.aggregate(F.transform(s, lambda t: f(turn(t))), F.lit(0.0), lambda a, x: a + x)
    return F.pow(total(F.cos), 2) + F.pow(total(F.sin), 2)


def autocorrelation_at(s: Column, length: int, lag: Column) -> Column:
    """Active timestamps whose circular shift by ``lag`` is active."""
    return F.size(F.filter(s, lambda t: F.array_contains(s, (F.pmod(t - 1 + lag, F.lit(length)) + 1).cast("int"))))
