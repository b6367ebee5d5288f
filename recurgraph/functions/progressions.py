"""Arithmetic progressions inside a set of timestamps."""

from __future__ import annotations

from collections.abc import Iterator


def longest_progression(ts) -> int:
    """Length of the longest exact progression (0 for none, 1 for a single timestamp)."""
    ts = sorted(set(ts))
    if len(ts) < 2:
        return len(ts)
    best: dict[tuple[int, int], int] = {}
    for i, b in enumerate(ts):
        for a in ts[:i]:
            best[b, b - a] = best.get((a, b - a), 1) + 1
    return max(best.values())


def exact_progressions(ts, sigma: int) -> Iterator[tuple[int, ...]]:
    """All progressions of exactly ``sigma`` timestamps."""
    have = set(ts)
    ordered = sorted(have)
    for a in ordered:
        for b in ordered:
            step = b - a
            if step > 0 and all(a + i * step in have for i in range(sigma)):
                yield tuple(a + i * step for i in range(sigma))


def loose_progressions(ts, sigma: int, tolerance: float) -> Iterator[tuple[int, ...]]:
    """Sequences whose gaps differ by at most ``tolerance`` times their mean."""
    ordered = sorted(set(ts))

    def grow(seq: list[int], at: int, low: int, high: int):
        if len(seq) == sigma:
            mean = (seq[-1] - seq[0]) / (sigma - 1)
            if high - low <= tolerance * mean + 1e-12:
                yield tuple(seq)
            return
        for i in range(at, len(ordered)):
            gap = ordered[i] - seq[-1]
            lo, hi = min(low, gap), max(high, gap)
            # the mean gap is at most the largest, so this drops nothing valid
            if gap > low and hi - lo > tolerance * hi + 1e-12:
                break
            if hi - lo <= tolerance * hi + 1e-12:
                yield from grow([*seq, ordered[i]], i + 1, lo, hi)

    for i, a in enumerate(ordered):
        for j in range(i + 1, len(ordered)):
            gap = ordered[j] - a
            if sigma == 2:
                yield (a, ordered[j])
            else:
                yield from grow([a, ordered[j]], j + 1, gap, gap)


def has_progression(ts, sigma: int = 3) -> bool:
    return longest_progression(ts) >= sigma


def has_loose_progression(ts, sigma: int = 3, tolerance: float = 0.1) -> bool:
    return next(loose_progressions(ts, sigma, tolerance), None) is not None
