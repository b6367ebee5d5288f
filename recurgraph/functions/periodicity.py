"""Periods, recurring runs and objectives of a series, for use inside workers.

The functions are pure and memoised: searches meet the same series again and again.
"""

from __future__ import annotations

import math
from functools import lru_cache

Series = tuple[int, ...]
#: (period, start, blocks, first active timestamp)
Run = tuple[int, int, int, int]
PERMUTATIONS = 100


def _bits(ts: Series, length: int):
    import numpy as np

    x = np.zeros(length)
    x[np.array(ts, "int64") - 1] = 1.0
    return x


def periodogram(ts: Series, length: int):
    """Power at 1 .. length // 2 cycles; the constant term is left out."""
    import numpy as np

    return np.abs(np.fft.rfft(_bits(ts, length)))[1 : length // 2 + 1] ** 2 if ts else np.zeros(length // 2)


@lru_cache(maxsize=100_000)
def theta(length: int, ones: int, rank: str = "literal") -> float:
    """The cut: a rank among the largest powers of 100 seeded permutations.

    ``literal`` takes the 99th largest, ``confidence`` the second largest.
    """
    import numpy as np

    if rank not in ("literal", "confidence"):
        raise ValueError("rank is 'literal' or 'confidence'")
    if not 0 < ones < length or length < 2:
        return math.inf
    x = np.zeros((PERMUTATIONS, length))
    for i in range(PERMUTATIONS):
        x[i, np.random.default_rng((length, ones, i)).permutation(length)[:ones]] = 1.0
    most = np.sort((np.abs(np.fft.rfft(x, axis=1))[:, 1 : length // 2 + 1] ** 2).max(axis=1))
    return float(most[1] if rank == "literal" else most[-2])


def candidate_bands(power, cut: float, length: int, band: str = "hull") -> list[tuple[float, float]]:
    """Period intervals [low, high) of the cycles whose power stands above the cut."""
    out = []
    for i, p in enumerate(power):
        c = i + 1
        if p <= cut * (1 + 1e-9):
            continue
        if band == "hull":
            low, high = length / (c + 1), length / (c - 1) if c > 1 else math.inf
        elif band == "printed_cycles":
            low, high = length / c, length / (c - 1) if c > 1 else math.inf
        elif band == "printed_onebased":
            low, high = length / (c + 1), length / c
        else:
            raise ValueError("band is 'hull', 'printed_cycles' or 'printed_onebased'")
        out.append((low, high))
    return out


def autocorrelation(ts: Series, length: int):
    """Circular autocorrelation at lags 0 .. length - 1."""
    import numpy as np

    f = np.fft.rfft(_bits(ts, length))
    return np.rint(np.fft.irfft(f * np.conj(f), length)).astype("int64")


@lru_cache(maxsize=200_000)
def periods(ts: Series, length: int, detector: str = "spectral", rank: str = "literal", band: str = "hull", least: int = 2) -> tuple[int, ...]:
    """Periods of a series: spectral bands refined by autocorrelation, or every length."""
    most = length // 2
    if detector == "all":
        return tuple(range(least, most + 1))
    if detector != "spectral":
        raise ValueError("detector is 'spectral' or 'all'")
    if len(ts) < 2 or len(ts) >= length:
        return ()
    found: set[int] = set()
    ac = None
    for low, high in candidate_bands(periodogram(ts, length), theta(length, len(ts), rank), length, band):
        inside = [p for p in range(max(least, math.ceil(low - 1e-12)), most + 1) if p < high]
        ac = autocorrelation(ts, length) if ac is None else ac
        for p in inside:
            if all(ac[p] >= ac[x] for x in (p - 1, p + 1) if inside[0] <= x <= inside[-1]):
                found.add(p)
    return tuple(sorted(found))


def similar(a: frozenset, b: frozenset, eps: float) -> bool:
    """Shared over all active offsets of two blocks is at least eps; silent blocks never are."""
    both = len(a & b)
    return bool(a and b) and both >= eps * (len(a) + len(b) - both) - 1e-12


@lru_cache(maxsize=200_000)
def recurring_runs(ts: Series, length: int, eps: float, found: tuple[int, ...]) -> tuple[Run, ...]:
    """Maximal windows of at least two neighbouring blocks, pairwise similar, per period and phase."""
    runs: list[Run] = []
    # neighbouring similar blocks share an offset, so two timestamps are one period apart
    gaps = {b - a for i, a in enumerate(ts) for b in ts[i + 1 :] if b - a <= length // 2}
    for p in found:
        if p not in gaps:
            continue
        for phase in range(p):
            full = (length - phase) // p
            if full < 2:
                continue
            blocks: dict[int, set[int]] = {}
            for t in ts:
                i, off = divmod(t - 1 - phase, p)
                if 0 <= i < full:
                    blocks.setdefault(i, set()).add(off)
            held = {i: frozenset(b) for i, b in blocks.items()}
            for lo, hi in _windows(held, full, eps):
                runs.append((p, phase + lo * p + 1, hi - lo + 1, phase + lo * p + 1 + min(held[lo])))
    return tuple(sorted(runs))


def _windows(held: dict[int, frozenset], full: int, eps: float) -> list[tuple[int, int]]:
    out, lo, last = [], 0, -1
    for hi in range(full):
        start = lo
        if hi not in held:
            lo = hi + 1
        else:
            for j in range(hi - 1, lo - 1, -1):
                if not similar(held[j], held[hi], eps):
                    lo = j + 1
                    break
        if lo > start and hi - start >= 2 and last < hi - 1:
            out.append((start, hi - 1))
            last = hi - 1
    if full - lo >= 2 and last < full - 1:
        out.append((lo, full - 1))
    return out


def score_local(runs) -> int:
    """Blocks of the longest run."""
    return max((r[2] for r in runs), default=0)


def score_global(runs, mode: str = "disjoint") -> int:
    """Blocks over all runs: of one period and disjoint (the best choice), or plainly all."""
    if mode == "all_runs":
        return sum(r[2] for r in runs)
    best = 0
    for p in {r[0] for r in runs}:
        ends: list[tuple[int, int]] = []
        for _, start, blocks, _ in sorted((r for r in runs if r[0] == p), key=lambda r: r[1] + r[0] * r[2]):
            before = max((v for e, v in ends if e <= start), default=0)
            ends.append((start + p * blocks, max(before + blocks, ends[-1][1] if ends else 0)))
        best = max(best, ends[-1][1])
    return best


def score_emergent(runs, length: int, gamma: float) -> float:
    """Blocks of a run, discounted by how long ago it began to be active."""
    return max((gamma ** (length - r[3]) * r[2] for r in runs), default=0.0)


def score_span(runs) -> int:
    """Total length in timestamps of the longest run."""
    return max((r[0] * r[2] for r in runs), default=0)


def score(runs, length: int, objective: str, gamma: float = 0.9, mode: str = "disjoint") -> float:
    if objective == "local":
        return float(score_local(runs))
    if objective == "global":
        return float(score_global(runs, mode))
    return score_emergent(runs, length, gamma)


def best_run(runs, length: int, objective: str, gamma: float = 0.9) -> Run | None:
    """The run to show with an answer: longest, or of most discounted blocks; then the earliest."""
    if not runs:
        return None
    value = (lambda r: gamma ** (length - r[3]) * r[2]) if objective == "emergent" else (lambda r: r[2])
    return min(runs, key=lambda r: (-value(r), r[0], r[1]))
