"""Searches on one reduced graph inside a worker.

A vertex set is a Python integer with one bit per vertex, so that degrees inside a set are
bit counts.  Nothing here knows about Spark.
"""

from __future__ import annotations

import heapq
import math
import time
from collections.abc import Iterator
from itertools import combinations

from recurgraph.functions import periodicity as per

Times = tuple[int, ...]


#: Sets of more bits are unpacked at once.
WIDE = 1024


def bits(mask: int) -> Iterator[int]:
    """Members of a set, ascending."""
    if mask.bit_length() > WIDE:
        import numpy as np

        data = np.frombuffer(mask.to_bytes(-(-mask.bit_length() // 8), "little"), "uint8")
        yield from np.flatnonzero(np.unpackbits(data, bitorder="little")).tolist()
        return
    while mask:
        low = mask & -mask
        yield low.bit_length() - 1
        mask ^= low


class LocalGraph:
    """Snapshots as neighbour masks: ``adj[t][i]``."""

    def __init__(self, rows, length: int):
        self.length = length
        rows = list(rows)
        self.ids = sorted({x for _, u, v in rows for x in (u, v)})
        self.at = {x: i for i, x in enumerate(self.ids)}
        self.adj: dict[int, dict[int, int]] = {}
        for t, u, v in rows:
            i, j = self.at[u], self.at[v]
            if i != j:
                a = self.adj.setdefault(int(t), {})
                a[i] = a.get(i, 0) | 1 << j
                a[j] = a.get(j, 0) | 1 << i
        self.everything = (1 << len(self.ids)) - 1

    @classmethod
    def of_arrays(cls, t, u, v, length: int) -> LocalGraph:
        """The same from arrays, a vertex of a snapshot at a time: no edge becomes an object."""
        import numpy as np

        out = cls((), length)
        ids = np.unique(np.concatenate([u, v])) if len(t) else np.empty(0, "int64")
        out.ids = ids.tolist()
        out.at = {x: i for i, x in enumerate(out.ids)}
        out.everything = (1 << len(ids)) - 1
        held = np.zeros(len(ids), bool)
        order = np.argsort(t, kind="stable")
        for rows in np.split(order, np.flatnonzero(np.diff(t[order])) + 1) if len(t) else ():
            a, b = np.searchsorted(ids, u[rows]), np.searchsorted(ids, v[rows])
            a, b = np.concatenate([a, b]), np.concatenate([b, a])
            by = np.argsort(a, kind="stable")
            a, b = a[by], b[by]
            near: dict[int, int] = {}
            for part in np.split(np.arange(len(a)), np.flatnonzero(np.diff(a)) + 1):
                x, others = int(a[part[0]]), b[part]
                held[others] = True
                held[x] = False
                if mask := int.from_bytes(np.packbits(held, bitorder="little").tobytes(), "little"):
                    near[x] = mask
                held[others] = False
            if near:
                out.adj[int(t[rows[0]])] = near
        return out

    def members(self, mask: int) -> list[int]:
        return [self.ids[i] for i in bits(mask)]

    def mask(self, members) -> int:
        return sum(1 << self.at[m] for m in set(members))

    def reach(self, t: int, mask: int, start: int) -> int:
        """The connected part of ``mask`` around a vertex at t."""
        seen = front = 1 << start
        a = self.adj.get(t, {})
        while front:
            new = 0
            for i in bits(front):
                new |= a.get(i, 0)
            front = new & mask & ~seen
            seen |= front
        return seen

    def among(self, mask: int) -> LocalGraph:
        """The induced graph of a vertex set, with bits for its members only."""
        members = list(bits(mask))
        new = {i: j for j, i in enumerate(members)}
        out = LocalGraph([], self.length)
        out.ids = [self.ids[i] for i in members]
        out.at = {x: j for j, x in enumerate(out.ids)}
        out.everything = (1 << len(members)) - 1
        for t, a in self.adj.items():
            mine = {}
            for i in a.keys() & new.keys():
                if near := a[i] & mask:
                    mine[new[i]] = sum(1 << new[j] for j in bits(near))
            if mine:
                out.adj[t] = mine
        return out

    def core(self, mask: int, times, k: int, q: int | None = None, connected: bool = False, touched: int | None = None) -> int:
        """Largest subset that is a k-core at each of ``times``; 0 once it would lose q.

        ``touched``: the only vertices that may have lost a neighbour since ``mask`` was a
        part of a k-core.
        """
        keep = 1 << q if q is not None else 0
        if times and (mask.bit_count() <= k or keep & ~mask):
            return 0
        held = [self.adj.get(t, {}) for t in times]
        todo = mask if touched is None else mask & touched
        while True:
            while todo:
                bad = 0
                for i in bits(todo):
                    for a in held:
                        if (a.get(i, 0) & mask).bit_count() < k:
                            bad |= 1 << i
                            break
                if bad & keep:
                    return 0
                mask &= ~bad
                near = 0
                for i in bits(bad):
                    for a in held:
                        near |= a.get(i, 0)
                todo = near & mask
            if not connected or q is None or not mask:
                return mask
            joined = mask
            for t in times:
                joined &= self.reach(t, mask, q)
            if joined == mask:
                return mask
            mask = todo = joined

    def is_core(self, mask: int, t: int, k: int, q: int | None = None, connected: bool = False) -> bool:
        a = self.adj.get(t, {})
        if not mask or any((a.get(i, 0) & mask).bit_count() < k for i in bits(mask)):
            return False
        return not connected or q is None or self.reach(t, mask, q) == mask

    def near(self, t: int, mask: int) -> int:
        """Neighbours at t of the members of a set."""
        near, a = 0, self.adj.get(t, {})
        for i in bits(mask):
            near |= a.get(i, 0)
        return near

    def core_numbers(self, t: int) -> dict[int, int]:
        """Largest k of each vertex at t."""
        return pair_coreness(self.adj.get(t, {}), self.adj.get(t, {}))


class GroupGraph(LocalGraph):
    """Snapshots given as groups of vertices who are all neighbours of each other:
    ``adj[t]`` holds a mask for each group, and no edge is made."""

    def __init__(self, times, groups, length: int):
        import numpy as np

        self.length = length
        given = [(int(t), np.unique(np.asarray(g, "int64"))) for t, g in zip(times, groups, strict=True)]
        given = [(t, g) for t, g in given if len(g) > 1]
        ids = np.unique(np.concatenate([g for _, g in given])) if given else np.empty(0, "int64")
        self._number(ids.tolist())
        self.adj: dict[int, list[int]] = {}
        for t, g in given:
            self.adj.setdefault(t, []).append(self._packed(np.searchsorted(ids, g)))

    def _number(self, ids: list[int]) -> None:
        self.ids = ids
        self.at = {x: i for i, x in enumerate(ids)}
        self.everything = (1 << len(ids)) - 1

    def _packed(self, places) -> int:
        import numpy as np

        held = np.zeros(len(self.ids), bool)
        held[places] = True
        return int.from_bytes(np.packbits(held, bitorder="little").tobytes(), "little")

    def reach(self, t: int, mask: int, start: int) -> int:
        seen, todo, was = 1 << start, [g & mask for g in self.adj.get(t, ())], 0
        while seen != was:
            was, rest = seen, []
            for g in todo:
                if g & seen:
                    seen |= g
                else:
                    rest.append(g)
            todo = rest
        return seen

    def among(self, mask: int) -> GroupGraph:
        import numpy as np

        members = np.array(list(bits(mask)), "int64")
        out = GroupGraph((), (), self.length)
        out._number([self.ids[i] for i in members.tolist()])
        for t, gs in self.adj.items():
            left = [g & mask for g in gs]
            if left := [out._packed(np.searchsorted(members, list(bits(g)))) for g in left if g.bit_count() > 1]:
                out.adj[t] = left
        return out

    def able(self, mask: int, t: int, k: int) -> int:
        """Members of ``mask`` with k neighbours or more at t inside it."""
        out, few, some = 0, [], 0
        for g in self.adj.get(t, ()):
            x = g & mask
            n = x.bit_count()
            if n > k:  # one group is enough
                out |= x
            elif n > 1:
                few.append(x)
                some |= x
        for i in bits(some & ~out):  # in groups of at most k each: neighbours of several are told apart
            near = 0
            for x in few:
                if x >> i & 1:
                    near |= x
            if near.bit_count() > k:
                out |= 1 << i
        return out

    def core(self, mask: int, times, k: int, q: int | None = None, connected: bool = False, touched: int | None = None) -> int:
        """As for edges; all members are looked at, whatever was ``touched``."""
        keep = 1 << q if q is not None else 0
        if times and (mask.bit_count() <= k or keep & ~mask):
            return 0
        was = None
        while mask != was:
            was = mask
            for t in times:
                mask = self.able(mask, t, k)
                if keep & ~mask:
                    return 0
            if connected and q is not None and mask == was:
                for t in times:
                    mask &= self.reach(t, mask, q)
        return mask

    def is_core(self, mask: int, t: int, k: int, q: int | None = None, connected: bool = False) -> bool:
        if not mask or self.able(mask, t, k) != mask:
            return False
        return not connected or q is None or self.reach(t, mask, q) == mask

    def near(self, t: int, mask: int) -> int:
        near = 0
        for g in self.adj.get(t, ()):
            if g & mask:
                near |= g
        return near

    def core_numbers(self, t: int) -> dict[int, int]:
        raise NotImplementedError("groups are peeled for one k")


def pair_coreness(a: dict[int, int], b: dict[int, int]) -> dict[int, int]:
    """For each vertex the largest k with which it is in a common k-core of two snapshots.

    One peel by the smaller of the two degrees gives all k.
    """
    alive = 0
    for i in a.keys() & b.keys():
        alive |= 1 << i
    out: dict[int, int] = {}
    level = 0
    while alive:
        low = {i: min((a[i] & alive).bit_count(), (b[i] & alive).bit_count()) for i in bits(alive)}
        level = max(level, min(low.values()))
        todo = [i for i, d in low.items() if d <= level]
        while todo:
            drop = 0
            for i in todo:
                if alive >> i & 1:
                    out[i] = level
                    drop |= 1 << i
            alive &= ~drop
            near = 0
            for i in bits(drop):
                near |= a[i] | b[i]
            todo = [i for i in bits(near & alive) if min((a[i] & alive).bit_count(), (b[i] & alive).bit_count()) <= level]
    return out


def trimmed(t, u, v, q: int, k: int):
    """Edges (t, u, v) of the k-cores at the timestamps where q is in one, between vertices
    that are there at two timestamps or more; what falls away can shrink the cores again."""
    import numpy as np

    order = np.argsort(t, kind="stable")
    t = t[order]
    known, at = np.unique(np.concatenate([u[order], v[order], [q]]), return_inverse=True)
    a, b, q = at[: len(t)], at[len(t) : -1], int(at[-1])
    n = len(known)
    while True:
        edge = np.flatnonzero(np.concatenate([t[:1] == t[:1], t[1:] != t[:-1]]))
        held, kept = np.zeros(n, "int64"), np.zeros(len(t), bool)
        for lo, hi in zip(edge.tolist(), [*edge[1:].tolist(), len(t)], strict=True):
            x, y, mine = a[lo:hi], b[lo:hi], np.arange(lo, hi)
            while True:
                low = np.bincount(x, minlength=n) + np.bincount(y, minlength=n) < k
                left = ~(low[x] | low[y])
                if left.all():
                    break
                x, y, mine = x[left], y[left], mine[left]
            inside = np.zeros(n, bool)
            inside[x], inside[y] = True, True
            if inside[q]:
                held += inside
                kept[mine] = True
        able = held >= 2
        kept &= able[a] & able[b]
        if kept.all() or not able[q]:
            break
        t, a, b = t[kept], a[kept], b[kept]
    if not able[q]:
        t, a, b = t[:0], a[:0], b[:0]
    return t, known[a], known[b]


def core_arrays(u, v, k: int):
    """Vertices of the k-core of one snapshot, given as edge arrays."""
    import numpy as np

    if not len(u):
        return np.empty(0, "int64")
    known, at = np.unique(np.concatenate([u, v]), return_inverse=True)
    a, b = at[: len(u)], at[len(u) :]
    alive = np.ones(len(known), bool)
    while True:
        degree = np.bincount(a, minlength=len(known)) + np.bincount(b, minlength=len(known))
        drop = alive & (degree < k)
        if not drop.any():
            return known[alive]
        alive &= ~drop
        left = alive[a] & alive[b]
        a, b = a[left], b[left]


def core_around(u, v, k: int, q: int):
    """Which edges of one graph lie in the connected part around q of its k-core."""
    import numpy as np

    inside = np.zeros(len(u), bool)
    alive = core_arrays(u, v, k)
    if q not in alive:
        return inside
    mine = np.flatnonzero(np.isin(u, alive) & np.isin(v, alive))
    a, b = np.searchsorted(alive, u[mine]), np.searchsorted(alive, v[mine])
    seen = alive == q
    while True:
        met = seen[a] | seen[b]
        was = seen.sum()
        seen[a[met]] = seen[b[met]] = True
        if seen.sum() == was:
            inside[mine[met]] = True
            return inside


def shared_triples(held, times, k: int, tolerance: float):
    """Rows (a, b, c) of ascending ``times`` that can follow each other in a progression and
    at which k or more rows of ``held`` (row by time) are all set.

    All gaps lie within ``tolerance`` times their mean, which is at most the largest of
    them, so two of them differ by no more than tolerance / (1 - tolerance) of the smaller.
    """
    import numpy as np

    wide = tolerance / (1 - tolerance) if tolerance < 1 else np.inf
    both = held.T.astype("float64") @ held.astype("float64")
    out = [np.empty((0, 3), "int64")]
    for i, j in np.argwhere(np.triu(both >= k, 1)).tolist():
        gap, next_gaps = times[j] - times[i], times[j + 1 :] - times[j]
        able = j + 1 + np.flatnonzero(np.abs(next_gaps - gap) <= wide * np.minimum(next_gaps, gap) + 1e-9)
        if len(able):
            able = able[held[held[:, i] & held[:, j]][:, able].sum(0) >= k]
            out.append(np.stack([np.full(len(able), times[i]), np.full(len(able), times[j]), times[able]], axis=1))
    return np.concatenate(out)


def triples_by_parts(held, wanted, cells: int = 2**22):
    """Parts (rows, triples): every one of the ``wanted`` triples of columns (a, b, c), ascending,
    that are all set in a row of ``held``, beside that row.  A part has ``cells`` rows at
    most, or as many as one row of ``held`` has."""
    import numpy as np

    wanted = np.asarray(wanted, "int64").reshape(-1, 3)
    n = held.shape[1]
    coded = lambda a, b, c: (a * n + b) * n + c
    codes = np.sort(coded(*wanted.T))
    size = held.sum(1)
    for m in np.unique(size[size > 2]).tolist() if len(codes) else ():
        rows, many = np.flatnonzero(size == m), math.comb(m, 3)
        few = many <= 4 * len(codes)
        pick = np.array(list(combinations(range(m), 3))).T if few else None
        step = max(1, cells // min(many, 4 * len(codes)))
        for lo in range(0, len(rows), step):
            here = held[rows[lo : lo + step]]
            if few:
                ts = np.nonzero(here)[1].reshape(-1, m)
                code = coded(*(ts[:, p] for p in pick))
                r, c = np.nonzero(codes[np.minimum(np.searchsorted(codes, code), len(codes) - 1)] == code)
                code = code[r, c]
            else:
                r, c = np.nonzero(here[:, wanted[:, 0]] & here[:, wanted[:, 1]] & here[:, wanted[:, 2]])
                code = coded(*wanted[c].T)
            yield rows[lo + r], np.stack([code // (n * n), code // n % n, code % n], axis=1)


def triples_in(held, wanted, cells: int = 2**22):
    """The parts of ``triples_by_parts`` as one."""
    import numpy as np

    at, found = [np.empty(0, "int64")], [np.empty((0, 3), "int64")]
    for rows, abc in triples_by_parts(held, wanted, cells):
        at.append(rows)
        found.append(abc)
    return np.concatenate(at), np.concatenate(found)


def pair_coreness_arrays(first, second, least: int = 2):
    """(vertices, coreness): as ``pair_coreness``, for large snapshots given as (u, v) arrays.

    Edges lose their ends of low degree a round at a time; only coreness from ``least``
    on is told.
    """
    import numpy as np

    known = np.intersect1d(np.unique(np.concatenate(first)), np.unique(np.concatenate(second)))
    sides = []
    for u, v in (first, second):
        a, b = np.searchsorted(known, u), np.searchsorted(known, v)
        ok = (known[np.minimum(a, len(known) - 1)] == u) & (known[np.minimum(b, len(known) - 1)] == v) if len(known) else np.zeros(len(u), bool)
        sides.append((a[ok], b[ok]))
    n, level = len(known), least
    core, alive = np.zeros(n, "int32"), np.ones(n, bool)
    while alive.any():
        low = np.minimum(*(np.bincount(a, minlength=n) + np.bincount(b, minlength=n) for a, b in sides))
        drop = alive & (low < level)
        if not drop.any():
            core[alive] = level
            level += 1
            continue
        alive &= ~drop
        sides = [(a[k], b[k]) for a, b in sides for k in (alive[a] & alive[b],)]
    kept = core >= least
    return known[kept], core[kept]


def lists_of_groups(groups, known, cells: int = 2**23):
    """``neighbour_lists`` of one snapshot, by places in ``known`` (sorted), from groups of
    vertices who are all neighbours of each other.

    Where the groups fill a good part of the matrix, its rows are marked ``cells`` at a
    time and read off; else the pairs are sorted.
    """
    import numpy as np

    n = len(known)
    places = [np.searchsorted(known, np.unique(g)).astype("int32") for g in groups]
    if n * n > 32 * sum(len(x) ** 2 for x in places):
        codes = [np.empty(0, "int64")]
        for x in places:
            i, j = np.triu_indices(len(x), 1)
            codes.append(x[i].astype("int64") * n + x[j])
        code = np.unique(np.concatenate(codes))
        return neighbour_lists(code // max(1, n), code % max(1, n), n)
    start, near = np.zeros(n + 1, "int64"), [np.empty(0, "int32")]
    step = max(1, cells // n)
    for lo in range(0, n, step):
        hi = min(n, lo + step)
        marks = np.zeros((hi - lo, n), bool)
        for x in places:
            i, j = np.searchsorted(x, (lo, hi))
            marks[x[i:j, None] - lo, x] = True
        marks[np.arange(hi - lo), np.arange(lo, hi)] = False
        at = np.flatnonzero(marks)
        stop = np.searchsorted(at, np.arange(1, hi - lo + 1) * n)
        start[lo + 1 : hi + 1] = start[lo] + stop
        near.append((at - np.repeat(np.arange(hi - lo) * n, np.diff(stop, prepend=0))).astype("int32"))
    return start, np.concatenate(near)


def neighbour_lists(a, b, n: int):
    """(start, near) of one snapshot over n vertices: those of i are near[start[i]:start[i + 1]]."""
    import numpy as np

    x, y = np.concatenate([a, b]), np.concatenate([b, a]).astype("int32")
    start = np.zeros(n + 1, "int64")
    np.cumsum(np.bincount(x, minlength=n), out=start[1:])
    return start, y[np.argsort(x, kind="stable")]


def pair_coreness_lists(first, second, least: int = 2):
    """Coreness of every vertex over two snapshots given as ``neighbour_lists``; 0 below ``least``.

    As ``pair_coreness_arrays``, but a round touches only the neighbours of what it drops,
    so that an edge is read once and not once per round.
    """
    import numpy as np

    n = len(first[0]) - 1
    degrees = [np.diff(start) for start, _ in (first, second)]
    core, alive, level = np.zeros(n, "int32"), np.ones(n, bool), least
    low = np.minimum(*degrees)
    while True:
        while len(todo := np.flatnonzero(alive & (low < level))):
            alive[todo] = False
            for degree, (start, near) in zip(degrees, (first, second), strict=True):
                lo = start[todo]
                size = start[todo + 1] - lo
                at = np.repeat(lo - np.cumsum(size) + size, size) + np.arange(size.sum())
                degree -= np.bincount(near[at], minlength=n)
            low = np.minimum(*degrees)
        if not alive.any():
            return core
        level = int(low[alive].min())
        core[alive] = level
        level += 1


#: Neighbours in several groups, over all vertices of one snapshot, that ``CountedGroups`` keeps, of 6 bytes each.
SHARED_PAIRS = 24_000_000


def _ranges(lo, size):
    """lo[0], lo[0] + 1, ..., of ``size[0]`` numbers, then the same of the next."""
    import numpy as np

    return np.repeat(lo - np.cumsum(size) + size, size) + np.arange(size.sum())


class CountedGroups:
    """One snapshot over n vertices, given as groups of vertices who are all neighbours of
    each other.

    No edge is made: a vertex has as many neighbours as its groups have other members, less
    what those in several of them are counted too often.  These are kept with that number,
    or, where they are more than ``pairs``, counted again for every vertex that goes.
    """

    def __init__(self, groups, n: int, pairs: int | None = None):
        import numpy as np

        self.n, pairs = n, SHARED_PAIRS if pairs is None else pairs
        groups = [g for g in groups if len(g) > 1]
        size = np.array([len(g) for g in groups], "int64")
        self.who = np.concatenate([np.empty(0, "int32"), *groups]).astype("int32")
        self.start = np.concatenate([[0], np.cumsum(size)])
        order = np.argsort(self.who, kind="stable")
        self.group = np.repeat(np.arange(len(groups), dtype="int32"), size)[order]  # of the first vertex, of the second ...
        self.first = np.concatenate([[0], np.cumsum(np.bincount(self.who, minlength=n))])
        self.some = np.diff(self.first) > 0
        self.often = self._shared(order, pairs)
        self.kept = len(self.often[1]) if self.often else 0

    def _shared(self, order, pairs: int, step: int = 2**20):
        """(start, near, more): for each vertex those it is with in 1 + ``more`` groups."""
        import numpy as np

        # a vertex in several groups tells every two of them, and meets all who told the same two
        later = np.repeat(self.first[1:], np.diff(self.first)) - 1 - np.arange(len(self.group))
        if later.sum() > pairs:
            return None
        told = np.concatenate([[0], np.cumsum(later)])[self.first]
        one = np.repeat(np.arange(len(self.group)), later)
        both = self.group[one].astype("int64") * len(self.start) + self.group[_ranges(np.arange(len(self.group)) + 1, later)]
        by = np.argsort(both, kind="stable")
        who = self.who[order][one].astype("int64")
        met, new = who[by].astype("uint32"), np.flatnonzero(np.diff(both[by], prepend=-1))
        many = np.diff(new, append=len(both))
        lo, size = np.empty(len(both), "int64"), np.empty(len(both), "int64")
        lo[by], size[by] = np.repeat(new, many), np.repeat(many, many)
        rows = np.concatenate([[0], np.cumsum(size)])[told]  # of the first vertex, of the first two ...
        if rows[-1] > 8 * pairs:
            return None
        count, near, more, held = np.zeros(self.n, "int64"), [np.empty(0, "int32")], [np.empty(0, "uint16")], 0
        at = 0
        while at < self.n:  # some vertices at a time
            end = max(at + 1, min(int(np.searchsorted(rows, rows[at] + step, "right")) - 1, at + 2**32 // self.n))
            e = slice(told[at], told[end])
            code = np.repeat(((who[e] - at) * self.n).astype("uint32"), size[e]) + met[_ranges(lo[e], size[e])]
            code, times = np.unique(code, return_counts=True)
            a, b = np.divmod(code, np.uint32(self.n))
            other = a + np.uint32(at) != b
            count[at:end] = np.bincount(a[other], minlength=end - at)
            near.append(b[other].astype("int32"))
            # in m groups together: told m (m - 1) / 2 times
            more.append(((np.sqrt(8 * times[other] + 1) - 1) / 2).round().astype("uint16"))
            held, at = held + len(near[-1]), end
            if held > pairs:
                return None
        return np.concatenate([[0], np.cumsum(count)]), np.concatenate(near), np.concatenate(more)

    def _together(self, x: int):
        """For every vertex the number of groups it is in with x, less one."""
        import numpy as np

        mine = [self.who[self.start[g] : self.start[g + 1]] for g in self.group[self.first[x] : self.first[x + 1]]]
        more = np.maximum(np.bincount(np.concatenate(mine), minlength=self.n) - 1, 0).astype("int32")
        more[x] = 0
        return more

    def begin(self, alive) -> None:
        """``degree`` is the number of neighbours among ``alive`` from now on."""
        import numpy as np

        inside = alive[self.who]
        where = np.concatenate([[0], np.cumsum(inside)])[self.start]
        self.left, self.where = self.who[inside], where
        size = np.diff(where)
        degree = np.bincount(self.left, np.repeat(size - 1, size), minlength=self.n).astype("int32")
        if self.often is None:
            for x in np.flatnonzero(alive):
                degree[x] -= self._together(x)[alive].sum()
        else:
            start, near, more = self.often
            for lo in range(0, self.n, 4096):  # some vertices at a time
                at = start[lo : lo + 4097]
                e = slice(at[0], at[-1])
                much = np.concatenate([[0], np.cumsum(more[e] * alive[near[e]], dtype="int64")])[at - at[0]]
                degree[lo : lo + 4096] -= np.diff(much).astype("int32")
        self.degree = degree

    def shrink(self, alive) -> None:
        """What is not ``alive`` is not looked at again."""
        import numpy as np

        inside = alive[self.left]
        self.where = np.concatenate([[0], np.cumsum(inside)])[self.where]
        self.left = self.left[inside]

    def drop(self, todo) -> None:
        """Take vertices away, each once."""
        import numpy as np

        lo = self.first[todo]
        lost = np.bincount(self.group[_ranges(lo, self.first[todo + 1] - lo)], minlength=len(self.start) - 1)
        for g in np.flatnonzero(lost).tolist():
            self.degree[self.left[self.where[g] : self.where[g + 1]]] -= lost[g]  # members of a group are distinct
        if self.often is None:
            for x in todo.tolist():
                self.degree += self._together(x)
        else:
            start, near, more = self.often
            lo = start[todo]
            at = _ranges(lo, start[todo + 1] - lo)
            np.add.at(self.degree, near[at], more[at].astype("int32"))


def pair_coreness_groups(one: CountedGroups, two: CountedGroups, least: int = 2):
    """As ``pair_coreness_lists`` for snapshots of groups, in memory that follows the groups."""
    import numpy as np

    alive, gone = one.some & two.some, np.int32(2**30)
    core, left, level, half = np.zeros(one.n, "int32"), int(alive.sum()), least, 0
    while left:
        if left <= half or not half:  # groups without what is gone
            for x in (one, two):
                x.begin(alive) if not half else x.shrink(alive)
                x.degree[~alive] = gone
            half = left // 2
        low = np.minimum(one.degree, two.degree)
        todo = np.flatnonzero(low < level)
        if not len(todo):
            level = int(low.min()) + 1
            continue
        core[todo] = level - 1 if level > least else 0
        alive[todo] = False
        left -= len(todo)
        for x in (one, two):
            x.drop(todo)
            x.degree[todo] = gone
    return core


def packed_set(members) -> tuple[bytes, int]:
    """The distinct members as bytes, which ``unpacked_set`` reads, and their number."""
    import zlib

    import numpy as np

    ids = np.unique(np.asarray(members, "int64"))
    return zlib.compress(np.diff(ids, prepend=0).astype("<i8").tobytes(), 1), len(ids)


def unpacked_set(data: bytes):
    import zlib

    import numpy as np

    return np.cumsum(np.frombuffer(zlib.decompress(data), "<i8"))


def packed_graph(u, v, k: int) -> bytes:
    """The k-core of one snapshot as compressed bytes; ``unpacked_graph`` reads them."""
    import zlib

    import numpy as np

    ids = core_arrays(u, v, k)
    mine = np.isin(u, ids) & np.isin(v, ids)
    a, b = np.searchsorted(ids, u[mine]), np.searchsorted(ids, v[mine])
    order = np.lexsort((b, a))
    parts = np.diff(ids, prepend=0).astype("<i8"), np.diff(a[order], prepend=0).astype("<i4"), b[order].astype("<i4")
    return len(ids).to_bytes(8, "little") + zlib.compress(b"".join(x.tobytes() for x in parts), 1)


def unpacked_graph(data: bytes):
    """(ids, a, b): sorted vertices, and edges by their places among them."""
    import zlib

    import numpy as np

    n, raw = int.from_bytes(data[:8], "little"), zlib.decompress(data[8:])
    ids, rest = np.cumsum(np.frombuffer(raw, "<i8", n)), np.frombuffer(raw, "<i4", offset=8 * n)
    half = len(rest) // 2
    return ids, np.cumsum(rest[:half]), rest[half:]


def _near_of(todo, lists):
    """Neighbours of some vertices, one list after the other, and the length of each list."""
    import numpy as np

    start, near = lists
    lo = start[todo]
    size = start[todo + 1] - lo
    return near[np.repeat(lo - np.cumsum(size) + size, size) + np.arange(size.sum())], size


def pair_part(first, second, q: int):
    """Sorted vertices that a walk from q reaches over edges of either snapshot, of those
    that have edges in both."""
    import numpy as np

    able = (np.diff(first[0]) > 0) & (np.diff(second[0]) > 0)
    if not able[q]:
        return np.empty(0, "int64")
    front, parts = np.array([q]), [np.array([q])]
    able[q] = False
    while len(front):
        met = np.concatenate([_near_of(front, x)[0] for x in (first, second)])
        met = met[able[met]]
        able[met] = False
        front = np.unique(met)
        parts.append(front)
    return np.sort(np.concatenate(parts))


def joint_core_lists(first, second, k: int, part):
    """Of ``part``, which no edge leaves for a vertex of a common core, the largest set that
    is a k-core at two snapshots given as ``neighbour_lists``."""
    import numpy as np

    n = len(first[0]) - 1
    at = np.full(n, -1, "int64")
    at[part] = np.arange(len(part))
    sides = []
    for x in (first, second):
        near, size = _near_of(part, x)
        a, b = np.repeat(np.arange(len(part)), size), at[near]
        sides.append((a[b >= 0], b[b >= 0]))
    alive = np.ones(len(part), bool)
    while True:
        low = np.minimum(*(np.bincount(a, minlength=len(part)) for a, _ in sides))
        drop = alive & (low < k)
        if not drop.any():
            return part[alive]
        alive &= ~drop
        sides = [(a[m], b[m]) for a, b in sides for m in (alive[a] & alive[b],)]


class GroupSnapshots:
    """Snapshots given as groups of distinct vertices who are all neighbours of each other."""

    def __init__(self, times, groups):
        import numpy as np

        held: dict[int, list] = {}
        for t, g in zip(times, groups, strict=True):
            if len(g) > 1:
                held.setdefault(int(t), []).append(np.asarray(g, "int64"))
        flat = [x for gs in held.values() for x in gs]
        self.ids = np.unique(np.concatenate(flat)) if flat else np.empty(0, "int64")
        #: by timestamp: members of all groups, one after the other, and the group of each
        self.at: dict[int, tuple] = {}
        for t, gs in held.items():
            self.at[t] = np.searchsorted(self.ids, np.concatenate(gs)), np.repeat(np.arange(len(gs)), [len(x) for x in gs])

    def joint_core(self, times, k: int, q: int):
        """Sorted members of the largest set that is a k-core at each of ``times``; None
        where it is without q."""
        import numpy as np

        n = len(self.ids)
        place = int(np.searchsorted(self.ids, q))
        if place == n or self.ids[place] != q or any(t not in self.at for t in times):
            return None
        alive, last, i = np.ones(n, bool), 0, 0
        while i - last < len(times):  # until a whole turn has dropped nothing
            able = alive & self._able(times[i % len(times)], alive, k)
            i += 1
            if not able[place]:
                return None
            if able.sum() < alive.sum() or i <= len(times):
                alive, last = able, i
        return self.ids[alive]

    def _able(self, t: int, alive, k: int):
        """Vertices with k neighbours or more at t inside ``alive``."""
        import numpy as np

        who, group = self.at[t]
        inside = alive[who]
        who, group = who[inside], group[inside]
        size = np.bincount(group)
        able = np.zeros(len(alive), bool)
        able[who[size[group] > k]] = True  # one group is enough
        rest = ~able[who]
        if rest.any():  # groups of at most k each: neighbours of several are told apart
            start = np.concatenate([[0], np.cumsum(size)])
            a, g = who[rest], group[rest]
            order = np.argsort(group, kind="stable")
            near = who[order]
            many = size[g]
            place = np.repeat(start[g] - np.cumsum(many) + many, many) + np.arange(many.sum())
            a, b = np.repeat(a, many), near[place]
            code = np.unique((a * len(alive) + b)[a != b])
            able |= np.bincount(code // len(alive), minlength=len(alive)) >= k
        return able


class Search:
    """One query on one graph: parameters, work counters and the answer so far."""

    def __init__(self, graph: LocalGraph, q: int, k: int, eps: float, objective: str = "local", gamma: float = 0.9, connectivity: str = "definition", detector: str = "all", rank: str = "literal", band: str = "hull", global_mode: str = "disjoint", min_period: int = 2, pairs: dict[int, set[int]] | None = None, first_only: bool = False, budget: int = 2_000_000, jump: bool = True, whole: bool = True, seconds: float = math.inf):
        self.g, self.k, self.eps, self.objective, self.gamma = graph, k, eps, objective, gamma
        self.connected = connectivity == "query_component"
        self.detect = dict(detector=detector, rank=rank, band=band, least=min_period)
        self.global_mode, self.pairs, self.first_only, self.budget = global_mode, pairs, first_only, budget
        #: jump: presence lists over tau are walked by the sublists that are all of a joint core's timestamps.
        #: whole: an answer of the vertex search is a joint core of the whole graph; without,
        #: of what deletion has left, which can recur more often than any joint core does.
        self.jump, self.whole = jump, whole
        self.ends = time.perf_counter() + seconds
        self.q = graph.at.get(q)
        self.calls = self.generated = self.candidates = 0
        self.status = "ok"
        self.best: float = 0.0
        self.answers: dict[int, Times] = {}
        self.at_q: list[int] = []
        self.cores: dict[int, int] = {}
        if self.q is not None:
            self._start(graph)
        self.calls = 0

    def _start(self, graph: LocalGraph) -> None:
        """Cores around q at its timestamps."""
        self.at_q, self.cores = [], {}
        for t in sorted(graph.adj):
            if c := self.joint(graph.everything, (t,)):
                self.at_q.append(t)
                self.cores[t] = c

    def trim(self) -> None:
        """Leave out vertices that share a core with q at fewer than two timestamps: they
        are in no joint core of two."""
        while self.q is not None:
            once = twice = 0
            for c in self.cores.values():
                twice |= once & c
                once |= c
            if not twice >> self.q & 1:
                self.at_q, self.cores = [], {}
                return
            if twice == self.g.everything:
                return
            name = self.g.ids[self.q]
            self.g = self.g.among(twice)
            self.q = self.g.at[name]
            self._start(self.g)

    def joint(self, mask: int, times, touched: int | None = None) -> int:
        self.calls += 1
        if self.q is None or not mask >> self.q & 1:
            return 0
        return self.g.core(mask, times, self.k, self.q, self.connected, touched)

    def pair_may(self, s: int, t: int) -> bool:
        return self.pairs is None or t in self.pairs.get(s, ()) or s in self.pairs.get(t, ())

    def runs(self, ts: Times):
        return per.recurring_runs(ts, self.g.length, self.eps, per.periods(ts, self.g.length, **self.detect))

    def score(self, ts: Times) -> float:
        return per.score(self.runs(ts), self.g.length, self.objective, self.gamma, self.global_mode)

    def offer(self, mask: int, ts: Times) -> None:
        """Keep a candidate of a positive score that is no worse than the best."""
        s = self.score(ts)
        if s <= 0 or s < self.best - 1e-12 or (self.first_only and s <= self.best + 1e-12):
            return
        if s > self.best + 1e-12:
            self.best, self.answers = s, {}
        self.answers[mask] = ts

    def series(self, mask: int) -> Times:
        return tuple(t for t in self.at_q if self.g.is_core(mask, t, self.k, self.q, self.connected))

    def over_budget(self) -> bool:
        if self.calls + self.generated > self.budget or time.perf_counter() > self.ends:
            self.status = "budget"
        return self.status == "budget"

    # timestamps grow level by level

    def by_time(self, prune: bool = True) -> dict[int, Times]:
        level: dict[Times, int] = {}
        for i, s in enumerate(self.at_q):
            for t in self.at_q[i + 1 :]:
                if self.pair_may(s, t) and (m := self.joint(self.cores[s] & self.cores[t], (s, t))):
                    level[s, t] = m
        record: dict[int, set[int]] = {}
        while level and not self.over_budget():
            for ts, m in level.items():
                record.setdefault(m, set()).update(ts)
            groups: dict[Times, list[Times]] = {}
            for ts in sorted(level):
                groups.setdefault(ts[:-1], []).append(ts)
            grown: dict[Times, int] = {}
            for same in groups.values():
                for a, b in combinations(same, 2):
                    ts = (*a, b[-1])
                    if prune and len(ts) > 3 and any(ts[:i] + ts[i + 1 :] not in level for i in range(len(ts) - 2)):
                        continue
                    seed = level[a] & level[b]
                    if seed.bit_count() > self.k and (m := self.joint(seed, ts)):
                        grown[ts] = m
                if self.over_budget():
                    break
            level = grown
        out = {m: tuple(sorted(ts)) for m, ts in record.items()}
        self.candidates = len(out)
        for m, ts in sorted(out.items(), key=lambda x: x[1]):
            self.offer(m, ts)
        return out

    # joint cores by the timestamps that shrink them

    def shrinking(self, root: int, times: Times, cores: dict[int, int], need: int = -1) -> Iterator[tuple[int, Times]]:
        """Every joint core over ``times``, with all of its active timestamps there.

        A node is a joint core m of chosen timestamps.  Its own active timestamps leave it
        as it is, so only others are chosen next; one that was tried is forbidden to later
        branches, which splits what is below a node into what is active then and what is
        not.  Any smaller joint core misses one of m's inactive timestamps, so none is
        lost, while runs of timestamps that change nothing are never enumerated.  (Taking
        all active timestamps as chosen would lose some: a subset of a core need not be
        one, so activity does not grow as sets shrink.)  Branches without a vertex of
        ``need`` end.
        """
        stack: list[tuple[int, Times, frozenset]] = [(root, (), frozenset())]
        while stack and not self.over_budget():
            m, chosen, shut = stack.pop()
            now = tuple(t for t in times if m & ~cores.get(t, 0) == 0 and self.g.is_core(m, t, self.k, self.q, self.connected)) if chosen else ()
            if chosen:
                yield m, now
            have = set(now)
            closed = set(shut)
            for t in times:
                if t in have or t in closed or not all(self.pair_may(x, t) for x in chosen):
                    continue
                n = self.joint(m & cores.get(t, 0), (*chosen, t))
                if n and n & need:
                    stack.append((n, (*chosen, t), frozenset(closed)))
                    closed.add(t)

    def by_closure(self) -> dict[int, Times]:
        out = {m: ts for m, ts in self.shrinking(self.g.everything, tuple(self.at_q), self.cores) if len(ts) > 1}
        self.candidates = len(out)
        for m, ts in sorted(out.items(), key=lambda x: x[1]):
            self.offer(m, ts)
        return out

    # vertices with the shortest presence list go first

    def presence(self, alive: int, cores: dict[int, int]) -> dict[int, Times]:
        held: dict[int, list[int]] = {}
        for t in self.at_q:
            for i in bits(cores.get(t, 0) & alive):
                held.setdefault(i, []).append(t)
        return {i: tuple(ts) for i, ts in held.items()}

    def bound(self, ts: Times) -> float:
        """No series inside ``ts`` scores more."""
        if self.objective == "emergent":
            n = len(ts)
            return max((self.gamma ** (self.g.length - t) * (n - i) for i, t in enumerate(ts)), default=0.0)
        if self.objective == "global" and self.global_mode == "all_runs":
            return math.inf
        return float(len(ts))

    def least_size(self) -> int:
        if self.objective == "emergent" or (self.objective == "global" and self.global_mode == "all_runs"):
            return 2
        return max(2, math.ceil(self.best - 1e-12) + (1 if self.first_only and self.best else 0))

    def sublists(self, ts: Times, least: int, compatible, tau: int, fixed: Times = ()) -> Iterator[Times]:
        """Sublists of at least ``least`` timestamps beside the fixed ones.

        Over ``tau`` long, a list splits on its first timestamp into what is compatible
        with it and the rest; shorter ones are enumerated, by pairs if an index is given.
        """
        if self.over_budget():
            return
        if len(ts) > tau:
            t, rest = ts[0], ts[1:]
            inner = tuple(x for x in rest if compatible(t, x))
            if len(inner) + 1 >= least:
                yield from self.sublists(inner, max(0, least - 1), compatible, tau, (*fixed, t))
            if len(rest) >= least:
                yield from self.sublists(rest, least, compatible, tau, fixed)
        elif self.pairs is not None:
            yield from self._cliques(ts, least, fixed)
        else:
            for n in range(max(0, least), len(ts) + 1):
                for c in combinations(ts, n):
                    yield (*fixed, *c)

    def _cliques(self, ts: Times, least: int, fixed: Times) -> Iterator[Times]:
        if least <= 0:
            yield fixed
        for i, t in enumerate(ts):
            inner = tuple(x for x in ts[i + 1 :] if self.pair_may(t, x))
            if len(inner) + 1 >= least:
                yield from self._cliques(inner, least - 1, (*fixed, t))

    def by_vertex(self, tau: int = 15, batch: bool = False) -> None:
        alive = self.g.everything
        cores = dict(self.cores)
        deferred: dict[Times, set[int]] = {}
        lists = self.presence(alive, cores) if self.q is not None else {}
        same: dict[Times, set[int]] = {}
        for i, x in lists.items():
            same.setdefault(x, set()).add(i)
        heap = [(len(x), x, i) for i, x in lists.items()]
        heapq.heapify(heap)
        while heap and self.q in lists and not self.over_budget():
            _, ts, i = heapq.heappop(heap)
            if lists.get(i) != ts:  # its list has changed since
                continue
            group = sorted(same[ts]) if batch else [i]
            mask = sum(1 << x for x in group)
            hopeless = len(ts) < 2 or self.bound(ts) < self.best - 1e-12 or (self.first_only and self.bound(ts) <= self.best + 1e-12)
            if not hopeless and self.jump and len(ts) > tau:
                self._examine_closed(ts, mask, alive, cores)
            elif not hopeless:
                self._examine(ts, mask, alive, cores, deferred, tau)
            alive &= ~mask
            for x in group:
                same[ts].discard(x)
                del lists[x]
            for t in ts:
                was = cores.get(t, 0)
                cores[t] = self.joint(was & alive, (t,), self.g.near(t, was & mask))
                for x in bits(was & ~cores[t] & alive):
                    old = lists[x]
                    same[old].discard(x)
                    new = tuple(y for y in old if y != t)
                    if new:
                        lists[x] = new
                        same.setdefault(new, set()).add(x)
                        heapq.heappush(heap, (len(new), new, x))
                    else:
                        del lists[x]

    def _examine(self, ts: Times, mask: int, alive: int, cores: dict[int, int], deferred: dict[Times, set[int]], tau: int) -> None:
        memo: dict[tuple[int, int], bool] = {}

        def compatible(s: int, t: int) -> bool:
            if (s, t) not in memo:
                memo[s, t] = self.pair_may(s, t) and bool(self.joint(cores[s] & cores[t], (s, t)) & mask)
            return memo[s, t]

        scored = []
        for part in self.sublists(ts, self.least_size(), compatible, tau):
            self.generated += 1
            s = self.score(part) if self.bound(part) >= self.best - 1e-12 else 0.0
            if s > 0 and s >= self.best - 1e-12:
                scored.append((s, part))
        scored.sort(key=lambda x: (-x[0], x[1]))
        for s, part in scored:
            if s < self.best - 1e-12 or (self.first_only and s <= self.best + 1e-12):
                break
            seed = alive
            for t in part:
                seed &= cores.get(t, 0)
            found = self.joint(seed, part)
            if not found:
                continue
            inside = set(part)
            fresh = [t for t in ts if t not in inside and t not in deferred.get(part, ())]
            if any(self.pair_may(part[0], t) and self.joint(found, (*part, t)) == found for t in fresh):
                deferred.pop(part, None)  # not the whole series of its joint core
            elif found & mask:
                self._answer(found, part)
            else:
                deferred.setdefault(part, set()).update(fresh)

    def _answer(self, com: int, sl: Times) -> None:
        if not self.whole or self.joint(self.g.everything, sl) == com:
            self.candidates += 1
            self.offer(com, sl)

    def _examine_closed(self, ts: Times, mask: int, alive: int, cores: dict[int, int]) -> None:
        """Only the sublists that pass the parent test, by ``shrinking``."""
        seen = set()
        for m, sl in self.shrinking(alive, ts, cores, mask):
            self.generated += 1
            if m not in seen and len(sl) > 1 and self.bound(sl) >= self.best - 1e-12 and self.score(sl) >= max(self.best, 1e-300) - 1e-12:
                self._answer(m, sl)
            seen.add(m)

    # all vertex sets

    def by_exhaustion(self, family: str = "closed") -> None:
        others = [i for i in range(len(self.g.ids)) if i != self.q]
        if len(others) >= 20:
            raise ValueError("exhaustive search takes at most 20 vertices")
        if self.q is None:
            return
        for pick in range(1 << len(others)):
            mask = 1 << self.q | sum(1 << others[i] for i in bits(pick))
            ts = self.series(mask)
            if len(ts) < 2:
                continue
            if family == "closed" and self.joint(self.g.everything, ts) != mask:
                continue
            self.candidates += 1
            self.offer(mask, ts)

    def optima(self) -> list[tuple[int, Times]]:
        """Optimal sets that no other optimal set contains; larger first, then by members."""
        top = [m for m in self.answers if not any(m != o and m & o == m for o in self.answers)]
        return [(m, self.answers[m]) for m in sorted(top, key=lambda m: (-m.bit_count(), self.g.members(m)))]


class Budget:
    """Steps left; a search that runs out says so instead of going on for hours."""

    def __init__(self, steps: int, seconds: float = math.inf):
        self.left, self.ends = steps, time.perf_counter() + seconds

    def spend(self) -> bool:
        self.left = self.left - 1 if time.perf_counter() < self.ends else -1
        return self.left >= 0


def shared_core(g: LocalGraph, a: dict[int, int], b: dict[int, int], mask: int, q: int, k: int) -> tuple[dict[int, int], int]:
    """Edges of both snapshots inside a set, and their connected k-core around q."""
    both = {i: m & b.get(i, 0) & mask for i, m in a.items() if mask >> i & 1}
    one = LocalGraph([], g.length)
    one.ids, one.at, one.adj, one.everything = g.ids, g.at, {0: both}, g.everything
    return both, one.core(sum(1 << i for i, m in both.items() if m), (0,), k, q, connected=True)


def mine_progression(g: LocalGraph, q: int, k: int, sigma: int, tolerance: float, ts: Times, budget: Budget | None = None) -> tuple[int, Times] | None:
    """A connected k-core around q of edges present along a whole progression, if any.

    Progressions grow timestamp by timestamp with the core of the edges shared so far, and
    end where that core is empty.
    """
    budget = budget or Budget(10**9)
    have, v = set(ts), g.at[q]

    def steps(seq: Times) -> Iterator[int]:
        if tolerance == 0:
            t = 2 * seq[-1] - seq[-2]
            if t in have:
                yield t
            return
        gaps = [b - a for a, b in zip(seq, seq[1:])]
        low, high = min(gaps), max(gaps)
        for t in ts:
            gap = t - seq[-1]
            if gap > 0 and max(high, gap) - min(low, gap) <= tolerance * max(high, gap) + 1e-12:
                yield t

    def grow(seq: Times, a: dict[int, int], core: int) -> tuple[int, Times] | None:
        if len(seq) == sigma:
            gaps = [y - x for x, y in zip(seq, seq[1:])]
            return (core, seq) if max(gaps) - min(gaps) <= tolerance * sum(gaps) / len(gaps) + 1e-12 else None
        for t in steps(seq):
            if not budget.spend():
                return None
            both, c = shared_core(g, a, g.adj[t], core, v, k)
            if c and (found := grow((*seq, t), both, c)):
                return found
        return None

    for i, s in enumerate(ts):
        for t in ts[i + 1 :]:
            if tolerance == 0 and s + (sigma - 1) * (t - s) > ts[-1]:
                break
            if not budget.spend():
                return None
            both, c = shared_core(g, g.adj[s], g.adj[t], g.everything, v, k)
            if c and (found := grow((s, t), both, c)):
                return found
    return None


def search_progression(g: LocalGraph, q: int, k: int, tolerance: float = 0.0, steps: int = 10_000_000, seconds: float = math.inf) -> tuple[int, Times, int, str] | None:
    """(core, progression, length, status) of the longest feasible progression, by binary
    search on its length; status ``budget`` if the work ran out before an end.

    A loose progression need not contain a shorter loose one, so lengths above the one
    found are tried too.
    """
    if q not in g.at:
        return None
    at = tuple(t for t in sorted(g.adj) if g.core(g.everything, (t,), k, g.at[q]))
    low, high, best, budget = 3, len(at), None, Budget(steps, seconds)
    while low <= high:
        mid = (low + high) // 2
        if got := mine_progression(g, q, k, mid, tolerance, at, budget):
            best, low = (*got, mid), mid + 1
        else:
            high = mid - 1
    if tolerance:
        top = best[2] if best else 2
        for sigma in range(len(at), top, -1):
            if budget.left < 0:
                break
            if got := mine_progression(g, q, k, sigma, tolerance, at, budget):
                best = (*got, sigma)
                break
    status = "ok" if budget.left >= 0 else "budget"
    return (*best, status) if best else (0, (), 0, status)
