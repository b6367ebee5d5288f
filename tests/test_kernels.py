"""Local searches: worked numbers, theorems as properties, agreement of all methods."""

import random
from itertools import combinations

import pytest

from recurgraph.kernels import LocalGraph, Search, bits, mine_progression, pair_coreness, search_progression
from recurgraph.sources.workloads import COUNTER, WORKED


def rows(snapshots):
    return [(t, int(e[0]), int(e[1])) for t, es in snapshots.items() for e in es.split()]


@pytest.fixture(scope="module")
def g():
    return LocalGraph(rows(WORKED), 10)


def mc(g, q, k, ts, connected=False):
    return g.members(g.core(g.everything, ts, k, g.at[q], connected))


def test_joint_cores(g):
    assert mc(g, 2, 2, (4,)) == list(range(1, 9))
    assert mc(g, 2, 2, (1, 4)) == [1, 2, 3, 4, 5, 6]
    assert mc(g, 2, 2, (1, 2, 4)) == [1, 2, 3, 4]
    assert mc(g, 2, 2, (1, 3)) == []


def test_core_series(g):
    s = Search(g, 2, 2, 0.8)
    assert s.series(g.mask([1, 2, 3, 7, 8])) == (2, 4, 8, 10)
    assert s.series(g.mask(range(1, 7))) == (1, 4, 7, 10)


def test_candidates_and_answer(g):
    s = Search(g, 2, 2, 0.8, detector="spectral")
    got = {tuple(g.members(m)): ts for m, ts in s.by_time().items()}
    assert got == {(1, 2, 3, 4): (1, 2, 4, 6, 7, 10), (1, 2, 3, 4, 5, 6): (1, 4, 7, 10), (1, 2, 3): (1, 2, 4, 6, 7, 8, 10), (1, 2, 3, 4, 7, 8): (2, 4, 10), (1, 2, 3, 7, 8): (2, 4, 8, 10), tuple(range(1, 9)): (4, 10)}
    assert s.best == 3 and [(g.members(m), ts) for m, ts in s.optima()] == [([1, 2, 3, 4, 5, 6], (1, 4, 7, 10))]


def test_presence_and_batches(g):
    s = Search(g, 2, 2, 0.8)
    tl = {g.ids[i]: ts for i, ts in s.presence(g.everything, s.cores).items()}
    assert tl[5] == tl[6] == (1, 4, 7, 10) and tl[7] == tl[8] == (2, 4, 8, 9, 10)
    assert tl[4] == (1, 2, 4, 6, 7, 10) and tl[1] == tl[3] == (1, 2, 4, 6, 7, 8, 10)
    alive, cores, order = g.everything, dict(s.cores), []
    while alive >> s.q & 1:
        lists = s.presence(alive, cores)
        ts = min(lists.values(), key=lambda x: (len(x), x))
        group = [i for i, x in lists.items() if x == ts]
        order.append([g.ids[i] for i in group])
        for i in group:
            alive &= ~(1 << i)
        for t in ts:
            cores[t] = s.joint(cores.get(t, 0) & alive, (t,))
        if len(order) == 1:  # compatible timestamps of vertex 7 once 5 and 6 are gone
            assert [t for t in (4, 8, 9, 10) if s.joint(cores[2] & cores[t], (2, t))] == [4, 8, 10]
    assert order == [[5, 6], [7, 8], [4], [1, 2, 3]]


def test_pair_coreness(g):
    three = [(a, b) for a, b in combinations(range(1, 11), 2) if pair_coreness(g.adj[a], g.adj[b]).get(g.at[2], 0) >= 3]
    assert three == [(1, 2), (1, 6), (1, 7), (2, 6), (2, 7), (6, 7)]


def test_all_sets_can_beat_closed_ones():
    g = LocalGraph(rows(COUNTER), 6)
    a, c = Search(g, 1, 2, 0.8), Search(g, 1, 2, 0.8)
    a.by_exhaustion("all")
    c.by_exhaustion("closed")
    assert a.best == 3 and sorted(map(tuple, (g.members(m) for m in a.answers))) == [(1, 2, 3), (1, 2, 4), (1, 3, 4)]
    assert c.best == 2 and [g.members(m) for m in c.answers] == [[1, 2, 3, 4]]


def random_graph(r, n=7, length=9):
    return LocalGraph([(t, u, v) for t in range(1, length + 1) for u, v in combinations(range(n), 2) if r.random() < r.choice([0.35, 0.6])], length)


def index_of(g, q, k):
    return {a: {b for b in g.adj if b > a and pair_coreness(g.adj[a], g.adj[b]).get(g.at[q], 0) >= k} for a in g.adj}


@pytest.mark.parametrize("objective", ["local", "global", "emergent"])
@pytest.mark.parametrize("connectivity", ["definition", "query_component"])
def test_methods_agree(objective, connectivity):
    r = random.Random(f"{objective}{connectivity}")
    for _ in range(12):
        g = random_graph(r)
        k, eps, detector = r.choice([2, 3]), r.choice([0.3, 0.5, 0.8]), r.choice(["all", "spectral"])
        q = g.ids[0]
        answers = []
        for how in ("time", "i_time", "vertex", "i_vertex", "b_vertex", "ib_vertex", "closed", "exhaustive"):
            s = Search(g, q, k, eps, objective, connectivity=connectivity, detector=detector, pairs=index_of(g, q, k) if how.startswith("i") else None)
            {"e": s.by_time, "x": None, "d": s.by_closure}.get(how[-1]) and ({"e": s.by_time, "d": s.by_closure}[how[-1]]() if how != "exhaustive" else s.by_exhaustion())
            if how.endswith("vertex"):
                s.by_vertex(r.choice([2, 4, 15]), "b" in how.split("_")[0] and how != "vertex")
            answers.append((round(s.best, 9), [(g.members(m), ts) for m, ts in s.optima()]))
        assert all(a == answers[0] for a in answers), answers


def test_more_timestamps_give_subsets():
    r = random.Random(11)
    for _ in range(20):
        g = random_graph(r)
        ts = r.sample(range(1, 10), 4)
        for connected in (False, True):
            small = g.core(g.everything, ts[:2], 2, 0, connected)
            large = g.core(g.everything, ts, 2, 0, connected)
            assert large & small == large


def test_split_sublists_are_those_with_a_core():
    r = random.Random(12)
    for _ in range(10):
        g = random_graph(r, 6, 8)
        s = Search(g, g.ids[0], 2, 0.5)
        if not s.at_q:
            continue
        ts = tuple(s.at_q)
        ok = lambda a, b: bool(s.joint(s.cores[a] & s.cores[b], (a, b)))
        for tau in (1, 3, 20):
            got = {x for x in s.sublists(ts, 2, ok, tau) if s.joint(g.everything, x)}
            assert got == {c for n in range(2, len(ts) + 1) for c in combinations(ts, n) if s.joint(g.everything, c)}


def test_members_hold_all_active_times():
    r = random.Random(13)
    for _ in range(10):
        g = random_graph(r)
        s = Search(g, g.ids[0], 2, 0.5)
        tl = s.presence(g.everything, s.cores)
        for m, ts in s.by_time().items():
            assert s.series(m) == ts
            assert all(set(ts) <= set(tl[i]) for i in bits(m))


def test_progression_search_is_the_longest():
    r = random.Random(14)
    for _ in range(8):
        g = random_graph(r, 6, 9)
        q = g.ids[0]
        at = tuple(t for t in sorted(g.adj) if g.core(g.everything, (t,), 2, g.at[q]))
        best = max((s for s in range(3, len(at) + 1) if mine_progression(g, q, 2, s, 0.0, at)), default=None)
        got = search_progression(g, q, 2)
        assert (got[2] or None) == best and got[3] == "ok"


def test_edges_of_the_domain(g):
    assert Search(g, 99, 2, 0.8).by_time() == {}
    s = Search(g, 2, 9, 0.8)
    s.by_vertex()
    assert s.best == 0 and s.optima() == []
    empty = LocalGraph([], 5)
    assert Search(empty, 1, 2, 0.8).by_closure() == {} and search_progression(empty, 1, 2) is None
    tight = Search(g, 2, 2, 0.8, budget=5)
    tight.by_time()
    assert tight.status == "budget"


def random_edges(r, n, length, m):
    import numpy as np

    rows = sorted({(r.randint(1, length), *sorted(r.sample(range(n), 2))) for _ in range(m)})
    return tuple(np.array(c) for c in zip(*rows))


def test_array_forms_equal_masks():
    import random

    from recurgraph.kernels import core_arrays, pair_coreness_arrays

    r = random.Random(31)
    for _ in range(20):
        t, u, v = random_edges(r, 14, 2, r.randint(20, 120))
        g = LocalGraph(zip(t.tolist(), u.tolist(), v.tolist()), 2)
        sides = [(u[t == x], v[t == x]) for x in (1, 2)]
        who, core = pair_coreness_arrays(*sides, 2)
        want = {g.ids[i]: c for i, c in pair_coreness(g.adj.get(1, {}), g.adj.get(2, {})).items() if c >= 2}
        assert dict(zip(who.tolist(), core.tolist())) == want
        assert core_arrays(*sides[0], 3).tolist() == g.members(g.core(g.everything, (1,), 3))


def test_trimming_changes_no_answer():
    import random

    from recurgraph.kernels import trimmed

    r = random.Random(32)
    for _ in range(30):
        t, u, v = random_edges(r, 12, 8, 160)
        whole = Search(LocalGraph(zip(t.tolist(), u.tolist(), v.tolist()), 8), 3, 2, 0.4, detector="all")
        less = Search(LocalGraph(zip(*(c.tolist() for c in trimmed(t, u, v, 3, 2))), 8), 3, 2, 0.4, detector="all")
        less.trim()
        for s in (whole, less):
            s.by_vertex(15, True)
        assert whole.best == less.best
        assert [(whole.g.members(m), ts) for m, ts in whole.optima()] == [(less.g.members(m), ts) for m, ts in less.optima()]


def test_wide_sets_list_their_members():
    members = [0, 5, 1023, 1024, 4000, 9999]
    assert list(bits(sum(1 << i for i in members))) == members


@pytest.mark.parametrize("connectivity", ["definition", "query_component"])
def test_groups_are_searched_as_their_edges(connectivity):
    """Masks of groups give what masks of neighbours give, in cores, parts and answers."""
    from recurgraph.kernels import GroupGraph

    r, found = random.Random(5), 0
    for _ in range(12):
        given = [(t, r.sample(range(2, 16), r.choice((1, 2, 3, 4, 6)))) for t in range(1, 9) for _ in range(6)]
        rows = {(t, *sorted(p)) for t, m in given for p in combinations(m, 2)}
        g, e = GroupGraph(*zip(*given), 8), LocalGraph(sorted(rows), 8)
        assert g.ids == e.ids and g.everything == e.everything
        for k in (1, 2, 3):
            for _ in range(20):
                mask, q = r.getrandbits(len(g.ids)) | 1, r.choice((None, 0))
                times = tuple(sorted(r.sample(range(1, 9), 2)))
                joined = connectivity != "definition"
                assert g.core(mask, times, k, q, joined) == e.core(mask, times, k, q, joined)
                assert g.is_core(mask, 1, 1, q, joined) == e.is_core(mask, 1, 1, q, joined)
                assert g.reach(1, mask, 0) == e.reach(1, mask, 0)
                assert g.among(mask).members(g.among(mask).core(g.among(mask).everything, times, k)) == e.members(e.core(mask, times, k))
            for method in ("by_time", "by_closure", "by_vertex"):
                a, b = (Search(x, g.ids[0], k, 0.5, connectivity=connectivity) for x in (g, e))
                for s in (a, b):
                    s.trim()
                    getattr(s, method)()
                answers = [[(s.g.members(m), ts) for m, ts in s.optima()] for s in (a, b)]
                assert a.best == b.best and answers[0] == answers[1]
                found += a.best > 0
    assert found


def test_progression_edges_come_in_bounded_frames(monkeypatch):
    """A batch of dense pairs makes many rows: they leave some at a time, and none is lost."""
    import numpy as np
    import pandas as pd

    from recurgraph.operators import progression_mining as pm

    r = np.random.default_rng(3)
    times = list(range(1, 41))
    wanted = [(a, a + s, a + 2 * s) for a in times for s in range(1, 20) if a + 2 * s <= 40]
    held = r.random((300, 40)) < np.linspace(0, 1, 300)[:, None]
    words = (held * (1 << np.arange(40, dtype="int64"))).sum(1)
    pairs = pd.DataFrame({"u": np.arange(300), "v": np.arange(300) + 1000, "w0": words})
    want = sorted((a, b, c, i, i + 1000) for i in range(300) for a, b, c in wanted if held[i, a - 1] and held[i, b - 1] and held[i, c - 1])
    monkeypatch.setattr(pm, "EMITTED", 2000)
    frames = list(pm._emitted(times, wanted)([pairs]))
    assert sorted(map(tuple, pd.concat(frames).to_numpy().tolist())) == want
    assert max(map(len, frames)) <= 2000 + len(wanted)


def test_graph_of_arrays():
    import numpy as np

    r = random.Random(8)
    rows = [(r.randint(1, 4), r.randint(1, 30), r.randint(1, 30)) for _ in range(200)]
    a, b = LocalGraph(rows, 5), LocalGraph.of_arrays(*np.array(rows).T, 5)
    assert (a.ids, a.at, a.adj, a.everything) == (b.ids, b.at, b.adj, b.everything)
    assert LocalGraph.of_arrays(*np.empty((3, 0), "int64"), 5).adj == {}
