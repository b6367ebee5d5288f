"""Worked strings, periods, runs, objectives and progressions."""

import random
from itertools import combinations

import pytest

from recurgraph.functions import periodicity as per
from recurgraph.functions.progressions import exact_progressions, has_loose_progression, has_progression, longest_progression, loose_progressions


def S(text):
    return tuple(i + 1 for i, c in enumerate(text) if c == "1")


def runs(text, ps, eps=0.8):
    return per.recurring_runs(S(text), len(text), eps, tuple(ps))


def test_worked_runs():
    assert runs("010101000100", [2]) == ((2, 1, 3, 2), (2, 2, 3, 2))
    assert runs("010101000100", [4]) == ((4, 5, 2, 6),)
    assert [(s, b) for _, s, b, _ in runs("10101000001010", [2])] == [(1, 3), (2, 2), (10, 2), (11, 2)]
    assert max(b for _, _, b, _ in runs("1001001001", [3])) == 3
    assert per.score_local(per.recurring_runs((1, 2, 6, 7, 11, 12), 15, 0.8, (5,))) == 3


def test_spectral_periods():
    assert per.periods(S("1001001001"), 10) == (3,)
    assert per.periods(S("1101011001"), 10) == ()
    assert per.periods(S("1001001001"), 10, rank="confidence") == ()
    assert per.theta(10, 4, "confidence") == pytest.approx(16, abs=0.5)
    for rank in ("literal", "confidence"):
        assert per.periods(S("100" * 10), 30, rank=rank) == (3,)
        assert per.periods(S("01" * 15), 30, rank=rank) == (2,)
    assert 3 not in per.periods(S("1001001001"), 10, band="printed_cycles")
    assert per.periods(S("1111"), 4) == () and per.periods((), 10) == ()


def test_objectives():
    r = per.recurring_runs((2, 4, 6, 8, 12, 14, 16), 16, 0.8, (2,))
    assert per.score_local(r) == 4 and per.score_global(r) == 7
    assert per.score_global(runs("0101000101", [2])) == 4
    assert per.score_emergent(((3, 1, 3, 1),), 10, 0.9) == pytest.approx(3 * 0.9**9)
    assert per.score_span(((3, 1, 3, 1),)) == 9
    assert per.score((), 10, "local") == 0


def naive_runs(ts, length, eps, ps):
    out = []
    for p in ps:
        for ph in range(p):
            n = (length - ph) // p
            blocks = [frozenset(t - 1 - ph - i * p for t in ts if 0 <= t - 1 - ph - i * p < p) for i in range(n)]
            ok = lambda lo, hi: all(per.similar(blocks[a], blocks[b], eps) for a, b in combinations(range(lo, hi + 1), 2))
            wins = [(lo, hi) for lo in range(n) for hi in range(lo + 1, n) if ok(lo, hi)]
            top = [w for w in wins if not any(o != w and o[0] <= w[0] and o[1] >= w[1] for o in wins)]
            out += [(p, ph + lo * p + 1, hi - lo + 1, ph + lo * p + 1 + min(blocks[lo])) for lo, hi in top]
    return tuple(sorted(out))


def test_runs_match_naive():
    r = random.Random(3)
    for _ in range(250):
        n = r.randint(4, 22)
        ts = tuple(t for t in range(1, n + 1) if r.random() < r.choice([0.2, 0.5, 0.8]))
        eps = r.choice([0.2, 0.5, 0.8, 1.0])
        ps = tuple(range(2, n // 2 + 1))
        assert per.recurring_runs(ts, n, eps, ps) == naive_runs(ts, n, eps, ps)


def test_progressions():
    assert longest_progression((1, 3, 4, 5, 7, 10)) == 4
    assert (1, 4, 7, 10) in set(exact_progressions((1, 3, 4, 5, 7, 10), 4))
    fake = (1, 2, 6, 7, 11, 12)
    assert {(1, 6, 11), (2, 7, 12)} <= set(exact_progressions(fake, 3))
    assert has_progression(fake) and not has_progression((1, 2, 4))
    assert has_loose_progression((1, 11, 22), 3, 0.1) and not has_loose_progression((1, 11, 25), 3, 0.1)
    r = random.Random(4)
    for _ in range(60):
        ts = sorted(r.sample(range(1, 60), r.randint(2, 9)))
        for sigma in (3, 4):
            want = set()
            for c in combinations(ts, sigma):
                g = [b - a for a, b in zip(c, c[1:])]
                if max(g) - min(g) <= 0.3 * sum(g) / len(g) + 1e-12:
                    want.add(c)
            assert set(loose_progressions(ts, sigma, 0.3)) == want


def test_series_expressions(spark):
    from pyspark.sql import functions as F

    from recurgraph.functions import series as sr

    df = spark.createDataFrame([("0101000101", "0101010101"), ("01100", "01101"), ("00000", "00000")], "a string, b string")
    s = df.select("a", sr.series_of_text(F.col("a")).alias("x"), sr.series_of_text(F.col("b")).alias("y"))
    got = s.select(sr.series_jaccard(F.col("x"), F.col("y")).alias("j"), sr.series_includes(F.col("x"), F.col("y")).alias("i"), sr.series_text(F.col("x"), F.length("a")).alias("t"), sr.series_prefix(F.col("x"), 1).alias("p"), sr.words_count(sr.series_words(F.col("x"), 70)).alias("n"), "a").collect()
    assert [r.j for r in got] == [0.8, pytest.approx(2 / 3), 0.0]
    assert all(r.i for r in got) and all(r.t == r.a for r in got)
    assert [r.p for r in got] == [[2], [2], []] and [r.n for r in got] == [4, 2, 0]


def test_sql_functions(spark):
    from recurgraph.sqlfuncs import register

    register(spark)
    assert [tuple(r) for r in spark.sql("SELECT * FROM recurring_runs(array(1, 4, 7, 10), 10, 0.8) WHERE p = 3 AND start = 1").collect()] == [(3, 1, 3, 1)]
    assert spark.sql("SELECT * FROM sublists(array(1, 4, 7, 10), 2)").count() == 11
    assert spark.sql("SELECT * FROM progressions(array(1, 3, 4, 5, 7, 10), 4, 0.0)").where("progression = array(1, 4, 7, 10)").count() == 1
    assert spark.sql("SELECT series_score(array(1, 4, 7, 10), 10, 0.8D, 'local', 0.9D) AS s").first().s == 3.0
