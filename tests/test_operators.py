"""Graph operators on Spark: worked numbers, oracles, physical parity, edges of the domain."""

import duckdb
import pytest
from pyspark.sql import functions as F

from recurgraph.sources import workloads as w

COLS = "query_id int, q long, k int"


@pytest.fixture(scope="module")
def worked(spark):
    return w.worked(spark).cache()


@pytest.fixture(scope="module")
def ask(spark):
    return lambda *rows: spark.createDataFrame([(i, q, k) for i, (q, k) in enumerate(rows)], COLS)


def listed(df):
    return sorted(map(tuple, df.collect()))


def test_canonical_edges(spark):
    from recurgraph.model import check_edges

    raw = spark.createDataFrame([(1, 2, 1), (1, 1, 2), (1, 3, 3), (2, None, 4), (None, 1, 2)], "t int, u long, v long")
    assert listed(check_edges(raw)) == [(1, 1, 2)]


def test_forms_of_peeling_agree(worked, spark):
    from recurgraph.operators import peeling as p

    assert listed(p.snapshot_core(worked, 2)) == listed(p.snapshot_core(worked, 2, "distributed"))
    assert listed(p.core_numbers(worked)) == listed(p.core_numbers(worked, "distributed"))
    assert p.snapshot_core(worked, 9).count() == 0 == p.snapshot_core(worked, 9, "distributed").count()
    empty = worked.where("t > 99")
    assert p.core_numbers(empty).count() == 0 == p.core_numbers(empty, "distributed").count()


def test_result_does_not_depend_on_order(worked):
    from recurgraph.operators import peeling as p

    assert listed(p.snapshot_core(worked.repartition(7, "v"), 2)) == listed(p.snapshot_core(worked.coalesce(1), 2))


def test_series_and_joint_cores(spark, worked, ask):
    from recurgraph.operators import core_series as cs

    sets = spark.createDataFrame([(1, [1, 2, 3, 7, 8]), (2, list(range(1, 7))), (3, [5, 8])], "set_id int, members array<long>")
    got = {r.set_id: r.series for r in cs.core_series(worked, sets, 2).collect()}
    assert got == {1: [2, 4, 8, 10], 2: [1, 4, 7, 10], 3: []}
    cands = spark.createDataFrame([(1, 2, [4]), (2, 2, [1, 4]), (3, 2, [1, 2, 4]), (4, 2, [1, 3])], "cand_id int, q long, ts array<int>")
    for mode in ("definition", "query_component"):
        got = {r.cand_id: r.members for r in cs.joint_core(worked, cands, 2, mode).collect()}
        assert got == {1: list(range(1, 9)), 2: list(range(1, 7)), 3: [1, 2, 3, 4]}
    tl = {r.u: r.series for r in cs.presence_lists(worked, ask((2, 2)), 2).collect()}
    assert tl[5] == [1, 4, 7, 10] and tl[7] == [2, 4, 8, 9, 10]


def test_connectivity_modes_differ_where_parts_do(spark, ask):
    from recurgraph.operators import core_series as cs

    two = w.from_text(spark, {1: "12 13 23 45 46 56", 2: "12 13 23 45 46 56 14"})
    cands = spark.createDataFrame([(1, 1, [1, 2])], "cand_id int, q long, ts array<int>")
    assert cs.joint_core(two, cands, 2).first().members == [1, 2, 3, 4, 5, 6]
    assert cs.joint_core(two, cands, 2, "query_component").first().members == [1, 2, 3]


def test_pair_index(spark, worked):
    from recurgraph.operators import pair_index as pi

    index = pi.build_pair_index(worked, blocks=3).cache()
    assert listed(index) == listed(pi.build_pair_index(worked, blocks=1))
    packed = pi.compress_pair_index(index).cache()
    assert listed(pi.expand_pair_index(packed)) == listed(index)
    three = {(r.ts, tuple(r.te_list)) for r in packed.where("u = 2 and k = 3").collect()}
    assert three == {(1, (2, 6, 7)), (2, (6, 7)), (6, (7,))}
    assert index.where("u = 2 and k > 3").count() == 0
    assert pi.pairs_at_least(packed, 2, 3).count() == 6
    assert pi.nested_index(packed).where("u = 2 and k = 3").first().agg == {1: [2, 6, 7], 2: [6, 7], 6: [7]}
    old = worked.where("t <= 8")
    grown = pi.extend_pair_index(pi.build_pair_index(old), worked, spark.createDataFrame([(9,), (10,)], "t int"))
    assert listed(grown) == listed(index)


@pytest.mark.parametrize("connectivity", ["definition", "query_component"])
def test_distributed_time_search_equals_kernel(worked, ask, connectivity):
    from recurgraph.operators import searches as se

    for objective in ("local", "emergent"):
        a = se.search_time_distributed(worked, ask((2, 2)), 2, 10, connectivity, eps=0.8, objective=objective, detector="all")
        b = se.search(worked, ask((2, 2)), 10, "time", eps=0.8, objective=objective, connectivity=connectivity, detector="all")
        assert [(round(r.score, 9), r.members, r.series) for r in a.collect()] == [(round(r.score, 9), r.members, r.series) for r in b.collect()]


def test_index_prunes_seeds_but_no_answers(worked, ask):
    from recurgraph.operators import pair_index as pi
    from recurgraph.operators import searches as se

    plain = se.seed_pairs(worked, ask((2, 2)), 2)
    pruned = se.seed_pairs(worked, ask((2, 2)), 2, index=pi.build_pair_index(worked))
    key = lambda df: sorted((tuple(r.ts), tuple(r.members)) for r in df.collect())
    assert key(plain) == key(pruned)


def test_search_edges_of_the_domain(spark, worked, ask):
    from recurgraph.operators import searches as se

    none = se.search(worked, ask((99, 2), (2, 9), (2, 2)), 10, "ib_vertex", eps=1.0, detector="all").collect()
    got = {(r.q, r.k): r.score for r in none}
    assert got[(2, 2)] == 3.0 and got.get((99, 2)) is None and got.get((2, 9)) is None
    with pytest.raises(ValueError):
        se.search(worked, ask((2, 2)), 10, eps=0.0)
    with pytest.raises(ValueError):
        se.search(worked, ask((2, 2)), 10, objective="other")
    assert se.search(worked, ask(), 10).count() == 0


def test_planted_communities_are_found(spark, ask):
    from recurgraph.operators import searches as se

    e = w.planted_edges(spark).cache()
    got = {r.q: r for r in se.search(e, ask((0, 5), (8, 5)), w.WEEKS, "ib_vertex", eps=0.8, detector="spectral").where("rank = 1").collect()}
    assert got[0].members == list(range(6)) and got[0].period == 7 and got[0].score == 10
    assert got[8].members == list(range(3, 9)) and set(got[8].series) == set(w.PLANTED["B"][1])
    runs = se.search(e, ask((8, 5)), w.WEEKS, "closed", eps=0.8, detector="all").first()
    assert runs.score >= 10


def test_competitors(spark, worked, ask):
    from recurgraph.operators import progression_mining as pm

    sub = spark.createDataFrame([(1, 4, 5), (1, 5, 6), (1, 4, 6)], "sub_id int, u long, v long")
    assert pm.time_support(worked, sub).first().series == [1, 3, 4, 5, 7, 10]
    got = pm.search_progression(worked, ask((5, 2), (99, 2))).orderBy("query_id").collect()
    assert got[0].sigma == 4 and got[0].members == [4, 5, 6] and got[0].series == [1, 3, 4, 5, 7, 10]
    assert len(got) == 1 or got[1].sigma is None


def test_quality_measures(spark):
    from recurgraph.operators import quality as q

    e = w.from_text(spark, {1: "12 13 23 34 45", 2: "12 13 23 45", 3: "12 13 23 14 25 45"})
    c = spark.createDataFrame([(1, [1, 2, 3], [1, 2, 3])], "comm_id int, members array<long>, series array<int>")
    s = q.temporal_separability(e, c).first()
    assert s.separability == pytest.approx(0.75) and s.silent == 1
    assert q.temporal_conductance(e, c).first().conductance == pytest.approx(1.0)
    a = q.member_accuracy(spark.createDataFrame([(1, [1, 2, 9])], "comm_id int, members array<long>"), c).first()
    assert (a.precision, a.recall) == (pytest.approx(2 / 3), pytest.approx(2 / 3))


def test_strategies(worked):
    from recurgraph.plans.strategy import peel_strategy, search_strategy

    assert peel_strategy(worked) == "local" and peel_strategy(worked, 3) == "distributed"
    assert search_strategy(worked, 2) == "local" and search_strategy(worked, 2, 3) == "distributed"


def test_files_round_trip(spark, worked, tmp_path):
    from recurgraph.sources import edge_lists as el

    el.write_edges(worked, str(tmp_path / "e"))
    assert listed(el.read_edges(spark, str(tmp_path / "e"))) == listed(worked)
    part = el.read_edges(spark, str(tmp_path / "e"), 2, 4)
    assert listed(part) == listed(worked.where("t between 2 and 4"))
    assert "PushedFilters: [IsNotNull(t), GreaterThanOrEqual(t,2), LessThanOrEqual(t,4)]" in part._jdf.queryExecution().toString()
    (tmp_path / "x.txt").write_text("# a comment\n1 2 7\n2 1 7\n3 3 7\nbad line\n4 5 8\n")
    assert listed(el.read_edge_list(spark, str(tmp_path / "x.txt"))) == [(7, 1, 2), (8, 4, 5)]
    (tmp_path / "x.csv").write_text("t,u,v\n1,5,4\n")
    assert listed(el.read_csv_edges(spark, str(tmp_path / "x.csv"))) == [(1, 4, 5)]
    (tmp_path / "x.json").write_text('{"t": 1, "u": 9, "v": 4}\n')
    assert listed(el.read_json_edges(spark, str(tmp_path / "x.json"))) == [(1, 4, 9)]


TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()
SAMPLE = ["edges_user_day", "snapshot_core_k4_distributed", "core_numbers", "series_jaccard", "autocorrelation", "recurring_runs", "search_ib_vertex_local", "search_closed_emergent", "pair_index_worked", "temporal_conductance", "longest_progression", "as_of_previous_event", "interval_join_events", "cube_orders"]


@pytest.mark.parametrize("name", SAMPLE)
def test_oracles(spark, small, name):
    import __spark_entry__ as entry

    con = duckdb.connect()
    for t in TABLES:
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{small}/{t}.parquet'")
    got = entry.queries()[name](spark, small)
    want = con.execute(entry.oracle_sql()[name])
    cols = sorted(got.columns)
    names = [d[0] for d in want.description]
    assert cols == sorted(names)
    plain = lambda v: round(float(v), 6) if isinstance(v, float) else v
    a = sorted(repr([plain(r[c]) for c in cols]) for r in got.collect())
    b = sorted(repr([plain(r[names.index(c)]) for c in cols]) for r in want.fetchall())
    assert a == b


def test_entry_and_names(spark):
    import __spark_entry__ as entry

    assert set(entry.oracle_sql()) <= set(entry.queries())
    assert entry.entry(spark).count() > 0


def test_searches_with_index_read_its_rows(spark, worked, ask):
    """An empty index gives no seeds; the rows of the query vertex give the answers."""
    from recurgraph.operators import pair_index as pi
    from recurgraph.operators.searches import search

    none = spark.createDataFrame([], "u long, k int, ts int, te int")
    mine = pi.build_pair_index(worked).where("u = 2")
    for method in ("i_time", "i_vertex", "ib_vertex"):
        lost = search(worked, ask((2, 2)), 10, method, eps=0.8, detector="all", tau=15, index=none).first()
        assert lost.score is None and lost.members is None
        got = search(worked, ask((2, 2), (2, 2)), 10, method, eps=0.8, detector="all", tau=3, index=mine).collect()
        assert [(r.query_id, r.score, r.members) for r in sorted(got)] == [(0, 3.0, [1, 2, 3, 4, 5, 6]), (1, 3.0, [1, 2, 3, 4, 5, 6])]


def test_graphs_from_the_index_hold_joint_cores_only(spark, ask):
    """Vertices that share cores with q, but no joint core of two timestamps, are left out;
    answers do not change."""
    from recurgraph.operators import pair_index as pi
    from recurgraph.operators import searches as se

    a, b = [(2, 3), (3, 4), (2, 4)], [(1, 5), (5, 6), (1, 6)]  # q = 1 keeps its triangle with 5 and 6
    rows = [(t, *e) for t in (1, 3, 5, 7) for e in b] + [(t, x, y) for t, ring in ((1, (2, 3, 7)), (3, (2, 4, 8)), (5, (3, 4, 9))) for x, y in ((ring[0], ring[1]), (ring[1], ring[2]), (ring[0], ring[2]))] + [(9, *e) for e in a]
    edges, asked = spark.createDataFrame(rows, "t int, u long, v long"), ask((1, 2)).select("q", "k")
    index = pi.build_pair_index(edges)
    assert {r.u for r in se.graphs_of_queries(edges, asked).collect()} >= {2, 3}
    got = se.graphs_from_index(edges, index, asked)
    assert listed(got.select("t", "u", "v")) == sorted((t, *e) for t in (1, 3, 5, 7) for e in b)
    for method in ("i_time", "i_vertex", "ib_vertex"):
        for objective in ("local", "global", "emergent"):
            x, y = (se.search(edges, ask((1, 2), (2, 2)), 9, method, eps=0.8, detector="all", objective=objective, index=i) for i in (None, index))
            cols = ("query_id", "score", "period", "run_start", "blocks", "members", "series", "rank", "status")
            assert sorted(map(str, x.select(*cols).collect())) == sorted(map(str, y.select(*cols).collect()))


@pytest.fixture(scope="module")
def grouped(spark):
    """Random groups, some of two and some that share pairs, and their edges."""
    import random
    from itertools import combinations

    r = random.Random(7)
    rows = [(t, sorted(r.sample(range(1, 19), r.choice((1, 2, 2, 3, 4, 6))))) for t in range(1, 6) for _ in range(14)]
    pairs = sorted({(t, u, v) for t, m in rows for u, v in combinations(m, 2)})
    return spark.createDataFrame(rows, "t int, members array<long>"), spark.createDataFrame(pairs, "t int, u long, v long")


def test_joint_cores_of_groups_are_those_of_their_edges(grouped, ask):
    from recurgraph.operators import searches as se

    groups, edges = grouped
    found = 0
    for k in (2, 3, 4):
        q = ask((1, k), (5, k), (99, k))
        two, same = se.seed_pairs(groups, q, k), se.seed_pairs(edges, q, k)
        assert listed(two.select("query_id", "q", "ts", "members")) == listed(same.select("query_id", "q", "ts", "members"))
        three, same3 = se.grow_level(groups, two, k), se.grow_level(edges, same, k)
        assert listed(three.select("query_id", "q", "ts", "members")) == listed(same3.select("query_id", "q", "ts", "members"))
        found += two.count() + three.count()
    assert found > 10


def test_components_of_groups_are_those_of_their_edges(grouped, ask):
    from recurgraph.operators.peeling import query_component

    groups, edges = grouped
    few, q = groups.where("size(members) < 4"), ask((1, 2), (5, 2), (99, 2))
    pairs = few.selectExpr("t", "explode(members) u", "members").selectExpr("t", "u", "explode(filter(members, x -> x > u)) v").distinct()
    assert listed(query_component(groups, q)) == listed(query_component(edges, q))
    assert listed(query_component(few, q)) == listed(query_component(pairs, q)) != []


def test_queries_on_users_by_day_make_no_edges(spark, small, monkeypatch):
    """They were made before, which are as many as the square of a group's size."""
    from recurgraph import queries as qs

    def made(*_):
        raise AssertionError("edges were made")

    monkeypatch.setattr(w, "user_day", made)
    for name in ("time_level2", "time_level3", "monotone_violations", "query_component"):
        qs.queries()[name](spark, small)


def test_a_query_beyond_a_worker_takes_the_loop(worked, ask):
    from recurgraph.operators.searches import search

    got = search(worked, ask((2, 2)), 10, "vertex", eps=0.8, detector="all", local_edges=3).first()
    assert (got.score, got.members, got.series) == (3.0, [1, 2, 3, 4, 5, 6], [1, 4, 7, 10])


@pytest.mark.parametrize("name", ["search_exhaustive_local", "search_exhaustive_global", "search_exhaustive_emergent"])
def test_exhaustive_searches_equal_their_sql(spark, small, name):
    test_oracles(spark, small, name)


def test_exhaustive_over_all_sets(spark, ask):
    """A set that is no joint core recurs more often; a vertex without edges has no answer."""
    from recurgraph.operators.searches import search

    got = search(w.counter(spark), ask((1, 2), (1, 3), (9, 2)), 6, "exhaustive_all", eps=0.8, detector="all").collect()
    assert {(r.k, r.score, tuple(r.members), tuple(r.series)) for r in got if r.score} == {(2, 3.0, (1, x, y), (1, 3, 5)) for x, y in ((2, 3), (2, 4), (3, 4))} | {(3, 3.0, (1, 2, 3, 4), (1, 3, 5))}
    assert [(r.q, r.k) for r in got if r.score is None] == [(9, 2)]


def test_index_from_groups_equals_that_from_edges(spark, small):
    """Groups (one empty, one alone, one very large among small ones) against their edges."""
    import numpy as np

    from recurgraph import kernels as kn
    from recurgraph.operators import pair_index as pi

    groups = w.user_day_groups(spark, small).cache()
    edges = w.user_day(spark, small).cache()
    want = listed(pi.build_pair_index(edges))
    assert listed(pi.build_pair_index(groups)) == want
    new = edges.where("t > 20").select("t").distinct()
    assert listed(pi.extend_pair_index(pi.build_pair_index(groups.where("t <= 20")), groups, new)) == want
    assert pi.build_pair_index(groups.where("t > 99")).count() == 0
    rng = np.random.default_rng(3)
    known = np.arange(5, 905, 3)
    for sizes in ([2] * 40 + [1, 0], [250, 3, 4], [12] * 30):
        some = [rng.choice(known, s, replace=False) for s in sizes]
        pairs = sorted({(x, y) for g in some for x in g.tolist() for y in g.tolist() if x != y})
        for cells in (1, 1000, 2**23):
            start, near = kn.lists_of_groups(some, known, cells)
            assert [(known[i], known[j]) for i in range(len(known)) for j in sorted(near[start[i] : start[i + 1]])] == pairs
    a, b = ([(x, y) for x in range(40) for y in range(x) if rng.random() < 0.4] for _ in "ab")
    one, two = (kn.neighbour_lists(*np.array(e).T, 40) for e in (a, b))
    u, core = kn.pair_coreness_arrays(np.array(a).T, np.array(b).T, 3)
    got = kn.pair_coreness_lists(one, two, 3)
    assert dict(zip(u.tolist(), core.tolist())) == {i: c for i, c in enumerate(got.tolist()) if c}


@pytest.mark.parametrize("kept", [None, 0, 300])
def test_groups_are_peeled_without_their_edges(kept):
    """Counting by group gives what lists of neighbours give, whether neighbours in several
    groups are kept, or too many and counted again; a snapshot takes memory for its members
    (it was 8 bytes an edge before)."""
    import tracemalloc

    import numpy as np

    from recurgraph import kernels as kn

    rng = np.random.default_rng(5)
    for n in [1, 2, 9, 30, 60] * 8:
        one, two = ([np.sort(rng.choice(n, int(rng.integers(0, n + 1)), replace=False)) for _ in range(int(rng.integers(0, 8)))] for _ in "ab")
        want = kn.pair_coreness_lists(kn.lists_of_groups(one, np.arange(n)), kn.lists_of_groups(two, np.arange(n)), 2)
        assert kn.pair_coreness_groups(kn.CountedGroups(one, n, kept), kn.CountedGroups(two, n, kept), 2).tolist() == want.tolist()
    tracemalloc.start()
    halves = [np.arange(0, 3000), np.arange(2990, 6000)]  # 9 million edges
    core = kn.pair_coreness_groups(*(kn.CountedGroups(halves, 6000) for _ in "ab"))
    peak = tracemalloc.get_traced_memory()[1]
    tracemalloc.stop()
    assert set(core[:2990]) == {2999} and set(core[2990:]) == {3009} and peak < 8e6


def test_snapshots_travel_once_for_each_other_at_most(spark, monkeypatch):
    """A graph of many members and few snapshots has no more blocks than snapshots (each
    of its groups was sent 8 times or more before)."""
    from recurgraph.operators import pair_index as pi

    groups = spark.createDataFrame([(t, [x, x + 1, x + 2, 50]) for t in (4, 5, 6) for x in range(t, 30)], "t int, members array<long>")
    edges = groups.select("t", F.explode("members").alias("u"), "members").select("t", "u", F.explode("members").alias("v")).where("u < v").distinct()
    want = listed(pi.build_pair_index(edges, blocks=1))
    for limit in ("TASK_MEMBERS", "TASK_EDGES"):
        monkeypatch.setattr(pi, limit, 1, raising=False)
    for graph in (groups, edges):
        assert listed(pi.build_pair_index(graph)) == want and want

    def held(least):
        def run(key, pdf):
            return pdf.assign(u=pdf["blocks"], k=len(pdf), ts=key[0], te=key[1])[["u", "k", "ts", "te"]].astype({"u": "int64", "k": "int32", "ts": "int32", "te": "int32"}).head(1)

        return run

    monkeypatch.setattr(pi, "_pairs_kernel", held)
    for graph in (groups, edges):
        got = pi.build_pair_index(graph).collect()
        assert {r.u for r in got} == {3} and sum(r.k for r in got) == 3 * graph.count()


def test_cores_are_read_off_the_index_where_it_lies(spark, worked, ask):
    """Neither the rows of the index nor those of its pairs travel to be joined (the index
    was sorted and sent twice before)."""
    from recurgraph.operators import pair_index as pi
    from recurgraph.operators import searches as se

    index = spark.createDataFrame(pi.build_pair_index(worked, blocks=2).collect(), "u long, k int, ts int, te int")
    got = se.indexed_pairs(index, ask((2, 3)), 3)
    plan = got._jdf.queryExecution().sparkPlan().toString()
    assert plan.count("BroadcastHashJoin") == 2 and "SortMergeJoin" not in plan
    assert listed(got.select("ts", "members")) == listed(se.seed_pairs(worked, ask((2, 3)), 3).select("ts", "members"))


MOVED = ["edges_worked", "candidate_record", "pair_index_worked", "pair_coreness", "recurring_runs", "recurring_runs_loose", "score_emergent", "score_global_all_runs", "parent_lists"]


@pytest.mark.parametrize("name", MOVED)
def test_queries_on_given_tables_equal_their_sql(spark, small, name):
    import __spark_entry__ as entry

    test_oracles(spark, small, name)
    assert entry.queries()[name](spark, small).count() > 0


def test_scores_and_accuracy_of_given_series(spark, small):
    import __spark_entry__ as entry

    from recurgraph import queries as graph
    from recurgraph.functions import periodicity as per
    from recurgraph.operators import quality as q

    series = {r.u: tuple(r.ts) for r in graph._user_series(spark, small).collect()}
    runs = {u: per.recurring_runs(ts, 30, 0.8, per.periods(ts, 30, "all")) for u, ts in series.items()}
    got = {r.sid: r.score for r in entry.queries()["score_global_disjoint"](spark, small).collect()}
    assert got == {u: float(per.score_global(r)) for u, r in runs.items()} and any(got.values())
    spectral = {u: set(per.periods(ts, 30)) for u, ts in series.items()}
    true = {u: {r[0] for r in x} for u, x in runs.items()}
    hit = sum(len(spectral[u] & true[u]) for u in series)
    a = entry.queries()["period_accuracy"](spark, small).first()
    assert a.precision == pytest.approx(hit / sum(map(len, spectral.values()))) and a.recall == pytest.approx(hit / sum(map(len, true.values())))
    none = q.period_accuracy(spark.createDataFrame([([],)], "series array<int>"), 30).first()
    assert none.precision is None and none.recall is None


def test_pairs_read_off_the_index_equal_joint_cores(spark, worked, ask):
    from recurgraph.operators import pair_index as pi
    from recurgraph.operators import searches as se

    key = lambda df: sorted((r.query_id, r.q, tuple(r.ts), tuple(r.members)) for r in df.collect())
    for k in (2, 3):
        asked = ask((2, k), (5, k), (99, k), (2, k))
        want = key(se.seed_pairs(worked, asked, k))
        assert want and key(se.indexed_pairs(pi.build_pair_index(worked), asked, k)) == want


@pytest.mark.parametrize("tolerance", [0.0, 0.3])
def test_progressions_need_their_own_edges_only(spark, ask, tolerance):
    """Of each query's graph only what three timestamps of a progression share is sent to a
    task (it was all core edges before); groups give the answers of their edges, and those
    are the answers of the search on the whole graph."""
    import random
    from itertools import combinations

    from recurgraph import kernels as kn
    from recurgraph.operators import progression_mining as pm

    r = random.Random(11)
    given = [(t, sorted(r.sample(range(1, 11), r.choice((2, 3, 5))))) for t in range(1, 10) for _ in range(5)]
    rows = sorted({(t, u, v) for t, m in given for u, v in combinations(m, 2)})
    groups, edges = spark.createDataFrame(given, "t int, members array<long>"), spark.createDataFrame(rows, "t int, u long, v long")
    found = 0
    for k in (1, 2):
        q = ask((1, k), (5, k), (99, k))
        sent = pm.graphs_of_progressions(edges, q.select("q", "k"), tolerance)
        assert sent.where("q = 1").count() < len(rows)
        got, same = (pm.search_progression(e, q, tolerance).drop("seconds").orderBy("query_id").collect() for e in (edges, groups))
        assert got == same and [r.q for r in got] == [1, 5, 99]
        for r in got:
            want = kn.search_progression(kn.LocalGraph(rows, 0), r.q, k, tolerance)
            if want is None or not want[0]:
                assert r.sigma is None and r.members is None and r.series is None
                continue
            found += 1
            assert (r.sigma, tuple(r.progression), len(r.members)) == (want[2], want[1], want[0].bit_count()) and set(r.progression) <= set(r.series)
    assert found


def test_triples_in_rows_are_found_both_ways():
    import numpy as np

    from recurgraph import kernels as kn

    rng = np.random.default_rng(5)
    held = rng.random((60, 70)) < rng.random((60, 1)) * 0.3
    every = [(a, b, c) for a in range(70) for b in range(a + 1, 70) for c in range(b + 1, 70)]
    for wanted in ([], [every[i] for i in rng.choice(len(every), 40, replace=False)], every[::7]):
        at, abc = kn.triples_in(held, wanted, cells=500)
        assert sorted(zip(at.tolist(), map(tuple, abc.tolist()))) == [(r, w) for r in range(60) for w in sorted(wanted) if held[r, list(w)].all()]


def test_searches_without_index_peel_their_own_pairs_only(spark, grouped, ask, monkeypatch):
    """The whole index was built before, or all core edges of q sent; pairs and vertices are
    those of the index."""
    from recurgraph.operators import pair_index as pi
    from recurgraph.operators import searches as se

    edges = grouped[1]
    far = edges.select("t", (F.col("u") + 100).alias("u"), (F.col("v") + 100).alias("v")).where("t != 2")  # a part of its own
    both = edges.union(far).cache()
    index = pi.build_pair_index(both).cache()
    asked = ask((1, 2), (5, 2), (5, 3), (105, 3), (999, 2)).select("q", "k")
    packed = pi.packed_snapshots(both, asked).cache()
    cores = pi.pair_cores_of_queries(packed, asked).cache()
    got = {(r.q, r.k, s, t) for r in cores.collect() for s, t in zip(r.ts, r.te)}
    want = {(r.q, r.k, p.ts, p.te) for r in pi.pairs_of_queries(index, asked).collect() for p in r.pairs}
    assert got == want and {x[:2] for x in got} == {(1, 2), (5, 2), (5, 3), (105, 3)}
    edge = lambda df: {(r.q, r.k, r.u) for r in df.select("q", "k", F.explode(F.array("u", "v")).alias("u")).collect()}
    assert edge(pi.graphs_of_pair_cores(packed, cores)) == edge(se.graphs_from_index(both, index, asked))

    def built(*_, **__):
        raise AssertionError("the whole index was built")

    q = ask((1, 2), (5, 3))
    cols = ("query_id", "score", "members", "series", "rank")
    known = sorted(map(str, se.search(both, q, 5, "i_time", eps=0.8, detector="all", index=index).select(*cols).collect()))
    monkeypatch.setattr(se, "build_pair_index", built)
    monkeypatch.setattr(se, "graphs_of_queries", built)
    for method in ("i_time", "closed", "time"):
        assert sorted(map(str, se.search(both, q, 5, method, eps=0.8, detector="all").select(*cols).collect())) == known


def test_agreement_makes_no_edges(spark, small, monkeypatch):
    """Groups are searched with the answers of their edges, by all methods, and no edge is made."""
    from recurgraph.operators import searches as se
    from recurgraph.queries import PLANS

    edges, groups = w.user_day(spark, small).cache(), w.user_day_groups(spark, small).cache()
    q = w.sample_queries(groups, 2, 4)
    assert q.collect() == w.sample_queries(edges, 2, 4).collect() and q.count() == 4
    for method in ("time", "i_time", "ib_vertex", "closed"):
        got, want = (se.search(x, q, 30, method, eps=0.2, detector="spectral").select("query_id", "q", "score", "members", "series", "rank", "status").orderBy("query_id", "rank").collect() for x in (groups, edges))
        assert got == want
    monkeypatch.setattr(w, "user_day", None)
    monkeypatch.setattr(w, "_pairs", None)
    rows = PLANS["agreement"](spark, small).collect()
    assert len(rows) == 6 and all(r.equal in (1.0, None) for r in rows)
