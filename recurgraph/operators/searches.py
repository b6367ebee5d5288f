"""Recurring community search: every method, variant and objective behind one frame.

A plan cuts the graph, for each distinct query vertex, to the vertices that share a k-core
with it at two timestamps or more; those small graphs are dealt to tasks by query, and
what is sequential inside a query runs in the kernel.  A query whose graph is beyond one
worker takes the distributed loop instead.  Methods with index read the rows of the
pair-core index that the query vertex has.  Where no index is given, the pairs of the
query's timestamps are peeled first: graphs hold the vertices of their joint cores only,
and methods with index read which pairs have one.
"""

from __future__ import annotations

import math
import time

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from recurgraph.model import ANSWERS, arcs, check_options
from recurgraph.operators.core_series import joint_core
from recurgraph.operators.pair_index import build_pair_index, graphs_of_pair_cores, packed_snapshots, pair_cores_of_queries, pairs_of_queries
from recurgraph.operators.peeling import core_edges, snapshot_core
from recurgraph.plans.strategy import LOCAL_EDGES, peel_strategy
from recurgraph.runtime import cut

#: Method names: time and vertex searches with (i) index and (b) batch deletion, closed
#: sets, exhaustion.
METHODS = ("time", "i_time", "vertex", "i_vertex", "b_vertex", "ib_vertex", "closed", "exhaustive", "exhaustive_all")


def _kernel(method: str, length: int, options: dict):
    indexed, opts = method.startswith("i"), {k: v for k, v in options.items() if k not in ("tau", "prune")}

    def run(left, right):
        import pandas as pd

        from recurgraph import kernels as kn
        from recurgraph.functions import periodicity as per

        q, k, pairs = int(right["q"].iloc[0]), int(right["k"].iloc[0]), right["pairs"].iloc[0]
        began = time.perf_counter()
        if "members" in left.columns:
            g = kn.GroupGraph(left["t"], left["members"], length)
        else:
            t, u, v = (left[c].to_numpy() for c in ("t", "u", "v"))
            if not method.startswith("exhaustive") and len(left) > kn.WIDE:
                t, u, v = kn.trimmed(t, u, v, q, k)
            g = kn.LocalGraph(zip(t.tolist(), u.tolist(), v.tolist(), strict=True), length)
        s = kn.Search(g, q, k, **opts)
        if indexed:
            s.pairs = {}
            for p in pairs if pairs is not None else ():
                s.pairs.setdefault(int(p["ts"]), set()).add(int(p["te"]))
        if not method.startswith("exhaustive"):
            s.trim()
        if method in ("time", "i_time"):
            s.by_time(options.get("prune", True))
        elif method.endswith("vertex"):
            s.by_vertex(options.get("tau", 15), method in ("b_vertex", "ib_vertex"))
        elif method == "closed":
            s.by_closure()
        else:
            s.by_exhaustion("all" if method.endswith("all") else "closed")
        counts = (s.status, s.candidates, s.calls, s.generated, time.perf_counter() - began)
        out, top = [], s.optima()
        for rank, (m, ts) in enumerate(top):
            b = per.best_run(s.runs(ts), length, s.objective, s.gamma)
            out.append((q, k, s.best, b[0], b[1], b[2], s.g.members(m), list(ts), rank + 1, *counts))
        if not top:
            out.append((q, k, None, None, None, None, None, None, 1, *counts))
        got = pd.DataFrame(out, columns=[f.name for f in ANSWERS.fields[1:]])
        return got.astype({"period": "Int32", "run_start": "Int32", "blocks": "Int32"})

    return run


def graphs_of_queries(edges: DataFrame, asked: DataFrame, strategy: str = "local") -> DataFrame:
    """(q, k, t, u, v): for each row of ``asked(q, k)`` the core edges at its timestamps
    between vertices that share a k-core with it at two or more."""
    out = None
    for k in sorted(r["k"] for r in asked.select("k").distinct().collect()):  # a few small numbers
        members = cut(snapshot_core(edges, k, strategy))
        mine = asked.where(F.col("k") == k)
        at = cut(members.join(mine, F.col("u") == F.col("q")).select("q", "k", "t"))
        twice = members.join(at, "t").groupBy("q", "k", "u").agg(F.count(F.lit(1)).alias("c")).where("c >= 2").select("q", "k", "u")
        inside = edges.join(members, ["t", "u"], "left_semi").join(members.withColumnRenamed("u", "v"), ["t", "v"], "left_semi")
        part = inside.join(at, "t").join(twice, ["q", "k", "u"], "left_semi").join(twice.withColumnRenamed("u", "v"), ["q", "k", "v"], "left_semi").select("q", "k", "t", "u", "v")
        out = part if out is None else out.union(part)
    return out


def graphs_from_index(edges: DataFrame, index: DataFrame, asked: DataFrame) -> DataFrame:
    """(q, k, t, u, v) by a whole index: as ``graphs_of_queries``, less the vertices that are in no joint core
    of two timestamps with q, and the timestamps without one.

    A joint core of more timestamps lies inside that of each two of them, so the index
    tells all vertices and timestamps of every answer.
    """
    rows = index.select("u", F.col("k").alias("core"), "ts", "te")
    at = cut(asked.join(rows, F.col("u") == F.col("q")).where("core >= k").select("q", "k", "ts", "te"))
    held = cut(rows.join(at, ["ts", "te"]).where("core >= k").select("q", "k", "u").distinct())
    times = at.select("q", "k", F.col("ts").alias("t")).union(at.select("q", "k", "te")).distinct()
    inside = edges.join(held, "u").join(held.withColumnRenamed("u", "v"), ["q", "k", "v"], "left_semi")
    return inside.join(times, ["q", "k", "t"], "left_semi").select("q", "k", "t", "u", "v")


def groups_of_queries(groups: DataFrame, asked: DataFrame) -> DataFrame:
    """(q, k, t, members): for each row of ``asked(q, k)`` all ``groups(t, members)`` of the timestamps q has."""
    held = groups.select("t", F.explode("members").alias("q"))
    at = cut(held.join(asked, "q").select("q", "k", "t").distinct())
    return groups.join(at, "t").select("q", "k", "t", "members")


def search(edges: DataFrame, queries: DataFrame, length: int, method: str = "ib_vertex", eps: float = 0.2, objective: str = "local", gamma: float = 0.9, connectivity: str = "definition", index: DataFrame | None = None, local_edges: int = LOCAL_EDGES, **options) -> DataFrame:
    """Answers for every row of ``queries(query_id, q, k)``; one with rank 1 and a null
    score where nothing recurs.

    ``index``: rows of ``build_pair_index``, read by the methods with index; without, what
    the queries need of it is made first.  Queries that ask the same are answered once.  A query with more than
    ``local_edges`` edges is searched by the distributed loop of its family.
    ``edges`` may be ``groups(t, members)`` instead, whose members are all neighbours of
    each other at t: a query's groups travel, and its task holds a mask for each of them,
    so no edge is made and every query is one of a worker.
    ``options``: detector, rank, band, global_mode, min_period, tau, prune, first_only,
    budget.  A query that exceeds its budget of work says so in ``status``.
    """
    check_options(eps, gamma, objective, connectivity)
    if method not in METHODS:
        raise ValueError(f"method is one of {METHODS}")
    spark = edges.sparkSession
    asked = cut(queries.select("query_id", F.col("q").cast("long").alias("q"), F.col("k").cast("int").alias("k")))
    distinct = asked.select("q", "k").distinct()
    if asked.isEmpty():
        return spark.createDataFrame([], ANSWERS)
    indexed, exhaustive = method.startswith("i"), method.startswith("exhaustive")
    made = "members" in edges.columns
    if not made:
        edges = edges.select("t", "u", "v")
    elif indexed and index is None:
        index = cut(build_pair_index(edges))
    whole = indexed and index is None
    if not whole and not made:
        edges = cut(edges)
    strategy = "local" if whole or exhaustive or made else peel_strategy(edges, local_edges)
    pairs = pairs_of_queries(index, distinct) if indexed and not whole else spark.createDataFrame([], "q long, k int, pairs array<struct<ts: int, te: int>>")
    if made:
        graphs = cut(groups_of_queries(edges, distinct))
    elif exhaustive:  # a vertex set outside every core still counts; at most 20 vertices
        ks = distinct.select("k").distinct()
        graphs = edges.withColumn("k", F.explode(F.array(*[F.lit(r["k"]) for r in ks.collect()]))).join(distinct, "k")
        graphs = graphs.select(F.col("q").alias("q"), F.col("k").alias("k"), "t", "u", "v")  # names of their own: both sides of the cogroup come from distinct
    elif index is None and strategy == "local":
        packed = cut(packed_snapshots(edges, distinct))
        cores = cut(pair_cores_of_queries(packed, distinct))
        graphs = cut(graphs_of_pair_cores(packed, cores))
        if whole:
            pairs = cores.groupBy("q", "k").agg(F.flatten(F.collect_list(F.arrays_zip("ts", "te"))).alias("pairs"))
    else:
        graphs = cut(graphs_of_queries(edges, distinct, strategy))
    options |= {"eps": eps, "objective": objective, "gamma": gamma, "connectivity": connectivity}
    large, found = [], None
    if not exhaustive and not made:
        large = [(r["q"], r["k"]) for r in graphs.groupBy("q", "k").agg(F.count(F.lit(1)).alias("n")).where(F.col("n") > local_edges).collect()]  # some of the queries
    if large:
        if whole:
            edges = cut(edges)
            index = cut(build_pair_index(edges, least=min(k for _, k in large)))
        rest = spark.createDataFrame(large, "q long, k int")
        distinct, graphs = distinct.join(rest, ["q", "k"], "left_anti"), graphs.join(rest, ["q", "k"], "left_anti")
    sent = distinct.join(pairs, ["q", "k"], "left")
    schema = ANSWERS.fields[1:]
    found = graphs.groupBy("q", "k").cogroup(sent.groupBy("q", "k")).applyInPandas(_kernel(method, length, options), type(ANSWERS)(schema))
    for q, k in large:
        found = found.union(_distributed(edges, q, k, length, method, index, {x: y for x, y in options.items() if x not in ("tau", "prune", "first_only", "budget")}))
    return asked.join(found, ["q", "k"]).select(*[f.name for f in ANSWERS.fields])


def _distributed(edges: DataFrame, q: int, k: int, length: int, method: str, index: DataFrame | None, options: dict) -> DataFrame:
    """One query beyond a worker, in the columns of an answer less its number."""
    one = edges.sparkSession.createDataFrame([(0, q, k)], "query_id int, q long, k int")
    began = time.perf_counter()
    run = search_vertex_distributed if "vertex" in method else search_time_distributed
    got = cut(run(edges, one, k, length, index=index if method.startswith("i") else None, **options))
    names = ("score", "period", "run_start", "blocks", "members", "series")
    row = one.select("q", "k").join(got.select("q", *names, "rank"), "q", "left")
    took, null = F.lit(time.perf_counter() - began), F.lit(None).cast("long")
    return row.select("q", "k", *names, F.coalesce("rank", F.lit(1)).alias("rank"), F.lit("ok").alias("status"), null.alias("candidates"), null.alias("core_calls"), null.alias("sublists"), took.alias("seconds"))


def search_time(edges, queries, length, index: bool = False, **options) -> DataFrame:
    """Timestamps grow level by level; with ``index`` (True, or the index's rows) pairs are
    checked before their core."""
    rows = {"index": index} if isinstance(index, DataFrame) else {}
    return search(edges, queries, length, "time" if index is False else "i_time", **rows, **options)


def search_vertex(edges, queries, length, index: bool = False, batch_deletion: bool = False, **options) -> DataFrame:
    """Vertices with the shortest presence list are examined and deleted first."""
    rows = {"index": index} if isinstance(index, DataFrame) else {}
    name = {(0, 0): "vertex", (1, 0): "i_vertex", (0, 1): "b_vertex", (1, 1): "ib_vertex"}[int(index is not False), int(batch_deletion)]
    return search(edges, queries, length, name, **rows, **options)


def search_closed(edges, queries, length, **options) -> DataFrame:
    """Each closed pair of timestamps and members is visited once."""
    return search(edges, queries, length, "closed", **options)


def search_exhaustive(edges, queries, length, family: str = "closed", **options) -> DataFrame:
    """All vertex sets around q (at most 20 vertices)."""
    return search(edges, queries, length, "exhaustive_all" if family == "all" else "exhaustive", **options)


# the time search as a distributed level loop, for graphs beyond one worker


def seed_pairs(edges: DataFrame, queries: DataFrame, k: int, connectivity: str = "definition", index: DataFrame | None = None) -> DataFrame:
    """(query_id, q, ts, members): joint cores of all pairs of the query's timestamps.

    Here and in ``grow_level``, ``edges`` may be ``groups(t, members)`` instead.
    """
    q = queries.select("query_id", "q")
    if "members" in edges.columns:
        ones = q.join(edges.select(F.array("t").alias("ts")).distinct())
        at = cut(_cores_of(edges, ones, k, connectivity).select("query_id", "q", F.col("ts")[0].alias("t")))
    else:
        cores = cut(snapshot_core(edges, k))
        at = cut(cores.join(F.broadcast(q), F.col("u") == F.col("q")).select("query_id", "q", "t"))
    pairs = at.join(at.select("query_id", F.col("t").alias("t2")), "query_id").where("t < t2")
    if index is not None:
        may = index.where((F.col("k") >= k)).select(F.col("u").alias("q"), F.col("ts").alias("t"), F.col("te").alias("t2")).distinct()
        pairs = pairs.join(may, ["q", "t", "t2"], "left_semi")
    cands = pairs.select("query_id", "q", F.array("t", "t2").alias("ts"))
    return _cores_of(edges, cands, k, connectivity)


def indexed_pairs(index: DataFrame, queries: DataFrame, k: int) -> DataFrame:
    """As ``seed_pairs``, read off the whole index: a joint core of two timestamps is what
    has a coreness of ``k`` or more over them, so no edge is read again."""
    rows = index.where(F.col("k") >= k).select("u", "ts", "te")
    asked = F.broadcast(queries.select("query_id", "q", F.col("q").alias("u")))  # the queries asked
    # a row per query and pair of snapshots: the index, which has one per vertex, stays where it is
    at = F.broadcast(rows.join(asked, "u").select("query_id", "q", "ts", "te"))
    held = rows.join(at, ["ts", "te"]).groupBy("query_id", "q", "ts", "te").agg(F.array_sort(F.collect_list("u")).alias("members"))
    return held.select("query_id", "q", F.array("ts", "te").alias("ts"), "members")


def _cores_of(edges: DataFrame, cands: DataFrame, k: int, connectivity: str) -> DataFrame:
    if "members" in edges.columns:  # tasks start from all vertices: supersets need not travel
        cands = cands.select("query_id", "q", "ts")
    named = cut(cands.withColumn("cand_id", F.struct("query_id", "ts")))
    cols = [c for c in ("cand_id", "q", "ts", "members") if c in named.columns]
    got = joint_core(edges, named.select(*cols), k, connectivity)
    return cut(got.select(F.col("cand_id.query_id").alias("query_id"), "q", "ts", "members"))


def grow_level(edges: DataFrame, level: DataFrame, k: int, connectivity: str = "definition") -> DataFrame:
    """Joint cores of sets one timestamp longer: two sets with the same beginning join."""
    n = F.size("ts")
    a = level.select("query_id", "q", F.slice("ts", 1, n - 1).alias("head"), F.element_at("ts", -1).alias("x"), F.col("members").alias("mx"))
    b = level.select("query_id", F.slice("ts", 1, n - 1).alias("head"), F.element_at("ts", -1).alias("y"), F.col("members").alias("my"))
    both = a.join(b, ["query_id", "head"]).where("x < y")
    seeds = both.select("query_id", "q", F.concat("head", F.array("x", "y")).alias("ts"), F.array_intersect("mx", "my").alias("members"))
    seeds = seeds.where((F.size("members") > k) & F.array_contains("members", F.col("q")))
    return _cores_of(edges, prune_level(seeds, level), k, connectivity)


def prune_level(seeds: DataFrame, level: DataFrame) -> DataFrame:
    """Seeds all of whose subsets one timestamp shorter are in the level before."""
    parts = seeds.select("query_id", "ts", F.explode("ts").alias("x")).select("query_id", "ts", F.array_except("ts", F.array("x")).alias("part"))
    have = level.select("query_id", F.col("ts").alias("part"))
    ok = parts.join(have, ["query_id", "part"], "left_semi").groupBy("query_id", "ts").agg(F.count(F.lit(1)).alias("c")).where(F.col("c") == F.size("ts"))
    return seeds.join(ok.select("query_id", "ts"), ["query_id", "ts"], "left_semi")


def time_levels(edges: DataFrame, queries: DataFrame, k: int, connectivity: str = "definition", index: DataFrame | None = None, max_levels: int = 60, holding: DataFrame | None = None) -> DataFrame:
    """All (query_id, q, ts, members) with a joint core over at least two timestamps;
    with ``holding(u)`` only those that have one of its vertices."""

    def kept(level: DataFrame) -> DataFrame:
        if holding is None:
            return level
        able = level.select("query_id", "ts", F.explode("members").alias("u")).join(holding, "u", "left_semi").select("query_id", "ts").distinct()
        return cut(level.join(able, ["query_id", "ts"], "left_semi"))

    level = kept(seed_pairs(edges, queries, k, connectivity, index))
    found = level
    for _ in range(max_levels):
        if level.isEmpty():
            return found
        level = kept(grow_level(edges, level, k, connectivity))
        found = found.union(level)
    raise RuntimeError("levels did not end")


def record_candidates(levels: DataFrame) -> DataFrame:
    """(query_id, q, members, series): equal joint cores are one candidate with all their timestamps."""
    return levels.groupBy("query_id", "q", "members").agg(F.array_sort(F.array_distinct(F.flatten(F.collect_list("ts")))).alias("series"))


def evaluate(record: DataFrame, length: int, eps: float = 0.2, objective: str = "local", gamma: float = 0.9, **detect) -> DataFrame:
    """``record`` with score, period, run_start and blocks; candidates that do not recur go."""
    check_options(eps, gamma, objective, "definition")

    def score(batches):
        from recurgraph.functions import periodicity as per

        for pdf in batches:
            rows = []
            for ts in pdf["series"]:
                ts = tuple(int(t) for t in ts)
                runs = per.recurring_runs(ts, length, eps, per.periods(ts, length, **detect))
                b = per.best_run(runs, length, objective, gamma) or (None, None, None, None)
                rows.append((per.score(runs, length, objective, gamma), *b[:3]))
            pdf = pdf.copy()
            for i, c in enumerate(("score", "period", "run_start", "blocks")):
                pdf[c] = [r[i] for r in rows]
            got = pdf[pdf["score"] > 0]
            yield got.astype({"period": "int32", "run_start": "int32", "blocks": "int32"})

    names = ", ".join(f"{k} {t}" for k, t in record.dtypes)
    return record.mapInPandas(score, f"{names}, score double, period int, run_start int, blocks int")


def maximal_optima(scored: DataFrame) -> DataFrame:
    """The best of each query, without sets inside another best one; ranked larger first."""
    from pyspark.sql import Window

    best = scored.withColumn("_top", F.max("score").over(Window.partitionBy("query_id"))).where(F.col("score") >= F.col("_top") - 1e-12).drop("_top")
    best = cut(best)
    other = best.select("query_id", F.col("members").alias("_o"))
    inside = best.join(other, "query_id").where((F.size("_o") > F.size("members")) & (F.size(F.array_except("members", "_o")) == 0)).select("query_id", "members").distinct()
    top = best.join(inside, ["query_id", "members"], "left_anti")
    order = Window.partitionBy("query_id").orderBy(F.desc(F.size("members")), "members")
    return top.withColumn("rank", F.row_number().over(order))


def search_time_distributed(edges: DataFrame, queries: DataFrame, k: int, length: int, connectivity: str = "definition", index: DataFrame | None = None, **options) -> DataFrame:
    """The time search without a local kernel: levels, record, evaluation and ranking as plans."""
    return maximal_optima(evaluate(record_candidates(time_levels(edges, queries, k, connectivity, index)), length, **options))


def search_vertex_distributed(edges: DataFrame, queries: DataFrame, k: int, length: int, connectivity: str = "definition", index: DataFrame | None = None, max_lists: int = 100_000, **options) -> DataFrame:
    """The vertex search without a local kernel, one query after the other.

    Presence lists are a plan over the alive core edges.  All vertices of the shortest list
    go together: the joint cores over its timestamps that hold one of them grow level by
    level, those that are whole joint cores of the graph are evaluated, and the vertices
    are deleted.  Lists too short to beat the best answer are deleted at once.
    """
    out = None
    for r in queries.select("query_id", "q").collect():  # the few queries beyond a worker
        one = edges.sparkSession.createDataFrame([(r["query_id"], r["q"])], "query_id int, q long")
        got = _vertex_loop(edges, one, r["q"], k, length, connectivity, index, max_lists, options)
        out = got if out is None or got is None else out.union(got)
    return maximal_optima(out)


def _vertex_loop(edges, one, q, k, length, connectivity, index, max_lists, options):
    objective, every = options.get("objective", "local"), options.get("global_mode") == "all_runs"
    counted = objective == "local" or (objective == "global" and not every)  # no list scores over its length
    scored = {x: y for x, y in options.items() if x != "global_mode"}
    whole = cut(core_edges(edges, k, "distributed"))
    alive, best, found = whole, 0.0, None
    for _ in range(max_lists):
        members = arcs(alive).select("t", "u").distinct()
        at = members.where(F.col("u") == q).select("t")
        lists = cut(members.join(at, "t", "left_semi").groupBy("u").agg(F.array_sort(F.collect_set("t")).alias("series")))
        need = max(2, math.ceil(best - 1e-12)) if counted else 2
        shape = lists.agg(F.min(F.struct(F.size("series").alias("n"), "series")).alias("least"), F.max_by(F.size("series"), (F.col("u") == q).cast("int")).alias("mine")).first()
        if shape["least"] is None or shape["mine"] < need or lists.where(F.col("u") == q).isEmpty():
            break
        if shape["least"]["n"] < need:
            gone = lists.where(F.size("series") < need).select("u")
        else:
            ts = shape["least"]["series"]
            gone = cut(lists.where(F.col("series") == F.array(*[F.lit(t) for t in ts])).select("u"))
            levels = time_levels(alive.where(F.col("t").isin(ts)), one, k, connectivity, index, holding=gone)
            got = cut(evaluate(record_candidates(levels), length, **scored))
            named = got.select(F.struct("query_id", "series").alias("cand_id"), "q", F.col("series").alias("ts"), F.col("members").alias("mine"))
            true = joint_core(whole, named.select("cand_id", "q", "ts"), k, connectivity).join(named.select("cand_id", "mine"), "cand_id").where("members = mine")
            got = cut(got.join(true.select(F.col("cand_id.series").alias("series")), "series", "left_semi").select(*got.columns))
            top = got.agg(F.max("score")).first()[0]
            if top is not None and top >= best - 1e-12:
                best, found = max(best, top), got if found is None else cut(found.union(got).where(F.col("score") >= max(best, top) - 1e-12))
        left = alive.join(gone, "u", "left_anti").join(gone.withColumnRenamed("u", "v"), "v", "left_anti").select("t", "u", "v")
        alive = cut(core_edges(left, k, "distributed"))
    if found is None:
        found = evaluate(record_candidates(edges.sparkSession.createDataFrame([], "query_id int, q long, ts array<int>, members array<long>")), length, **scored)
    return found
