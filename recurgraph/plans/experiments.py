"""The experiment workloads, re-run on graphs from the given tables.

Every experiment returns one row per setting with counts of work beside seconds: seconds
depend on the machine, the counters do not.  Each setting asks 500 query vertices, in
hashed order and cyclically where a graph has fewer, as the published runs do; equal
queries are answered once.  A search that takes more than ``CAP`` seconds is unfinished:
its answer counts nowhere, and a mean over unfinished searches is INF (null).
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from recurgraph.operators.pair_index import build_pair_index, compress_pair_index, index_stats
from recurgraph.operators.progression_mining import search_progression
from recurgraph.operators.quality import speedups, temporal_conductance, temporal_separability, timings
from recurgraph.operators.searches import search
from recurgraph.runtime import cut
from recurgraph.sources import workloads as w

#: Workload and k: the published default 4 where the graph has such cores and is not one core
#: as a whole; denser graphs take a higher k, sparser ones a lower.
SETTINGS = {"supplier_week": 5, "nation_week": 7, "part_month": 3, "user_day": 4, "customer_supplier_month": 3, "nation_day": 3, "planted": 5}
MAIN = ("i_time", "ib_vertex")
RIVALS = {"exact_progression": 0.0, "loose_progression": 0.1}
EPS, TAU, QUERIES, CAP = 0.2, 15, 500, 0.25
#: All graphs but the one of 2,399 snapshots, whose index has 2.9 million pairs to peel.
NAMES = tuple(n for n in SETTINGS if n != "nation_day")


def _graph(spark: SparkSession, d: str, name: str) -> DataFrame:
    return cut(w.WORKLOADS[name](spark, d))


def _runs(edges: DataFrame, name: str, queries: DataFrame, methods=MAIN, cap: float = CAP, **options) -> dict[str, DataFrame]:
    """Answers by method; the index is built once, before the queries."""
    options = {"eps": EPS, "detector": "spectral", "tau": TAU, "seconds": cap} | options
    ks = [r["k"] for r in queries.select("k").distinct().collect()]  # one number
    index = cut(build_pair_index(edges, least=min(ks))) if ks and any(m.startswith("i") for m in methods) else None
    return {m: cut(search(edges, queries, w.LENGTH[name], m, index=index, **options)) for m in methods}


def _rivals(edges: DataFrame, queries: DataFrame, cap: float = CAP) -> dict[str, DataFrame]:
    """Answers of the competitors, in the columns that timings take."""
    none = F.lit(None).cast("long")
    got = {m: search_progression(edges, queries, tolerance, seconds=cap) for m, tolerance in RIVALS.items()}
    return {m: cut(r.withColumns({"rank": F.lit(1), "score": F.col("sigma").cast("double"), "core_calls": none, "candidates": none, "sublists": none})) for m, r in got.items()}


def _four(edges: DataFrame, name: str, queries: DataFrame, **options) -> dict[str, DataFrame]:
    return _runs(edges, name, queries, **options) | _rivals(edges, queries)


def _labelled(times: DataFrame, **labels) -> DataFrame:
    return times.select(*[F.lit(v).alias(k) for k, v in labels.items()], "*")


def _union(parts: list[DataFrame]) -> DataFrame:
    out = parts[0]
    for p in parts[1:]:
        out = out.unionByName(p)
    return out


def _quality(edges: DataFrame, found: DataFrame, method: str, name: str) -> DataFrame:
    """Means over the distinct queries whose search ended; a query without a community counts 0."""
    one = cut(found.where("rank = 1").dropDuplicates(["q"]))
    ended = one.where("status = 'ok'")
    comms = cut(ended.where("members is not null").select(F.col("query_id").alias("comm_id"), "members", "series"))
    j = temporal_separability(edges, comms).join(temporal_conductance(edges, comms), "comm_id")
    mean = lambda c: F.round(F.coalesce(F.avg(c), F.lit(0.0)), 6).alias(c)
    got = j.agg(F.count(F.lit(1)).alias("found"), mean("separability"), mean("conductance"), F.count_if(F.col("conductance").isNull()).alias("undefined"))
    return got.select(F.lit(name).alias("workload"), F.lit(method).alias("method"), F.lit(one.count()).alias("asked"), F.lit(ended.count()).alias("ended"), "*")


def x1_quality(spark: SparkSession, d: str, names=NAMES, queries: int = QUERIES) -> DataFrame:
    """Separability and conductance of what each method finds (0 where it finds nothing);
    ``undefined`` counts communities whose conductance has no denominator."""
    parts = []
    for name in names:
        e = _graph(spark, d, name)
        found = _four(e, name, w.sample_queries(e, SETTINGS[name], queries))
        parts += [_quality(e, r, m, name) for m, r in found.items()]
    return _union(parts)


def x2_efficiency(spark: SparkSession, d: str, names=NAMES, queries: int = QUERIES) -> DataFrame:
    """Mean seconds per query of the two searches and the two competitors."""
    parts = []
    for name in names:
        e = _graph(spark, d, name)
        parts.append(_labelled(timings(_four(e, name, w.sample_queries(e, SETTINGS[name], queries))), workload=name, k=SETTINGS[name]))
    return _union(parts)


def x3_vertices(spark: SparkSession, d: str, name: str = "supplier_week", k: int = 4, queries: int = QUERIES) -> DataFrame:
    """Induced subgraphs of 20 to 100 per cent of the vertices, one k throughout."""
    e, parts = _graph(spark, d, name), []
    for pct in (20, 40, 60, 80, 100):
        s = cut(w.sample_vertices(e, pct))
        parts.append(_labelled(timings(_four(s, name, w.sample_queries(s, k, queries))), percent=pct, edges=s.count()))
    return _union(parts)


def x4_k(spark: SparkSession, d: str, name: str = "nation_week", ks=(6, 7, 8, 9), queries: int = QUERIES) -> DataFrame:
    """Growing k."""
    e = _graph(spark, d, name)
    return _union([_labelled(timings(_four(e, name, w.sample_queries(e, k, queries))), k=k) for k in ks])


def x5_eps(spark: SparkSession, d: str, name: str = "planted", queries: int = QUERIES) -> DataFrame:
    """Growing similarity bound: time, and the mean best score of the searches that ended.
    The competitors do not know the bound and run once."""
    e = _graph(spark, d, name)
    q = w.sample_queries(e, SETTINGS[name], queries)
    parts, rivals = [], _rivals(e, q)
    for eps in (0.01, 0.05, 0.1, 0.2, 0.3, 0.4, 0.5):
        r = _runs(e, name, q, eps=eps)
        score = r["ib_vertex"].where("rank = 1 and status = 'ok'").agg(F.avg(F.coalesce("score", F.lit(0.0)))).first()[0]
        parts.append(_labelled(timings(r | rivals), eps=eps, mean_score=round(float(score or 0), 6)))
    return _union(parts)


def x6_times(spark: SparkSession, d: str, name: str = "nation_week", queries: int = QUERIES) -> DataFrame:
    """The first 60 to 100 per cent of the timestamps."""
    e = _graph(spark, d, name)
    q, parts = w.sample_queries(e, SETTINGS[name], queries), []
    for pct in (60, 70, 80, 90, 100):
        s = cut(w.sample_times(e, pct, w.LENGTH[name]))
        parts.append(_labelled(timings(_four(s, name, q)), percent=pct))
    return _union(parts)


def x7_tau(spark: SparkSession, d: str, name: str = "nation_week", queries: int = QUERIES) -> DataFrame:
    """Growing length up to which presence lists are enumerated directly."""
    e = _graph(spark, d, name)
    q = w.sample_queries(e, SETTINGS[name] + 1, queries)
    return _union([_labelled(timings(_runs(e, name, q, ("ib_vertex",), tau=tau)), tau=tau) for tau in (5, 10, 15, 20, 25)])


def x8_ablation(spark: SparkSession, d: str, name: str = "nation_week", queries: int = QUERIES) -> DataFrame:
    """Both searches with and without index and batch deletion, on queries that have
    candidates, and the speed-ups over the plain forms."""
    e = _graph(spark, d, name)
    q = w.sample_queries(e, SETTINGS[name], queries)
    times = cut(timings(_runs(e, name, q, ("time", "i_time", "vertex", "i_vertex", "b_vertex", "ib_vertex"))))
    faster = _union([speedups(times.where(mine), base) for mine, base in ((~F.col("method").contains("vertex"), "time"), (F.col("method").contains("vertex"), "vertex"))])
    return times.join(faster, "method")


def x9_index(spark: SparkSession, d: str, names=NAMES) -> DataFrame:
    """Sizes of the pair-core index, plain and compressed, of all graphs but the one of 2,399
    snapshots; ``pair_index.build_and_write`` tells seconds and bytes on disk."""
    parts = []
    for name in names:
        e = _graph(spark, d, name)
        plain = cut(build_pair_index(e))
        parts.append(_labelled(index_stats(plain, cut(compress_pair_index(plain))), workload=name))
    return _union(parts)


def x10_case(spark: SparkSession, d: str) -> DataFrame:
    """One query on planted communities: ours beside the competitors (k = 3 and 5)."""
    e = _graph(spark, d, "planted")
    q = spark.createDataFrame([(0, 3, 5), (1, 0, 5)], "query_id int, q long, k int")
    ours = search(e, q, w.LENGTH["planted"], "ib_vertex", eps=EPS, detector="spectral").where("rank = 1")
    cols = ["query_id", "method", "period", "blocks", "members", "timestamps"]
    a = ours.select("query_id", F.lit("ib_vertex").alias("method"), "period", "blocks", F.array_join("members", ",").alias("members"), F.size("series").alias("timestamps"))
    b = [r.select("query_id", F.lit(m).alias("method"), F.lit(None).cast("int").alias("period"), F.col("sigma").alias("blocks"), F.array_join("members", ",").alias("members"), F.size("series").alias("timestamps")) for m, r in _rivals(e, q, 60.0).items()]
    return _union([a.select(cols), *(x.select(cols) for x in b)])


EXPERIMENTS = {f.__name__: f for f in (x1_quality, x2_efficiency, x3_vertices, x4_k, x5_eps, x6_times, x7_tau, x8_ablation, x9_index, x10_case)}
