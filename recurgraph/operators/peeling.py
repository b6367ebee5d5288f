"""Degrees, cores and components of snapshots.

Two physical forms: a grouped kernel per snapshot, and a loop of plain aggregations for
snapshots beyond one worker.  Both give the same rows.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from recurgraph.model import arcs
from recurgraph.runtime import cut


def snapshot_degree(edges: DataFrame) -> DataFrame:
    """(t, u, degree)."""
    return arcs(edges).groupBy("t", "u").agg(F.count(F.lit(1)).alias("degree"))


def induced(edges: DataFrame, members: DataFrame) -> DataFrame:
    """Edges with both ends in ``members(u)``, or per snapshot in ``members(t, u)``."""
    on = [c for c in ("t", "u") if c in members.columns]
    other = members.withColumnRenamed("u", "v")
    return edges.join(members, on, "left_semi").join(other, [c if c == "t" else "v" for c in on], "left_semi").select("t", "u", "v")


def is_core(edges: DataFrame, members: DataFrame, k: int) -> DataFrame:
    """(t, is_core) for each snapshot that holds an edge inside ``members(u)``."""
    size = members.agg(F.count(F.lit(1)).alias("size"))
    deg = snapshot_degree(induced(edges, members))
    got = deg.groupBy("t").agg(F.min("degree").alias("least"), F.count(F.lit(1)).alias("n"))
    return got.join(F.broadcast(size)).select("t", ((F.col("least") >= k) & (F.col("n") == F.col("size"))).alias("is_core"))


def _peel(k: int):
    def run(key, pdf):
        import pandas as pd

        from recurgraph.kernels import core_arrays

        got = core_arrays(pdf["u"].to_numpy(), pdf["v"].to_numpy(), k)
        return pd.DataFrame({"t": [int(key[0])] * len(got), "u": got}).astype({"t": "int32", "u": "int64"})

    return run


def snapshot_core(edges: DataFrame, k: int, strategy: str = "local", max_rounds: int = 200) -> DataFrame:
    """(t, u): the largest k-core of each snapshot, by repeated removal."""
    if strategy == "local":
        return edges.select("t", "u", "v").groupBy("t").applyInPandas(_peel(k), "t int, u long")
    now, left = cut(edges.select("t", "u", "v")), None
    for _ in range(max_rounds):
        able = snapshot_degree(now).where(F.col("degree") >= k).select("t", "u")
        now = cut(induced(now, able))
        was, left = left, now.count()
        if was == left:
            break
    else:
        raise RuntimeError("peeling did not settle")
    return arcs(now).select("t", "u").distinct()


def core_edges(edges: DataFrame, k: int, strategy: str = "local") -> DataFrame:
    """Edges of each snapshot's k-core."""
    return induced(edges, snapshot_core(edges, k, strategy))


def _numbers(key, pdf):
    import pandas as pd

    from recurgraph.kernels import pair_coreness_arrays

    t, one = int(key[0]), (pdf["u"].to_numpy(), pdf["v"].to_numpy())
    u, core = pair_coreness_arrays(one, one, 1)
    return pd.DataFrame({"t": [t] * len(u), "u": u, "core": core}).astype({"t": "int32", "u": "int64", "core": "int32"})


def core_numbers(edges: DataFrame, strategy: str = "local", max_rounds: int = 500) -> DataFrame:
    """(t, u, core): the largest k for which u is in a k-core at t.

    The distributed form lowers every vertex to the h-index of its neighbours' values
    until nothing changes.
    """
    if strategy == "local":
        return edges.select("t", "u", "v").groupBy("t").applyInPandas(_numbers, "t int, u long, core int")
    both = cut(arcs(edges))
    now, total = cut(both.groupBy("t", "u").agg(F.count(F.lit(1)).cast("int").alias("core"))), None
    for _ in range(max_rounds):
        near = both.join(now.select("t", F.col("u").alias("v"), F.col("core").alias("c")), ["t", "v"])
        ranked = near.groupBy("t", "u").agg(F.sort_array(F.collect_list("c"), asc=False).alias("cs"))
        h = F.size(F.filter("cs", lambda c, i: c >= i + 1))
        now = cut(ranked.select("t", "u", h.alias("core")).join(now.withColumnRenamed("core", "was"), ["t", "u"]).select("t", "u", F.least("core", "was").alias("core")))
        was, total = total, now.agg(F.sum("core")).first()[0]
        if was == total:
            return now
    raise RuntimeError("core numbers did not settle")


def query_times(cores: DataFrame, queries: DataFrame) -> DataFrame:
    """(query_id, t): snapshots where the query vertex has coreness of at least its k."""
    q = F.broadcast(queries.select("query_id", F.col("q").alias("u"), "k"))
    return cores.join(q, "u").where("core >= k").select("query_id", "t")


def query_component(edges: DataFrame, queries: DataFrame, max_rounds: int = 500) -> DataFrame:
    """(query_id, t, u): the connected part of each snapshot that holds the query vertex.

    ``edges`` may be ``groups(t, members)`` instead, whose members are all neighbours of
    each other at t: a step goes from vertices to their groups and on to the members.
    """
    if "members" in edges.columns:
        return _group_component(edges, queries, max_rounds)
    both = cut(arcs(edges))
    q = queries.select("query_id", F.col("q").alias("u"))
    seen = cut(both.join(F.broadcast(q), "u").select("query_id", "t", "u").distinct())
    front = seen
    for _ in range(max_rounds):
        near = front.join(both, ["t", "u"]).select("query_id", "t", F.col("v").alias("u")).distinct()
        front = cut(near.join(seen, ["query_id", "t", "u"], "left_anti"))
        if front.isEmpty():
            return seen
        seen = cut(seen.union(front))
    raise RuntimeError("the search did not settle")


def _group_component(groups: DataFrame, queries: DataFrame, max_rounds: int) -> DataFrame:
    named = cut(groups.where(F.size("members") > 1).select("t", F.monotonically_increasing_id().alias("g"), "members"))
    of = cut(named.select("t", "g", F.explode("members").alias("u")))
    q = queries.select("query_id", F.col("q").alias("u"))
    seen = cut(of.join(F.broadcast(q), "u").select("query_id", "t", "u").distinct())
    front, used = seen, None
    for _ in range(max_rounds):
        met = front.join(of, ["t", "u"]).select("query_id", "t", "g").distinct()
        met = cut(met if used is None else met.join(used, ["query_id", "t", "g"], "left_anti"))
        used = met if used is None else cut(used.union(met))
        near = met.join(of, ["t", "g"]).select("query_id", "t", "u").distinct()
        front = cut(near.join(seen, ["query_id", "t", "u"], "left_anti"))
        if front.isEmpty():
            return seen
        seen = cut(seen.union(front))
    raise RuntimeError("the search did not settle")
