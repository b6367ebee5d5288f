"""Core series of vertex sets, and joint cores of sets of timestamps, batched."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from recurgraph.model import arcs
from recurgraph.operators.peeling import query_component
from recurgraph.runtime import cut


def core_series(edges: DataFrame, sets: DataFrame, k: int) -> DataFrame:
    """(set_id, series) for every row of ``sets(set_id, members)``; silent sets have an empty one."""
    m = sets.select("set_id", F.explode("members").alias("u")).distinct()
    inside = arcs(edges).join(m, "u").join(m.withColumnRenamed("u", "v"), ["set_id", "v"])
    able = inside.groupBy("set_id", "t", "u").agg(F.count(F.lit(1)).alias("d")).where(F.col("d") >= k)
    full = able.groupBy("set_id", "t").agg(F.count(F.lit(1)).alias("n")).join(sets.select("set_id", F.size(F.array_distinct("members")).alias("size")), "set_id").where("n = size")
    found = full.groupBy("set_id").agg(F.array_sort(F.collect_list("t")).alias("series"))
    return sets.select("set_id").join(found, "set_id", "left").select("set_id", F.coalesce("series", F.array().cast("array<int>")).alias("series"))


def _group_kernel(k: int):
    def run(left, right):
        import numpy as np
        import pandas as pd

        from recurgraph.kernels import GroupSnapshots

        g = GroupSnapshots(left["t"], left["members"])
        members = [g.joint_core([int(y) for y in t], k, int(x)) for x, t in zip(right["q"], right["ts"], strict=True)]
        held = np.array([m is not None for m in members], bool)
        return right.loc[held, ["cand_id", "q", "ts"]].assign(members=pd.Series([m for m in members if m is not None], index=right.index[held], dtype=object))

    return run


def snapshot_core_of_groups(groups: DataFrame, k: int) -> DataFrame:
    """(t, u): members of the k-core at each timestamp of ``groups(t, members)``."""

    def run(key, pdf):
        import pandas as pd

        from recurgraph.kernels import GroupGraph

        t = int(key[0])
        g = GroupGraph(pdf["t"], pdf["members"], t)
        return pd.DataFrame({"u": g.members(g.core(g.everything, (t,), k))}, dtype="int64").assign(t=t)[["t", "u"]].astype({"t": "int32"})

    return groups.select("t", "members").groupBy("t").applyInPandas(run, "t int, u long")


def joint_core_of_groups(groups: DataFrame, cands: DataFrame, k: int, blocks: int = 6) -> DataFrame:
    """``joint_core`` of the graph whose edges are all pairs of ``groups(t, members)``.

    Snapshots are dealt into blocks and candidates by the blocks that theirs lie in; the
    groups travel, once per set of blocks that is asked for, and no edge is made.
    """
    blocked = lambda t: F.pmod(t, F.lit(blocks))
    given = cut(cands.select("cand_id", "q", "ts", F.array_join(F.array_sort(F.array_distinct(F.transform("ts", blocked))), ",").alias("task")))
    tasks = given.select("task", F.explode("ts").alias("t")).distinct()
    sent = groups.select("t", "members").join(tasks, "t").select(F.col("task").alias("task"), "t", "members")  # a name of its own: both sides of the cogroup come from given
    kinds = dict(given.dtypes)
    schema = ", ".join(f"{c} {kinds[c]}" for c in ("cand_id", "q", "ts")) + ", members array<long>"
    # few bytes and much work: not to be coalesced by size
    n = 2**blocks
    sent, given = sent.repartition(n, "task"), given.repartition(n, "task")
    return sent.groupBy("task").cogroup(given.groupBy("task")).applyInPandas(_group_kernel(k), schema)


def joint_core(edges: DataFrame, cands: DataFrame, k: int, connectivity: str = "definition", max_rounds: int = 200) -> DataFrame:
    """(cand_id, q, ts, members): for each candidate the largest set with q that is a
    k-core at all of its timestamps; candidates without one have no row.

    ``cands(cand_id, q, ts[, members])``: members, if given, are a known superset.  One
    round handles all candidates together: a vertex stays if it reaches degree k inside
    the candidate at every timestamp.  ``edges`` may be ``groups(t, members)`` instead,
    without the option of connectivity.
    """
    if "members" in edges.columns:
        if connectivity != "definition":
            raise ValueError("groups are peeled by the definition only")
        return joint_core_of_groups(edges, cands, k)
    given = cut(cands)
    act = cut(given.select("cand_id", "q", F.size("ts").alias("n"), F.explode("ts").alias("t")))
    both = cut(arcs(edges).join(act.select("t").distinct(), "t", "left_semi"))
    if "members" in given.columns:
        alive = given.select("cand_id", F.explode("members").alias("u"))
    else:
        alive = both.join(act, "t").select("cand_id", "u").distinct()
    alive, left = cut(alive), None
    for _ in range(max_rounds):
        inside = act.join(both, "t").join(alive, ["cand_id", "u"], "left_semi").join(alive.withColumnRenamed("u", "v"), ["cand_id", "v"], "left_semi")
        able = inside.groupBy("cand_id", "q", "n", "t", "u").agg(F.count(F.lit(1)).alias("d")).where(F.col("d") >= k)
        stay = able.groupBy("cand_id", "q", "n", "u").agg(F.count(F.lit(1)).alias("c")).where("c = n")
        if connectivity == "query_component":
            stay = _joined(both, act, stay)
        held = stay.where("u = q").select("cand_id")
        alive = cut(stay.join(held, "cand_id", "left_semi").select("cand_id", "u"))
        was, left = left, alive.count()
        if was == left:
            break
    else:
        raise RuntimeError("joint cores did not settle")
    got = alive.groupBy("cand_id").agg(F.array_sort(F.collect_list("u")).alias("members"))
    return given.select("cand_id", "q", "ts").join(got, "cand_id")


def _joined(both: DataFrame, act: DataFrame, stay: DataFrame) -> DataFrame:
    """Of ``stay``, what is connected with q at every timestamp of the candidate."""
    s = cut(stay.select("cand_id", "q", "n", "u"))
    inside = act.select("cand_id", "t").join(both, "t").join(s.select("cand_id", "u"), ["cand_id", "u"], "left_semi").join(s.select("cand_id", F.col("u").alias("v")), ["cand_id", "v"], "left_semi")
    # a snapshot of a candidate is one graph of its own
    one = F.struct("cand_id", "t")
    graphs = cut(inside.select(one.alias("t"), "u", "v"))
    ends = s.select("cand_id", "q").distinct().join(act.select("cand_id", "t"), "cand_id").select(one.alias("t"), F.col("q").alias("u"))
    seen = cut(graphs.join(ends, ["t", "u"], "left_semi").select("t", "u").distinct())
    front = seen
    while not front.isEmpty():
        near = front.join(graphs, ["t", "u"]).select("t", F.col("v").alias("u")).distinct()
        front = cut(near.join(seen, ["t", "u"], "left_anti"))
        seen = cut(seen.union(front))
    count = seen.select(F.col("t.cand_id").alias("cand_id"), "u").groupBy("cand_id", "u").agg(F.count(F.lit(1)).alias("c"))
    return s.join(count, ["cand_id", "u"]).where("c = n").select("cand_id", "q", "n", "u")


def presence_lists(edges: DataFrame, queries: DataFrame, k: int, connectivity: str = "definition") -> DataFrame:
    """(query_id, u, series): timestamps where u shares a k-core with the query vertex."""
    from recurgraph.operators.peeling import core_edges, snapshot_core

    members = cut(snapshot_core(edges, k))
    if connectivity == "query_component":
        found = query_component(core_edges(edges, k), queries)
    else:
        q = F.broadcast(queries.select("query_id", F.col("q").alias("u")))
        at = members.join(q, "u").select("query_id", "t")
        found = members.join(at, "t")
    return found.groupBy("query_id", "u").agg(F.array_sort(F.collect_set("t")).alias("series"))


def monotone_violations(joint: DataFrame) -> DataFrame:
    """Candidate pairs of one q where more timestamps do not give a subset (none exist)."""
    a = joint.select("q", F.col("cand_id").alias("small"), F.col("ts").alias("s"), F.col("members").alias("large_set"))
    b = joint.select("q", F.col("cand_id").alias("large"), F.col("ts").alias("l"), F.col("members").alias("small_set"))
    return a.join(b, "q").where((F.size(F.array_except("s", "l")) == 0) & (F.size(F.array_except("small_set", "large_set")) > 0)).select("q", "small", "large")
