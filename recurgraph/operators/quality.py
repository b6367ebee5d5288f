"""Community quality and agreement measures."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def _counts(edges: DataFrame, comms: DataFrame) -> DataFrame:
    """(comm_id, t, inside, crossing, outside) at each active timestamp of ``comms(comm_id, members, series)``."""
    act = comms.select("comm_id", F.explode("series").alias("t"))
    m = comms.select("comm_id", F.explode("members").alias("x")).distinct()
    at = edges.join(act, "t")
    mu, mv = m.toDF("comm_id", "u").withColumn("iu", F.lit(1)), m.toDF("comm_id", "v").withColumn("iv", F.lit(1))
    j = at.join(mu, ["comm_id", "u"], "left").join(mv, ["comm_id", "v"], "left")
    ends = F.coalesce("iu", F.lit(0)) + F.coalesce("iv", F.lit(0))
    n = lambda e: F.sum(F.when(ends == e, 1).otherwise(0))
    got = j.groupBy("comm_id", "t").agg(n(2).alias("inside"), n(1).alias("crossing"), n(0).alias("outside"))
    return act.join(got, ["comm_id", "t"], "left").fillna(0, ["inside", "crossing", "outside"])


def temporal_separability(edges: DataFrame, comms: DataFrame, form: str = "cut_edges", vertices: int | None = None) -> DataFrame:
    """(comm_id, separability, silent): mean over active timestamps of internal edges per
    member over cut edges (or over cut edges per outside vertex, ``form='density'``).

    A timestamp without cut edges has no term; ``silent`` counts those.
    """
    size = comms.select("comm_id", F.size(F.array_distinct("members")).alias("size"))
    c = _counts(edges, comms).join(size, "comm_id")
    out = F.col("crossing") if form == "cut_edges" else F.col("crossing") / (F.lit(vertices) - F.col("size"))
    term = F.when(F.col("crossing") > 0, F.col("inside") / F.col("size") / out)
    return c.groupBy("comm_id").agg(F.avg(term).alias("separability"), F.sum(F.when(term.isNull(), 1).otherwise(0)).alias("silent"))


def temporal_conductance(edges: DataFrame, comms: DataFrame) -> DataFrame:
    """(comm_id, conductance): crossing edges over the smaller of the edges that touch the
    community and those outside it, summed over active timestamps; null over nothing."""
    c = _counts(edges, comms).groupBy("comm_id").agg(*[F.sum(x).alias(x) for x in ("inside", "crossing", "outside")])
    low = F.least(F.col("inside") + F.col("crossing"), F.col("outside"))
    return c.select("comm_id", F.when(low > 0, F.col("crossing") / low).alias("conductance"))


def member_accuracy(found: DataFrame, truth: DataFrame) -> DataFrame:
    """(comm_id, precision, recall, f1) of ``members`` arrays."""
    both = F.size(F.array_intersect("f", "m"))
    j = truth.select("comm_id", F.col("members").alias("m")).join(found.select("comm_id", F.col("members").alias("f")), "comm_id", "left")
    p, r = F.when(F.size("f") > 0, both / F.size("f")).otherwise(0.0), F.coalesce(both / F.size("m"), F.lit(0.0))
    return j.select("comm_id", F.coalesce(p, F.lit(0.0)).alias("precision"), r.alias("recall")).withColumn("f1", F.when(F.col("precision") + F.col("recall") > 0, 2 * F.col("precision") * F.col("recall") / (F.col("precision") + F.col("recall"))).otherwise(0.0))


def period_accuracy(series: DataFrame, length: int, **detect) -> DataFrame:
    """(precision, recall) of the spectral detector against all periods with a run, on ``series(series)``; null where there are none."""

    def run(batches):
        import pandas as pd

        from recurgraph.functions import periodicity as per

        for pdf in batches:
            hit = found = true = 0
            for s in pdf["series"]:
                s = tuple(int(t) for t in s)
                spectral = set(per.periods(s, length, **detect))
                exact = {r[0] for r in per.recurring_runs(s, length, 0.8, per.periods(s, length, "all"))}
                hit, found, true = hit + len(spectral & exact), found + len(spectral), true + len(exact)
            yield pd.DataFrame({"hit": [hit], "found": [found], "true": [true]})

    s = series.select("series").mapInPandas(run, "hit long, found long, true long").agg(*[F.sum(c).alias(c) for c in ("hit", "found", "true")])
    return s.select(F.try_divide("hit", "found").alias("precision"), F.try_divide("hit", "true").alias("recall"))


def agreement(results: dict[str, DataFrame]) -> DataFrame:
    """(a, b, queries, equal): share of queries for which two methods have one best score."""
    out = None
    names = sorted(results)
    for i, a in enumerate(names):
        for b in names[i + 1 :]:
            x = results[a].where("rank = 1").select("query_id", F.coalesce("score", F.lit(0.0)).alias("x"))
            y = results[b].where("rank = 1").select("query_id", F.coalesce("score", F.lit(0.0)).alias("y"))
            got = x.join(y, "query_id").agg(F.count(F.lit(1)).alias("queries"), F.avg((F.abs(F.col("x") - F.col("y")) < 1e-9).cast("double")).alias("equal")).select(F.lit(a).alias("a"), F.lit(b).alias("b"), "queries", "equal")
            out = got if out is None else out.union(got)
    return out


def timings(results: dict[str, DataFrame], cap: float = 7200.0) -> DataFrame:
    """(method, queries, distinct, unfinished, mean_seconds, ended_seconds, core_calls,
    candidates, sublists), over distinct queries; mean_seconds is INF (null) where one of them did not end or the
    mean is over the cap, ended_seconds is the mean of those that did."""
    out = None
    for name, df in sorted(results.items()):
        one = df.where("rank = 1")
        first = one.groupBy("q", "k").agg(F.count(F.lit(1)).alias("asked"), *[F.first(c).alias(c) for c in ("status", "seconds", "core_calls", "candidates", "sublists")])
        open_ = F.count_if(F.col("status") != "ok")
        mean = F.when((open_ > 0) | (F.avg("seconds") > cap), F.lit(None)).otherwise(F.avg("seconds"))
        got = first.agg(F.coalesce(F.sum("asked"), F.lit(0)).alias("queries"), F.count(F.lit(1)).alias("distinct"), open_.alias("unfinished"), mean.alias("mean_seconds"), F.avg(F.when(F.col("status") == "ok", F.col("seconds"))).alias("ended_seconds"), *[F.sum(c).alias(c) for c in ("core_calls", "candidates", "sublists")])
        got = got.select(F.lit(name).alias("method"), "*")
        out = got if out is None else out.union(got)
    return out


def speedups(times: DataFrame, base: str) -> DataFrame:
    """(method, speedup) of mean seconds over one method's."""
    b = times.where(F.col("method") == base).select(F.col("mean_seconds").alias("base"))
    return times.join(F.broadcast(b)).select("method", (F.col("base") / F.col("mean_seconds")).alias("speedup"))
