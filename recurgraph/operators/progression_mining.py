"""Competitors: periodic subgraphs by exact or loose arithmetic progressions."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from recurgraph.model import arcs
from recurgraph.operators.peeling import induced
from recurgraph.runtime import cut

SCHEMA = "query_id int, q long, k int, sigma int, progression array<int>, members array<long>, series array<int>, status string, seconds double"


def time_support(edges: DataFrame, sub: DataFrame) -> DataFrame:
    """(sub_id, series): timestamps at which all edges of ``sub(sub_id, u, v)`` appear."""
    s = sub.select("sub_id", F.least("u", "v").alias("u"), F.greatest("u", "v").alias("v")).distinct()
    size = s.groupBy("sub_id").agg(F.count(F.lit(1)).alias("size"))
    at = edges.join(s, ["u", "v"]).groupBy("sub_id", "t").agg(F.count(F.lit(1)).alias("n")).join(size, "sub_id").where("n = size")
    return at.groupBy("sub_id").agg(F.array_sort(F.collect_list("t")).alias("series"))


def progression_pairs(series: DataFrame) -> DataFrame:
    """(set_id, longest): longest exact progression of ``series(set_id, series)``."""

    def run(batches):
        from recurgraph.functions.progressions import longest_progression

        for pdf in batches:
            yield pdf.assign(longest=[longest_progression(s) for s in pdf["series"]])[["set_id", "longest"]].astype({"longest": "int32"})

    return series.select("set_id", "series").mapInPandas(run, f"set_id {dict(series.dtypes)['set_id']}, longest int")


def _pairs(edges: DataFrame) -> DataFrame:
    """(t, u, v) of edges or of groups; of groups a pair comes once for each group."""
    if "members" not in edges.columns:
        return edges.select("t", "u", "v")
    each = edges.select("t", "members", F.explode("members").alias("u"))
    return each.select("t", "u", F.explode(F.expr("filter(members, x -> x > u)")).alias("v"))


def triples_of_queries(edges: DataFrame, asked: DataFrame, tolerance: float) -> DataFrame:
    """(q, k, a, b, c): for each row of ``asked(q, k)`` three timestamps that can follow each
    other in a progression, at all of which q has the same k neighbours or more."""
    mine = F.broadcast(asked)  # the queries asked
    if "members" in edges.columns:
        held = edges.select("t", "members", F.explode("members").alias("u")).join(mine, F.col("u") == F.col("q"))
        near = held.select("q", "k", "t", F.explode("members").alias("v")).where("v != q")
    else:
        near = arcs(edges).join(mine, F.col("u") == F.col("q")).select("q", "k", "t", "v")

    def run(key, pdf):
        import numpy as np
        import pandas as pd

        from recurgraph.kernels import shared_triples

        times, at = np.unique(pdf["t"].to_numpy(), return_inverse=True)
        who, row = np.unique(pdf["v"].to_numpy(), return_inverse=True)
        held = np.zeros((len(who), len(times)), bool)
        held[row, at] = True
        got = shared_triples(held, times.astype("int64"), int(key[1]), tolerance)
        return pd.DataFrame(got, columns=["a", "b", "c"]).astype("int32").assign(q=int(key[0]), k=int(key[1]))[["q", "k", "a", "b", "c"]].astype({"k": "int32"})

    return near.groupBy("q", "k").applyInPandas(run, "q long, k int, a int, b int, c int")


#: Rows that ``_emitted`` makes at once, of 28 bytes each; one pair of vertices makes as many as
#: triples are wanted at most.
EMITTED = 2**20


def _emitted(times, wanted):
    def run(batches):
        import numpy as np
        import pandas as pd

        from recurgraph.kernels import triples_by_parts

        known = np.array(times, "int32")
        places = np.searchsorted(known, np.array(wanted, "int32").reshape(-1, 3))
        for pdf in batches:
            words = np.ascontiguousarray(pdf.iloc[:, 2:].to_numpy("<i8"))
            held = np.unpackbits(words.view("uint8"), axis=1, bitorder="little")[:, : len(known)].astype(bool)
            u, v = pdf["u"].to_numpy(), pdf["v"].to_numpy()
            for at, abc in triples_by_parts(held, places, EMITTED):
                yield pd.DataFrame(known[abc], columns=["a", "b", "c"]).assign(u=u[at], v=v[at])

    return run


def _around(left, right):
    import pandas as pd

    from recurgraph.kernels import core_around

    u, v = left["u"].to_numpy(), left["v"].to_numpy()
    out = [left.loc[core_around(u, v, int(k), int(q)), ["a", "b", "c", "u", "v"]].assign(q=int(q), k=int(k)) for q, k in zip(right["q"], right["k"], strict=True)]
    return pd.concat(out)[["q", "k", "a", "b", "c", "u", "v"]] if out else pd.DataFrame({c: [] for c in ("q", "k", "a", "b", "c", "u", "v")})


def graphs_of_progressions(edges: DataFrame, asked: DataFrame, tolerance: float) -> DataFrame:
    """(q, k, t, u, v): for each row of ``asked(q, k)`` all edges that a progression of three
    timestamps or more can share in a connected k-core around q.

    Any three timestamps that follow each other in it share that core, so an edge is kept
    at those triples only whose common edges have one around q with the edge in it.
    """
    triples = cut(triples_of_queries(edges, asked, tolerance))
    # of all queries together: as many as pairs of snapshots where the progression is exact
    wanted = sorted(tuple(r) for r in triples.select("a", "b", "c").distinct().collect())
    times = sorted({t for abc in wanted for t in abc})
    # a bit for each of the times, so that the groups are of one width
    words = range(max(1, -(-len(times) // 64)))
    place = edges.sparkSession.createDataFrame([(t, i // 64, 1 << i % 64 if i % 64 < 63 else -(1 << 63)) for i, t in enumerate(times)], "t int, word int, bit long")
    at = _pairs(edges.where(F.col("t").isin(times))).join(F.broadcast(place), "t").select("u", "v", "word", "bit").repartition("u", "v")  # one exchange, without partial groups
    series = at.groupBy("u", "v").agg(*[F.bit_or(F.when(F.col("word") == w, F.col("bit")).otherwise(F.lit(0).cast("long"))).alias(f"w{w}") for w in words])
    count = sum((F.bit_count(f"w{w}") for w in words), F.lit(0))
    shared = series.where(count > 2).mapInPandas(_emitted(times, wanted), "a int, b int, c int, u long, v long")
    kept = shared.groupBy("a", "b", "c").cogroup(triples.groupBy("a", "b", "c")).applyInPandas(_around, "q long, k int, a int, b int, c int, u long, v long")
    return kept.select("q", "k", F.explode(F.array("a", "b", "c")).alias("t"), "u", "v").distinct()


def search_progression(edges: DataFrame, queries: DataFrame, tolerance: float = 0.0, **limits) -> DataFrame:
    """For each query the longest progression (0: exact, 0.1: loose) whose common edges
    hold a connected k-core around q; ``series`` is the support of that core's edges.

    ``edges`` may be ``groups(t, members)`` instead, whose members are all neighbours of
    each other at t.  ``limits``: steps or seconds a query may take; status ``budget`` past
    them.  ``seconds`` are those of the search, without the cut of its graph.
    """

    def run(left, right):
        import time

        import pandas as pd

        from recurgraph import kernels as kn

        q, k = int(right["q"].iloc[0]), int(right["k"].iloc[0])
        began = time.perf_counter()
        g = kn.LocalGraph.of_arrays(*(left[c].to_numpy() for c in ("t", "u", "v")), 0)
        got = kn.search_progression(g, q, k, tolerance, **limits)
        if got is None or not got[0]:
            row = (q, k, None, None, None, None, None, got[3] if got else "ok")
        else:
            mask, seq, sigma, status = got
            shared = {i: m & mask for i, m in g.adj[seq[0]].items() if mask >> i & 1}
            for t in seq[1:]:
                shared = {i: m & g.adj[t].get(i, 0) for i, m in shared.items()}
            ends = [(g.ids[i], g.ids[j]) for i, m in shared.items() for j in kn.bits(m) if i < j]
            row = (q, k, sigma, list(seq), g.members(mask), [u for u, _ in ends], [v for _, v in ends], status)
        names = ["q", "k", "sigma", "progression", "members", "us", "vs", "status", "seconds"]
        return pd.DataFrame([(*row, time.perf_counter() - began)], columns=names).astype({"sigma": "Int32"})

    asked = cut(queries.select("query_id", F.col("q").cast("long").alias("q"), F.col("k").cast("int").alias("k")))
    if asked.isEmpty():
        return edges.sparkSession.createDataFrame([], SCHEMA)
    distinct = asked.select("q", "k").distinct()
    graphs = cut(graphs_of_progressions(edges, distinct, tolerance))
    found = cut(graphs.groupBy("q", "k").cogroup(distinct.groupBy("q", "k")).applyInPandas(run, "q long, k int, sigma int, progression array<int>, members array<long>, us array<long>, vs array<long>, status string, seconds double"))
    sub = cut(found.select(F.struct("q", "k").alias("sub_id"), F.explode(F.arrays_zip("us", "vs")).alias("e")).select("sub_id", F.col("e.us").alias("u"), F.col("e.vs").alias("v")))
    ends = arcs(sub.withColumn("t", F.lit(0))).select("u").distinct()
    if "members" in edges.columns:
        inside = F.array_intersect("members", F.col("ends"))
        few = edges.join(F.broadcast(ends.agg(F.collect_set("u").alias("ends")))).select("t", inside.alias("members"))
        near = _pairs(few.where(F.size("members") > 1)).distinct()
    else:
        near = induced(edges, F.broadcast(ends))
    support = time_support(near, sub).select("sub_id.q", "sub_id.k", "series")
    return asked.join(found.join(support, ["q", "k"], "left"), ["q", "k"]).select("query_id", "q", "k", "sigma", "progression", "members", "series", "status", "seconds")
