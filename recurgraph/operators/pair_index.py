"""Pair-core index: for each vertex the coreness it has in common over two snapshots."""

from __future__ import annotations

import math
import time

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from recurgraph.operators.peeling import core_edges
from recurgraph.runtime import cut


#: Edges, and members of groups, that one task of the build is meant to hold, and vertices up
#: to which masks are faster.
TASK_EDGES, TASK_MEMBERS, MASK_VERTICES = 2_000_000, 1_200_000, 256
#: Neighbours in several groups that a task keeps, over all of its snapshots, of 6 bytes each.
KEPT_SHARED = 48_000_000
#: Edges that a task of ``pair_cores_of_queries`` unpacks, of 8 bytes each.
PACKED_EDGES = 8_000_000


def packed_groups(groups: DataFrame) -> DataFrame:
    """(t, data, size): the distinct members of each of ``groups(t, members)`` as bytes, and their number."""

    def run(batches):
        import pandas as pd

        from recurgraph.kernels import packed_set

        for pdf in batches:
            both = [packed_set(m) for m in pdf["members"]]
            yield pd.DataFrame({"t": pdf["t"].to_numpy(), "data": [d for d, _ in both], "size": [n for _, n in both]})

    return groups.where("t is not null and size(members) > 1").select("t", "members").mapInPandas(run, "t int, data binary, size long").where("size > 1")


def _near_of_times(by, known, made: bool):
    """By timestamp, the snapshot in the form that it is peeled in."""
    import numpy as np

    from recurgraph import kernels as kn

    held: dict = {}

    def near(t: int, other: int | None = None):
        x = held.pop(t, None)
        if x is None and made:
            x = kn.CountedGroups([np.searchsorted(known, m) for m in by[t]], len(known))
        elif x is None:
            x = kn.neighbour_lists(*(np.searchsorted(known, by[t][c].to_numpy()) for c in ("u", "v")), len(known))
        held[t] = x  # the last used is the last to go
        if made:
            for o in list(held):
                if o not in (t, other) and sum(y.kept for y in held.values()) > KEPT_SHARED:
                    del held[o]
        return x

    return near


def _pairs_kernel(least: int):
    def run(key, pdf):
        import numpy as np
        import pandas as pd

        from recurgraph import kernels as kn

        i, j, blocks = int(key[0]), int(key[1]), int(pdf["blocks"].iloc[0])
        fresh = {int(t) for t in pdf["t"][pdf["fresh"]].unique()}
        times = sorted({int(t) for t in pdf["t"]})
        pairs = [(s, t) for n, s in enumerate(times) for t in times[:: -1 if n % 2 else 1] if s < t and {s % blocks, t % blocks} == {i, j} and (s in fresh or t in fresh)]
        made = "data" in pdf.columns
        if not pairs:
            known, by = np.empty(0, "int64"), {}
        elif made:
            by = {t: [kn.unpacked_set(x) for x in pdf["data"][pdf["t"] == t]] for t in times}
            known = np.unique(np.concatenate([x for m in by.values() for x in m]))
        else:
            by, known = {int(t): g for t, g in pdf.groupby("t")}, np.unique(pdf[["u", "v"]].to_numpy())
        small = kn.LocalGraph(zip(pdf["t"], pdf["u"], pdf["v"], strict=True), 0) if not made and len(known) <= MASK_VERTICES else None
        near = _near_of_times(by, known, made)
        peeled = kn.pair_coreness_groups if made else kn.pair_coreness_lists
        out = ([], [], [], [])
        for s, t in pairs:
            if small is None:
                core = peeled(near(s, t), near(t, s), least)
                who, core = known[core > 0], core[core > 0]
            else:
                got = [(small.ids[x], c) for x, c in kn.pair_coreness(small.adj[s], small.adj[t]).items() if c >= least]
                who, core = np.array([x for x, _ in got], "int64"), np.array([c for _, c in got], "int32")
            for o, x in zip(out, (who, core, np.full(len(who), s, "int32"), np.full(len(who), t, "int32")), strict=True):
                o.append(x)
        whole = [np.concatenate(o) if o else np.empty(0, "int32") for o in out]
        return pd.DataFrame(dict(zip(("u", "k", "ts", "te"), whole, strict=True))).astype({"u": "int64", "k": "int32", "ts": "int32", "te": "int32"})

    return run


def build_pair_index(edges: DataFrame, blocks: int | None = None, times: DataFrame | None = None, least: int = 2, fresh: DataFrame | None = None) -> DataFrame:
    """(u, k, ts, te): for every pair of snapshots ts < te the coreness k >= ``least`` of each vertex.

    Snapshots are dealt into blocks; a task holds two blocks and peels each of its pairs
    once, so an edge travels once per block and not once per pair.  The number of blocks
    follows the edges (``TASK_EDGES`` a task) as far as there are snapshots.  ``times(t)`` limits the index to pairs that
    a query needs, ``fresh(t)`` to pairs with one of its timestamps.

    ``edges`` may be ``groups(t, members)`` instead, whose members are all neighbours of
    each other at t: the groups travel as bytes, and tasks count neighbours by group.
    """
    made = "members" in edges.columns
    given, held = (packed_groups(edges), ["t", "data"]) if made else (edges.select("t", "u", "v"), ["t", "u", "v"])
    kept = given if times is None else given.join(times.select("t").distinct(), "t", "left_semi")
    if not made:
        kept = core_edges(kept, least)
    if blocks is None:
        kept = cut(kept)
        count, span = kept.agg(F.sum("size") if made else F.count(F.lit(1)), F.max("t") - F.min("t") + 1).first()
        # with as many blocks as days each has one of its own
        blocks = max(1, min(span or 1, max(8, math.ceil(2 * (count or 0) / (TASK_MEMBERS if made else TASK_EDGES)))))
    if fresh is None:
        kept = kept.withColumn("fresh", F.lit(True))
    else:
        new = fresh.select("t").distinct().withColumn("fresh", F.lit(True))  # a row per snapshot
        kept = kept.join(new, "t", "left").fillna(False, ["fresh"])
    mine = F.pmod(F.col("t"), F.lit(blocks))
    other = F.explode(F.sequence(F.lit(0), F.lit(blocks - 1)))
    dealt = kept.select(*held, "fresh", mine.alias("b"), other.alias("o"))
    dealt = dealt.select(*held, "fresh", F.least("b", "o").alias("i"), F.greatest("b", "o").alias("j"), F.lit(blocks).alias("blocks"))
    if made:  # few bytes and much work: not to be coalesced by size
        dealt = dealt.repartition(blocks * (blocks + 1) // 2, "i", "j")
    return dealt.groupBy("i", "j").applyInPandas(_pairs_kernel(least), "u long, k int, ts int, te int")


def pair_coreness_of(edges: DataFrame, pairs: DataFrame, blocks: int = 8) -> DataFrame:
    """(u, k, ts, te) for the rows of ``pairs(ts, te)`` only."""
    times = pairs.select(F.col("ts").alias("t")).union(pairs.select("te"))
    return build_pair_index(edges, blocks, times).join(pairs, ["ts", "te"], "left_semi").select("u", "k", "ts", "te")


def packed_snapshots(edges: DataFrame, asked: DataFrame) -> DataFrame:
    """(t, data, edges): each snapshot's core of the least k asked, as bytes, where it holds
    a vertex of ``asked(q, k)``."""
    rows = asked.select("q", "k").collect()  # the queries asked
    least, who = min((r["k"] for r in rows), default=0), [r["q"] for r in rows]

    def run(key, pdf):
        import numpy as np
        import pandas as pd

        from recurgraph import kernels as kn

        data = kn.packed_graph(pdf["u"].to_numpy(), pdf["v"].to_numpy(), least)
        ids, a, _ = kn.unpacked_graph(data)
        out = [(int(key[0]), data, len(a))] if np.isin(who, ids).any() else []
        return pd.DataFrame(out, columns=["t", "data", "edges"]).astype({"t": "int32", "edges": "int64"})

    return edges.select("t", "u", "v").groupBy("t").applyInPandas(run, "t int, data binary, edges long")


def _has(ordered, x: int) -> bool:
    i = int(ordered.searchsorted(x))
    return i < len(ordered) and ordered[i] == x


def _cores_kernel(asked: list[tuple[int, int]]):
    def run(key, pdf):
        import numpy as np
        import pandas as pd

        from recurgraph import kernels as kn

        i, j, blocks = int(key[0]), int(key[1]), int(pdf["blocks"].iloc[0])
        raw = {int(t): kn.unpacked_graph(data) for t, data in zip(pdf["t"], pdf["data"], strict=True)}
        known = np.unique(np.concatenate([ids for ids, _, _ in raw.values()]))
        lists = {}
        for t in sorted(raw):
            ids, a, b = raw.pop(t)
            at = np.searchsorted(known, ids)
            lists[t] = kn.neighbour_lists(at[a], at[b], len(known))
        every = np.arange(len(known))
        places = {q: int(np.searchsorted(known, q)) for q, _ in asked}
        here = [(q, k) for q, k in asked if places[q] < len(known) and known[places[q]] == q]
        pairs, held = {x: [] for x in here}, {x: np.zeros(len(known), bool) for x in here}
        for s in lists:
            for t in lists:
                if s >= t or {s % blocks, t % blocks} != {i, j}:
                    continue
                parts, whole = [], {}
                for q, k in here:
                    one = next((x for x in parts if _has(x[0], places[q])), None)
                    if one is None:
                        one = kn.pair_part(lists[s], lists[t], places[q]), {}
                        parts.append(one)
                    part, core = one
                    if k not in core:
                        core[k] = kn.joint_core_lists(lists[s], lists[t], k, part)
                    if _has(core[k], places[q]):
                        if k not in whole:
                            whole[k] = kn.joint_core_lists(lists[s], lists[t], k, every)
                        pairs[q, k].append((s, t))
                        held[q, k][whole[k]] = True
        out = [(q, k, [s for s, _ in p], [t for _, t in p], known[held[q, k]]) for (q, k), p in pairs.items() if p]
        return pd.DataFrame(out, columns=["q", "k", "ts", "te", "members"])

    return run


def pair_cores_of_queries(packed: DataFrame, asked: DataFrame) -> DataFrame:
    """(q, k, ts, te, members): pairs of timestamps (ts[i], te[i]) with a joint core that holds q,
    and the vertices of those cores; a row of ``asked(q, k)`` has several rows, by blocks.

    ``packed``: rows of ``packed_snapshots``.  A pair is peeled in the part around q first,
    and as a whole only if q stays.
    """
    rows = [(r["q"], r["k"]) for r in asked.select("q", "k").distinct().collect()]  # the queries asked
    blocks = max(8, math.ceil(2 * (packed.agg(F.sum("edges")).first()[0] or 0) / PACKED_EDGES))
    mine, other = F.pmod(F.col("t"), F.lit(blocks)), F.explode(F.sequence(F.lit(0), F.lit(blocks - 1)))
    dealt = packed.select("t", "data", mine.alias("b"), other.alias("o")).select("t", "data", F.least("b", "o").alias("i"), F.greatest("b", "o").alias("j"), F.lit(blocks).alias("blocks"))
    # few bytes and much work: not to be coalesced by size
    dealt = dealt.repartition(blocks * (blocks + 1) // 2, "i", "j")
    return dealt.groupBy("i", "j").applyInPandas(_cores_kernel(rows), "q long, k int, ts array<int>, te array<int>, members array<long>")


def _cut_kernel(left, right):
    import numpy as np
    import pandas as pd

    from recurgraph import kernels as kn

    names = ["q", "k", "t", "u", "v"]
    if not len(left) or not len(right):
        return pd.DataFrame({c: np.empty(0, "int64") for c in names})
    ids, a, b = kn.unpacked_graph(left["data"].iloc[0])
    out = []
    for q, k, members in zip(right["q"], right["k"], right["members"], strict=True):
        inside = np.isin(ids, members)
        both = inside[a] & inside[b]
        out.append(pd.DataFrame({"q": q, "k": k, "t": left["t"].iloc[0], "u": ids[a[both]], "v": ids[b[both]]}, columns=names))
    return pd.concat(out)


def graphs_of_pair_cores(packed: DataFrame, cores: DataFrame) -> DataFrame:
    """(q, k, t, u, v): core edges between the vertices of each query's ``pair_cores_of_queries``,
    at the timestamps of its pairs."""
    held = cores.groupBy("q", "k").agg(F.array_distinct(F.flatten(F.collect_list("members"))).alias("members"), F.array_distinct(F.flatten(F.collect_list(F.concat("ts", "te")))).alias("at"))
    at = cut(held.select("q", "k", "members", F.explode("at").alias("t")))
    return packed.groupBy("t").cogroup(at.groupBy("t")).applyInPandas(_cut_kernel, "q long, k int, t int, u long, v long")


def pairs_of_queries(index: DataFrame, queries: DataFrame) -> DataFrame:
    """(q, k, pairs): for each distinct (q, k) the pairs of timestamps at which the index
    gives q a coreness of at least k, as an array of (ts, te)."""
    asked = queries.select(F.col("q").cast("long").alias("q"), F.col("k").cast("int").alias("k")).distinct()
    rows = index.select(F.col("u").alias("q"), F.col("k").alias("core"), "ts", "te")
    return asked.join(rows, "q").where("core >= k").groupBy("q", "k").agg(F.collect_list(F.struct("ts", "te")).alias("pairs"))


def compress_pair_index(index: DataFrame) -> DataFrame:
    """(u, k, ts, te_list): end times gathered by start time."""
    return index.groupBy("u", "k", "ts").agg(F.array_sort(F.collect_set("te")).alias("te_list"))


def expand_pair_index(compressed: DataFrame) -> DataFrame:
    """The inverse of ``compress_pair_index``."""
    return compressed.select("u", "k", "ts", F.explode("te_list").alias("te"))


def nested_index(compressed: DataFrame) -> DataFrame:
    """(u, k, agg): a map from start to end times for each vertex and coreness."""
    return compressed.groupBy("u", "k").agg(F.map_from_entries(F.array_sort(F.collect_list(F.struct("ts", "te_list")))).alias("agg"))


def pairs_at_least(compressed: DataFrame, u: int | Column, k: int | Column) -> DataFrame:
    """(u, ts, te): pairs where the vertex has coreness of at least k."""
    return expand_pair_index(compressed.where((F.col("u") == u) & (F.col("k") >= k))).select("u", "ts", "te")


def write_pair_index(compressed: DataFrame, path: str, files: int = 8) -> None:
    """Parquet, range-clustered by vertex so that a look-up reads few row groups."""
    compressed.repartitionByRange(files, "u").sortWithinPartitions("u", "k", "ts").write.mode("overwrite").parquet(path)


def index_stats(index: DataFrame, compressed: DataFrame) -> DataFrame:
    """Rows of both forms, vertices, longest list (alpha), and bytes of their integers."""
    a = index.agg(F.count(F.lit(1)).alias("pairs"), F.countDistinct("u").alias("vertices"))
    b = compressed.agg(F.count(F.lit(1)).alias("lists"), F.coalesce(F.max(F.size("te_list")), F.lit(0)).alias("alpha"), F.coalesce(F.sum(F.size("te_list")), F.lit(0)).alias("ends"))
    joined = a.join(b)
    return joined.select("pairs", "vertices", "lists", "alpha", (F.col("pairs") * 20).alias("plain_bytes"), (F.col("lists") * 16 + F.col("ends") * 4).alias("compressed_bytes"))


def build_and_write(edges: DataFrame, path: str, **options) -> dict[str, float]:
    """Build the compressed index into Parquet at ``path``: seconds, rows and bytes on disk."""
    began = time.perf_counter()
    write_pair_index(compress_pair_index(build_pair_index(edges, **options)), path)
    took = time.perf_counter() - began
    spark = edges.sparkSession
    folder = spark._jvm.org.apache.hadoop.fs.Path(path)
    size = folder.getFileSystem(spark._jsc.hadoopConfiguration()).getContentSummary(folder).getLength()
    return {"build_seconds": took, "lists": spark.read.parquet(path).count(), "disk_bytes": int(size)}


def extend_pair_index(index: DataFrame, edges: DataFrame, new_times: DataFrame) -> DataFrame:
    """``index`` with the pairs that end or start in ``new_times(t)``; older pairs never
    change and are not peeled again."""
    return index.union(build_pair_index(edges, fresh=new_times))
