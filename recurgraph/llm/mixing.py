"""Mixing sources to target weights by blocks.

The words of each source, documents in id order, form one stream that is cut into blocks
of fixed length.  Every output shard draws how many of its slots each source fills; a
source's slots, numbered through the shards, map to its blocks by a pseudorandom
permutation per pass over them, and blocks join the text spans that they cover by index.
Shards are as many as the slots ask for.  The driver draws for a bounded number of groups
of neighbouring shards, and the workers draw the shards of each group from its counts.
"""

from __future__ import annotations

import re
from fractions import Fraction

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from recurgraph.llm.common import fresh, raw, rows, running_sums
from recurgraph.runtime import cut, width

WEIGHTS, SHARE, MOST = (5, 2, 1), 1.5, 2
BLOCK, SEED = 32, 20_021
#: Slots of a shard; groups of shards that the driver draws at most; slots made at once in a worker.
SHARD_SLOTS, MOST_GROUPS, AT_ONCE = 8192, 4096, 65_536


def source_targets(sizes: list[int], weights: list[int], share: float = SHARE, most: int = MOST) -> list[float]:
    """Words wanted of each source: by weight, at most ``most`` times its size.

    What a full source can't take goes to the others by weight, until none is above.
    """
    rest = Fraction(share) * sum(sizes)
    target = [Fraction(0)] * len(sizes)
    open_ = {i for i, s in enumerate(sizes) if s > 0}
    while open_ and rest > 0:
        unit = rest / sum(weights[i] for i in open_)
        full = {i for i in open_ if weights[i] * unit >= most * sizes[i]}
        if not full:
            for i in open_:
                target[i] = weights[i] * unit
            break
        for i in full:
            target[i] = Fraction(most * sizes[i])
            rest -= target[i]
        open_ -= full
    return [float(t) for t in target]


def permuted(index, size, key):
    """Pseudorandom bijection of 0..size-1 (arrays), one for each key.

    Four Feistel rounds on the next even number of bits; values past the end walk on
    until they fall inside.
    """
    import numpy as np

    half = np.maximum(1, (np.ceil(np.log2(np.maximum(size, 2))).astype("int64") + 1) // 2).astype("uint64")
    low = (np.uint64(1) << half) - np.uint64(1)
    out = index.astype("uint64")
    todo = np.arange(len(out))
    while len(todo):
        x, h, m, k = out[todo], half[todo], low[todo], key[todo].astype("uint64")
        a, b = x >> h, x & m
        for r in range(4):
            f = (b + k + np.uint64(r * 0x9E3779B97F4A7C15 % 2**64)) * np.uint64(0xD6E8FEB86659FD93)
            f = (f ^ (f >> np.uint64(32))) * np.uint64(0xA0761D6478BD642F)
            a, b = b, a ^ ((f >> np.uint64(33)) & m)
        out[todo] = (a << h) | b
        todo = todo[out[todo] >= size[todo].astype("uint64")]
    return out.astype("int64")


def share(total: int, parts: int, first: int, last: int) -> int:
    """What parts ``first`` to ``last`` - 1 get of ``total`` cut evenly into ``parts``."""
    return total * last // parts - total * first // parts


def draw_counts(quotas: list[int], wants: list[int], seed) -> list[list[int]]:
    """Multinomial draws of ``wants`` slots, given each source's total: counts by source.

    A multinomial draw conditioned on the totals is multivariate hypergeometric, so the
    draws vary as independent ones would while every source ends at its quota.
    """
    import numpy as np

    left, r, out = list(quotas), np.random.default_rng(seed), []
    for need in wants:
        got, rest = [], sum(left)
        for mine in left:  # the hypergeometric draw, source by source
            rest -= mine
            got.append(_hypergeometric(r, mine, rest, need))
            need -= got[-1]
        left = [x - y for x, y in zip(left, got, strict=True)]
        out.append(got)
    return out


def draw_groups(quotas: list[int], seed: int = SEED, slots: int = SHARD_SLOTS, groups: int = MOST_GROUPS) -> tuple[int, list[tuple[int, int, list[int], list[int]]]]:
    """Number of shards, and groups of them: (first shard, end, first slot and slots of each source)."""
    total = sum(quotas)
    shards = max(1, -(-total // slots))
    n = min(groups, shards)
    edges = [shards * g // n for g in range(n + 1)]
    wants = [share(total, shards, lo, hi) for lo, hi in zip(edges, edges[1:], strict=False)]
    taken, out = [0] * len(quotas), []
    for lo, hi, got in zip(edges, edges[1:], draw_counts(quotas, wants, seed), strict=False):
        out.append((lo, hi, list(taken), got))
        taken = [x + y for x, y in zip(taken, got, strict=True)]
    return shards, out


def draw_shards(group: tuple[int, int, list[int], list[int]], total: int, shards: int, seed: int = SEED):
    """(shard, source, first slot, slots) of the shards of a group, one at a time.

    Draws of draws from the same totals are distributed as draws from the totals are.
    """
    lo, hi, first, count = group
    taken = list(first)
    wants = [share(total, shards, i, i + 1) for i in range(lo, hi)]
    drawn = [count] if hi - lo == 1 else draw_counts(count, wants, (seed, lo))
    for shard, got in enumerate(drawn, lo):
        for source, n in enumerate(got):
            if n:
                yield shard, source, taken[source], n
                taken[source] += n


def _hypergeometric(r, good: int, bad: int, draws: int) -> int:
    """numpy's draw, by its binomial limit where totals pass numpy's bound of 10^9."""
    if not good or not draws:
        return 0
    if not bad:
        return min(good, draws)
    if good + bad < 10**9:
        return int(r.hypergeometric(good, bad, draws))
    return min(good, max(draws - bad, int(r.binomial(draws, good / (good + bad)))))


def _sized(docs: DataFrame) -> DataFrame:
    def count(batches):
        for ids, sources, texts in rows(batches):
            yield pa.RecordBatch.from_arrays([pa.array(ids, pa.int64()), pa.array(sources, pa.string()), pa.array([len(raw(t).split()) for t in texts], pa.int64())], names=["doc_id", "source", "size"])

    return docs.select("doc_id", F.col("source").cast("string"), "text").mapInArrow(count, "doc_id long, source string, size long")


def mix_sources(docs: DataFrame, weights: tuple[int, ...] = WEIGHTS, share: float = SHARE, most: int = MOST, block: int = BLOCK, seed: int = SEED, slots: int = SHARD_SLOTS, groups: int = MOST_GROUPS) -> tuple[DataFrame, DataFrame]:
    """The mix and the documents it draws from.

    First: (shard, slot, pass, row, doc_id, first_word, n_words), a row for each span of
    a document in a slot; slots follow each other in a pseudorandom order within a shard.
    Second: (row, doc_id, size, source_size, target), a row per document.  Sources are
    ordered by code point with null last.  Weights and totals of sources are a table of
    one row per source on the driver, and the draws one of at most ``groups`` rows.  Empty texts and tables give no spans.
    """
    spark = docs.sparkSession
    sized = running_sums(_sized(docs).withColumn("_null", F.col("source").isNull()), ["_null", "source", "doc_id"], "size")
    sized = cut(sized.select(F.col("before").alias("row"), "doc_id", "source", "size", "sum_before"))
    totals = sized.groupBy("source").agg(F.sum("size").alias("n"), F.min("sum_before").alias("start")).collect()
    totals.sort(key=lambda r: (r["source"] is None, (r["source"] or "").encode("utf-8", "surrogatepass")))
    n = [r["n"] for r in totals]
    target = source_targets(n, [weights[i % len(weights)] for i in range(len(n))], share, most)
    blocks = [-(-x // block) for x in n]
    quotas = [round(t * b / x) if x else 0 for t, b, x in zip(target, blocks, n, strict=True)]
    info = spark.createDataFrame([(r["source"], i, r["n"], t, r["start"], b) for i, (r, t, b) in enumerate(zip(totals, target, blocks, strict=True))], "source string, sid int, source_size long, target double, start long, blocks long")
    sized = sized.join(F.broadcast(info), sized["source"].eqNullSafe(info["source"])).select("row", "doc_id", "size", "sid", "source_size", "target", (F.col("sum_before") - F.col("start")).alias("at"))
    last = F.floor((F.col("at") + F.col("size") - 1) / block)
    spans = sized.where("size > 0").select("sid", "row", "doc_id", "at", "size", F.explode(F.sequence(F.floor(F.col("at") / block), last)).alias("block"))
    spans = spans.select("sid", "block", "row", "doc_id", F.greatest(F.lit(0), F.col("block") * block - F.col("at")).alias("first_word"), F.least(F.col("size"), (F.col("block") + 1) * block - F.col("at")).alias("_end"))
    total = sum(quotas)
    shards, drawn = draw_groups(quotas, seed, slots, groups) if total else (0, [])
    cells = spark.createDataFrame(drawn, "lo long, hi long, first array<long>, n array<long>")
    cells = cells.repartition(max(1, min(len(drawn), max(width(spark), spark.sparkContext.defaultParallelism))))

    def fill(batches):
        import numpy as np

        def made(held):
            shard, sid, first, n = (np.array(x, "int64") for x in zip(*held, strict=True))
            use = np.repeat(first - (np.cumsum(n) - n), n) + np.arange(int(n.sum()))
            shard, sid = np.repeat(shard, n), np.repeat(sid, n)
            size = np.array(blocks, "int64")[sid]
            turn = use // size
            key = sid * 1_000_003 + turn * 7_919 + seed
            where = permuted(use - turn * size, size, key)
            order = permuted(use, np.full(len(use), 1 << 40), key + 17)  # place within the shard
            return pa.RecordBatch.from_arrays([pa.array(shard), pa.array(sid.astype("int32")), pa.array(turn.astype("int32")), pa.array(where), pa.array(order)], names=["shard", "sid", "pass", "block", "slot"])

        held, n = [], 0
        for group in (g for part in rows(batches, 1) for g in zip(*part, strict=True)):
            for cell in draw_shards(group, total, shards, seed):
                held.append(cell)
                n += cell[3]
                if n >= AT_ONCE:
                    yield made(held)
                    held, n = [], 0
        if held:
            yield made(held)

    drawn = cells.mapInArrow(fill, "shard long, sid int, pass int, block long, slot long")
    mix = drawn.hint("merge").join(spans, ["sid", "block"])  # both grow with the data: no side is broadcast
    mix = mix.select("shard", "slot", "pass", "row", "doc_id", "first_word", (F.col("_end") - F.col("first_word")).alias("n_words"))
    return mix, sized.select("row", "doc_id", "size", "source_size", "target")


def mix_counts(docs: DataFrame, **options) -> DataFrame:
    """(doc_id, size, source_size, target, taken) of every document, repeats counted."""
    mix, sized = mix_sources(docs, **options)
    taken = mix.groupBy("row").agg(F.sum("n_words").alias("taken"))
    return sized.join(taken, "row", "left").select("doc_id", "size", "source_size", "target", F.coalesce("taken", F.lit(0).cast("long")).alias("taken"))


def mixed_documents(docs: DataFrame, **options) -> DataFrame:
    """The documents that the mix takes, with the text that it takes of them.

    One row per document: the spans of each pass in text order, passes on lines of their
    own; a document taken whole keeps its text as it is.  ``n_chars`` follows.  Documents
    of which nothing is taken go (without words among them).  Ids must tell rows apart.
    """
    mix, _ = mix_sources(docs, **options)
    names, schema = docs.columns, docs.schema
    where = {c: i for i, c in enumerate(names)}

    def take(batches):
        for b in batches:
            for lo in range(0, b.num_rows, 500):
                part = b.slice(lo, 500)
                cols = [part.column(i) for i in range(len(names))]
                texts = [taken_text(raw(t), [(s["pass"], s["first_word"], s["n_words"]) for s in sp]) for t, sp in zip(cols[where["text"]].to_pylist(), part.column(len(names)).to_pylist(), strict=True)]
                cols[where["text"]] = pa.array(texts, pa.string())
                if "n_chars" in where:
                    cols[where["n_chars"]] = pa.array([len(t) for t in texts], cols[where["n_chars"]].type)
                yield pa.RecordBatch.from_arrays(cols, names=names)

    held = fresh(names, "_spans")
    spans = mix.groupBy("doc_id").agg(F.sort_array(F.collect_list(F.struct("pass", "first_word", "n_words"))).alias(held))
    return docs.join(spans, docs["doc_id"] == spans["doc_id"]).select(*[docs[c] for c in names], spans[held]).mapInArrow(take, schema)


def taken_text(data: bytes, spans: list[tuple[int, int, int]]) -> str:
    """Spans (pass, first word, words), sorted, of a text; touching spans are one."""
    runs: list[list[int]] = []
    for p, first, n in spans:
        if runs and runs[-1][0] == p and runs[-1][2] == first:
            runs[-1][2] = first + n
        else:
            runs.append([p, first, first + n])
    if any(first or p for p, first, _ in runs) or len(runs) != 1:
        words = [m.span() for m in re.finditer(rb"[^\x20\x09-\x0D]+", data)]
    else:
        words = None
    total = len(data.split()) if words is None else len(words)
    lines: dict[int, list[bytes]] = {}
    for p, first, stop in runs:
        if first == 0 and stop == total:
            part = data
        else:
            words = words if words is not None else [m.span() for m in re.finditer(rb"[^\x20\x09-\x0D]+", data)]
            part = data[words[first][0] : words[stop - 1][1]]
        lines.setdefault(p, []).append(part)
    return b"\n".join(b"\n".join(x) for _, x in sorted(lines.items())).decode("utf-8", "surrogatepass")
