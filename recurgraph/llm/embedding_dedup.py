"""Near-duplicate embeddings: sign hashing in several tables, exact cosines, components.

A vector's key in a table is the signs of its products with that table's random
hyperplanes.  Vectors that share a bucket of any table are compared exactly, in double
precision.  Equal vectors are one class with a count.  Buckets are cut into chunks of
bounded size and compared chunk by chunk, so a bucket of any size is compared whole; what
leaves a comparison is a count and a star per vector, never its pairs.
"""

from __future__ import annotations

import math

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from recurgraph.llm.components import connected_components
from recurgraph.runtime import cut, width

COSINE, RECALL, CHUNK, SEED = 0.9, 0.995, 2048, 20_004


def tables_for(rows: int, cosine: float = COSINE, recall: float = RECALL) -> tuple[int, int]:
    """Signs per key, and tables that find a pair at ``cosine`` with probability ``recall``.

    Signs grow with the rows, so that a bucket of unlike vectors holds some 64 of them at
    any size; a key is a 32-bit integer, which serves 10^11 vectors.
    """
    bits = min(31, max(6, round(math.log2(max(rows, 1) / 64 + 1))))
    same = (1 - math.acos(cosine) / math.pi) ** bits
    return bits, math.ceil(math.log(1 - recall) / math.log(1 - same))


def _prepare(bits: int, tables: int, seed: int):
    def prepare(batches):
        import numpy as np
        import xxhash

        planes: dict[int, object] = {}
        for b in batches:
            out: tuple[list, ...] = ([], [], [], [], [], [])
            for vec, x in zip(b.column(0).to_pylist(), b.column(1).to_pylist(), strict=True):
                if x is None or not x or any(e is None for e in x):
                    continue
                v = np.array(x, "float64")
                top = np.abs(v).max()
                if not np.isfinite(v).all() or top == 0:
                    continue
                v = v / top  # so that the norm neither overflows nor vanishes
                v = v / np.linalg.norm(v) + 0.0
                if len(v) not in planes:
                    planes[len(v)] = np.random.default_rng((seed, len(v))).standard_normal((tables * bits, len(v)))
                sign = (planes[len(v)] @ v >= 0).reshape(tables, bits)
                keys = (sign.astype("int64") << np.arange(bits)).sum(axis=1).astype(">i4")
                f = xxhash.xxh3_128_digest(v.tobytes())
                for o, e in zip(out, (vec, len(v), int.from_bytes(f[:8], "little", signed=True), int.from_bytes(f[8:], "little", signed=True), v.tobytes(), keys.tobytes()), strict=True):
                    o.append(e)
            types = (pa.int64(), pa.int32(), pa.int64(), pa.int64(), pa.binary(), pa.binary())
            yield pa.RecordBatch.from_arrays([pa.array(o, t) for o, t in zip(out, types, strict=True)], names=["vec", "dim", "f1", "f2", "unit", "keys"])

    return prepare


def _compare(cosine: float):
    """Per task: (vec, other vectors found here, smallest vector met here)."""

    def links(t, one, side, vec, mult, unit, keys):
        import numpy as np

        x = np.frombuffer(b"".join(unit), "float64").reshape(len(vec), -1)
        k = np.frombuffer(b"".join(keys), ">i4").reshape(len(vec), -1)
        m, vec, side = np.array(mult), np.array(vec), np.array(side)
        left = np.arange(len(vec)) if one else np.flatnonzero(side == side.min())
        right = left if one else np.flatnonzero(side != side.min())
        count, label = np.zeros(len(vec), "int64"), np.arange(len(vec))
        a_all, b_all = [], []
        for lo in range(0, len(left), 512):
            i, j = np.nonzero(x[left[lo : lo + 512]] @ x[right].T >= cosine)
            i, j = left[lo + i], right[j]
            if one:
                i, j = i[i < j], j[i < j]
            if t:  # a pair counts in the first table where it meets
                new = np.ones(len(i), bool)
                for at in range(0, len(i), 65536):
                    new[at : at + 65536] = ~(k[i[at : at + 65536], :t] == k[j[at : at + 65536], :t]).any(axis=1)
                i, j = i[new], j[new]
            np.add.at(count, i, m[j])
            np.add.at(count, j, m[i])
            a_all.append(i)
            b_all.append(j)
        a, b = np.concatenate(a_all), np.concatenate(b_all)
        order = np.argsort(vec)  # labels by rank of the id
        rank = np.empty(len(vec), "int64")
        rank[order] = np.arange(len(vec))
        label = rank.copy()
        while len(a):
            low = label.copy()
            np.minimum.at(low, a, label[b])
            np.minimum.at(low, b, label[a])
            low = np.minimum(low, low[order[low]])
            if (low == label).all():
                break
            label = low
        hit = np.flatnonzero(count)
        return pa.RecordBatch.from_arrays([pa.array(vec[hit]), pa.array(count[hit]), pa.array(vec[order[label[hit]]])], names=["vec", "n", "root"])

    def run(batches):
        key, held = None, []
        for b in batches:
            for lo in range(0, b.num_rows, 1024):
                for r in zip(*(b.slice(lo, 1024).column(i).to_pylist() for i in range(10)), strict=True):
                    if r[:5] != key:
                        if len(held) > 1:
                            yield links(key[1], key[3] == key[4], *zip(*held, strict=True))
                        key, held = r[:5], []
                    held.append(r[5:])
        if len(held) > 1:
            yield links(key[1], key[3] == key[4], *zip(*held, strict=True))

    return run


def embedding_components(vectors: DataFrame, cosine: float = COSINE, recall: float = RECALL, chunk: int = CHUNK, seed: int = SEED) -> DataFrame:
    """(vec_id, n_links, component_id, kept) for every row of ``vectors(vec_id, embedding)``.

    Vectors that are null, empty, zero or hold null or non-finite components link with
    nothing; vectors of different lengths never link.  Other columns are not used.
    Repeated vectors under different ids link with each other; a row without an id links
    with nothing and is not kept.
    """
    spark = vectors.sparkSession
    n, bits_tables = width(spark), tables_for(vectors.count(), cosine, recall)
    bits, tables = bits_tables
    given = vectors.where("vec_id is not null").select("vec_id", F.col("embedding").cast("array<double>").alias("embedding"))
    valid = cut(given.mapInArrow(_prepare(bits, tables, seed), "vec long, dim int, f1 long, f2 long, unit binary, keys binary"))
    classes = cut(valid.groupBy("dim", "f1", "f2").agg(F.min("vec").alias("rep"), F.count(F.lit(1)).alias("mult")))
    reps = valid.join(classes.select("rep", "mult"), F.col("vec") == F.col("rep")).select("dim", "vec", "mult", "unit", "keys")
    key_at = lambda t: F.conv(F.hex(F.substring("keys", 4 * t + 1, 4)), 16, 10).cast("int")
    each = F.explode(F.array(*[F.struct(F.lit(t).alias("t"), key_at(t).alias("key")) for t in range(tables)]))
    posted = reps.select("dim", "vec", each.alias("e")).select("dim", "vec", "e.t", "e.key")
    parts = posted.groupBy("dim", "t", "key").agg(F.count(F.lit(1)).alias("c")).where("c > 1").withColumn("parts", F.ceil(F.col("c") / chunk))
    mine = F.pmod(F.xxhash64("vec"), F.col("parts")).alias("chunk")
    tasks = posted.join(parts, ["dim", "t", "key"]).select("dim", "t", "key", "vec", mine, F.explode(F.sequence(F.lit(0).cast("long"), F.col("parts") - 1)).alias("other"))
    sent = tasks.join(reps.drop("dim"), "vec").select("dim", "t", "key", F.least("chunk", "other").alias("i"), F.greatest("chunk", "other").alias("j"), "chunk", "vec", "mult", "unit", "keys")
    met = cut(sent.repartition(n, "dim", "t", "key", "i", "j").sortWithinPartitions("dim", "t", "key", "i", "j", "chunk").mapInArrow(_compare(cosine), "vec long, n long, root long"))
    counts = met.groupBy("vec").agg(F.sum("n").alias("n")).toDF("rep", "n")
    found = connected_components(met.select(F.col("vec").alias("a"), F.col("root").alias("b"))).toDF("rep", "component")
    named = classes.join(counts, "rep", "left").join(found, "rep", "left")
    named = named.select("dim", "f1", "f2", (F.coalesce("n", F.lit(0)) + F.col("mult") - 1).alias("n_links"), F.coalesce("component", "rep").alias("component"))
    mine = valid.select("vec", "dim", "f1", "f2").join(named, ["dim", "f1", "f2"]).select("vec", "n_links", "component")
    out = vectors.select("vec_id").join(mine, F.col("vec_id") == F.col("vec"), "left")
    component = F.coalesce("component", "vec_id")
    return out.select("vec_id", F.coalesce("n_links", F.lit(0)).cast("long").alias("n_links"), component.alias("component_id"), F.coalesce(component == F.col("vec_id"), F.lit(False)).alias("kept"))
