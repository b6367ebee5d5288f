"""Quality classifier by importance resampling.

Target text is what labels call good (a bounded sample of ids); raw text is every
document.  Both get a generative model of words and word pairs hashed into a fixed number
of buckets.  A document's log importance is the log ratio of its probabilities under the
two models, the sum over its n-grams, and a sample without replacement, with chances in
proportion to importance, is drawn by Gumbel top-k.
"""

from __future__ import annotations

import math

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from recurgraph.llm.common import raw, rows, running_sums
from recurgraph.llm.minhash import WordHashes, _mix
from recurgraph.runtime import cut

BUCKETS, SMOOTH, SEED = 16_384, 1.0, 20_006
#: Bound on the labelled good documents that make the target model.
MOST_TARGETS = 20_000


def ngram_buckets(text: str | None, hashes: WordHashes, buckets: int = BUCKETS):
    """Buckets of the words and word pairs of a text, repeats included."""
    import numpy as np

    w = raw(text).split()
    h = np.fromiter(map(hashes.__getitem__, w), "uint64", len(w))
    pairs = _mix(h[:-1] * np.uint64(0xD6E8FEB86659FD93) + h[1:])
    return (np.concatenate([_mix(h), pairs]) % np.uint64(buckets)).astype("int64")


def _bucket_counts(buckets: int):
    def run(batches):
        import numpy as np

        total, hashes = np.zeros((2, buckets), "int64"), WordHashes()
        for texts, target in rows(batches, 500):
            for t, y in zip(texts, target, strict=True):
                c = np.bincount(ngram_buckets(t, hashes, buckets), minlength=buckets)
                total[0] += c
                if y:
                    total[1] += c
            hashes.trim()
        kind, bucket = np.nonzero(total)
        yield pa.RecordBatch.from_arrays([pa.array(kind.astype("int32")), pa.array(bucket.astype("int32")), pa.array(total[kind, bucket])], names=["kind", "bucket", "n"])

    return run


def importance_sample(docs: DataFrame, labels: DataFrame, keep_share: float | None = None, buckets: int = BUCKETS, targets: int = MOST_TARGETS, temperature: float = 1.0, smooth: float = SMOOTH, seed: int = SEED) -> DataFrame:
    """(doc_id, n_ngrams, log_ratio, key, rank, kept) of every document.

    ``key`` is the log ratio over ``temperature`` (1: the method's own chances; higher
    flattens them) plus Gumbel noise drawn from the id; the k largest are kept, k being
    ``keep_share`` of the documents, or the share of good ones among the labels.  A text
    without words (null and empty too) has ratio 0 over no n-grams and comes after all
    others.  Ties go by id; repeated rows have one key and are ranked on their own.
    """
    if temperature <= 0:
        raise ValueError("temperature is above 0")
    import numpy as np

    spark = docs.sparkSession
    marked = labels.select(F.col("doc_id").alias("_id"), F.col("quality").cast("int").alias("quality")).where(F.col("quality").isin(0, 1)).dropDuplicates(["_id"])
    if keep_share is None:
        keep_share = marked.agg(F.avg("quality")).first()[0] or 0.0
    sample = spark.createDataFrame(marked.where("quality = 1").orderBy(F.xxhash64("_id"), "_id").limit(targets).select("_id").collect(), "_id long").withColumn("_target", F.lit(True))
    given = docs.select("doc_id", "text").join(F.broadcast(sample), F.col("doc_id") == F.col("_id"), "left").select("text", F.coalesce("_target", F.lit(False)).alias("target"))
    counts = given.mapInArrow(_bucket_counts(buckets), "kind int, bucket int, n long").groupBy("kind", "bucket").agg(F.sum("n").alias("n"))
    model = np.full((2, buckets), float(smooth))
    for r in counts.collect():  # two rows per bucket at most
        model[r["kind"], r["bucket"]] += r["n"]
    ratio = np.log(model[1] / model[1].sum()) - np.log(model[0] / model[0].sum())

    def weigh(batches):
        hashes = WordHashes()
        for ids, texts in rows(batches, 500):
            got = [ngram_buckets(t, hashes, buckets) for t in texts]
            hashes.trim()
            log_ratio = np.array([math.fsum(ratio[g].tolist()) for g in got])
            u = (_mix(_mix(np.array([i or 0 for i in ids], "int64").view("uint64") + np.uint64(seed))) >> np.uint64(11)).astype("float64") / 2**53
            key = log_ratio / temperature - np.log(-np.log(np.clip(u, 1e-300, 1 - 1e-16)))
            key[[not len(g) for g in got]] = -math.inf
            yield pa.RecordBatch.from_arrays([pa.array(ids, pa.int64()), pa.array([len(g) for g in got], pa.int64()), pa.array(log_ratio, pa.float64()), pa.array(key, pa.float64())], names=["doc_id", "n_ngrams", "log_ratio", "key"])

    weighed = cut(docs.select("doc_id", "text").mapInArrow(weigh, "doc_id long, n_ngrams long, log_ratio double, key double"))
    k = round(keep_share * weighed.count())
    ranked = running_sums(weighed.withColumn("_down", -F.col("key")), ["_down", "doc_id"])
    return ranked.select("doc_id", "n_ngrams", "log_ratio", "key", (F.col("before") + 1).alias("rank"), (F.col("before") < k).alias("kept"))
