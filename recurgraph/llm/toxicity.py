"""Toxicity by nearest labelled examples under exact TF-IDF cosine.

The labelled examples are a bounded sample, as many toxic ones as clean ones where there
are enough, so their index is small and is sent to every task.  Terms are all words and
word beginnings of the examples; their document frequencies are counted over all
documents.  Terms of few examples are posting lists; terms of many keep a dense row and
their largest weight in each block of examples.  Lists are added up first, and a block's
common terms only where its upper bound can still change the nearest ones, so the
neighbours and their cosines are exact.  Terms that no example has are no part of a text's
norm.  Cosine-weighted votes of the neighbours are turned into a probability by a logistic
curve, fitted to a second bounded sample in its natural proportion that is not indexed.
"""

from __future__ import annotations

import math
import uuid

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from recurgraph.llm.common import raw, remainder, rows

FOLDS, HELD_OUT = 3, 1
#: Bounds on labelled rows: indexed examples, half of them toxic, and rows for the calibration.
MOST_EXAMPLES, MOST_CALIBRATION = 3_000, 2_000
#: One in so many examples votes, and this many at least.
VOTERS, LEAST_VOTERS, BLOCK = 20, 15, 64
#: A term of more than one in so many examples is common.
COMMON = 8
#: Lengths in bytes of the word beginnings that are terms too; one example in so many calibrates.
BEGINNINGS, CALIBRATES = range(4, 10), 3
EVIDENCE = 15
#: ASCII punctuation parts words.
MARKS = bytes.maketrans(b"!\"#$%&'()*+,-./:;<=>?@[\\]^_`{|}~", b" " * 32)


def words_of(text: str | None) -> list[bytes]:
    """Words of a text, A-Z lowered, without ASCII punctuation."""
    return raw(text).lower().translate(MARKS).split()


def terms_of(word: bytes) -> list[bytes]:
    """A word and its beginnings, which end in a space to tell them from words."""
    return [word, *[word[:k] + b" " for k in BEGINNINGS[: max(0, len(word) - BEGINNINGS[0])]]]


def hashes_of(word: bytes) -> list[int]:
    """64-bit hashes that stand for the terms of a word."""
    import xxhash

    return [xxhash.xxh3_64_intdigest(t) for t in terms_of(word)]


class WordTerms(dict):
    """Numbers of the index terms of a word as 32-bit integers in bytes, looked up once per
    distinct word; the bytes of a text's words put together are its terms."""

    def __init__(self, vocabulary):
        self.vocabulary = vocabulary  # sorted hashes

    def learn(self, texts: list[list[bytes]], most: int = 600_000) -> None:
        """Look up the words that are new, all at once."""
        import itertools

        import numpy as np
        import xxhash

        if len(self) > most:
            self.clear()
        new = [w for w in set(itertools.chain.from_iterable(texts)) if w not in self]
        terms = [terms_of(w) for w in new]
        h = np.fromiter(map(xxhash.xxh3_64_intdigest, itertools.chain.from_iterable(terms)), "uint64", sum(map(len, terms)))
        at, order = np.empty(len(h), "int64"), np.argsort(h)
        at[order] = np.minimum(self.vocabulary.searchsorted(h[order]), max(0, len(self.vocabulary) - 1))  # in order, which the cache likes
        hit = self.vocabulary[at] == h if len(self.vocabulary) else np.zeros(len(h), bool)
        edge = (4 * np.concatenate([[0], np.cumsum(hit)])[np.concatenate([[0], np.cumsum([len(t) for t in terms], dtype="int64")])]).tolist()
        found = at[hit].astype("int32").tobytes()
        self.update(zip(new, (found[lo:hi] for lo, hi in zip(edge, edge[1:], strict=False)), strict=True))


_WORDS: dict[str, WordTerms] = {}


def known_words(key: str, vocabulary) -> WordTerms:
    """One table per worker process, kept between the tasks of a query; ``learn`` bounds it."""
    if key not in _WORDS:
        _WORDS.clear()
        _WORDS[key] = WordTerms(vocabulary)
    return _WORDS[key]


def ranges(start, size):
    """The numbers of the ranges of ``size`` from ``start``, one after the other."""
    import numpy as np

    return np.repeat(start - (np.cumsum(size) - size), size) + np.arange(int(size.sum()))


class BlockMaxIndex:
    """Unit vectors of examples, one after the other: posting lists of rare terms, and dense
    rows of common ones with their largest weights by block."""

    def __init__(self, term, weight, size, terms: int, block: int = BLOCK):
        import numpy as np

        self.block, self.n = block, len(size)
        order = np.argsort(term, kind="stable")
        term, weight, example = term[order], weight[order], np.repeat(np.arange(self.n, dtype="int32"), size)[order]
        self.size = np.bincount(term, minlength=terms)
        common = np.flatnonzero(self.size * COMMON > self.n)
        self.row = np.full(terms, -1, "int32")
        self.row[common] = np.arange(len(common))
        at = self.row[term]
        dense = at >= 0
        self.common = np.zeros((self.n, len(common)))
        self.common[example[dense], at[dense]] = weight[dense]
        self.edge = np.arange(0, self.n, block)
        self.top = np.maximum.reduceat(self.common, self.edge, axis=0) if self.n else self.common
        self.norm = np.maximum.reduceat(np.sqrt((self.common**2).sum(axis=1)), self.edge) if self.n else np.zeros(0)
        self.example, self.weight = example[~dense].astype("int64"), weight[~dense]
        self.size[common] = 0
        self.start = np.cumsum(self.size) - self.size

    def nearest(self, queries: list, k: int) -> list[tuple]:
        """For each query (terms, weights) the k examples of largest positive cosine (ties:
        smallest number), exact: (cosines, examples)."""
        import numpy as np

        if not self.n:
            return [(np.zeros(0), np.zeros(0, "int64"))] * len(queries)
        got, heavy = np.zeros((len(queries), self.n)), np.zeros((len(queries), self.common.shape[1]))
        for i, (terms, weights) in enumerate(queries):
            size, row = self.size[terms], self.row[terms]
            posts = ranges(self.start[terms], size)
            got[i] = np.bincount(self.example[posts], self.weight[posts] * np.repeat(weights, size), self.n)
            heavy[i, row[row >= 0]] = weights[row >= 0]
        bound = np.minimum(heavy @ self.top.T, np.sqrt((heavy**2).sum(axis=1))[:, None] * self.norm)
        least = np.partition(got, self.n - k, axis=1)[:, self.n - k] if k < self.n else np.zeros(len(queries))
        may = np.maximum.reduceat(got, self.edge, axis=1) + bound >= least[:, None] - 1e-11
        if may.all():
            got += heavy @ self.common.T
        for j, lo in enumerate(self.edge.tolist() if not may.all() else ()):
            asks = np.flatnonzero(may[:, j])
            hi = min(self.n, lo + self.block)
            got[asks, lo:hi] += heavy[asks] @ self.common[lo:hi].T
            got[~may[:, j], lo:hi] = 0.0  # none of these is among the nearest
        got = np.round(got, 12)
        out = []
        for full in got:
            at = np.flatnonzero(full >= max(1e-12, np.partition(full, self.n - k)[self.n - k] if k < self.n else 0.0))
            best = at[np.lexsort((at, -full[at]))[:k]]
            out.append((full[best], best))
        return out


_BUILT: dict[str, BlockMaxIndex] = {}


def built(key: str, *arrays) -> BlockMaxIndex:
    """One index per worker process, kept between the tasks of a query."""
    if key not in _BUILT:
        _BUILT.clear()
        _BUILT[key] = index_of(*arrays)
    return _BUILT[key]


def index_of(term, count, size, idf) -> BlockMaxIndex:
    """The index of examples given as terms with counts."""
    import numpy as np

    owner = np.repeat(np.arange(len(size)), size)
    weight = (1 + np.log(count)) * idf[term]
    norm = np.sqrt(np.bincount(owner, weight**2, len(size)))
    return BlockMaxIndex(term, weight / np.where(norm > 0, norm, 1.0)[owner], size, len(idf))


def unit(terms, counts, idf):
    """Unit TF-IDF vector, with tf = 1 + ln(count): (terms, weights)."""
    import numpy as np

    w = (1 + np.log(counts)) * idf[terms]
    return terms, w / (math.sqrt(w @ w) or 1.0)


def votes(near, toxic) -> tuple[float, float]:
    """Cosine-weighted votes for and against."""
    cosine, example = near
    for_ = float(cosine @ toxic[example])
    return for_, float(cosine.sum()) - for_


def calibrate(votes_: list[tuple[float, float]], toxic, rounds: int = 50) -> list[float]:
    """Logistic coefficients (intercept, for, against) by Newton steps.

    Votes are scaled to unit deviation for a weak ridge towards small slopes of the right sign.
    """
    import numpy as np

    x = np.array(votes_, float).reshape(-1, 2)
    scale = np.where(x.std(axis=0) > 1e-9, x.std(axis=0), 1.0) if len(x) else np.ones(2)
    x = np.column_stack([np.ones(len(x)), x / scale])
    y, w = np.array(toxic, float), np.array([-2.0, 1.0, -1.0])
    start = w.copy()
    for _ in range(rounds):
        p = 1 / (1 + np.exp(-np.clip(x @ w, -30, 30)))
        grad = x.T @ (y - p) - 0.05 * (w - start)
        step = np.linalg.solve((x * (p * (1 - p))[:, None]).T @ x + 0.05 * np.eye(3), grad)
        w = w + np.clip(step, -2, 2)
        if np.abs(step).max() < 1e-9:
            break
    return [float(w[0]), float(w[1] / scale[0]), float(w[2] / scale[1])]


def bounded_labels(labels: DataFrame, folds: int, held_out: int, examples: int, calibration: int) -> DataFrame:
    """(_id, toxic, test): at most ``examples`` rows to index, half of each label, and at most
    ``calibration`` others, of smallest id hash; all outside the held-out fold."""
    test = (F.pmod(F.xxhash64("_id", F.lit(8)), F.lit(CALIBRATES)) == 0).alias("test")
    usable = labels.select(F.col("doc_id").alias("_id"), F.col("toxic").cast("int").alias("toxic")).where(F.col("toxic").isin(0, 1) & (remainder(F.col("_id"), folds) != held_out)).dropDuplicates(["_id"]).select("_id", "toxic", test)
    order = (F.xxhash64("_id"), "_id")
    parts = [usable.where("test").orderBy(*order).limit(calibration), *(usable.where(~F.col("test") & (F.col("toxic") == y)).orderBy(*order).limit(examples // 2) for y in (0, 1))]
    return labels.sparkSession.createDataFrame([r for p in parts for r in p.collect()], "_id long, toxic int, test boolean")


def toxicity_scores(docs: DataFrame, labels: DataFrame, folds: int = FOLDS, held_out: int = HELD_OUT, examples: int = MOST_EXAMPLES, calibration: int = MOST_CALIBRATION, neighbours: int | None = None, cutoff: float = 0.7) -> DataFrame:
    """(doc_id, held_out, score, predicted, neighbours, evidence) of every document.

    Learns from labelled documents outside the held-out fold.  A text without index
    terms (empty and null texts too) has no neighbour and gets the score of no votes; an
    example's own row scores without itself.  ``evidence`` lists the nearest 15 examples.
    Repeated rows are scored alike; of repeated ids one labelled text is learnt from.
    Without usable labels every score is 0.
    """
    import numpy as np

    out = remainder(F.col("doc_id"), folds) == held_out
    sample = bounded_labels(labels, folds, held_out, examples, calibration)
    known = docs.select("doc_id", "text").join(F.broadcast(sample), F.col("doc_id") == F.col("_id")).select("doc_id", "toxic", "test", "text").dropDuplicates(["doc_id"])
    known = known.mapInArrow(_example_terms, "doc_id long, toxic int, test boolean, terms array<long>, counts array<int>").toArrow()  # bounded by the sample
    known = known.sort_by("doc_id").combine_chunks()
    column = lambda c: known[c].combine_chunks() if known.num_rows else pa.array([], known.schema.field(c).type)
    hashes = column("terms")
    sizes = hashes.value_lengths().to_numpy(zero_copy_only=False).astype("int64")
    doc_ids, test, label = (column(c).to_numpy(zero_copy_only=False) for c in ("doc_id", "test", "toxic"))
    test = test.astype(bool)
    counts = column("counts").flatten().to_numpy()
    owner = np.repeat(np.arange(len(sizes)), sizes)
    mine = ~test[owner]  # terms of what is indexed
    vocabulary, term = np.unique(hashes.flatten().to_numpy().view("uint64")[mine], return_inverse=True)
    term, count, size, number = term.astype("int32"), counts[mine].astype("int32"), sizes[~test], len(vocabulary)
    texts = hashes.flatten().to_numpy().view("uint64"), counts, np.concatenate([[0], np.cumsum(sizes)]).astype("int64")
    del known, hashes, column

    key = uuid.uuid4().hex

    def texts_terms(batches):
        terms = known_words(key, vocabulary)
        for ids, bodies in rows(batches, 100):
            words = [words_of(body) for body in bodies]
            terms.learn(words)
            yield ids, [np.frombuffer(b"".join(map(terms.__getitem__, w)), "int32") for w in words]

    def frequencies(batches):
        seen = np.zeros(number + 1, "int64")  # the last one counts the documents
        for _, have in texts_terms(batches):
            for terms in have:
                seen[terms] += 1  # a term that comes twice counts once
            seen[number] += len(have)
        at = np.flatnonzero(seen)
        for lo in range(0, len(at), 50_000):
            part = at[lo : lo + 50_000]
            yield pa.RecordBatch.from_arrays([pa.array(part.astype("int32")), pa.array(seen[part])], names=["term", "n"])

    df = np.zeros(number + 1)
    counted = docs.select("doc_id", "text").mapInArrow(frequencies, "term int, n long").groupBy("term").agg(F.sum("n").alias("n")).toArrow()  # one row per term of the sample
    df[counted["term"].to_numpy()] = counted["n"].to_numpy()
    idf = np.log(1 + df[number] / np.maximum(1, df[:number]))
    ids, toxic = doc_ids[~test], label[~test]
    place = {d: i for i, d in enumerate(ids.tolist())}
    k = neighbours or max(LEAST_VOTERS, len(ids) // VOTERS)
    index = index_of(term, count, size, idf)

    def asked(i):
        h = texts[0][texts[2][i] : texts[2][i + 1]]
        at = np.minimum(vocabulary.searchsorted(h), max(0, number - 1))
        hit = vocabulary[at] == h if number else np.zeros(len(h), bool)
        return unit(at[hit], texts[1][texts[2][i] : texts[2][i + 1]][hit], idf)

    tests = np.flatnonzero(test).tolist()
    near = [x for lo in range(0, len(tests), 100) for x in index.nearest([asked(i) for i in tests[lo : lo + 100]], k)]
    fit = calibrate([votes(x, toxic) for x in near], label[test])
    del index, near, texts, counts, owner, mine

    def score(batches):
        index = built(key, term, count, size, idf)
        for given, have in texts_terms(batches):
            near = index.nearest([unit(*np.unique(h, return_counts=True), idf) for h in have], k + 1)
            scores, many, evidence = [], [], []
            for d, (cosine, example) in zip(given, near, strict=True):
                other = example != place.get(d, -1)
                cosine, example = cosine[other][:k], example[other][:k]
                yes, no = votes((cosine, example), toxic)
                scores.append(1 / (1 + math.exp(-max(-30.0, min(30.0, fit[0] + fit[1] * yes + fit[2] * no)))) if len(ids) else 0.0)
                many.append(len(example))
                evidence.append(ids[example[:EVIDENCE]])
            yield pa.RecordBatch.from_arrays([pa.array(given, pa.int64()), pa.array(scores, pa.float64()), pa.array(many, pa.int32()), pa.array(evidence, pa.list_(pa.int64()))], names=["doc_id", "score", "neighbours", "evidence"])

    scored = docs.select("doc_id", "text").mapInArrow(score, "doc_id long, score double, neighbours int, evidence array<long>")
    return scored.select("doc_id", F.coalesce(out, F.lit(False)).alias("held_out"), "score", (F.col("score") >= cutoff).cast("int").alias("predicted"), "neighbours", F.array_join("evidence", ",").alias("evidence"))


def _example_terms(batches):
    import collections

    import numpy as np

    for ids, toxic, test, texts in rows(batches, 200):
        got = [collections.Counter(x for word, c in collections.Counter(words_of(t)).items() for x in hashes_of(word) * c) for t in texts]
        yield pa.RecordBatch.from_arrays([pa.array(ids, pa.int64()), pa.array(toxic, pa.int32()), pa.array(test, pa.bool_()), pa.array([np.array(list(g), "uint64").view("int64") for g in got], pa.list_(pa.int64())), pa.array([list(g.values()) for g in got], pa.list_(pa.int32()))], names=["doc_id", "toxic", "test", "terms", "counts"])
