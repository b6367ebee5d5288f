"""Repeated passages: MinHash banding of paragraphs, exact verification, components.

A paragraph is a line.  Equal shingle sets are one class, known by the set's 64-bit hash.  Bands are tuned for recall: at similarity 0.75 a
pair shares one of 8 bands of 3 rows with probability 0.987, at 0.85 with 0.9997.
Colliding classes are compared on whole shingle sets, and components of what is confirmed
name one document that keeps the passage.

A passage may also stand inside a longer paragraph.  Runs of 25 words whose own hash
chooses them (one in eight), and the run of least hash of every 25 neighbouring runs, are
posted by that hash; those that a smaller document holds too are repeats, found by one
ordered sweep.  Every passage of 49 words or more holds such a least run, and those of one
passage touch each other; up to 24 words at either end of it can stay.  With
``neighbouring=1`` every run is posted, which finds all repeated runs to their ends.
"""

from __future__ import annotations

import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from recurgraph.llm.common import fresh, raw, rows
from recurgraph.llm.components import connected_components
from recurgraph.llm.line_dedup import later_occurrences
from recurgraph.llm.minhash import CHUNK_SHINGLES, MAX_LIST, PERCENT, WORDS, WordHashes, _coordinates, _mix, _sweep, compare_clusters, crowd_meetings, verify_pairs
from recurgraph.runtime import cut, width

BANDS, ROWS = 8, 3
#: Paragraphs under this many words have too few shingles to compare.
LEAST_WORDS = 8
#: Shingle sets that a task remembers, to post each once.
TOLD = 300_000
#: Touching repeated paragraphs are one passage; shorter passages stay.
PASSAGE_WORDS = 25
#: Words of a run that is looked for inside paragraphs, and one in so many is posted.
RUN, EVERY = 25, 8
#: Of so many neighbouring runs the one of least hash is posted; not over RUN, so that chosen runs touch.
NEIGHBOURING = 25


_HASHES = WordHashes()  # one per worker process, kept between tasks


class Paragraphs:
    """The paragraphs of texts, as arrays.

    ``row`` (of the texts), ``first`` word and ``size`` in words of each paragraph; its
    shingles are ``shingles[start : start + count]``, the distinct ones marked by ``new``.
    """

    def __init__(self, texts, hashes: WordHashes, words: int = WORDS, least: int = LEAST_WORDS):
        import numpy as np

        every, lines, per_text = [], [], []
        for text in texts:
            before = len(every)
            for line in raw(text).lower().split(b"\n"):
                if w := line.split():
                    every += w
                    lines.append(len(w))
            per_text.append(len(every) - before)
        h = np.fromiter(map(hashes.__getitem__, every), "uint64", len(every))
        del every
        hashes.trim(600_000)
        n = len(h)
        hi = np.cumsum(lines, dtype="int64")
        lo = np.concatenate([[0], hi[:-1]]) if n else hi
        keep = hi - lo >= max(least, words)
        lo, hi = lo[keep], hi[keep]
        text_end = np.cumsum(per_text)
        self.row = np.searchsorted(text_end, lo, "right")
        self.first = lo - np.concatenate([[0], text_end[:-1]])[self.row].astype("int64") if len(lo) else lo
        self.size = hi - lo
        self.count = self.size - words + 1
        self.start = np.cumsum(self.count) - self.count
        if not len(lo):
            self.shingles, self.new = np.empty(0, "uint64"), np.empty(0, bool)
            return
        total = np.zeros(n - words + 1, "uint64")
        for i in range(words):
            total = total * np.uint64(0xD6E8FEB86659FD93) + h[i : n - words + 1 + i]
        owner = np.repeat(np.arange(len(lo)), self.count)
        self.shingles = _mix(total[np.repeat(lo - self.start, self.count) + np.arange(int(self.count.sum()))])
        own = self.shingles ^ _mix(owner.astype("uint64") + np.uint64(1))
        ordered = np.sort(own)
        twice = np.unique(ordered[1:][ordered[1:] == ordered[:-1]])
        self.new = np.ones(len(own), bool)
        if len(twice):
            at = np.flatnonzero(np.isin(own, twice))
            again = np.argsort(own[at], kind="stable")
            o = own[at][again]
            self.new[at[again][1:][o[1:] == o[:-1]]] = False

    def ids(self):
        """A 64-bit hash of each paragraph's shingle set, and the set's size."""
        import numpy as np

        n = np.add.reduceat(self.new.astype("int64"), self.start)
        zero = np.uint64(0)
        a = np.add.reduceat(np.where(self.new, _mix(self.shingles + np.uint64(0xA0761D6478BD642F)), zero), self.start)
        b = np.bitwise_xor.reduceat(np.where(self.new, _mix(self.shingles ^ np.uint64(0x589965CC75374CC3)), zero), self.start)
        return _mix((a ^ b) + n.astype("uint64")).view("int64"), n


def rolling(h, n: int, factor: int):
    """Polynomial hashes of all runs of n values, by doubling."""
    import numpy as np

    out, have, power = None, 0, h  # hashes of the low bits of n; of runs of 2^i
    width_, f = 1, np.uint64(factor)
    grow = f  # factor ** width_
    while n:
        if n & 1:
            if out is None:
                out, have = power, width_
            else:
                m = len(h) - have - width_ + 1
                out, have = power[:m] * np.uint64(pow(factor, have, 2**64)) + out[width_ : width_ + m], have + width_
        n >>= 1
        if n:
            m = len(h) - 2 * width_ + 1
            power = power[:m] * grow + power[width_ : width_ + m]
            width_, grow = 2 * width_, np.uint64(int(grow) ** 2 % 2**64)
    return out


def _listed(bands: int, per: int, least: int):
    """(id, doc, first, words, n, vals): paragraphs with their sets' sizes and band values.

    A set that the task has told lately has no band values again: one posting of it is enough.
    """
    def run(batches):
        import numpy as np

        salt, factor = _coordinates(bands * per)
        told: set[int] = set()
        for ids, texts in rows(batches, 200):
            p = Paragraphs(texts, _HASHES, least=least)
            if not len(p.count):
                continue
            f, n = p.ids()
            vals = np.empty((len(f), bands), "uint64")
            for band in range(bands):
                val = np.full(len(f), band + 1, "uint64")
                for c in range(band * per, band * per + per):
                    val = _mix(val * np.uint64(0xD6E8FEB86659FD93) + np.minimum.reduceat((p.shingles ^ salt[c, 0]) * factor[c, 0], p.start))
                vals[:, band] = val
            if len(told) > TOLD:
                told.clear()
            once = np.zeros(len(f), bool)
            values, place = np.unique(f, return_index=True)
            once[place[[x not in told for x in values.tolist()]]] = True
            told.update(f[once].tolist())
            lists = pa.ListArray.from_arrays(pa.array(np.concatenate([[0], np.cumsum(bands * once)]).astype("int32")), pa.array(vals[once].ravel().view("int64")))
            yield pa.RecordBatch.from_arrays([pa.array(f), pa.array(np.array(ids, "int64")[p.row]), pa.array(p.first.astype("int32")), pa.array(p.size.astype("int32")), pa.array(n), lists], names=["id", "doc", "first", "words", "n", "vals"])

    return run


def _sets(least: int):
    def run(batches):
        import numpy as np

        for texts, wanted in rows(batches, 100):
            p = Paragraphs(texts, _HASHES, least=least)
            if not len(p.count):
                continue
            f, n = p.ids()
            want = [set(w) for w in wanted]
            keep = [i for i, (x, r) in enumerate(zip(f.tolist(), p.row.tolist(), strict=True)) if x in want[r]]
            items = [np.unique(p.shingles[p.start[i] : p.start[i] + p.count[i]]).tobytes() for i in keep]
            yield pa.RecordBatch.from_arrays([pa.array(f[keep]), pa.array(n[keep]), pa.array(items, pa.binary())], names=["doc", "n", "items"])

    return run


def _anchors(length: int, every: int, neighbouring: int):
    """(h, g, doc, at): runs of ``length`` words that are chosen, by two hashes."""
    if not 1 <= neighbouring <= length:
        raise ValueError("neighbouring must be 1 to run, so that chosen runs touch")
    return lambda batches: _chosen_runs(batches, length, every, neighbouring)


def _chosen_runs(batches, length: int, every: int, neighbouring: int):
    import numpy as np

    for ids, texts in rows(batches, 300):
        all_words, per_text = [], []
        for text in texts:
            w = raw(text).lower().split()
            all_words += w
            per_text.append(len(w))
        h = np.fromiter(map(_HASHES.__getitem__, all_words), "uint64", len(all_words))
        del all_words
        _HASHES.trim(600_000)
        out: tuple[list, ...] = ([], [], [], [])
        if len(h) >= length:
            keys = []
            for factor in (0xD6E8FEB86659FD93, 0xA0761D6478BD642F):
                total = np.zeros(len(h) - length + 1, "uint64")
                for i in range(length):
                    total = total * np.uint64(factor) + h[i : i + len(total)]
                keys.append(_mix(total))
            end = np.cumsum(per_text)
            chosen = keys[0] % np.uint64(every) == 0
            if len(h) >= length + neighbouring - 1:
                window = np.arange(len(h) - length - neighbouring + 2)
                window = window[window + length + neighbouring - 1 <= end[np.searchsorted(end, window, "right")]]  # inside one text
                least = np.lib.stride_tricks.sliding_window_view(keys[0], neighbouring)[window].argmin(axis=1)
                chosen[window + least] = True
            at = np.flatnonzero(chosen)
            row = np.searchsorted(end, at, "right")
            inside = at + length <= end[row]
            at, row = at[inside], row[inside]
            first = at - (end[row] - np.array(per_text)[row])
            out = (keys[0][at].view("int64"), keys[1][at].view("int64"), np.array(ids, "int64")[row], first)
        types = (pa.int64(), pa.int64(), pa.int64(), pa.int32())
        yield pa.RecordBatch.from_arrays([pa.array(o, t) for o, t in zip(out, types, strict=True)], names=["h", "g", "doc", "at"])


def repeated_paragraphs(docs: DataFrame, percent: int = PERCENT, bands: int = BANDS, per: int = ROWS, max_list: int = MAX_LIST, chunk: int = CHUNK_SHINGLES, least_words: int = LEAST_WORDS) -> DataFrame:
    """(doc, first, words, component, keeper): paragraphs similar to one of another document.

    ``keeper`` is the smallest document of the component.  Paragraphs under ``least_words``
    words (5 at least, the words of a shingle) are not compared.
    """
    n = width(docs.sparkSession)
    texts = docs.select("doc_id", "text").where("doc_id is not null and text is not null")
    listed = cut(texts.mapInArrow(_listed(bands, per, least_words), "id long, doc long, first int, words int, n long, vals array<long>"))
    post = listed.select(F.explode("vals").alias("val"), "id", "n")
    met = cut(post.repartitionByRange(n, "val", "id").sortWithinPartitions("val", "id").mapInArrow(_sweep(percent, max_list), "hot boolean, x long, y long").distinct())
    pairs = met.where("not hot").select("x", "y")
    # skipped lists: what meets there meets again by prefixes; a list of one has nothing to compare
    hot = met.where("hot").select(F.col("x").alias("val"), F.col("y").alias("id"))
    many = hot.groupBy("val").agg(F.count(F.lit(1)).alias("c")).where("c > 1")
    crowd = cut(hot.join(many, "val", "left_semi").select("id").distinct())
    involved = pairs.select(F.col("x").alias("id")).union(pairs.select("y")).union(crowd).distinct()
    # one document holds each class's text
    holders = listed.join(involved, "id", "left_semi").groupBy("id").agg(F.min("doc").alias("doc"))
    wanted = holders.groupBy("doc").agg(F.collect_list("id").alias("wanted"))
    sets = cut(texts.join(wanted, texts["doc_id"] == wanted["doc"]).select("text", "wanted").mapInArrow(_sets(least_words), "doc long, n long, items binary").dropDuplicates(["doc"]))
    more, members = crowd_meetings(sets.join(crowd, F.col("doc") == F.col("id"), "left_semi"), percent, max_list)
    links = verify_pairs(pairs.union(more).distinct(), sets, percent).union(compare_clusters(members, sets, percent, chunk))
    found = cut(connected_components(links).toDF("id", "component"))
    copies = listed.groupBy("id").agg(F.min("doc").alias("d0"), F.max("doc").alias("d1"))
    known = copies.join(found, "id", "left").where("component is not null or d0 < d1").select("id", F.coalesce("component", "id").alias("component"), "d0", "d1")
    known = cut(known)
    spread = known.groupBy("component").agg(F.min("d0").alias("keeper"), F.max("d1").alias("_last")).where("keeper < _last").drop("_last")
    return listed.join(known.select("id", "component"), "id").join(spread, "component").select("doc", "first", "words", "component", "keeper")


def repeated_passages(docs: DataFrame, least: int = PASSAGE_WORDS, run: int = RUN, every: int = EVERY, neighbouring: int = NEIGHBOURING, **options) -> DataFrame:
    """(doc_id, first_word, n_words, kept_doc_id, kept_doc_ids, n_parts): passages to remove.

    A passage is a run of touching paragraphs, and runs inside them, that smaller
    documents keep (``kept_doc_ids``; most of its parts by ``kept_doc_id``), of at least
    ``least`` words.  Of the runs of ``run`` words inside paragraphs one in ``every`` is
    looked for, and the least of ``neighbouring`` ones (1: all runs).  Texts without words, and repeats inside one document only,
    have none.  Rows that share an id count as one document.
    """
    texts = docs.select("doc_id", "text").where("doc_id is not null and text is not null")
    inside = later_occurrences(texts.mapInArrow(_anchors(run, every, neighbouring), "h long, g long, doc long, at int"), ranges=False)
    gone = repeated_paragraphs(docs, **options).where("doc != keeper").select("doc", "first", (F.col("first") + F.col("words")).alias("stop"), "keeper")
    gone = gone.union(inside.select("doc", "at", F.col("at") + run, "keeper"))
    order = Window.partitionBy("doc").orderBy("first", "stop")
    reached = F.max("stop").over(order.rowsBetween(Window.unboundedPreceding, -1))
    runs = gone.withColumn("_new", F.coalesce((F.col("first") > reached).cast("int"), F.lit(0)))
    runs = runs.withColumn("_run", F.sum("_new").over(order.rowsBetween(Window.unboundedPreceding, 0)))
    spans = runs.groupBy("doc", "_run").agg(F.min("first").alias("first_word"), F.max("stop").alias("stop"), F.mode("keeper", True).alias("kept_doc_id"), F.array_sort(F.collect_set("keeper")).alias("kept_doc_ids"), F.count(F.lit(1)).alias("n_parts"))
    spans = spans.select(F.col("doc").alias("doc_id"), F.col("first_word").cast("long").alias("first_word"), (F.col("stop") - F.col("first_word")).cast("long").alias("n_words"), "kept_doc_id", "kept_doc_ids", "n_parts")
    return spans.where(F.col("n_words") >= least)


def without_passages(docs: DataFrame, **options) -> DataFrame:
    """``docs`` with repeated passages cut out of ``text``; all rows and columns stay."""
    names, schema = docs.columns, docs.schema
    at = names.index("text")

    def apply(batches):
        import re

        for b in batches:
            cols = list(b.columns[: len(names)])
            out = []
            for t, sp in zip(cols[at].to_pylist(), b.column(len(names)).to_pylist(), strict=True):
                if sp and t is not None:
                    data = raw(t)
                    w = [m.span() for m in re.finditer(rb"[^\x20\x09-\x0D]+", data)]
                    for s in reversed(sp):
                        lo, hi = w[s["first_word"]][0], w[s["first_word"] + s["n_words"] - 1][1]
                        data = data[:lo] + data[hi:]
                    t = data.decode("utf-8", "surrogatepass")
                out.append(t)
            cols[at] = pa.array(out, pa.string())
            yield pa.RecordBatch.from_arrays(cols, names=names)

    held = fresh(names, "_spans")
    spans = repeated_passages(docs, **options).groupBy("doc_id").agg(F.sort_array(F.collect_list(F.struct("first_word", "n_words"))).alias(held))
    return docs.join(spans, docs["doc_id"] == spans["doc_id"], "left").select(*[docs[c] for c in names], spans[held]).mapInArrow(apply, schema)
