"""Near-duplicate texts by word shingles: an inverted join over signature coordinates.

Equal shingle sets are one class and only its smallest document goes on.  Each class is
posted under every (coordinate, value) of its MinHash signature; documents that meet
under enough values are candidates, and full shingle sets confirm or refuse every one.

Posting lists of over ``max_list`` documents are skipped, so no list emits a square of a
large group.  A pair that meets in at least one short list is kept whenever its short
collisions plus the skipped coordinates it could share reach the threshold.  A pair that
could meet in skipped lists only has two documents with a threshold's worth of skipped
coordinates each.  Those documents, the crowd, are merged by a prefix filter on their full
sets: shingles are ordered by how many crowd documents hold them, rarest first, and two
sets of similarity t share one among the first share 1 - t of each, the smaller one
among the first (1 - t) / (1 + t) of its own.  What many documents share as boilerplate
stands last and brings nothing together.  Where even a prefix list is long its documents
are near copies of each other in the main; they are compared, exactly, in clusters cut
into chunks of bounded size, with chunks of one known component left out.  No partner is
dropped on any way.
"""

from __future__ import annotations

from itertools import combinations

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from recurgraph.llm.common import raw, rows, running_sums
from recurgraph.llm.components import connected_components
from recurgraph.runtime import cut, width

WORDS, PERCENT = 5, 75
#: Coordinates, and how many of them a candidate pair has to share.  A pair of similarity
#: 0.75 shares 36 on average with a deviation of 3; 20 is over 5 deviations below.
COORDINATES, MATCHES = 48, 20
MAX_LIST = 24
CHUNK_SHINGLES = 150_000


class WordHashes(dict):
    """64-bit hashes of words, looked up once per distinct word; bounded by ``trim``."""

    def __missing__(self, word: bytes) -> int:
        import xxhash

        h = self[word] = xxhash.xxh3_64_intdigest(word)
        return h

    def trim(self, most: int = 300_000) -> None:
        if len(self) > most:
            self.clear()


def _mix(x):
    """A 64-bit finaliser, on arrays."""
    import numpy as np

    x = x ^ (x >> np.uint64(31))
    x = x * np.uint64(0x9E3779B97F4A7C15)
    return x ^ (x >> np.uint64(29))


def shingle_set(data: bytes, hashes: WordHashes, words: int = WORDS):
    """Sorted distinct 64-bit shingles of a text (A-Z lowered); fewer words make one shingle."""
    import numpy as np

    w = data.lower().split()
    if not w:
        return np.empty(0, "uint64")
    h = np.fromiter(map(hashes.__getitem__, w), "uint64", len(w))
    if len(w) < words:
        h = np.append(h, np.uint64(len(w)))
        total = np.zeros(1, "uint64")
        for x in h:
            total = _mix(total * np.uint64(0xD6E8FEB86659FD93) + x)
        return total
    n = len(w) - words + 1
    total = np.zeros(n, "uint64")
    for i in range(words):
        total = total * np.uint64(0xD6E8FEB86659FD93) + h[i : i + n]
    return np.unique(_mix(total))


def _coordinates(k: int):
    import numpy as np

    r = np.random.default_rng(20_011)
    return r.integers(0, 2**63, k, dtype="uint64")[:, None], (r.integers(0, 2**63, k, dtype="uint64") * 2 + 1).astype("uint64")[:, None]


def signature(shingles, salt, factor):
    """Posting values, one per coordinate: its least hash, mixed, with the coordinate's
    number in the lowest 6 bits."""
    import numpy as np

    least = None
    for lo in range(0, len(shingles), 8192):
        m = ((shingles[None, lo : lo + 8192] ^ salt) * factor).min(axis=1)
        least = m if least is None else np.minimum(least, m)
    at = np.arange(len(least), dtype="uint64")
    return (_mix(least ^ _mix(at + np.uint64(1))) & ~np.uint64(63) | at).view("int64")


def document_signatures(docs: DataFrame, words: int = WORDS, k: int = COORDINATES) -> DataFrame:
    """(doc, n, f1, f2, vals): set size, 128-bit set fingerprint and posting values."""

    def sign(batches):
        import xxhash

        salt, factor = _coordinates(k)
        hashes = WordHashes()
        for ids, texts in rows(batches, 500):
            out: tuple[list, ...] = ([], [], [], [], [])
            for doc, text in zip(ids, texts, strict=True):
                s = shingle_set(raw(text), hashes, words)
                f = xxhash.xxh3_128_digest(s.tobytes())
                out[0].append(doc)
                out[1].append(len(s))
                out[2].append(int.from_bytes(f[:8], "little", signed=True))
                out[3].append(int.from_bytes(f[8:], "little", signed=True))
                out[4].append(signature(s, salt, factor) if len(s) else None)
            hashes.trim()
            yield pa.RecordBatch.from_arrays([*(pa.array(x, pa.int64()) for x in out[:4]), pa.array(out[4], pa.list_(pa.int64()))], names=["doc", "n", "f1", "f2", "vals"])

    return docs.select("doc_id", "text").where("doc_id is not null").mapInArrow(sign, "doc long, n long, f1 long, f2 long, vals array<long>")


def _sweep(percent: int, max_list: int):
    """Sorted postings to rows (hot, x, y): a pair of a short list, or a posting of a skipped one.

    The first and the last list of a partition may go on next door, so they count as
    skipped.
    """

    def sweep(batches):
        import numpy as np

        last, before, held, first, hot = None, None, [], True, False
        out: tuple[list, list, list] = ([], [], [])

        def put(is_hot, x, y):
            out[0].append(is_hot)
            out[1].append(x)
            out[2].append(y)

        def close(final=False):
            nonlocal held, first, hot
            if hot or first or final:
                for d, _ in held:
                    put(True, last, d)
            elif len(held) > 1:
                for (a, n), (b, m) in combinations(held, 2):
                    if 100 * min(n, m) >= percent * max(n, m):
                        put(False, min(a, b), max(a, b))
            held, first, hot = [], False, False

        def flush():
            got = pa.RecordBatch.from_arrays([pa.array(out[0], pa.bool_()), pa.array(out[1], pa.int64()), pa.array(out[2], pa.int64())], names=["hot", "x", "y"])
            for o in out:
                o.clear()
            return got

        for b in batches:
            if not b.num_rows:
                continue
            v, d, n = (b.column(i).to_numpy() for i in range(3))
            new = np.ones(len(v), bool)  # a posting that comes twice counts once
            new[1:] = (v[1:] != v[:-1]) | (d[1:] != d[:-1])
            new[0] = (v[0], d[0]) != before
            before = (v[-1], d[-1])
            v, d, n = v[new], d[new], n[new]
            if not len(v):
                continue
            cuts = np.flatnonzero(v[1:] != v[:-1]) + 1
            edge = [0, *cuts.tolist(), len(v)]
            # lists of one posting inside the batch have nothing to say
            for i, (lo, hi) in enumerate(zip(edge, edge[1:], strict=False)):
                if hi - lo == 1 and 0 < i < len(edge) - 2 and not held:
                    last = int(v[lo])
                    first = False
                    continue
                if last is None or int(v[lo]) != last:
                    if last is not None:
                        close()
                    last = int(v[lo])
                for at in range(lo, hi, 4096):
                    held += zip(d[at : min(hi, at + 4096)].tolist(), n[at : min(hi, at + 4096)].tolist(), strict=True)
                    if len(held) > max_list:
                        hot = True
                    if hot:
                        for x, _ in held:
                            put(True, last, x)
                        held = []
                if len(out[0]) > 50_000:
                    yield flush()
                if i < len(edge) - 2:
                    close()
        if last is not None:
            close(final=True)
        yield flush()

    return sweep


def _union_find(pairs) -> dict[int, int]:
    up: dict[int, int] = {}

    def root(x):
        while up.setdefault(x, x) != x:
            up[x] = up[up[x]]
            x = up[x]
        return x

    for a, b in pairs:
        a, b = root(a), root(b)
        if a != b:
            up[max(a, b)] = min(a, b)
    return {x: root(x) for x in up}


def _links_batch(pairs):
    a, b = [x for x, _ in pairs], [y for _, y in pairs]
    return pa.RecordBatch.from_arrays([pa.array(a, pa.int64()), pa.array(b, pa.int64())], names=["a", "b"])


def shingle_sets(docs: DataFrame, ids: DataFrame, words: int = WORDS) -> DataFrame:
    """(doc, n, items): whole sorted shingle sets of the documents in ``ids(doc)``."""

    def sets(batches):
        hashes = WordHashes()
        for docs_, texts in rows(batches, 200):
            got = [shingle_set(raw(t), hashes, words) for t in texts]
            hashes.trim()
            yield pa.RecordBatch.from_arrays([pa.array(docs_, pa.int64()), pa.array([len(s) for s in got], pa.int64()), pa.array([s.tobytes() for s in got], pa.binary())], names=["doc", "n", "items"])

    return docs.select("doc_id", "text").join(ids.select(F.col("doc").alias("doc_id")), "doc_id", "left_semi").mapInArrow(sets, "doc long, n long, items binary")


def _shingle_postings(batches):
    """Sets to rows (val, doc, n), one per shingle."""
    import numpy as np

    for docs_, ns, items in rows(batches, 200):
        val = np.frombuffer(b"".join(items), "int64")
        yield pa.RecordBatch.from_arrays([pa.array(val), pa.array(np.repeat(np.array(docs_, "int64"), ns)), pa.array(np.repeat(np.array(ns, "int64"), ns))], names=["val", "doc", "n"])


def _holders(batches):
    """Postings, sorted by value, with the length ``c`` of their list in this partition;
    ``border`` marks the first and the last list, which may go on next door."""
    import numpy as np

    val, doc, n = ([np.empty(0, "int64")] for _ in range(3))  # the list that is still open

    def marked(val, doc, n, c, border):
        return pa.RecordBatch.from_arrays([pa.array(val), pa.array(doc), pa.array(n), pa.array(c, pa.int64()), pa.array(border)], names=["val", "doc", "n", "c", "border"])

    first = True
    for b in batches:
        if not b.num_rows:
            continue
        for old, i in ((val, 0), (doc, 1), (n, 2)):
            old.append(b.column(i).to_numpy())
        if val[-1][-1] == val[0][0] if len(val[0]) else False:
            continue  # one list all through
        v, d, m = (np.concatenate(x) for x in (val, doc, n))
        edge = np.flatnonzero(np.concatenate([[True], v[1:] != v[:-1]]))
        size = np.diff(np.append(edge, len(v)))
        done = int(edge[-1])
        border = np.zeros(done, bool)
        if first and len(edge) > 1:
            border[: int(edge[1])] = True
            first = False
        yield marked(v[:done], d[:done], m[:done], np.repeat(size[:-1], size[:-1]), border)
        val, doc, n = [v[done:]], [d[done:]], [m[done:]]
    v, d, m = (np.concatenate(x) for x in (val, doc, n))
    yield marked(v, d, m, np.full(len(v), len(v)), np.ones(len(v), bool))


def _packed(batches):
    """What ``_holders`` tells, a row per some hundred thousand postings: their columns as
    compressed bytes, and the values of lists at a border with their numbers of postings."""
    import numpy as np

    held, many = [], 0

    def flush():
        cols = [np.concatenate([b.column(i).to_numpy() for b in held]) for i in range(4)]
        # bytes of equal weight together: values are sorted, numbers small
        data = b"".join(np.ascontiguousarray(c.view("uint8").reshape(-1, 8).T).tobytes() for c in cols)
        border = np.concatenate([b.column(4).to_numpy(zero_copy_only=False) for b in held])
        vals, counts = np.unique(cols[0][border], return_counts=True)
        types = (pa.int64(), pa.binary(), pa.list_(pa.int64()), pa.list_(pa.int64()))
        row = (len(cols[0]), pa.compress(data, codec="zstd", asbytes=True), vals, counts)
        return pa.RecordBatch.from_arrays([pa.array([x], t) for x, t in zip(row, types, strict=True)], names=["size", "data", "vals", "counts"])

    for b in _holders(batches):
        if b.num_rows:
            held.append(b)
            many += b.num_rows
        if many >= 200_000:
            yield flush()
            held, many = [], 0
    if held:
        yield flush()


def _unpacked(batches):
    """The postings of ``_packed`` rows: (val, doc, n, c)."""
    import numpy as np

    for sizes, data in rows(batches, 1):
        size = sizes[0]
        every = np.frombuffer(pa.decompress(data[0], 32 * size, codec="zstd", asbytes=True), "uint8").reshape(4, 8, size)
        cols = [np.ascontiguousarray(c.T).view("int64").ravel() for c in every]
        for lo in range(0, size, 20_000):
            yield pa.RecordBatch.from_arrays([pa.array(c[lo : lo + 20_000]) for c in cols], names=["val", "doc", "n", "c"])


def _prefixes(percent: int):
    """Postings, sorted by document and rank, to those inside the prefix of their document;
    ``leads`` marks the shorter prefix that the smaller set of a pair needs."""

    def run(batches):
        import numpy as np

        last, at = None, 0
        for b in batches:
            if not b.num_rows:
                continue
            doc, val, n, c = (b.column(i).to_numpy() for i in range(4))
            new = np.concatenate([[doc[0] != last], doc[1:] != doc[:-1]])
            start = np.where(new, np.arange(len(doc)), 0)
            rank = np.arange(len(doc)) - np.maximum.accumulate(start)
            head = int(np.argmax(new)) if new.any() else len(doc)
            rank[:head] += at
            last, at = int(doc[-1]), int(rank[-1]) + 1
            keep = (rank <= n + (-percent * n) // 100) & (c > 1)
            leads = rank <= n + (-2 * percent * n) // (100 + percent)
            yield pa.RecordBatch.from_arrays([pa.array(x[keep]) for x in (val, doc, n, leads)], names=["val", "doc", "n", "leads"])

    return run


def crowd_meetings(sets: DataFrame, percent: int = PERCENT, max_list: int = MAX_LIST) -> tuple[DataFrame, DataFrame]:
    """Pairs (x, y) and clusters (cluster, doc, n) that hold every similar pair of
    ``sets(doc, n, items)``, by prefix filter."""
    w = width(sets.sparkSession)
    held = sets.mapInArrow(_shingle_postings, "val long, doc long, n long").repartitionByRange(w, "val", "doc").sortWithinPartitions("val", "doc")
    held = cut(held.mapInArrow(_packed, "size long, data binary, vals array<long>, counts array<long>"))
    border = held.select(F.explode(F.arrays_zip("vals", "counts")).alias("p")).groupBy(F.col("p.vals").alias("val")).agg(F.sum("p.counts").alias("all"))  # two lists a partition at most
    postings = held.select("size", "data").mapInArrow(_unpacked, "val long, doc long, n long, c long")
    ranked = postings.join(F.broadcast(border), "val", "left").select("doc", "val", "n", F.coalesce("all", "c").alias("c"))
    ranked = ranked.repartition(w, "doc").sortWithinPartitions("doc", "c", "val")
    posted = cut(ranked.mapInArrow(_prefixes(percent), "val long, doc long, n long, leads boolean"))
    able = posted.where("leads").select("val").distinct()
    lists = posted.join(able, "val", "left_semi").select("val", "doc", "n").repartitionByRange(w, "val", "doc").sortWithinPartitions("val", "doc")
    met = cut(lists.mapInArrow(_sweep(percent, max_list), "hot boolean, x long, y long"))
    pairs = met.where("not hot").select("x", "y").distinct()
    hot = met.where("hot").select(F.col("x").alias("val"), F.col("y").alias("doc"))
    # a list of one has nothing to compare
    centre = hot.groupBy("val").agg(F.min("doc").alias("centre"), F.count(F.lit(1)).alias("c")).where("c > 1")
    star = hot.join(centre, "val").where("doc != centre").select(F.col("doc").alias("a"), F.col("centre").alias("b")).distinct()
    groups = connected_components(star).select(F.col("component").alias("cluster"), F.col("node").alias("doc"))
    return pairs, cut(groups.join(sets.select("doc", "n"), "doc").select("cluster", "doc", "n"))


def verify_pairs(pairs: DataFrame, sets: DataFrame, percent: int = PERCENT) -> DataFrame:
    """The rows of ``pairs(x, y)`` whose full sets reach the similarity.

    Pairs stream past the set of their x, one set at a time.
    """

    def check(batches):
        import numpy as np

        held, mine = None, None
        for xs, ys, items in rows(batches, 200):
            good = []
            for x, y, item in zip(xs, ys, items, strict=True):
                s = np.frombuffer(item, "uint64")
                if y is None:
                    held, mine = x, s
                    continue
                if x != held:
                    raise RuntimeError("a pair came without its set")
                both = int((mine[np.minimum(np.searchsorted(mine, s), len(mine) - 1)] == s).sum())
                if 100 * both >= percent * (len(mine) + len(s) - both):
                    good.append((x, y))
            yield _links_batch(good)

    n = width(pairs.sparkSession)
    right = pairs.join(sets, pairs["y"] == sets["doc"]).select("x", "y", "items")
    left = pairs.select("x").distinct().join(sets, F.col("x") == sets["doc"]).select("x", F.lit(None).cast("long").alias("y"), "items")
    return left.union(right).repartition(n, "x").sortWithinPartitions("x", F.col("y").asc_nulls_first()).mapInArrow(check, "a long, b long")


def _compare_chunks(percent: int):
    """Links of all pairs across (or inside) the chunks of a task, as stars."""

    def links(members):
        import numpy as np

        docs = np.array([m[1] for m in members])
        side = np.array([m[0] for m in members])
        size = np.array([len(m[2]) for m in members])
        code = np.unique(np.concatenate([m[2] for m in members]), return_inverse=True)
        vocabulary, code = len(code[0]), code[1]
        start = np.concatenate([[0], np.cumsum(size)])
        seen = np.zeros(vocabulary, "int32")
        one = side.min() == side.max()
        rest = 0 if one else int(np.searchsorted(side, side.max()))
        found = []
        for i in range(len(docs) if one else rest):
            mine = code[start[i] : start[i + 1]]
            lo = i + 1 if one else rest
            if lo >= len(docs):
                break
            seen[mine] = 1
            both = np.add.reduceat(seen[code[start[lo] :]], start[lo:-1] - start[lo])
            seen[mine] = 0
            hit = np.flatnonzero(100 * both >= percent * (size[i] + size[lo:] - both))
            found += [(int(docs[i]), int(docs[lo + j])) for j in hit]
        return [(x, r) for x, r in _union_find(found).items() if x != r]

    def run(batches):
        import numpy as np

        key, held = None, []
        for c, i, j, chunk, doc, items in rows(batches, 200):
            for now, k, d, s in zip(zip(c, i, j, strict=True), chunk, doc, items, strict=True):
                if now != key:
                    if held:
                        yield _links_batch(links(held))
                    key, held = now, []
                held.append((k, d, np.frombuffer(s, "uint64")))
        yield _links_batch(links(held) if held else [])

    return run


def compare_clusters(members: DataFrame, sets: DataFrame, percent: int = PERCENT, chunk: int = CHUNK_SHINGLES) -> DataFrame:
    """Links (as stars) of all similar pairs inside each cluster of ``members(cluster, doc, n)``.

    Clusters are cut into chunks of about ``chunk`` shingles.  First every chunk is
    compared with itself and with the cluster's first chunk; then, ordered by the
    components found, all chunk pairs are compared but those inside one component.
    """
    n = width(members.sparkSession)

    def chunks(labelled: DataFrame) -> DataFrame:
        at = running_sums(labelled, ["cluster", "label", "doc"], "n")
        start = at.groupBy("cluster").agg(F.min("sum_before").alias("start"))
        return cut(at.join(start, "cluster").select("cluster", "doc", "label", F.floor((F.col("sum_before") - F.col("start")) / chunk).alias("chunk")))

    def compare(placed: DataFrame, tasks: DataFrame) -> DataFrame:
        ends = tasks.select("cluster", "i", "j", F.explode(F.array_distinct(F.array("i", "j"))).alias("chunk"))
        sent = placed.join(ends, ["cluster", "chunk"]).join(sets.select("doc", "items"), "doc").select("cluster", "i", "j", "chunk", "doc", "items")
        return cut(sent.repartition(n, "cluster", "i", "j").sortWithinPartitions("cluster", "i", "j", "chunk", "doc").mapInArrow(_compare_chunks(percent), "a long, b long"))

    placed = chunks(members.withColumn("label", F.col("doc")))
    counts = placed.groupBy("cluster").agg(F.max("chunk").alias("m"))
    first = counts.select("cluster", F.explode(F.sequence(F.lit(0).cast("long"), "m")).alias("j"))
    tasks = first.select("cluster", F.col("j").alias("i"), "j").union(first.where("j > 0").select("cluster", F.lit(0).cast("long").alias("i"), "j"))
    found = compare(placed, tasks)
    many = cut(counts.where("m > 1"))
    if many.isEmpty():
        return found
    label = connected_components(found)
    rest = members.join(many.select("cluster"), "cluster", "left_semi").join(label, members["doc"] == label["node"], "left")
    placed = chunks(rest.select("cluster", "doc", "n", F.coalesce("component", "doc").alias("label")))
    kinds = placed.groupBy("cluster", "chunk").agg(F.min("label").alias("lo"), F.max("label").alias("hi"))
    x, y = kinds.toDF("cluster", "i", "lo_i", "hi_i"), kinds.toDF("cluster", "j", "lo_j", "hi_j")
    tasks = x.join(y, "cluster").where("i <= j and not (lo_i = hi_j and hi_i = lo_j)").select("cluster", "i", "j")
    return found.union(compare(placed, tasks))


def near_duplicate_components(docs: DataFrame, words: int = WORDS, percent: int = PERCENT, k: int = COORDINATES, matches: int = MATCHES, max_list: int = MAX_LIST, chunk: int = CHUNK_SHINGLES) -> DataFrame:
    """(doc_id, n_shingles, component_id, kept) for every document.

    Linked: 100 x intersection >= percent x union of the distinct shingles.  Texts
    without words (null, empty, blank) have an empty set and link with nothing; texts of
    fewer words than a shingle are one shingle.  A row that comes twice is
    returned twice and counts once; rows without an id have no result.
    ``kept`` marks the smallest document of each component.
    """
    if not 0 < matches <= k <= 64:
        raise ValueError("0 < matches <= k <= 64")
    n = width(docs.sparkSession)
    signed = cut(document_signatures(docs, words, k))
    classes = cut(signed.where("n > 0").groupBy("f1", "f2").agg(F.min("doc").alias("rep")))
    reps = signed.join(classes.select(F.col("rep").alias("doc")), "doc", "left_semi").dropDuplicates(["doc"])
    posted = reps.select(F.explode("vals").alias("val"), "doc", "n").repartitionByRange(n, "val", "doc").sortWithinPartitions("val", "doc")
    met = cut(posted.mapInArrow(_sweep(percent, max_list), "hot boolean, x long, y long"))
    hot = met.where("hot").select(F.col("x").alias("val"), F.col("y").alias("doc"))
    skipped = cut(hot.groupBy("doc").agg(F.count(F.lit(1)).alias("h")))
    crowd = skipped.where(F.col("h") >= matches).select("doc")
    counted = met.where("not hot").groupBy("x", "y").agg(F.count(F.lit(1)).alias("c"))
    hx, hy = skipped.toDF("x", "hx"), skipped.toDF("y", "hy")
    counted = counted.join(hx, "x", "left").join(hy, "y", "left").fillna(0, ["hx", "hy"])
    pairs = cut(counted.where(F.col("c") + F.least("hx", "hy") >= matches).select("x", "y"))
    involved = pairs.select(F.col("x").alias("doc")).union(pairs.select("y")).union(crowd).distinct()
    sets = cut(shingle_sets(docs, involved, words).dropDuplicates(["doc"]))
    more, members = crowd_meetings(sets.join(crowd, "doc", "left_semi"), percent, max_list)
    links = verify_pairs(pairs.union(more).distinct(), sets, percent).union(compare_clusters(members, sets, percent, chunk))
    found = connected_components(links).toDF("rep", "component")
    named = classes.join(found, "rep", "left").select("f1", "f2", F.coalesce("component", "rep").alias("component"))
    out = signed.select("doc", "n", "f1", "f2").join(named, ["f1", "f2"], "left")
    whole = F.when(F.col("n") > 0, F.col("component")).otherwise(F.col("doc"))
    return out.select(F.col("doc").alias("doc_id"), F.col("n").alias("n_shingles"), whole.alias("component_id"), (whole == F.col("doc")).alias("kept"))


def keep_one_of_each(docs: DataFrame, **options) -> DataFrame:
    """``docs`` with one document, the smallest, of each near-duplicate component."""
    gone = near_duplicate_components(docs, **options).where("not kept").select(F.col("doc_id").alias("_doc"))
    return docs.join(gone, docs["doc_id"] == gone["_doc"], "left_anti")
