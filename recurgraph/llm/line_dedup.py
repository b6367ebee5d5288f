"""Repeated lines: range-partitioned line keys, first occurrences by one ordered pass.

Only 128-bit keys with document and position are shuffled.  They are range-partitioned
and sorted by (key, document, position), so a key in very many documents spreads over
partitions; one pass over each partition tells first occurrences from later ones, and
the runs cut by partition borders are settled by a table of two rows per partition.
The result is a compressed keep bitmap per document, not text.
"""

from __future__ import annotations

import hashlib
import zlib

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from recurgraph.llm.common import fresh, raw, rows
from recurgraph.runtime import cut, width

MIN_CHARS = 10


def line_keys(data: bytes, min_chars: int = MIN_CHARS) -> list[bytes | None]:
    """The key of every line: stripped, A-Z lowered; None when under ``min_chars`` code points."""
    out = []
    for line in data.lower().split(b"\n"):
        key = line.strip()
        # bytes bound code points, so most lines are settled without decoding
        long = len(key) >= min_chars and (len(key) >= 4 * min_chars or len(key.decode("utf-8", "surrogatepass")) >= min_chars)
        out.append(key if long else None)
    return out


def _post_lines(min_chars: int):
    def post(batches):
        import xxhash

        for ids, texts in rows(batches):
            out: tuple[list, ...] = ([], [], [], [])
            for doc, text in zip(ids, texts, strict=True):
                for at, key in enumerate(line_keys(raw(text), min_chars)):
                    if key is not None:
                        h = xxhash.xxh3_128_digest(key)
                        out[0].append(int.from_bytes(h[:8], "little", signed=True))
                        out[1].append(int.from_bytes(h[8:], "little", signed=True))
                        out[2].append(doc)
                        out[3].append(at)
            yield pa.RecordBatch.from_arrays([pa.array(out[0], pa.int64()), pa.array(out[1], pa.int64()), pa.array(out[2], pa.int64()), pa.array(out[3], pa.int32())], names=["h", "g", "doc", "at"])

    return post


def _sweep(batches):
    """Ordered rows to decisions.

    kind 0: the line goes.  kind 1: line of the partition's first key in that key's
    first document here; it goes only if an earlier partition holds the key in a
    smaller document.  kind 2: a border key and its smallest document here.
    """
    import numpy as np

    key, owner, head, in_head = None, None, None, True
    for b in batches:
        if not b.num_rows:
            continue
        h, g, doc, at = (b.column(i).to_numpy() for i in range(4))
        new = np.ones(len(h), bool)
        new[1:] = (h[1:] != h[:-1]) | (g[1:] != g[:-1])
        if key is not None and (int(h[0]), int(g[0])) == key:
            new[0] = False
        starts = np.flatnonzero(new)
        run = np.cumsum(new) - 1  # -1: goes on from the batch before
        own = np.append(doc[starts], 0)[run]
        own[run < 0] = owner if owner is not None else 0
        first = np.zeros(len(h), bool)
        if key is None:
            head = (int(h[0]), int(g[0]), int(doc[0]))
        if in_head:
            stop = starts[1] if key is None and len(starts) > 1 else starts[0] if key is not None and len(starts) else len(h)
            first[:stop] = True
            in_head = stop == len(h)
        later = doc != own
        kind = np.where(later, 0, 1)
        keep = later | first
        yield _decisions(h[keep], g[keep], doc[keep], at[keep], kind[keep], own[keep])
        key, owner = (int(h[-1]), int(g[-1])), int(own[-1])
    if key is not None:
        ends = [head, (*key, owner)]
        yield _decisions([e[0] for e in ends], [e[1] for e in ends], [e[2] for e in ends], [-1, -1], [2, 2], [e[2] for e in ends])


def _decisions(h, g, doc, at, kind, own):
    return pa.RecordBatch.from_arrays([pa.array(h, pa.int64()), pa.array(g, pa.int64()), pa.array(doc, pa.int64()), pa.array(at, pa.int32()), pa.array(kind, pa.int32()), pa.array(own, pa.int64())], names=["h", "g", "doc", "at", "kind", "own"])


def later_occurrences(posted: DataFrame, ranges: bool = True) -> DataFrame:
    """(doc, at, keeper) of the rows of ``posted(h, g, doc, at)`` whose key a smaller
    document holds too; ``keeper`` is the smallest that does.

    Ranges spread a key of very many rows but run what is posted twice, once to sample;
    without, keys are dealt by hash, for dear postings of which no key has a large share.
    """
    n = width(posted.sparkSession)
    dealt = posted.repartitionByRange(n, "h", "g", "doc") if ranges else posted.repartition(n, "h", "g")
    ordered = dealt.sortWithinPartitions("h", "g", "doc", "at")
    found = cut(ordered.mapInArrow(_sweep, "h long, g long, doc long, at int, kind int, own long"))
    border = F.broadcast(found.where("kind = 2").groupBy("h", "g").agg(F.min("doc").alias("least")))  # two rows per partition at most
    open_ = found.where("kind = 1").join(border, ["h", "g"]).where("doc > least").select("doc", "at", F.col("least").alias("keeper"))
    return found.where("kind = 0").join(border, ["h", "g"], "left").select("doc", "at", F.least("own", "least").alias("keeper")).union(open_)


def dropped_lines(docs: DataFrame, min_chars: int = MIN_CHARS) -> DataFrame:
    """(doc, at): lines whose key an earlier document holds too.

    The lines of the smallest document stay, repeats in it included.  Ids must tell
    rows apart; rows that share an id count as one document.
    """
    post = docs.select("doc_id", "text").where("doc_id is not null").mapInArrow(_post_lines(min_chars), "h long, g long, doc long, at int")
    return later_occurrences(post).select("doc", "at")


def _pack(at: list[int]) -> bytes:
    """Line numbers as a deflated bit set."""
    import numpy as np

    a = np.asarray(sorted(at), "int64")
    bits = np.zeros(int(a[-1]) + 1, "uint8")
    bits[a] = 1
    return zlib.compress(np.packbits(bits, bitorder="little").tobytes())


def keep_bitmaps(docs: DataFrame, min_chars: int = MIN_CHARS) -> DataFrame:
    """(doc_id, drops): for every document that loses lines, its deflated bit set of them.

    Bit i, little-endian, is line i; lines past the end of the set stay.  Documents that
    lose nothing have no row.
    """
    n = width(docs.sparkSession)

    def gather(batches):
        import numpy as np

        doc, held = None, []
        for b in batches:
            d, a = b.column(0).to_numpy(), b.column(1).to_numpy()
            if not len(d):
                continue
            cuts = [0, *(np.flatnonzero(d[1:] != d[:-1]) + 1).tolist(), len(d)]
            done: tuple[list, list] = ([], [])
            for lo, hi in zip(cuts, cuts[1:], strict=False):
                if doc is not None and d[lo] != doc:
                    done[0].append(doc)
                    done[1].append(_pack(held))
                    held = []
                doc = int(d[lo])
                held.extend(a[lo:hi].tolist())
            yield pa.RecordBatch.from_arrays([pa.array(done[0], pa.int64()), pa.array(done[1], pa.binary())], names=["doc_id", "drops"])
        if doc is not None:
            yield pa.RecordBatch.from_arrays([pa.array([doc], pa.int64()), pa.array([_pack(held)], pa.binary())], names=["doc_id", "drops"])

    return dropped_lines(docs, min_chars).repartition(n, "doc").sortWithinPartitions("doc", "at").mapInArrow(gather, "doc_id long, drops binary")


def kept_text(data: bytes, drops: bytes | None) -> tuple[bytes, int, int]:
    """Text without its dropped lines, number of lines before, number dropped."""
    import numpy as np

    lines = data.split(b"\n")
    if drops is None:
        return data, len(lines), 0
    bits = np.unpackbits(np.frombuffer(zlib.decompress(drops), "uint8"), bitorder="little")
    gone = set(np.flatnonzero(bits).tolist())
    return b"\n".join(x for i, x in enumerate(lines) if i not in gone), len(lines), len(gone)


def line_digests(docs: DataFrame, min_chars: int = MIN_CHARS) -> DataFrame:
    """(doc_id, n_lines, n_dropped, kept_sha256) of every document.

    A null or empty text has one empty line.  Ties go to the smallest doc_id.
    """

    def digest(batches):
        for ids, texts, drops in rows(batches):
            got = [kept_text(raw(t), d) for t, d in zip(texts, drops, strict=True)]
            yield pa.RecordBatch.from_arrays(
                [pa.array(ids, pa.int64()), pa.array([x[1] for x in got], pa.int64()), pa.array([x[2] for x in got], pa.int64()), pa.array([hashlib.sha256(x[0]).hexdigest() for x in got])],
                names=["doc_id", "n_lines", "n_dropped", "kept_sha256"],
            )

    joined = docs.select("doc_id", "text").join(keep_bitmaps(docs, min_chars), "doc_id", "left").select("doc_id", "text", "drops")
    return joined.mapInArrow(digest, "doc_id long, n_lines long, n_dropped long, kept_sha256 string")


def dedup_lines(docs: DataFrame, min_chars: int = MIN_CHARS) -> DataFrame:
    """``docs`` with repeated lines taken out of ``text`` (and ``n_chars`` brought up to date).

    All rows stay, a document that loses every line with an empty text; null texts stay
    null; other columns pass through.
    """
    names, schema = docs.columns, docs.schema
    where = {c: i for i, c in enumerate(names)}

    def apply(batches):
        for b in batches:
            for lo in range(0, b.num_rows, 2000):
                part = b.slice(lo, 2000)
                cols = [part.column(i) for i in range(len(names))]
                got = [None if t is None else t if d is None else kept_text(raw(t), d)[0].decode("utf-8", "surrogatepass") for t, d in zip(cols[where["text"]].to_pylist(), part.column(len(names)).to_pylist(), strict=True)]
                cols[where["text"]] = pa.array(got, pa.string())
                if "n_chars" in where:
                    cols[where["n_chars"]] = pa.array([len(t or "") for t in got], cols[where["n_chars"]].type)
                yield pa.RecordBatch.from_arrays(cols, names=names)

    drops = fresh(names, "_drops")
    marks = keep_bitmaps(docs, min_chars).withColumnRenamed("drops", drops)
    return docs.join(marks, docs["doc_id"] == marks["doc_id"], "left").select(*[docs[c] for c in names], marks[drops]).mapInArrow(apply, schema)
