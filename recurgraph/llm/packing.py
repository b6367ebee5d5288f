"""Best-fit packing of token sequences, in bulk-synchronous supersteps.

Documents are tokenised and cut, range-sorted by length, and placed by rank.  Each
superstep matches documents to gaps: both are swept in descending size and every document
takes the smallest gap still open above it (its successor); documents of one length rank
by id, gaps of one size by sequence, so a conflict is settled by rank.  Documents of equal
length are interchangeable, so a sweep handles them as one class with a count: its state
is bounded by the capacity, not by the data, and gives the placement that sweeping single
rows would give.  So supersteps are not Spark jobs here: they run over classes and counts
on the driver, and the rows themselves are sorted once, ranked and placed in parallel.
"""

from __future__ import annotations

import os
import re
import zlib

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from recurgraph.llm.common import raw, rows, running_sums
from recurgraph.runtime import cut

CAPACITY, END = 4096, 1
TOKENIZER = "word_bpe_49k.json"
#: Encoded words that a worker keeps, at about 30 bytes each.
MOST_WORDS = 2_500_000
#: Bytes of text whose words are looked up together.
TEXT_BYTES = 8_000_000
SPACES = re.compile(rb"[\x20\x09-\x0d]")


class WordIds(dict):
    """Token ids of white-space separated words (A-Z lowered) as little-endian bytes.

    This vocabulary lowers case and its rules never join characters across white space,
    nor a letter with a mark after it, so the ids of a text are those of its words in
    order and each distinct word is encoded once.  Words of letters are encoded many at
    a time: each is one run that ends in a token marked as a word's end.  Special tokens'
    strings, in the case they are written in, part a text and are their ids.
    """

    #: ASCII marks that part from a letter before them; the apostrophe has rules of its own.
    MARKS = frozenset(b'!"#$%&()*+,-./:;<=>?@[]^_`{|}~')

    def __init__(self, name: str):
        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        import numpy as np
        from tokenizers import Tokenizer

        if not os.path.isabs(name):
            from recurgraph import _tokenizer_assets

            name = _tokenizer_assets.path(name)
        self.tokenizer = Tokenizer.from_file(name)
        # words come lowered and without specials; a special's string in other case is text
        self.tokenizer.encode_special_tokens = True
        special = {t.content.encode(): i for i, t in self.tokenizer.get_added_tokens_decoder().items() if t.special and not t.normalized}
        self.special = {b" " + c: i.to_bytes(4, "little") for c, i in special.items()}  # no word holds a space
        self.splits = re.compile(b"(" + b"|".join(sorted(map(re.escape, special), key=len, reverse=True)) + b")") if special else None
        vocabulary = self.tokenizer.get_vocab()
        self.fresh: list[tuple[int, bytes]] = []
        self._forget()
        self.marks = np.isin(np.arange(256), list(self.MARKS))
        self.ends = np.zeros(max(vocabulary.values()) + 1, bool)
        self.ends[[i for t, i in vocabulary.items() if t.endswith("</w>")]] = True

    def words(self, data: bytes) -> list[bytes]:
        """Words of a text, A-Z lowered, and its special tokens, marked by a space."""
        if self.splits is None or not self.splits.search(data):
            return data.lower().split()
        out: list[bytes] = []
        for i, part in enumerate(self.splits.split(data)):
            if i % 2:
                out.append(b" " + part)
            else:
                out += part.lower().split()
        return out

    def _encode(self, words: list[bytes]) -> None:
        import numpy as np

        for lo in range(0, len(words), 4096):
            part = words[lo : lo + 4096]
            for w, e in zip(part, self.tokenizer.encode_batch_fast([x.decode("utf-8", "surrogatepass") for x in part], add_special_tokens=False), strict=True):
                self[w] = np.asarray(e.ids, "<u4").tobytes()

    def _encode_letters(self, words: list[bytes]) -> None:
        import numpy as np

        for lo in range(0, len(words), 512):
            part = words[lo : lo + 512]
            ids = np.asarray(self.tokenizer.encode_batch_fast([b" ".join(part).decode()], add_special_tokens=False)[0].ids, "<u4")
            stop = (4 * (np.flatnonzero(self.ends[ids]) + 1)).tolist()
            if len(stop) != len(part):
                self._encode(part)
                continue
            data, at = ids.tobytes(), 0
            for w, to in zip(part, stop, strict=True):
                self[w] = data[at:to]
                at = to

    def _parts(self, w: bytes) -> bool:
        """A letter and then one mark: the ids are those of the word and those of the mark."""
        return len(w) > 1 and w[-1] in self.MARKS and 97 <= w[-2] <= 122

    def _keep(self) -> None:
        """Move what was encoded lately into the sorted arrays of the store."""
        if self.fresh:
            if len(self.keys) > MOST_WORDS:
                self._forget()
            self._merge()

    def _merge(self) -> None:
        import numpy as np

        h = np.fromiter((k for k, _ in self.fresh), "uint64", len(self.fresh))
        n = np.fromiter((len(x) for _, x in self.fresh), "int64", len(self.fresh))
        at = len(self.data) + np.cumsum(n) - n
        self.data += b"".join(x for _, x in self.fresh)
        self.fresh = []
        keys = np.concatenate([self.keys, h])
        order = np.argsort(keys, kind="stable")
        self.keys = keys[order]
        self.start, self.size = np.concatenate([self.start, at])[order], np.concatenate([self.size, n])[order]

    def _forget(self) -> None:
        import numpy as np

        self.keys, self.start, self.size, self.data = np.empty(0, "uint64"), np.empty(0, "int64"), np.empty(0, "int64"), bytearray()

    def _encode_new(self, words: list[bytes]) -> None:
        letters, rest = [], []
        for w in words:
            plain = w.isalpha() or (not w.isascii() and b"\xed" not in w and w.decode().isalpha() and w.decode().lower().isalpha())
            (letters if plain else rest).append(w)
        self._encode_letters(letters)
        self._encode(rest)

    def stored(self, words: list[bytes]):
        """Places and sizes in ``data`` of the ids of distinct ``words``; what is new is encoded."""
        import numpy as np
        import xxhash

        self._keep()
        if len(self.keys) > MOST_WORDS:
            self._forget()
        h = np.fromiter(map(xxhash.xxh3_64_intdigest, words), "uint64", len(words))
        order = np.argsort(h)  # near keys are asked one after the other
        sought = h[order]
        i = np.searchsorted(self.keys, sought)
        miss = np.ones(len(words), bool)
        inside = i < len(self.keys)
        miss[inside] = self.keys[i[inside]] != sought[inside]
        if miss.any():
            new = [words[j] for j in order[miss].tolist()]
            own = [w for w in new if w not in self]
            self._encode_new(own)
            self.fresh = list(zip(sought[miss].tolist(), map(self.__getitem__, new), strict=True))
            for w in own:
                del self[w]
            self._merge()
            i = np.searchsorted(self.keys, sought)
        start, size = np.empty(len(words), "int64"), np.empty(len(words), "int64")
        start[order], size[order] = self.start[i], self.size[i]
        return start, size

    def learn(self, words: set[bytes], most: int = 450_000) -> None:
        """Encode what is new; a word that ends in a mark is put together from its parts.

        The table holds the words of late; all encoded words are kept by hash in sorted
        arrays, at a quarter of the memory, from where they come back.
        """
        import numpy as np
        import xxhash

        if len(self) > most:
            self._keep()
            self.clear()
        whole = set()
        for w in words:
            if w in self.special:
                self[w] = self.special[w]
            elif self._parts(w):
                whole.add(w[:-1])
                whole.add(w[-1:])
            else:
                whole.add(w)
        asked = [w for w in whole if w not in self]
        if not asked:
            return
        h = np.fromiter(map(xxhash.xxh3_64_intdigest, asked), "uint64", len(asked))
        hit = np.zeros(len(asked), bool)
        if len(self.keys):
            i = np.minimum(np.searchsorted(self.keys, h), len(self.keys) - 1)
            hit = self.keys[i] == h
            data = self.data
            for j, lo, n in zip(np.flatnonzero(hit).tolist(), self.start[i[hit]].tolist(), self.size[i[hit]].tolist(), strict=True):
                self[asked[j]] = bytes(data[lo : lo + n])
        new = [(asked[j], k) for j, k in zip(np.flatnonzero(~hit).tolist(), h[~hit].tolist(), strict=True)]
        self._encode_new([w for w, _ in new])
        self.fresh += [(k, self[w]) for w, k in new]
        if len(self.fresh) > 60_000:
            self._keep()

    def ids(self, texts: list[list[bytes]]) -> list[bytes]:
        """Ids of the words of each text, in order."""
        got = [list(map(self.get, words)) for words in texts]
        missing: set[bytes] = set()
        for words, known in zip(texts, got, strict=True):
            if None in known:
                missing.update([w for w, x in zip(words, known, strict=True) if x is None])
        self.learn(missing)
        out = []
        for words, known in zip(texts, got, strict=True):
            if None in known:
                for i, x in enumerate(known):
                    if x is None:
                        w = words[i]
                        if w not in self:
                            self[w] = self[w[:-1]] + self[w[-1:]]
                        known[i] = self[w]
            out.append(b"".join(known))
        return out

    def ids_of_texts(self, texts: list[bytes]) -> list[bytes]:
        """Ids of the words and special tokens of each text, in order.

        Texts go together up to ``TEXT_BYTES``, and longer ones in runs that end at white
        space: each distinct word of those is looked up once in the store, and its ids are
        dealt to where it stands.
        """
        out: list[list[bytes]] = [[] for _ in texts]
        held: list[tuple[int, bytes]] = []
        size = 0

        def deal() -> None:
            for (i, _), x in zip(held, self._dealt([x for _, x in held]), strict=True):
                out[i].append(x)
            held.clear()

        for i, text in enumerate(texts):
            at = 0
            while at < len(text):
                stop = SPACES.search(text, at + TEXT_BYTES) if len(text) - at > TEXT_BYTES else None
                to = stop.start() if stop else len(text)
                part, at = text[at:to], to
                if self.splits is not None and self.splits.search(part):
                    deal()
                    size = 0
                    out[i] += self.ids([self.words(part)])
                    continue
                if size + len(part) > TEXT_BYTES:
                    deal()
                    size = 0
                held.append((i, part))
                size += len(part)
        deal()
        return [x[0] if len(x) == 1 else b"".join(x) for x in out]

    def _dealt(self, texts: list[bytes]) -> list[bytes]:
        """Ids of the words of each text without special tokens."""
        import numpy as np

        if not texts:
            return []
        data = np.frombuffer(b" " + b" ".join(texts).lower() + b" ", "uint8")
        held = (data > 32) | (data < 9) | ((data > 13) & (data < 32))
        edge = np.flatnonzero(held[1:] != held[:-1]) + 1
        if not len(edge):
            return [b""] * len(texts)
        at = np.zeros(len(edge) // 2 + 1, "int64")
        np.cumsum(edge[1::2] - edge[::2], out=at[1:])
        letters = data[held]
        # a letter and then one mark: two words
        last = at[1:] - 1
        parts = self.marks[letters[last]] & (last > at[:-1])
        before = letters[last[parts] - 1]
        parts[parts] = (before >= 97) & (before <= 122)
        ends = np.zeros(len(letters) + 1, bool)
        ends[at], ends[last[parts]] = True, True
        spans = np.flatnonzero(ends)
        words = pa.Array.from_buffers(pa.binary(), len(spans) - 1, [None, pa.py_buffer(spans.astype("int32")), pa.py_buffer(letters)]).dictionary_encode()
        each = words.dictionary
        bounds, chars = np.frombuffer(each.buffers()[1], "int32")[each.offset : each.offset + len(each) + 1].tolist(), each.buffers()[2].to_pybytes()
        start, size = self.stored([chars[lo:hi] for lo, hi in zip(bounds, bounds[1:])])
        code = words.indices.to_numpy()
        many = size[code] // 4
        end = np.zeros(len(code) + 1, "int64")
        np.cumsum(many, out=end[1:])
        place = np.repeat(start[code] // 4 - end[:-1], many) + np.arange(end[-1])
        ids = np.frombuffer(self.data, "<u4")[place]
        first = 1 + np.cumsum([0, *(len(x) + 1 for x in texts)])
        cuts = end[np.searchsorted(spans, at[np.searchsorted(edge[::2], first)])].tolist()
        return [ids[lo:hi].tobytes() for lo, hi in zip(cuts, cuts[1:])]


_KNOWN: dict[str, WordIds] = {}


def word_ids(name: str) -> WordIds:
    """One table per worker process, kept between tasks; ``learn`` bounds it."""
    if name not in _KNOWN:
        _KNOWN[name] = WordIds(name)
    return _KNOWN[name]


def token_pieces(docs: DataFrame, capacity: int = CAPACITY, tokenizer: str = TOKENIZER, end: int = END) -> DataFrame:
    """(doc_id, piece, start, length, ids_crc32): token runs of at most ``capacity``.

    Every text ends in id ``end``; a null or empty one is that id alone.  Only longer
    documents are cut.
    """

    def pieces(batches):
        ids_of = word_ids(tokenizer)
        stop = end.to_bytes(4, "little")
        for ids, texts in rows(batches, 1000):
            texts_ids = ids_of.ids_of_texts([raw(t) for t in texts])
            out: tuple[list, ...] = ([], [], [], [], [])
            for doc, data in zip(ids, texts_ids, strict=True):
                data += stop
                for k, lo in enumerate(range(0, len(data), 4 * capacity)):
                    part = data[lo : lo + 4 * capacity]
                    for o, x in zip(out, (doc, k, lo // 4, len(part) // 4, zlib.crc32(part)), strict=True):
                        o.append(x)
            types = (pa.int64(), pa.int32(), pa.int64(), pa.int64(), pa.int64())
            yield pa.RecordBatch.from_arrays([pa.array(o, t) for o, t in zip(out, types, strict=True)], names=["doc_id", "piece", "start", "length", "ids_crc32"])

    return docs.select("doc_id", "text").mapInArrow(pieces, "doc_id long, piece int, start long, length long, ids_crc32 long")


def plan_packing(counts: dict[int, int], capacity: int = CAPACITY) -> tuple[list[tuple[int, int, int, int, int]], int, int]:
    """Segments (length, first rank, count, first sequence, offset), sequences, supersteps.

    A segment places ``count`` pieces of one length, by rank, into consecutive sequences
    at one offset.  Sequences of one fill are a class (first, count, fill).
    """
    left = {s: n for s, n in counts.items() if n}
    rank = dict.fromkeys(left, 0)
    segments: list[tuple[int, int, int, int, int]] = []
    open_: list[tuple[int, int, int]] = []  # (first sequence, count, fill)
    sequences = steps = 0

    def place(s: int, m: int, first: int, fill: int) -> tuple[int, int, int]:
        segments.append((s, rank[s], m, first, fill))
        rank[s] += m
        left[s] -= m
        if not left[s]:
            del left[s]
        return first, m, fill + s

    def start(s: int, m: int) -> None:
        nonlocal sequences
        open_.append(place(s, m, sequences, 0))
        sequences += m

    for s in sorted(left, reverse=True):  # two of these never share a sequence
        if 2 * s > capacity:
            start(s, left[s])
    while left:
        steps += 1
        sizes = sorted(left, reverse=True)
        gaps = sorted((c for c in open_ if c[2] < capacity), key=lambda c: c[2])  # largest gap first
        done, stack, g, matched = [], [], 0, False
        for s in sizes:
            while g < len(gaps) and capacity - gaps[g][2] >= s:
                stack.append(gaps[g])
                g += 1
            while stack and s in left:
                first, n, fill = stack.pop()
                m = min(n, left[s])
                done.append(place(s, m, first, fill))
                if m < n:
                    stack.append((first + m, n - m, fill))
                matched = True
        if matched:
            smallest = min(left, default=capacity + 1)
            open_ = [c for c in done + stack + gaps[g:] if capacity - c[2] >= smallest]
            continue
        # nothing fits: the largest documents open as many sequences as the rest needs at least
        need = -(-sum(s * n for s, n in left.items()) // capacity)
        for s in sizes:
            m = min(need, left[s])
            start(s, m)
            need -= m
            if not need:
                break
    return segments, sequences, steps


def place_pieces(pieces: DataFrame, capacity: int = CAPACITY) -> DataFrame:
    """``pieces`` with sequence_id and offset."""
    import numpy as np

    pieces = cut(pieces)
    # one row per length, so at most ``capacity`` rows
    counts = {r["length"]: r["n"] for r in pieces.groupBy("length").agg(F.count(F.lit(1)).alias("n")).collect()}
    segments, _, _ = plan_packing(counts, capacity)
    first, at = {}, 0
    for s in sorted(counts):
        first[s], at = at, at + counts[s]
    table = np.array(sorted((first[s] + r, q, o) for s, r, _, q, o in segments), "int64").reshape(-1, 3)
    ranked = running_sums(pieces, ["length", "doc_id", "piece", "start"])
    names = pieces.columns

    def place(batches):
        for b in batches:
            g = b.column(len(names)).to_numpy()
            i = np.searchsorted(table[:, 0], g, "right") - 1
            yield pa.RecordBatch.from_arrays([*b.columns[: len(names)], pa.array(table[i, 1] + g - table[i, 0]), pa.array(table[i, 2])], names=[*names, "sequence_id", "offset"])

    schema = ", ".join(f"{k} {t}" for k, t in pieces.dtypes) + ", sequence_id long, offset long"
    return ranked.select(*names, "before").mapInArrow(place, schema)


def pack_documents(docs: DataFrame, capacity: int = CAPACITY, tokenizer: str = TOKENIZER) -> DataFrame:
    """Every piece of every document with its place; an empty table packs into nothing.

    Repeated rows are packed as often as they occur; other columns are not used.
    """
    return place_pieces(token_pieces(docs, capacity, tokenizer), capacity)
