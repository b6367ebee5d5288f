"""Language-model scores by a weighted backoff automaton.

The model is an n-gram model of order three.  A state is a context of up to two tokens
that training texts hold; it has an arc, weighted by its log10 probability, to the next
state for every token seen after it, and a failure arc, weighted by its log10 backoff, to
the state of its last token less the first.  The root has an arc for every word and one
for unknown words.  One left-to-right traversal of a text carries the state, follows
failure arcs until the token has an arc, and adds up weights.

Nothing of the model's size gathers in one place.  A task cuts its texts into blocks of
bounded size; a block asks for its distinct n-grams, as sorted keys in ranges that are
dealt to buckets; a bucket adds up the training counts of a key over all blocks and answers
every block in the order asked.  From the answers the block builds the states, arcs and
failure arcs that its texts can reach, and traverses them.  A block travels to its answers
as word numbers, not as text.  Counts cover all training documents, with no cut-off.

Keys are hashes with so many bits that two n-grams of the input share one with a chance
of about 2 ** -24, whatever its size.
"""

from __future__ import annotations

import math
import struct
import zlib

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from recurgraph.llm.common import raw, rows
from recurgraph.llm.minhash import WordHashes, _mix
from recurgraph.runtime import cut, width

ORDER = 3
#: A block closes when it holds so many tokens; a bucket is meant to hold so many keys of a kind.
BLOCK_TOKENS, BUCKET_KEYS = 1_500_000, 1_000_000
FOLDS, HELD_OUT = 5, 1
#: What follows a context is trusted once the context was seen a few times: the weight of
#: its own counts is the share of training n-grams seen more than once, times c / (c + TRUST).
TRUST = 5.0
#: Texts are traversed side by side, long ones in pieces of so many tokens.
PIECE = 512
_HEAD = struct.Struct("<IBBQI")


def _planes(a, size: int):
    """Big-endian byte planes of whole numbers."""
    return a.astype(">u8").view("uint8").reshape(-1, 8).T[8 - size :]


def _numbers(planes):
    import numpy as np

    wide = np.zeros((planes.shape[1], 8), "uint8")
    wide[:, 8 - len(planes) :] = planes.T
    return wide.view(">u8").ravel().astype("uint64")


def _bytes_of(most: int) -> int:
    return max(1, (int(most).bit_length() + 7) // 8)


def squeeze(keys, counts=None) -> bytes:
    """Sorted keys, as steps, and their counts, by byte planes; only planes that shrink are deflated."""
    import numpy as np

    if not len(keys):
        return b""
    step = np.diff(keys)
    m, c = _bytes_of(step.max() if len(step) else 0), 0 if counts is None else _bytes_of(counts.max())
    planes = _planes(step, m)
    small = zlib.compress(planes[0].tobytes() + (_planes(counts, c).tobytes() if c else b""), 1)
    return _HEAD.pack(len(keys), m, c, int(keys[0]), len(small)) + small + planes[1:].tobytes()


def spread(data: bytes):
    """The keys and counts that ``squeeze`` was given."""
    import numpy as np

    if not data:
        return np.empty(0, "uint64"), np.empty(0, "int64")
    n, m, c, first, size = _HEAD.unpack_from(data)
    at = _HEAD.size
    small = np.frombuffer(zlib.decompress(data[at : at + size]), "uint8")
    low = np.frombuffer(data, "uint8", offset=at + size).reshape(m - 1, n - 1)
    keys = np.empty(n, "uint64")
    keys[0] = first
    keys[1:] = _numbers(np.vstack([small[None, : n - 1], low]))
    return np.cumsum(keys, dtype="uint64"), _numbers(small[n - 1 :].reshape(c, n)).astype("int64")


def squeeze_numbers(a) -> bytes:
    import numpy as np

    a = np.asarray(a, "int64")
    size = _bytes_of(a.max() if len(a) else 0)
    return bytes([size]) + zlib.compress(_planes(a, size).tobytes(), 1)


def spread_numbers(data: bytes):
    import numpy as np

    a = np.frombuffer(zlib.decompress(data[1:]), "uint8")
    return _numbers(a.reshape(data[0], -1)).astype("int64")


def key_bits(chars: int) -> int:
    """Bits of a key: those of the number of tokens (a token takes about 5 characters) and 24."""
    return min(62, max(40, int(chars).bit_length() + 22))


def bucket_of(keys, bits: int, buckets: int):
    """Ranges of keys: buckets ascend with the keys."""
    import numpy as np

    return ((keys >> np.uint64(bits - 32)) * np.uint64(buckets)) >> np.uint64(32)


class Block:
    """Tokens of a block's texts as keys; the end of a text is a token, its start a state."""

    def __init__(self, ids, token, length, learn, bits: int):
        import numpy as np

        self.ids, self.token, self.length, self.learn, self.bits = ids, token, length, learn, bits
        self.start = np.cumsum(length) - length

    @classmethod
    def of(cls, ids: list, parts: list, learn: list, bits: int) -> Block:
        import numpy as np

        return cls(ids, np.concatenate(parts) >> np.uint64(64 - bits), np.array([len(p) for p in parts], "int64"), np.array(learn, bool), bits)

    def packed(self) -> list[bytes]:
        """Words by classes of like counts, the most frequent first, and the tokens as their numbers."""
        import numpy as np

        order = np.argsort(self.token)
        given = self.token[order]
        new = np.ones(len(given), bool)
        new[1:] = given[1:] != given[:-1]
        edge = np.flatnonzero(new)
        rare = -np.frexp(np.diff(np.append(edge, len(given))))[1]
        by = np.argsort(rare, kind="stable")
        rank = np.empty(len(edge), "int64")
        rank[by] = np.arange(len(edge))
        code = np.empty(len(given), "int64")
        code[order] = rank[np.cumsum(new) - 1]
        words, kinds = given[edge][by], np.flatnonzero(np.diff(rare[by])) + 1
        ids = np.array([i or 0 for i in self.ids], "int64")
        return [squeeze_numbers(code), squeeze_numbers(self.length), self.learn.tobytes(), ids.tobytes(), bytes(i is None for i in self.ids), *(squeeze(w) for w in np.split(words, kinds))]

    @classmethod
    def unpacked(cls, data: list[bytes], bits: int) -> Block:
        import numpy as np

        ids = [None if gone else i for i, gone in zip(np.frombuffer(data[3], "int64").tolist(), data[4], strict=True)]
        words = np.concatenate([spread(d)[0] for d in data[5:]])
        return cls(ids, words[spread_numbers(data[0])], spread_numbers(data[1]), np.frombuffer(data[2], bool), bits)

    def grams(self, order: int):
        """(positions, keys) of the n-grams of 1 .. ``order`` tokens that end at a position.

        A word pair may begin at the start of a text, longer ones begin at its tokens or
        start.
        """
        import numpy as np

        place = np.arange(len(self.token)) - np.repeat(self.start, self.length)
        word, key, drop = _mix(self.token), self.token, np.uint64(64 - self.bits)
        yield np.arange(len(key)), key
        for kind in range(1, order):
            before = np.empty_like(key)
            before[1:] = key[:-1]
            if kind == 1:
                before[self.start] = token_key(b"begin")
            before *= np.uint64(0xD6E8FEB86659FD93)
            before += word
            key = _mix(before)
            at = np.flatnonzero(place >= kind - 1)
            yield at, key[at] >> drop

    def asked(self, order: int):
        """Per kind: the distinct keys, ascending, and their training counts in the block."""
        import numpy as np

        learn = np.repeat(self.learn, self.length).astype("uint64")
        for at, key in self.grams(order):
            key = key << np.uint64(1) | learn[at]  # one sort orders the keys and tells what is learnt
            key.sort()
            bare = key >> np.uint64(1)
            edge = np.flatnonzero(np.concatenate([[True], bare[1:] != bare[:-1]])) if len(key) else np.empty(0, "int64")
            count = np.add.reduceat((key & np.uint64(1)).astype("int64"), edge) if len(edge) else np.empty(0, "int64")
            yield bare[edge], count


def token_key(mark: bytes):
    """Keys of the marks that are no words."""
    import numpy as np
    import xxhash

    return np.uint64(xxhash.xxh3_64_intdigest(mark, seed=1))


class BackoffAutomaton:
    """The states and arcs that a block's texts can reach.

    ``counts[k]`` are training counts of the block's distinct (k+1)-grams and
    ``place[k][p]`` is the one that ends at position p (-1: none).  States are numbered:
    0 is the root, then by level the contexts, those of one token first and the start of
    a text the last of them.  A state of level k has an arc for every (k+1)-gram that
    continues it and was seen in training, to the state of the longest context that the
    gram ends in, and a failure arc.
    """

    def __init__(self, block: Block, counts: list, place: list, n: int, v: int, starts: int, again: list[float]):
        import numpy as np

        order = len(counts)
        self.block, self.order, self.place, self.seen = block, order, place, [np.append(c > 0, False) for c in counts]
        known = (counts[0] + 0.5) / (n + 0.5 * (v + 1))
        #: first state of each level; level 1 has one more, the start of a text
        self.first = np.cumsum([0, 1, *(len(c) + (i == 0) for i, c in enumerate(counts[: order - 1]))])
        self.begin = int(self.first[2]) - 1 if order > 1 and starts else 0
        states = int(self.first[-1])
        self.failure_weight, self.failure_state = np.zeros(states), np.zeros(states, "int64")
        self.weight, self.next = [np.log10(np.append(known, 0.5 / (n + 0.5 * (v + 1))))], []
        self.base = self.weight[0][:-1]
        share = known
        for k in range(1, order):
            here = np.flatnonzero(place[k] >= 0)
            gram = place[k][here]
            context, suffix = np.zeros(len(counts[k]), "int64"), np.zeros(len(counts[k]), "int64")
            start = np.zeros(len(block.token), bool)
            start[block.start] = True
            before = np.where(start[here], len(counts[k - 1]) if k == 1 else 0, place[k - 1][here - 1])
            context[gram], suffix[gram] = before, place[k - 1][here]
            total = np.append(counts[k - 1], starts) if k == 1 else counts[k - 1]
            trust = again[k] * total / (total + TRUST)
            lo = int(self.first[k])
            self.failure_weight[lo : lo + len(trust)] = np.log10(1 - trust)
            if k > 1:  # the context less its first token
                self.failure_state[lo : lo + len(trust)] = self.first[k - 1] + last
            self.next.append(np.append(lo + np.arange(len(counts[k - 1])), 0))  # the gram is a state
            share = trust[context] * counts[k] / np.maximum(total[context], 1) + (1 - trust[context]) * share[suffix]
            with np.errstate(divide="ignore"):
                self.weight.append(np.append(np.log10(share), 0.0))
            last = suffix
        # the longest grams lead to the state of their end
        self.next.append(np.append(self.first[order - 1] + last, 0) if order > 1 else np.zeros(len(counts[0]) + 1, "int64"))

    def traverse(self, piece: int = PIECE):
        """Log10 weight of every text.

        All texts are traversed side by side, token by token.  A long text is cut into
        pieces; a piece starts at the root some tokens early, which is enough to reach the
        state that a traversal from the start would carry.
        """
        import numpy as np

        b, warm = self.block, self.order - 1
        pieces = -(-b.length // piece)
        text = np.repeat(np.arange(len(b.length)), pieces)
        nth = np.arange(len(text)) - np.repeat(np.cumsum(pieces) - pieces, pieces)
        early = np.where(nth > 0, warm, 0)
        at = b.start[text] + nth * piece - early
        size = np.minimum(piece, b.length[text] - nth * piece) + early
        order = np.argsort(-size, kind="stable")
        text, at, size, early = text[order], at[order], size[order], early[order]
        state = np.where(early > 0, 0, self.begin)
        total = np.zeros(len(text))
        ends = np.searchsorted(-size, -np.arange(int(size[0]) if len(size) else 0), "left")  # pieces longer than a step
        for step, active in enumerate(ends.tolist()):
            p, now = at[:active] + step, state[:active]
            weight, to = np.zeros(active), np.zeros(active, "int64")
            open_ = np.ones(active, bool)
            for k in range(self.order - 1, 0, -1):
                here = np.flatnonzero(open_ & (now >= self.first[k]))
                if not len(here):
                    continue
                gram = self.place[k][p[here]]
                hit = self.seen[k][gram]
                arc, fail = here[hit], here[~hit]
                weight[arc] += self.weight[k][gram[hit]]
                to[arc] = self.next[k][gram[hit]]
                open_[arc] = False
                weight[fail] += self.failure_weight[now[fail]]
                now[fail] = self.failure_state[now[fail]]
            here = np.flatnonzero(open_)
            word = self.place[0][p[here]]
            weight[here] += self.weight[0][word]
            to[here] = np.where(self.seen[0][word], self.next[0][word], 0)
            state[:active] = to
            if step < warm:
                weight[step < early[:active]] = 0.0
            total[:active] += weight
        return np.bincount(text, total, len(b.length))


def blocks_of(batches, bits: int, most: int):
    """(number, block): the rows of a partition, in order, cut where a block is full."""
    import numpy as np

    number, hashes = None, WordHashes()
    end = token_key(b"end")
    ids, parts, learns, size = [], [], [], 0
    for doc, text, learn, part in rows(batches, 100):
        number = part[0] << 24 if number is None and part else number
        for d, t, y in zip(doc, text, learn, strict=True):
            w = raw(t).lower().split()
            a = np.empty(len(w) + 1, "uint64")
            a[:-1] = np.fromiter(map(hashes.__getitem__, w), "uint64", len(w))
            a[-1] = end
            ids.append(d)
            parts.append(a)
            learns.append(y)
            size += len(a)
            if size >= most:
                yield number, Block.of(ids, parts, learns, bits)
                number, ids, parts, learns, size = number + 1, [], [], [], 0
        hashes.trim(200_000)
    if ids:
        yield number, Block.of(ids, parts, learns, bits)


def _ask(order: int, bits: int, buckets: int, most: int):
    def ask(batches):
        import numpy as np

        for number, b in blocks_of(batches, bits, most):
            cells: dict[int, list[bytes]] = {}
            for kind, (keys, count) in enumerate(b.asked(order)):
                edge = np.searchsorted(bucket_of(keys, bits, buckets), np.arange(buckets + 1, dtype="uint64"))
                for bucket, (lo, hi) in enumerate(zip(edge.tolist(), edge[1:].tolist(), strict=False)):
                    if hi > lo:
                        cells.setdefault(bucket, [b""] * order)[kind] = squeeze(keys[lo:hi], count[lo:hi])
            items = sorted(cells.items())
            for lo in range(0, len(items), 64):
                part = items[lo : lo + 64]
                yield _sent([number] * len(part), [k for k, _ in part], [c for _, c in part])

    return ask


def _pack(bits: int, most: int):
    def pack(batches):
        for number, b in blocks_of(batches, bits, most):
            yield _sent([number], [-1], [b.packed()])

    return pack


def _sent(block, bucket, payload):
    return pa.RecordBatch.from_arrays([pa.array(block, pa.int64()), pa.array(bucket, pa.int32()), pa.array(payload, pa.list_(pa.binary()))], names=["block", "bucket", "payload"])


def _answer(order: int):
    """Per bucket: total counts of each kind, to every block in the order it asked.

    Each answer ends in the sum of the keys, which tells whether the block asked for what
    it is.  A row without a block carries (tokens, distinct keys, keys seen once) of the
    bucket, per kind.
    """

    def settle(bucket, held):
        import numpy as np

        answers, sums, stats = [[] for _ in held], [0] * len(held), []
        for kind in range(order):
            got = [spread(p[kind]) for _, p in held]
            keys, where = np.unique(np.concatenate([k for k, _ in got]), return_inverse=True)
            total = np.bincount(where, np.concatenate([c for _, c in got]), len(keys)).astype("int64")
            at = 0
            for i, (k, _) in enumerate(got):
                answers[i].append(squeeze_numbers(total[where[at : at + len(k)]]))
                sums[i] = (sums[i] + int(k.sum())) % 2**64
                at += len(k)
            stats.append((int(total.sum()), int((total > 0).sum()), int((total == 1).sum())))
        for a, x in zip(answers, sums, strict=True):
            a.append(x.to_bytes(8, "little"))
        for lo in range(0, len(held), 64):
            part = held[lo : lo + 64]
            yield _answered([b for b, _ in part], [bucket] * len(part), answers[lo : lo + 64], [None] * len(part))
        yield _answered([None], [bucket], [None], [[x for s in stats for x in s]])

    def run(batches):
        key, held = None, []
        for block, bucket, payload in rows(batches, 64):
            for now, b, p in zip(bucket, block, payload, strict=True):
                if now != key:
                    if held:
                        yield from settle(key, held)
                    key, held = now, []
                held.append((b, p))
        if held:
            yield from settle(key, held)

    return run


def _answered(block, bucket, payload, stats):
    return pa.RecordBatch.from_arrays(
        [pa.array(block, pa.int64()), pa.array(bucket, pa.int32()), pa.array(payload, pa.list_(pa.binary())), pa.array(stats, pa.list_(pa.int64()))], names=["block", "bucket", "payload", "stats"]
    )


def _score(order: int, bits: int, n: int, v: int, starts: int, again: list[float]):
    def scored(b: Block, answers: list[list[bytes]]):
        import numpy as np

        counts, place, check = [], [], -sum(int.from_bytes(a[-1], "little") for a in answers)
        for kind, (at, key) in enumerate(b.grams(order)):
            by = np.argsort(key)
            key = key[by]
            new = np.ones(len(key), bool)
            new[1:] = key[1:] != key[:-1]
            where = np.full(len(b.token), -1, "int32")
            where[at[by]] = np.cumsum(new, dtype="int32") - 1
            got = [spread_numbers(a[kind]) for a in answers]
            total = np.concatenate(got) if got else np.empty(0, "int64")
            check += int(key[new].sum())
            if len(total) != int(new.sum()):
                raise RuntimeError("a block's texts changed between two reads")
            counts.append(total)
            place.append(where)
        if check % 2**64:
            raise RuntimeError("a block's texts changed between two reads")
        model = BackoffAutomaton(b, counts, place, n, v, starts, again)
        add = lambda x: np.add.reduceat(x, b.start)
        word = place[0]
        cols = (b.ids, b.length, add((counts[0][word] > 0).astype("int64")), add(model.base[word]), model.traverse())
        types = (pa.int64(), pa.int64(), pa.int64(), pa.float64(), pa.float64())
        return pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(cols, types, strict=True)], names=["doc_id", "n_tokens", "n_known", "base_score", "score"])

    def run(batches):
        mine, held, number = None, [], None
        for block, bucket, payload in rows(batches, 64):
            for now, at, p in zip(block, bucket, payload, strict=True):
                if now != number:
                    if mine is not None:
                        yield scored(mine, held)
                    mine, held, number = None, [], now
                if at < 0:
                    mine = Block.unpacked(p, bits)
                else:
                    held.append(p)
        if mine is not None:
            yield scored(mine, held)

    return run


def score_documents(docs: DataFrame, folds: int = FOLDS, held_out: int = HELD_OUT, order: int = ORDER, block_tokens: int = BLOCK_TOKENS, bucket_keys: int = BUCKET_KEYS) -> DataFrame:
    """(doc_id, held_out, n_tokens, n_known, train_tokens, base_score, score) of all documents.

    Documents whose crc32(doc_id as text) modulo ``folds`` is ``held_out`` are scored
    but not learnt from.  A null text is empty: its end is its only token.  Repeated rows
    count and are scored as often as they occur; a null id counts as an empty one.
    Without training documents every token is unknown.  An empty table gives no rows.
    The table is read twice and must hold the same rows per partition each time.
    """
    if not 1 <= order <= 5:
        raise ValueError("order is 1 to 5")
    out = F.pmod(F.crc32(F.coalesce(F.col("doc_id").cast("string"), F.lit(""))), F.lit(folds)) == held_out
    given = docs.select("doc_id", "text", (~out).alias("learn"), F.spark_partition_id().alias("part"))
    size = given.agg(F.coalesce(F.sum(F.char_length("text")), F.lit(0)).alias("chars"), F.count_if("learn").alias("starts")).first()
    parts, bits = width(docs.sparkSession), key_bits(size["chars"])
    # words of six characters and a space; a few buckets a task even tasks out
    buckets = max(3 * parts, math.ceil(size["chars"] / 7 / bucket_keys))
    tasks = max(parts, math.ceil(buckets / 3))
    schema = "block long, bucket int, payload array<binary>"
    asked = given.mapInArrow(_ask(order, bits, buckets, block_tokens), schema)
    answered = cut(asked.repartition(tasks, "bucket").sortWithinPartitions("bucket", "block").mapInArrow(_answer(order), f"{schema}, stats array<long>"))
    sums = [F.coalesce(F.sum(F.col("stats")[i]), F.lit(0)) for i in range(3 * order)]
    got = answered.where("block is null").agg(*[s.alias(f"s{i}") for i, s in enumerate(sums)]).first()
    n, v = got[0], got[1]
    again = [1 - got[3 * k + 2] / got[3 * k] if got[3 * k] else 0.0 for k in range(order)]
    blocks = given.mapInArrow(_pack(bits, block_tokens), schema)
    sent = answered.where("block is not null").select("block", "bucket", "payload").union(blocks).repartition(tasks, "block").sortWithinPartitions("block", "bucket")
    scores = sent.mapInArrow(_score(order, bits, n, v, size["starts"], again), "doc_id long, n_tokens long, n_known long, base_score double, score double")
    return scores.select("doc_id", out.alias("held_out"), "n_tokens", "n_known", F.lit(n).cast("long").alias("train_tokens"), "base_score", "score")
