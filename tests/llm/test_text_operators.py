"""Text operators against brute force, and their edge cases."""

import hashlib
import math
import random
import re
import zlib
from collections import Counter, defaultdict

import numpy as np
import pytest

SCHEMA = "doc_id long, text string, lang string, source string, n_chars long"
WORD = re.compile(r"[^\x20\x09-\x0D]+")
VOCAB = [f"w{i}" for i in range(60)] + ["Ünder", "ÉTÉ", "naïve.", "A-Z", "x,"]


def words(n, r):
    return " ".join(r.choice(VOCAB) for _ in range(n))


def corpus():
    """Copies, near copies, shared lines and passages, nulls, blanks, odd white space, a long text."""
    r = random.Random(7)
    texts = [None, "", " \n\t ", "one two", "one  two\n", "ONE\x0btwo", "short line\nshort line"]
    for _ in range(12):
        base = [words(r.randint(4, 25), r) for _ in range(r.randint(1, 6))]
        texts.append("\n".join(base))
        for _ in range(r.randint(0, 3)):
            w = "\n".join(base).split(" ")
            for _ in range(r.randint(0, 3)):
                w[r.randrange(len(w))] = r.choice(VOCAB)
            texts.append(" ".join(w))
    hot = words(120, r)
    for i in range(40):  # a large group of near copies
        w = hot.split(" ")
        for _ in range(i % 9):
            w[r.randrange(len(w))] = f"z{r.randint(0, 99)}"
        texts.append(" ".join(w))
    texts += [hot] * 5 + ["a common line of text\n" + words(30, r) for _ in range(20)]
    passage = " ".join(f"p{i}" + ("." if i % 9 == 8 else "") for i in range(90))
    texts += [words(40, r) + ".\n" + passage + "\n" + words(20, r) for _ in range(3)]
    texts.append("\n".join(words(40, r) for _ in range(400)))
    texts.append("### $$$ *** " * 40)
    r.shuffle(texts)
    return [(i * 3, t, "en", [None, "a", "b", "é"][i % 4], None if t is None else len(t)) for i, t in enumerate(texts)]


@pytest.fixture(scope="module")
def docs(spark):
    return spark.createDataFrame(corpus(), SCHEMA).repartition(5).cache()


@pytest.fixture(scope="module")
def texts():
    return {d: t for d, t, *_ in corpus()}


@pytest.fixture(scope="module")
def empty(spark):
    return spark.createDataFrame([], SCHEMA)


def clashing(docs):
    """Extra columns named like the operators' own."""
    from pyspark.sql import functions as F

    out = docs
    for c in ("n", "doc", "rep", "size", "_doc", "_drops", "_words", "kept", "component", "block", "before", "row"):
        out = out.withColumn(c, F.lit(1))
    return out


def rows(df, key="doc_id"):
    return {r[key]: r.asDict() for r in df.collect()}


# quality rules


def test_measures_match_brute_force(docs, texts):
    from recurgraph.llm.quality_rules import quality_verdicts

    got = rows(quality_verdicts(clashing(docs)))
    assert got.keys() == texts.keys()
    for d, t in texts.items():
        w = WORD.findall(t or "")
        seen = Counter(zip(w, w[1:], w[2:]))
        cover = {i + k for i in range(len(w) - 2) if seen[tuple(w[i : i + 3])] > 1 for k in range(3)}
        lines = [x for x in (t or "").split("\n") if WORD.search(x)]
        g = got[d]
        assert (g["n_words"], g["word_chars"], g["n_symbols"], g["n_dup_lines"], g["n_repeat_words"]) == (len(w), sum(map(len, w)), len(re.findall(r"[#*$%&|<>]", t or "")), len(lines) - len(set(lines)), len(cover))
        assert g["base_failed"] == (len(w) < 50 or 100 * len(cover) > 50 * len(w))
        assert not (g["base_failed"] and g["kept"])


def test_rules_tell_junk_from_prose(spark):
    from recurgraph.llm.quality_rules import quality_filter, quality_verdicts

    r = random.Random(1)
    prose = [(i, " ".join("".join(r.choice("abcdefghij") for _ in range(r.randint(2, 9))) for _ in range(120)) + ".", "en", "s", 1) for i in range(60)]
    junk = [(100 + i, " ".join(w + "###" for w in prose[i][1].split()), "en", "s", 1) for i in range(10)]
    df = spark.createDataFrame(prose + junk, SCHEMA)
    kept = {d for d, g in rows(quality_verdicts(df)).items() if g["kept"]}
    assert kept == set(range(60))
    assert {x.doc_id for x in quality_filter(df).collect()} == kept
    assert quality_filter(df).columns == df.columns


def test_label_model_learns_accuracies(spark):
    from recurgraph.llm.quality_rules import fit_label_model

    r = random.Random(3)
    acc = [0.95, 0.85, 0.7]
    votes = []
    for _ in range(4000):
        good = r.random() < 0.8
        votes.append(tuple(int(good) if r.random() < a else int(not good) for a in acc))
    m = fit_label_model(spark.createDataFrame(votes, "a int, b int, c int"), ["a", "b", "c"], rounds=60)
    assert abs(m["share"] - 0.8) < 0.06
    assert m["right"]["a"][0] > m["right"]["b"][0] > m["right"]["c"][0]


# line dedup


def brute_lines(texts, least=10):
    key = lambda x: x.strip(" \t\n\x0b\x0c\r").translate({c: c + 32 for c in range(65, 91)})
    holders = defaultdict(set)
    for d, t in texts.items():
        for x in (t or "").split("\n"):
            if len(key(x)) >= least:
                holders[key(x)].add(d)
    out = {}
    for d, t in texts.items():
        lines = (t or "").split("\n")
        keep = [x for x in lines if len(key(x)) < least or min(holders[key(x)]) == d]
        out[d] = (len(lines), len(lines) - len(keep), hashlib.sha256("\n".join(keep).encode()).hexdigest(), "\n".join(keep))
    return out


@pytest.mark.parametrize("partitions", [1, 3, 60])
def test_lines_match_brute_force(spark, docs, texts, partitions):
    from recurgraph.llm.line_dedup import dedup_lines, line_digests

    spark.conf.set("spark.sql.shuffle.partitions", partitions)
    try:
        want = brute_lines(texts)
        got = rows(line_digests(clashing(docs)))
        assert {d: (g["n_lines"], g["n_dropped"], g["kept_sha256"]) for d, g in got.items()} == {d: w[:3] for d, w in want.items()}
        cleaned = dedup_lines(clashing(docs))
        assert cleaned.columns == clashing(docs).columns
        for d, g in rows(cleaned).items():
            assert g["text"] == (None if texts[d] is None else want[d][3])
    finally:
        spark.conf.set("spark.sql.shuffle.partitions", 4)


# near duplicates


def shingles(t):
    w = (t or "").encode().lower().split()
    return frozenset(tuple(w[i : i + 5]) for i in range(max(1, len(w) - 4))) if w else frozenset()


def brute_components(sets):
    ids = sorted(sets)
    up = {i: i for i in ids}

    def root(x):
        while up[x] != x:
            x = up[x]
        return x

    for n, a in enumerate(ids):
        for b in ids[n + 1 :]:
            if sets[a] and sets[b] and 100 * len(sets[a] & sets[b]) >= 75 * len(sets[a] | sets[b]):
                x, y = root(a), root(b)
                up[max(x, y)] = min(x, y)
    return {i: root(i) for i in ids}


@pytest.mark.parametrize("options", [{}, {"max_list": 2, "chunk": 300}, {"max_list": 1, "chunk": 10**9}])
def test_near_duplicates_match_brute_force(docs, texts, options):
    from recurgraph.llm.minhash import keep_one_of_each, near_duplicate_components

    sets = {d: shingles(t) for d, t in texts.items()}
    want = brute_components(sets)
    got = rows(near_duplicate_components(clashing(docs), **options))
    assert {d: (g["n_shingles"], g["component_id"], g["kept"]) for d, g in got.items()} == {d: (len(sets[d]), want[d], want[d] == d) for d in texts}
    if not options:
        assert {r.doc_id for r in keep_one_of_each(docs).collect()} == {d for d in texts if want[d] == d}


def test_boilerplate_brings_no_comparisons(spark, monkeypatch):
    """Documents that share 60 per cent of their words, and groups of near copies among them."""
    from recurgraph.llm import minhash

    r = random.Random(17)
    plate, data = " ".join(f"b{i}" for i in range(120)), []
    for i in range(300):
        own = " ".join(f"u{i // 6 if i < 60 else i}x{j}" for j in range(80))
        if i < 60 and i % 6:
            own = own.replace(f"x{r.randrange(80)}", "zz")
        data.append((i, f"{plate} {own}", "en", "s", 1))
    docs = spark.createDataFrame([*data, *data[:5]], SCHEMA)  # rows that come twice
    compared, verified = [], []
    chunks, pairs = minhash.compare_clusters, minhash.verify_pairs
    monkeypatch.setattr(minhash, "compare_clusters", lambda members, *a: (compared.append(members.count()), chunks(members, *a))[1])
    monkeypatch.setattr(minhash, "verify_pairs", lambda x, *a: (verified.append(x.count()), pairs(x, *a))[1])
    got = rows(minhash.near_duplicate_components(docs))
    assert {d: g["component_id"] for d, g in got.items()} == {i: i - i % 6 if i < 60 else i for i in range(300)}
    # first and last lists of four partitions count as long ones
    assert compared[0] <= 8 * 6 and verified[0] <= 10 * 15 + 50


@pytest.mark.parametrize("partitions,max_list", [(1, 2), (4, 2), (40, 3), (4, 10**6)])
def test_prefix_meetings_lose_no_similar_pair(spark, texts, partitions, max_list):
    from recurgraph.llm.minhash import WordHashes, crowd_meetings, shingle_set

    sets = {d: shingle_set((t or "").encode(), WordHashes()) for d, t in texts.items()}
    sets = {d: x for d, x in sets.items() if len(x)}
    spark.conf.set("spark.sql.shuffle.partitions", partitions)
    try:
        df = spark.createDataFrame([(d, len(x), bytearray(x.tobytes())) for d, x in sets.items()], "doc long, n long, items binary")
        pairs, members = crowd_meetings(df, 75, max_list)
        met = {(p.x, p.y) for p in pairs.collect()}
        cluster = {m.doc: m.cluster for m in members.collect()}
    finally:
        spark.conf.set("spark.sql.shuffle.partitions", 4)
    ids = sorted(sets)
    for i, a in enumerate(ids):
        for b in ids[i + 1 :]:
            both = len(np.intersect1d(sets[a], sets[b]))
            if 100 * both >= 75 * (len(sets[a]) + len(sets[b]) - both):
                assert (a, b) in met or (a in cluster and cluster[a] == cluster.get(b))


def test_components_on_a_path_and_a_star(spark):
    from recurgraph.llm.components import connected_components

    edges = [(i, i + 1) for i in range(200)] + [(1000, 1000 + i) for i in range(1, 300)] + [(5, 5), (None, 3), (2, 1)]
    got = {r.node: r.component for r in connected_components(spark.createDataFrame(edges, "a long, b long")).collect()}
    assert set(got) == set(range(201)) | set(range(1000, 1300))
    assert {got[i] for i in range(201)} == {0} and {got[i] for i in range(1000, 1300)} == {1000}
    assert connected_components(spark.createDataFrame([], "a long, b long")).count() == 0


# packing


def test_pieces_round_trip_and_places(docs, texts):
    from recurgraph import _tokenizer_assets
    from tokenizers import Tokenizer

    from recurgraph.llm.packing import pack_documents

    t = Tokenizer.from_file(_tokenizer_assets.path("word_bpe_49k.json"))
    special = ["hello <|endoftext|> world", "foo<|endoftext|>bar<|startoftext|>", "x <|ENDOFTEXT|> y", "<|endoftext| |>", "don<|endoftext|>'t " * 400]
    texts = texts | {10_000 + i: x for i, x in enumerate(special)}
    docs = docs.union(docs.sparkSession.createDataFrame([(10_000 + i, x, "en", "a", len(x)) for i, x in enumerate(special)], SCHEMA))
    want = {}
    for d, x in texts.items():
        ids = [*t.encode(x or "", add_special_tokens=False).ids, 1]
        for k, lo in enumerate(range(0, len(ids), 512)):
            part = ids[lo : lo + 512]
            want[d, k] = (lo, len(part), zlib.crc32(np.array(part, "<u4").tobytes()))
    got = pack_documents(clashing(docs), capacity=512).collect()
    assert {(r.doc_id, r.piece): (r.start, r.length, r.ids_crc32) for r in got} == want
    bins = defaultdict(list)
    for r in got:
        bins[r.sequence_id].append((r.offset, r.length))
    for b in bins.values():
        at = 0
        for o, n in sorted(b):
            assert o == at
            at += n
        assert at <= 512
    assert len(bins) <= math.ceil(sum(w[1] for w in want.values()) / 512) * 1.05 + 1


def test_word_ids_equal_whole_text():
    from recurgraph import _tokenizer_assets
    from tokenizers import Tokenizer

    from recurgraph.llm.common import raw
    from recurgraph.llm.packing import TOKENIZER, word_ids

    t = Tokenizer.from_file(_tokenizer_assets.path("word_bpe_49k.json"))
    odd = "İstanbul Straße ΣΑΣ, don't can't, 'tis x…, é, naïve, éa á, Å ab12, <|endoftext|> ,.,. a-b 한국어 日本語。 \U0001f642, it’s  x y ﬁne ǅ, ª I'LL, a'' ab​c <|endoftext|>a<|startoftext|><|EndOfText|>"
    table = word_ids(TOKENIZER)
    w = table.words(raw(odd))
    assert np.frombuffer(table.ids([w])[0], "<u4").tolist() == t.encode(odd, add_special_tokens=False).ids


def test_plan_places_everything_once():
    from recurgraph.llm.packing import plan_packing

    r = random.Random(5)
    for _ in range(30):
        cap = r.choice([7, 64, 500])
        counts = Counter(r.randint(1, cap) for _ in range(r.randint(1, 400)))
        segments, n, _ = plan_packing(dict(counts), cap)
        placed = Counter()
        fill = Counter()
        for s, rank, m, first, offset in segments:
            placed[s] += m
            for i in range(m):
                assert fill[first + i] == offset
                fill[first + i] += s
        assert placed == counts and max(fill.values()) <= cap and len(fill) == n
        assert n <= 11 / 9 * math.ceil(sum(s * c for s, c in counts.items()) / cap) + 2


# mixing


def test_targets_share_and_stop():
    from recurgraph.llm.mixing import source_targets

    assert source_targets([100, 100, 100], [5, 2, 1]) == [200.0, pytest.approx(166.6666667), pytest.approx(83.3333333)]
    assert source_targets([0, 10], [5, 2]) == [0.0, 15.0]
    assert source_targets([], []) == []


def test_mix_is_near_targets_and_repeats(docs, texts):
    from recurgraph.llm.mixing import mix_counts, mix_sources, mixed_documents

    got = rows(mix_counts(clashing(docs)))
    assert got == rows(mix_counts(docs.repartition(2)))
    by = defaultdict(lambda: [0, 0, 0.0])
    source = {d: s for d, _, _, s, _ in corpus()}
    for d, g in got.items():
        assert g["size"] == len(WORD.findall(texts[d] or "")) and g["taken"] <= 2 * g["size"]
        b = by[source[d]]
        b[0] += g["taken"]
        b[1] += g["size"]
        b[2] = g["target"]
    assert sum(b[2] for b in by.values()) == pytest.approx(1.5 * sum(b[1] for b in by.values()))
    for taken, size, target in by.values():
        assert abs(taken - target) <= 64 + 0.02 * target
    mixed = rows(mixed_documents(docs))
    assert {d for d, g in got.items() if g["taken"]} == set(mixed)
    assert all(len(WORD.findall(m["text"])) == got[d]["taken"] and m["n_chars"] == len(m["text"]) for d, m in mixed.items())
    mix, _ = mix_sources(docs)
    slots = mix.groupBy("shard", "slot").count().count()
    assert slots > 0


def test_permutation_is_a_bijection():
    from recurgraph.llm.mixing import permuted

    for n in (1, 2, 3, 17, 1000):
        p = permuted(np.arange(n), np.full(n, n), np.full(n, 99))
        assert sorted(p.tolist()) == list(range(n))


@pytest.mark.parametrize("groups", [1, 4, 100])
def test_shards_meet_quotas(groups):
    from recurgraph.llm.mixing import draw_groups, draw_shards

    quotas = [500, 0, 300, 7]
    shards, drawn = draw_groups(quotas, slots=50, groups=groups)
    assert len(drawn) == min(groups, shards) == min(groups, 17)
    total, per = Counter(), Counter()
    for group in drawn:
        for shard, s, first, n in draw_shards(group, sum(quotas), shards):
            assert first == total[s]
            total[s] += n
            per[shard] += n
    assert total == {0: 500, 2: 300, 3: 7}
    assert set(per) == set(range(17)) and max(per.values()) - min(per.values()) <= 1


def test_many_shards_in_few_groups_take_the_same(docs):
    from recurgraph.llm.mixing import mix_counts, mix_sources

    few = {"slots": 16, "groups": 3}
    assert rows(mix_counts(docs, **few)) == rows(mix_counts(docs))
    mix, _ = mix_sources(docs, **few)
    per = [r["n"] for r in mix.select("shard", "slot").distinct().groupBy("shard").count().toDF("shard", "n").collect()]
    assert len(per) > 3 and set(per) <= {14, 15, 16}


# language model


def test_scores_match_a_brute_force_model(docs, texts):
    from recurgraph.llm.lm_scoring import TRUST, score_documents

    doubled = clashing(docs).union(clashing(docs).where("doc_id % 9 = 0"))  # repeated rows count
    ids = [*texts, *(d for d in texts if d % 9 == 0)]
    tokens = {d: [*(t or "").encode().lower().split(), 0] for d, t in texts.items()}
    train = [d for d in ids if zlib.crc32(str(d).encode()) % 5 != 1]
    for order in (1, 2, 3, 4):
        grams = [Counter() for _ in range(order)]
        for d in train:
            w = [1, *tokens[d]]  # 1: the start
            for k in range(order):
                grams[k].update(tuple(w[i - k : i + 1]) for i in range(max(1, k), len(w)))
        n, v = sum(grams[0].values()), len(grams[0])
        again = [1 - sum(c == 1 for c in g.values()) / sum(g.values()) for g in grams]
        seen = lambda h: len(train) if h == (1,) else grams[len(h) - 1][h]

        def p(h, w):
            if not h:
                return (grams[0][(w,)] + 0.5) / (n + 0.5 * (v + 1))
            c = seen(h)
            t = again[len(h)] * c / (c + TRUST) if c else 0.0
            return (t * grams[len(h)][(*h, w)] / c if c else 0.0) + (1 - t) * p(h[1:], w)

        for h in ((1,), (b"w3",), (1, b"w3"), (b"w3", b"w4")):  # a context's weights add up to one
            if len(h) < order:
                assert sum(p(h, w) for (w,) in grams[0]) + p(h, b"?") == pytest.approx(1)
        got = rows(score_documents(doubled, order=order, block_tokens=700 if order == 3 else 10**6, bucket_keys=200))
        for d, g in got.items():
            w = [1, *tokens[d]]
            want = sum(math.log10(p(tuple(w[max(0, i - order + 1) : i]), w[i])) for i in range(1, len(w)))
            assert (g["held_out"], g["n_tokens"], g["n_known"], g["train_tokens"]) == (d not in train, len(w) - 1, sum((x,) in grams[0] for x in w[1:]), n)
            assert g["base_score"] == pytest.approx(sum(math.log10(p((), x)) for x in w[1:]))
            assert g["score"] == pytest.approx(want)
        if order == 3:
            held = [g for g in got.values() if g["held_out"]]
            assert sum(g["score"] for g in held) > sum(g["base_score"] for g in held)
            assert score_documents(doubled).count() == len(ids)


def test_the_automaton_carries_its_state_over_pieces():
    from recurgraph.llm.lm_scoring import BackoffAutomaton, Block

    r = random.Random(15)
    parts = [np.array([r.randrange(6) for _ in range(n)], "uint64") for n in (900, 1, 40, 333)]
    block = Block.of([1, 2, 3, None], parts, [True, True, False, True], 64)
    back = Block.unpacked(block.packed(), 64)
    assert back.ids == block.ids and (back.token == block.token).all() and (back.learn == block.learn).all()
    counts, place = [], []
    for at, key in block.grams(3):
        keys, where = np.unique(key, return_inverse=True)
        counts.append(np.array([r.randrange(4) for _ in keys]))
        p = np.full(len(block.token), -1)
        p[at] = where
        place.append(p)
    for k in (1, 2):  # what was seen holds only what was seen
        for p in np.flatnonzero(place[k] >= 0):
            least = counts[k - 1][place[k - 1][p]]
            before = 9 if k == 1 and p in block.start else counts[k - 1][place[k - 1][p - 1]]
            counts[k][place[k][p]] = min(counts[k][place[k][p]], least, before)
    model = BackoffAutomaton(block, counts, place, 100, 6, 9, [0.0, 0.7, 0.6])
    whole = model.traverse(piece=10**6)
    for piece in (3, 7, 100):
        assert model.traverse(piece) == pytest.approx(whole)


def test_key_lists_survive_packing():
    from recurgraph.llm.lm_scoring import spread, squeeze

    r = np.random.default_rng(3)
    for n in (0, 1, 2, 1000):
        keys = np.unique(r.integers(0, 2**64, n, dtype="uint64"))
        counts = r.integers(0, 70_000, len(keys))
        a, b = spread(squeeze(keys, counts))
        assert (a == keys).all() and (b == counts).all()


# embeddings


def test_embeddings_match_brute_force(spark):
    from recurgraph.llm.embedding_dedup import embedding_components

    r = np.random.default_rng(2)
    base = r.standard_normal((30, 8))
    x = [*base, *(base[:12] * 3), *(base[:20] + 0.3 * r.standard_normal((20, 8))), *([base[0]] * 60), *(base[1] + 0.02 * r.standard_normal((80, 8)))]
    vecs = [(10 * i, [float(v) for v in e], 1) for i, e in enumerate(x)]
    odd = [(9001, None, 1), (9002, [0.0] * 8, 1), (9003, [float("nan")] * 8, 1), (9004, [None] + [1.0] * 7, 1), (9005, [float("inf")] * 8, 1), (9006, [], 1), (9007, [1.0] * 7, 1)]
    df = spark.createDataFrame(vecs + odd, "vec_id long, embedding array<double>, label int")
    u = np.array(x) / np.linalg.norm(x, axis=1)[:, None]
    near = u @ u.T >= 0.9
    np.fill_diagonal(near, False)
    label = np.arange(len(x))
    while True:
        new = np.array([min([label[i], *label[near[i]]]) for i in range(len(x))])
        if (new == label).all():
            break
        label = new
    for chunk in (2048, 16):
        got = rows(embedding_components(df, chunk=chunk, recall=0.9999), "vec_id")
        assert len(got) == len(vecs) + len(odd)
        assert [(got[10 * i]["n_links"], got[10 * i]["component_id"]) for i in range(len(x))] == [(int(near[i].sum()), 10 * int(label[i])) for i in range(len(x))]
        assert all(got[d[0]] == {"vec_id": d[0], "n_links": 0, "component_id": d[0], "kept": True} for d in odd)
    assert embedding_components(df.limit(0)).count() == 0


# importance, passages, toxicity


def test_tables_grow_with_the_rows():
    from recurgraph.llm.embedding_dedup import tables_for

    sizes = [tables_for(n) for n in (100, 10**5, 10**7, 10**9, 10**11)]
    assert [b for b, _ in sizes] == [6, 11, 17, 24, 31]
    for bits, tables in sizes:
        assert 1 - (1 - (1 - math.acos(0.9) / math.pi) ** bits) ** tables >= 0.995


def test_importance_prefers_targets(spark):
    from recurgraph.llm.importance import importance_sample

    r = random.Random(4)
    good = [(i, words(80, r), "en", "s", 1) for i in range(80)]
    bad = [(100 + i, " ".join(f"q{r.randint(0, 9)}###" for _ in range(80)), "en", "s", 1) for i in range(20)]
    docs = spark.createDataFrame([*good, *bad, (500, None, "en", "s", 0), (501, "", "en", "s", 0)], SCHEMA)
    labels = spark.createDataFrame([(i, 1, 0) for i in range(40)] + [(100 + i, 0, 0) for i in range(10)], "doc_id long, quality int, toxic int")
    got = rows(importance_sample(clashing(docs), labels))
    kept = {d for d, g in got.items() if g["kept"]}
    assert len(kept) == round(0.8 * 102) and not kept & {500, 501}
    assert len(kept & set(range(80))) >= 78
    assert sorted(g["rank"] for g in got.values()) == list(range(1, 103))
    assert got == rows(importance_sample(docs.repartition(3), labels))


def test_importance_equals_brute_force(spark, docs, texts):
    """Models, log ratios, noise, ranks and the sample of the whole query, repeated rows too."""
    import xxhash

    from recurgraph.llm.importance import BUCKETS, SEED, importance_sample

    m64 = 2**64 - 1

    def mix(x):
        x ^= x >> 31
        x = x * 0x9E3779B97F4A7C15 & m64
        return x ^ x >> 29

    def buckets(t):
        h = [xxhash.xxh3_64_intdigest(w) for w in (t or "").encode().split()]
        return [mix(x) % BUCKETS for x in h] + [mix((a * 0xD6E8FEB86659FD93 + b) & m64) % BUCKETS for a, b in zip(h, h[1:])]

    twice = [d for d in texts if d % 7 == 0]
    given = clashing(docs).union(clashing(docs).where("doc_id % 7 = 0"))
    labels = spark.createDataFrame([(d, int(d % 2 == 0), 0) for d in texts if d % 5], "doc_id long, quality int, toxic int")
    raw_, target = Counter(), Counter()
    for d in [*texts, *twice]:
        raw_.update(buckets(texts[d]))
        if d % 5 and d % 2 == 0:
            target.update(buckets(texts[d]))
    size = [sum(c.values()) + BUCKETS for c in (raw_, target)]
    weight = {b: math.log((target[b] + 1) / size[1]) - math.log((raw_[b] + 1) / size[0]) for b in raw_}
    key = {}
    for temperature in (1.0, 50.0):
        for d, t in texts.items():
            u = (mix(mix((d + SEED) & m64)) >> 11) / 2**53
            b = buckets(t)
            key[d] = (sum(weight[x] for x in b), sum(weight[x] for x in b) / temperature - math.log(-math.log(u)) if b else -math.inf)
        got = importance_sample(given, labels, temperature=temperature).collect()
        assert len(got) == len(texts) + len(twice)
        for g in got:
            assert g.n_ngrams == len(buckets(texts[g.doc_id])) and g.log_ratio == pytest.approx(key[g.doc_id][0], abs=1e-9) and g.key == pytest.approx(key[g.doc_id][1], abs=1e-9)
        order = sorted([*texts, *twice], key=lambda d: (-round(key[d][1], 9) if key[d][1] > -math.inf else math.inf, d))
        assert [g.doc_id for g in sorted(got, key=lambda g: g["rank"])] == order
        share = sum(d % 2 == 0 for d in texts if d % 5) / sum(d % 5 > 0 for d in texts)
        assert [g.kept for g in sorted(got, key=lambda g: g["rank"])] == [i < round(share * len(got)) for i in range(len(got))]


def test_repeated_passages_are_found_where_they_stand(docs, texts):
    from recurgraph.llm.substring import repeated_passages, without_passages

    got = repeated_passages(clashing(docs)).collect()
    holders = sorted(d for d, t in texts.items() if t and "p0 p1 p2" in t)
    mine = [r for r in got if r.doc_id in holders]
    assert {r.doc_id for r in mine} == set(holders[1:])
    for r in mine:
        assert r.kept_doc_id == holders[0]
        span = texts[r.doc_id].split()[r.first_word : r.first_word + r.n_words]
        assert sum(w.startswith("p") for w in span) >= 60
    cleaned = rows(without_passages(docs))
    assert len(cleaned) == len(texts)
    assert "p40 p41" not in cleaned[holders[1]]["text"] and "p40 p41" in cleaned[holders[0]]["text"]
    again = repeated_passages(docs, max_list=1, chunk=200).collect()
    assert sorted(map(tuple, again)) == sorted(map(tuple, got))


@pytest.mark.parametrize("length", [51, 80])
def test_passages_with_every_run_equal_brute_force(spark, length):
    from recurgraph.llm.substring import repeated_passages

    r = random.Random(length)
    some = lambda n: [f"u{r.random()}" for _ in range(n)]
    passages = [some(length) for _ in range(6)]
    bodies = [some(r.randint(40, 80)) + passages[i % 6] + some(r.randint(40, 80)) + (passages[i % 5] if i % 4 == 0 else []) for i in range(30)]
    df = spark.createDataFrame([(i, " ".join(b)) for i, b in enumerate(bodies)] * 2, "doc_id long, text string").repartition(4)  # repeated rows
    seen, want = {}, defaultdict(set)
    for i, b in enumerate(bodies):
        for at in range(len(b) - 24):
            if seen.setdefault(tuple(b[at : at + 25]), i) < i:
                want[i].update(range(at, at + 25))
    got, default = {}, {}
    for into, options in ((got, {"neighbouring": 1}), (default, {})):
        for x in repeated_passages(df, **options).collect():
            into.setdefault(x.doc_id, set()).update(range(x.first_word, x.first_word + x.n_words))
    assert got == dict(want)
    assert set(default) == set(want) and all(default[i] <= want[i] for i in want)


def brute_nearest(vectors, query, k):
    full = sorted(((round(sum(w * v.get(t, 0.0) for t, w in query.items()), 12), -i) for i, v in enumerate(vectors)), reverse=True)
    return [-i for c, i in full[:k] if c > 0]


@pytest.mark.parametrize("terms,bent", [(20, 1), (400, 3)])
def test_block_max_search_is_exact(terms, bent):
    from recurgraph.llm.toxicity import BlockMaxIndex, unit

    r = random.Random(6)
    idf = np.array([1 + r.random() for _ in range(terms)])

    def vector(most):
        c = {int(r.random() ** bent * terms): r.randint(1, 4) for _ in range(most)}
        t, w = unit(np.array(sorted(c), "int64"), np.array([c[x] for x in sorted(c)]), idf)
        return t, w, dict(zip(t.tolist(), w.tolist()))

    vectors = [vector(r.randint(0, 12)) for _ in range(500)]
    index = BlockMaxIndex(np.concatenate([t for t, _, _ in vectors]), np.concatenate([w for _, w, _ in vectors]), np.array([len(t) for t, _, _ in vectors]), terms, block=16)
    assert (index.row >= 0).sum() < terms or terms == 20
    asked = [vector(8) for _ in range(60)]
    for (_, got), (_, _, q) in zip(index.nearest([x[:2] for x in asked], 9), asked, strict=True):
        assert got.tolist() == brute_nearest([v for _, _, v in vectors], q, 9)


def test_toxicity_equals_brute_force_votes(spark):
    """The whole query: terms, document frequencies, neighbours, votes and held-out rows."""
    from recurgraph.llm.toxicity import bounded_labels, terms_of, toxicity_scores, words_of

    r = random.Random(16)
    data = [(i, None if i == 7 else " ".join(words(r.randint(0, 30), r).split() + ["vile"] * (i % 4 == 0)), "en", "s", 1) for i in range(150)]
    docs, labels = spark.createDataFrame(data, SCHEMA), spark.createDataFrame([(i, 1, int(i % 4 == 0)) for i in range(150)], "doc_id long, quality int, toxic int")
    tf = {d: Counter(x for w in words_of(t) for x in terms_of(w)) for d, t, *_ in data}
    picked = {x["_id"]: (x.toxic, x.test) for x in bounded_labels(labels, 3, 1, 3000, 2000).collect()}
    assert not any(zlib.crc32(str(d).encode()) % 3 == 1 for d in picked)
    mine = sorted(d for d, (_, test) in picked.items() if not test)
    terms = {x for d in mine for x in tf[d]}
    df = Counter(x for d in [*tf, 3] for x in tf[d] if x in terms)  # a row that comes twice counts twice

    def vector(d):
        v = {x: (1 + math.log(c)) * math.log(1 + (len(data) + 1) / df[x]) for x, c in tf[d].items() if x in terms}
        norm = math.sqrt(sum(w * w for w in v.values()))
        return {x: w / norm for x, w in v.items()}

    vectors = [vector(d) for d in mine]
    got = rows(toxicity_scores(docs.union(docs.where("doc_id = 3")), labels))
    for d, g in got.items():
        near = [mine[i] for i in brute_nearest(vectors, vector(d), 16) if mine[i] != d][:15]
        assert g["neighbours"] == len(near) and g["evidence"] == ",".join(map(str, near))


def test_toxicity_on_held_out(spark):
    from recurgraph.llm.toxicity import toxicity_scores

    r = random.Random(8)
    data, labels = [], []
    for i in range(900):
        toxic = i % 5 == 0
        w = words(60, r).split()
        for _ in range(4 if toxic else 0):
            w[r.randrange(60)] = r.choice(["vile", "rotten", "wretch", "nasty"])
        data.append((i, " ".join(w), "en", "s", 1))
        labels.append((i, 1, int(toxic)))
    docs = spark.createDataFrame([*data, (5000, None, "en", "s", 0), (5001, "", "en", "s", 0)], SCHEMA)
    got = rows(toxicity_scores(clashing(docs), spark.createDataFrame(labels, "doc_id long, quality int, toxic int")))
    assert len(got) == 902 and all(0 <= g["score"] <= 1 for g in got.values())
    held = [i for i in range(900) if got[i]["held_out"]]
    assert {i for i in held} == {i for i in range(900) if zlib.crc32(str(i).encode()) % 3 == 1}
    assert sum(got[i]["predicted"] == int(i % 5 == 0) for i in held) >= 0.97 * len(held)
    none = rows(toxicity_scores(docs, spark.createDataFrame([], "doc_id long, quality int, toxic int")))
    assert all(g["score"] == 0 for g in none.values())


def test_toxicity_uses_every_term_of_the_examples(spark):
    from recurgraph.llm.toxicity import toxicity_scores

    r = random.Random(9)
    data, labels = [], []
    for i in range(600):  # a slur stands in two or three labelled texts only
        slur = [f"slur{i // 15}"] * 3 if i % 5 == 0 else []
        data.append((i, " ".join([*slur, *(f"w{i}x{j}" for j in range(5)), *words(20, r).split()]), "en", "s", 1))
        labels.append((i, 1, int(i % 5 == 0)))
    docs = spark.createDataFrame(data, SCHEMA)
    got = rows(toxicity_scores(docs, spark.createDataFrame(labels, "doc_id long, quality int, toxic int")))
    assert all(g["neighbours"] > 0 for g in got.values())
    first = [i for i in range(0, 600, 5) if got[i]["held_out"] and any(int(e) // 15 == i // 15 and int(e) % 5 == 0 for e in got[i]["evidence"].split(","))]
    assert len(first) >= 0.6 * sum(got[i]["held_out"] for i in range(0, 600, 5))


def test_every_passage_of_49_words_has_a_common_run():
    import pyarrow as pa

    from recurgraph.llm.substring import EVERY, NEIGHBOURING, RUN, _anchors

    r = random.Random(12)
    for _ in range(200):
        passage = words(49, r)
        texts = [f"{words(r.randint(0, 60), r)} {passage} {words(r.randint(0, 60), r)}" for _ in range(2)]
        (got,) = _anchors(RUN, EVERY, NEIGHBOURING)([pa.RecordBatch.from_arrays([pa.array([1, 2]), pa.array(texts)], names=["doc_id", "text"])])
        h, doc = got.column("h").to_pylist(), got.column("doc").to_pylist()
        assert {x for x, d in zip(h, doc) if d == 1} & {x for x, d in zip(h, doc) if d == 2}


def test_chosen_runs_of_one_passage_touch():
    import pyarrow as pa

    from recurgraph.llm.substring import EVERY, NEIGHBOURING, RUN, _anchors

    r = random.Random(13)
    (got,) = _anchors(RUN, EVERY, NEIGHBOURING)([pa.RecordBatch.from_arrays([pa.array([1]), pa.array([" ".join(f"{r.random()}" for _ in range(20_000))])], names=["doc_id", "text"])])
    at = got.column("at").to_pylist()
    assert max(b - a for a, b in zip(at, at[1:])) <= RUN


def test_short_lists_are_verified_inside_crowds(spark, monkeypatch):
    from collections import defaultdict
    from itertools import combinations

    from recurgraph.llm import minhash

    r = random.Random(14)
    base, data = words(200, r).split(), []
    for i in range(60):
        w = list(base)
        for _ in range(6):
            w[r.randrange(len(w))] = f"z{r.randint(0, 9)}"
        data.append((i, " ".join(w), "en", "s", 1))
    docs, seen = spark.createDataFrame(data, SCHEMA), set()
    lists = defaultdict(set)
    for d in minhash.document_signatures(docs).collect():
        for v in d.vals:
            lists[v].add(d.doc)
    want = {p for m in lists.values() if len(m) <= 10 for p in combinations(sorted(m), 2)}
    real = minhash.verify_pairs

    def watch(pairs, *rest):
        seen.update((p.x, p.y) for p in pairs.collect())
        return real(pairs, *rest)

    monkeypatch.setattr(minhash, "verify_pairs", watch)
    minhash.near_duplicate_components(docs, max_list=10).count()
    assert want and len(want & seen) >= 0.8 * len(want)


# empty tables


def test_empty_tables(spark, empty):
    from recurgraph.llm import importance, line_dedup, lm_scoring, minhash, mixing, packing, quality_rules, substring, toxicity

    labels = spark.createDataFrame([], "doc_id long, quality int, toxic int")
    for df in (
        quality_rules.quality_verdicts(empty),
        quality_rules.quality_filter(empty),
        line_dedup.line_digests(empty),
        line_dedup.dedup_lines(empty),
        minhash.near_duplicate_components(empty),
        packing.pack_documents(empty),
        mixing.mix_counts(empty),
        mixing.mixed_documents(empty),
        lm_scoring.score_documents(empty),
        importance.importance_sample(empty, labels),
        substring.repeated_passages(empty),
        toxicity.toxicity_scores(empty, labels),
    ):
        assert df.count() == 0


def test_pipeline_stages(spark, small):
    import corpus_pipeline as p

    docs = spark.read.parquet(f"{small}/documents.parquet")
    before = docs
    for name, stage in p.STAGES[:-1]:
        after = stage(spark, before, small).cache()
        assert after.columns == docs.columns and after.count() > 0, name
        before = after
    packed = p.run(spark, small).collect()
    assert {r.doc_id for r in packed} == {r.doc_id for r in before.select("doc_id").collect()}


def test_terms_of_words_in_bytes():
    """Words looked up at once give the terms that one look-up each gives; what is beyond the bound starts anew."""
    import numpy as np
    import xxhash

    from recurgraph.llm import toxicity as tx

    words = [b"a", b"four", b"fives", b"beginning", b"beginnings-of-ten", "größe".encode(), b"x" * 40, b"absent"]
    assert tx.terms_of(b"beginning") == [b"beginning", b"begi ", b"begin ", b"beginn ", b"beginni ", b"beginnin "] and tx.terms_of(b"abc") == [b"abc"]
    assert len(tx.terms_of(b"x" * 40)) == 7
    vocabulary = np.unique(np.array([h for w in words[:-1] for h in tx.hashes_of(w)], "uint64"))
    for known in (vocabulary, vocabulary[:0]):
        table = tx.WordTerms(known)
        table.learn([words[:3], words, []], most=2)
        table.learn([words], most=2)
        assert set(table) == set(words)
        for w in words:
            want = [i for t in tx.terms_of(w) for i in np.flatnonzero(known == np.uint64(xxhash.xxh3_64_intdigest(t))).tolist()]
            assert isinstance(table[w], bytes) and np.frombuffer(table[w], "int32").tolist() == want


def test_encoded_words_stay_up_to_the_bound():
    """A table over its bound forgets, one below it does not; ids are the same."""
    from recurgraph.llm.packing import TOKENIZER, WordIds

    w = WordIds(TOKENIZER)
    many = [f"w{i}x{i * 7}".encode() for i in range(160_000)]
    first = w.ids([many[:50]])
    w.learn(set(many))
    w.learn({b"another"})
    assert len(w) > 150_000 and w.ids([many[:50]]) == first
    w.learn({b"third"}, most=1000)
    assert len(w) == 1 and w.ids([many[:50]]) == first


def test_postings_survive_their_packing():
    """Lists that go on over batches and values of either sign; a border list is counted whole."""
    import numpy as np
    import pyarrow as pa

    from recurgraph.llm.minhash import _holders, _packed, _unpacked

    val = np.sort(np.random.default_rng(3).integers(-(2**63), 2**63 - 1, 400).repeat(np.arange(400) % 5))
    doc, n = np.arange(len(val)) % 97, np.arange(len(val)) % 31
    batches = lambda: (pa.RecordBatch.from_arrays([pa.array(x[lo : lo + 150]) for x in (val, doc, n)], names=["val", "doc", "n"]) for lo in range(0, len(val), 150))
    plain = pa.Table.from_batches([b for b in _holders(batches()) if b.num_rows])
    packed = list(_packed(batches()))
    got = pa.Table.from_batches(list(_unpacked(b.select(["size", "data"]) for b in packed)))
    assert got.to_pydict() == plain.drop_columns(["border"]).to_pydict() and got.num_rows == len(val)
    border = plain.filter(plain["border"])["val"].value_counts().to_pylist()
    assert sorted((x["values"], x["counts"]) for x in border) == sorted((v, c) for b in packed for v, c in zip(b["vals"].to_pylist()[0], b["counts"].to_pylist()[0], strict=True))
    assert sum(b.nbytes for b in packed) < 0.6 * plain.nbytes


def test_a_paragraph_is_posted_once_a_task(monkeypatch):
    """Copies of a line are all listed, but only the first has band values; forgetting repeats one."""
    import pyarrow as pa

    from recurgraph.llm import substring

    line, other = "one two three four five six seven eight nine", "ten nine eight seven six five four three two"
    texts = [f"{line}\n{other}\n{line}", line, other, f"{other} more"]
    batches = lambda: iter([pa.RecordBatch.from_arrays([pa.array([i]), pa.array([t])], names=["doc_id", "text"]) for i, t in enumerate(texts)])
    got = pa.Table.from_batches(list(substring._listed(8, 3, 8)(batches())))
    vals = dict(zip(zip(got["doc"].to_pylist(), got["first"].to_pylist(), strict=True), got["vals"].to_pylist(), strict=True))
    assert {k: len(v) for k, v in vals.items()} == {(0, 0): 8, (0, 9): 8, (0, 18): 0, (1, 0): 0, (2, 0): 0, (3, 0): 8}
    monkeypatch.setattr(substring, "TOLD", 0)
    again = pa.Table.from_batches(list(substring._listed(8, 3, 8)(batches())))
    assert [len(v) for v in again["vals"].to_pylist()] == [8, 8, 0, 8, 8, 8] and again["id"].equals(got["id"])


def test_packing_looks_a_distinct_word_up_once(monkeypatch):
    """Of texts that go together; ids equal those of single words, also where a long text is cut."""
    from recurgraph.llm import packing

    table, other = packing.WordIds(packing.TOKENIZER), packing.WordIds(packing.TOKENIZER)
    odd = [b"", b" \t\n ", b"One, two; three...\nIt's 42% x! ,", "\u00c4rger \u00fcber\u00a0all, caf\u00e9, \u65e5\u672c \x1c z,".encode(), b"a <|endoftext|> B,<|ENDOFTEXT|> c", b"end. " * 5000]
    want = other.ids([other.words(x) for x in odd])
    asked = []
    encode = packing.WordIds.stored
    monkeypatch.setattr(packing.WordIds, "stored", lambda self, words: asked.append(len(words)) or encode(self, words))
    assert table.ids_of_texts(odd) == want
    assert sum(asked) < 50
    monkeypatch.setattr(packing, "TEXT_BYTES", 7)
    assert table.ids_of_texts(odd) == want
    monkeypatch.setattr(packing, "MOST_WORDS", 2)
    assert table.ids_of_texts(odd) == want
