"""Models and codecs: brute force, the libraries, held-out accuracy."""

import collections
import hashlib
import itertools
import math
import random
import zlib

import numpy as np
from earlyfold import _tokenizer_assets
import pyarrow as pa
import pytest
from pyspark.sql import functions as F

from earlyfold.llm import lm_scoring, near_dedup, piece_codec, quality_grade, textkernel, token_counts, toxicity

SCHEMA = "doc_id long, text string"
ODD_TEXTS = [
    None, "", " ", "a", " a", "a ", "  a  b", "▁x y", "a\tb\nc", "<s>hi</s><unk> <|endoftext|> x", "ﬁ①", "\x00a", "é é", "x" * 3000, "👍🏽 漢字 text", "ab " * 50, "\n\n", " ▁ ", "https://www.example.org/" + "q" * 90,
    "İstanbul K K", "a\u0085b c d", " 　", "1234567890" * 30, "<|endoftext|>", "the the the " * 700,
]


@pytest.fixture(scope="module")
def docs(spark):
    return spark.createDataFrame(list(enumerate(ODD_TEXTS)) + [(3, "a"), (None, "a b")], SCHEMA)


@pytest.fixture(scope="module")
def tables(spark, sf):
    return spark.read.parquet(f"{sf}/documents.parquet"), spark.read.parquet(f"{sf}/labels.parquet")


def texts_of(df):
    return [(r["doc_id"], r["text"] or "") for r in df.select("doc_id", "text").collect()]


def test_word_hashes_equal_words():
    k = textkernel.Kernel()
    texts = ["Ab ab  AB", "", "é\tÉ é", " x", "long" * 400000 + " y " + "long" * 400000]
    buf, at = textkernel.buffer_of(pa.array(texts))
    h, starts, _ = k.words(buf, at)
    words = [w for t in texts for w in t.encode().lower().split()]
    assert len(h) == len(words) and len(set(h.tolist())) == len(set(words))
    by = collections.defaultdict(set)
    for w, x in zip(words, h.tolist(), strict=True):
        by[w].add(x)
    assert all(len(x) == 1 for x in by.values())


def test_piece_codec_equals_the_library(spark, docs, tables):
    import sentencepiece

    sp = sentencepiece.SentencePieceProcessor(model_file=str(_tokenizer_assets.path("piece_bpe_32k.model")))
    for df in (docs, tables[0]):
        want = []
        for i, t in texts_of(df):
            ids = sp.encode(t, add_bos=True, add_eos=True)
            want.append((i, len(ids), hashlib.sha256(np.array(ids, "<u4").tobytes()).hexdigest(), hashlib.sha256(sp.decode(ids).encode()).hexdigest()))
        assert sorted(map(repr, want)) == sorted(repr(tuple(r)) for r in piece_codec.op6_piece_codec(df).collect())
    out = piece_codec.encoded(docs, str(_tokenizer_assets.path("piece_bpe_32k.model")), ["doc_id"])
    assert out.columns == ["doc_id", "n_tokens", "ids", "decoded", "ids_sha256", "decoded_sha256"] and out.where("doc_id = 3").first()["ids"][0] == 1
    assert piece_codec.op6_piece_codec(docs.where("false")).isEmpty()


def test_heap_and_rows_agree():
    c = piece_codec.codec(str(_tokenizer_assets.path("piece_bpe_32k.model")))
    r = random.Random(1)
    for _ in range(200):
        word = "▁" + "".join(r.choice("etaoinsrhl.,xé漢") for _ in range(r.randrange(1, 40)))
        sym = c.symbol[np.array([ord(x) for x in word])]
        sym = np.where(sym >= 0, sym, -3 - np.array([ord(x) for x in word], np.int32))
        rows, size = c.agenda_rows(sym[None, :].copy(), np.array([len(sym)]))
        assert rows[0, : size[0]].tolist() == c.agenda_heap(sym.tolist())


def test_token_counts_equal_the_library_and_the_cache_is_used(spark, docs, tables, tmp_path):
    from tokenizers import Tokenizer

    path = str(_tokenizer_assets.path("byte_bpe_50k.json"))
    t = Tokenizer.from_file(path)
    for df in (docs, tables[0]):
        want = [(i, len(x.encode()), n := len(t.encode(x, add_special_tokens=False).ids), n > 1024) for i, x in texts_of(df)]
        assert sorted(map(repr, want)) == sorted(repr(tuple(r)) for r in token_counts.op4_token_counts(df).collect())
    cache = f"{tmp_path}/cache"
    token_counts.token_counts(docs.where("doc_id < 9"), path, cache).count()
    first = spark.read.parquet(cache).count()
    both = token_counts.token_counts(docs, path, cache)
    assert both.where("n_tokens IS NULL").isEmpty() and both.count() == docs.count()
    stored = spark.read.parquet(cache)
    assert stored.count() == stored.select("digest").distinct().count() > first
    model = token_counts.token_counts(docs, str(_tokenizer_assets.path("piece_bpe_32k.model")), cache)
    assert model.where("n_tokens IS NULL").isEmpty()
    assert token_counts.op4_token_counts(docs.where("false")).isEmpty()


def test_both_encoders_agree_on_the_declared_signs():
    c = token_counts.Counter(str(_tokenizer_assets.path("byte_bpe_50k.json")))
    signs = [chr(i) for i in range(0x110000) if not 0xD800 <= i < 0xE000 and not c.unsure.search(chr(i))]
    probes = [f"a{x}b 1{x}2 {x}{x} !{x}?\n{x}" for x in signs]
    assert len(signs) > 20_000
    for i in range(0, len(probes), 4000):
        part = probes[i : i + 4000]
        assert [len(c.fast(p)) for p in part] == c.slow(part)


def jaccard_components(texts):
    sets = []
    for _, t in texts:
        w = t.encode().lower().split()
        sets.append({tuple(w)} if 0 < len(w) < 5 else set(zip(w, w[1:], w[2:], w[3:], w[4:], strict=False)))
    parent = list(range(len(sets)))

    def root(i):
        while parent[i] != i:
            i = parent[i]
        return i

    for i, j in itertools.combinations(range(len(sets)), 2):
        a, b = sets[i], sets[j]
        if a and b and 100 * (n := len(a & b)) >= 85 * (len(a) + len(b) - n):
            parent[max(root(i), root(j))] = min(root(i), root(j))
    least = {}
    for i, (d, _) in enumerate(texts):
        least[root(i)] = min(least.get(root(i), d), d)
    return sorted((d, len(sets[i]), least[root(i)], d == least[root(i)]) for i, (d, _) in enumerate(texts))


def test_near_duplicates_equal_brute_force_on_copies_of_copies(spark):
    r = random.Random(9)
    vocabulary = ["".join(r.choice("abcdefgh") for _ in range(4)) for _ in range(400)]
    base = [r.choice(vocabulary) for _ in range(140)]
    texts, at = [], base
    for i in range(160):  # a chain of edits, edits of one base, and texts of their own
        if i % 3 == 0:
            at = [*at]
            at[r.randrange(len(at))] = r.choice(vocabulary)
            t = at
        elif i % 3 == 1:
            t = [*base]
            for _ in range(r.randrange(5)):
                t[r.randrange(len(t))] = r.choice(vocabulary)
        else:
            t = [r.choice(vocabulary) for _ in range(r.randrange(1, 60))]
        texts.append((1000 - i, " ".join(t)))
    texts += [(5000, texts[7][1].upper()), (5001, ""), (5002, " "), (5003, "a b"), (5004, "A  B"), (5005, "a b c")]
    got = near_dedup.op5_near_dedup(spark.createDataFrame(texts, SCHEMA))
    assert sorted(map(tuple, got.collect())) == jaccard_components(texts)


def test_register_estimate_is_close_and_corrected():
    r = np.random.default_rng(2)
    for size, share in ((400, 0.9), (2000, 0.8), (5000, 0.5)):
        common = r.integers(0, 2**64 - 1, int(size * share), dtype=np.uint64)
        a, b = (np.unique(np.concatenate([common, r.integers(0, 2**64 - 1, size - len(common), dtype=np.uint64)])) for _ in range(2))
        true = len(np.intersect1d(a, b)) / len(np.union1d(a, b))
        ra, rb = (near_dedup.registers(x, np.array([0, len(x)])) for x in (a, b))
        guess, used = near_dedup.estimate(ra, rb, np.array([len(a)]), np.array([len(b)]))
        assert used[0] == near_dedup.BUCKETS or size < 1000
        assert abs(guess[0] - true) < 5 * math.sqrt(true * (1 - true) / used[0])
    assert 0 < near_dedup.chance(np.array([1000.0]), np.array([1000.0]))[0] < 0.01


def test_lm_base_scores_equal_brute_force_and_the_model_beats_them(tables):
    docs = tables[0]
    rows = texts_of(docs)
    tokens = {i: [*t.encode().lower().split(), None] for i, t in rows}
    held = {i: zlib.crc32(str(i).encode()) % 7 == 2 for i in tokens}
    c = collections.Counter(x for i, t in tokens.items() if not held[i] for x in t)
    n, v = sum(c.values()), len(c)
    base = total = 0.0
    for r in lm_scoring.op8_lm_scoring(docs).collect():
        t = tokens[r["doc_id"]]
        want = sum(math.log10((c[x] + 1) / (n + v + 1)) for x in t)
        assert (r["held_out"], r["n_tokens"], r["n_known"], r["train_tokens"]) == (held[r["doc_id"]], len(t), sum(c[x] > 0 for x in t), n)
        assert abs(r["base_score"] - want) <= 1e-9 * abs(want) and r["score"] < 0
        if r["held_out"]:
            base, total = base + want, total + r["score"]
    assert total > base


def test_lm_probabilities_of_a_context_sum_to_one():
    r = np.random.default_rng(0)
    model = lm_scoring.Model(np.unique(r.integers(0, 1 << 63, 600, dtype=np.uint64)), np.arange(600, 0, -1))
    h = np.array([5, 7, 9], np.uint64)
    model.learn(np.tile(model.head[:20], 50), np.array([0, 1000]), [np.ones_like(model.by_class), np.ones_like(model.by_slot)])
    slots = lm_scoring.CLASSES * lm_scoring.SLOTS
    p = sum(10 ** model.log_prob(h, np.array([0, 3]), np.full(3, s))[2] for s in range(slots))
    assert abs(p - 1) < 1e-4


def test_lm_every_travelling_token_has_its_own_probability():
    r = np.random.default_rng(1)
    for n in (3, 255, 256, 257, 5000):
        counts = r.integers(1, 1000, n)
        model = lm_scoring.Model(np.unique(r.integers(0, 1 << 63, n, dtype=np.uint64)), counts, 50)
        h = np.append(model.head, np.uint64(7))
        leaf = model.leaves(h)
        assert leaf[-1] == n
        got = model.log_prob(h, np.array([0, len(h)]), model.slot[leaf], leaf)
        want = np.log10(np.append(counts + 1, 50) / (counts.sum() + n + 50))
        assert np.abs(got - want).max() < 1e-5  # untrained, a token's probability is its smoothed share
    assert abs((10**got).sum() - 1) < 1e-4


def test_lm_tells_rare_words_apart_by_their_context():
    head = np.arange(1, 2001, dtype=np.uint64) << np.uint64(40)
    model = lm_scoring.Model(head, np.arange(2000, 0, -1))
    left, right, alpha, beta = head[[0, 1, 1700, 1800]]  # the last two are far below the 255 most frequent
    h, bounds = np.tile(np.array([left, alpha, right, beta]), 50), np.arange(0, 201, 2)
    squares = [np.ones_like(model.by_class), np.ones_like(model.by_slot)]
    for _ in range(5):
        model.learn(h, bounds, squares)
    seen = np.array([left, alpha, right, beta, left, beta, right, alpha])
    leaf = model.leaves(seen)
    p = model.log_prob(seen, np.array([0, 2, 4, 6, 8]), model.slot[leaf], leaf)[1::2]
    assert p[:2].min() > p[2:].max() + 0.5


def test_lm_untrained_scores_equal_the_base(docs, monkeypatch):
    monkeypatch.setattr(lm_scoring, "train", lambda *_: None)
    full = lm_scoring.head_table
    for most in (1 << 18, 5):
        monkeypatch.setattr(lm_scoring, "head_table", lambda counts, most=most: full(counts, most))
        rows = lm_scoring.op8_lm_scoring(docs).collect()
        assert rows and all(abs(r["score"] - r["base_score"]) <= 1e-4 * abs(r["base_score"]) + 1e-4 for r in rows)


def test_lm_gradient_sums_equal_a_loop():
    r = np.random.default_rng(3)
    for n, size in ((1, 1), (50, 1000), (400, 30)):
        g, rows = r.normal(0, 1, (n, 16)).astype(np.float32), r.integers(0, size, n).astype(np.int32)
        used, times, total = lm_scoring.summed_lines(g, rows, size)
        want = np.zeros((size, 16))
        for line, row in zip(g, rows, strict=True):
            want[row] += line
        assert used.tolist() == sorted(set(rows.tolist())) and times.tolist() == [(rows == u).sum() for u in used]
        assert np.abs(total - want[used]).max() < 1e-5


def test_lm_head_is_searched_by_first_bits_or_whole():
    r = np.random.default_rng(4)
    spread, crowded = (np.unique(r.integers(0, top, 3000, dtype=np.uint64)) for top in (2**64 - 1, 1 << 20))
    for head, by_bits in ((spread, True), (crowded, False), (spread[:1], True)):
        model = lm_scoring.Model(head, np.arange(len(head), 0, -1))
        assert (model.starts() is not None) == by_bits
        h = np.concatenate([head, head + np.uint64(1), r.integers(0, 2**64 - 1, 3000, dtype=np.uint64), np.array([0, 2**64 - 1], np.uint64)])
        assert (model.find(h) == np.searchsorted(head, h)).all()
        place = {int(x): i for i, x in enumerate(head)}
        assert model.leaves(h).tolist() == [place.get(int(x), len(head)) for x in h]


def test_lm_softmax_needs_no_largest_value_but_bears_any():
    r = np.random.default_rng(5)
    model = lm_scoring.Model(np.arange(1, 4, dtype=np.uint64), np.ones(3, np.int64))
    n = lm_scoring.LINES + 7  # the second block is short
    rows, goal = [r.integers(0, 50, n) for _ in range(3)], r.integers(0, 16, n)
    fixed, node = r.normal(0, 3, (9, 16)).astype(np.float32), r.integers(0, 9, n)
    for weight in (1.0, 60.0, -60.0):  # the last two leave the range of float32 unless the line is moved
        table = (weight + r.normal(0, 1, (50, 16))).astype(np.float32)
        x = sum(table[k].astype(float) for k in rows) + fixed[node]
        x -= x.max(axis=1, keepdims=True)
        p = np.exp(x) / np.exp(x).sum(axis=1, keepdims=True)
        slopes = p.copy()
        slopes[np.arange(n), goal] -= 1
        assert np.abs(model.softmax(table, rows, fixed, node, goal) - slopes).max() < 1e-4
        assert np.abs(model.log_softmax(table, rows, fixed, node, goal) - np.log10(p[np.arange(n), goal])).max() < 1e-4


def test_lm_tables_grow_with_the_vocabulary():
    small, large = lm_scoring.table_bits(100), lm_scoring.table_bits(20000)
    assert small == (lm_scoring.CLASS_BITS, lm_scoring.SLOT_BITS) and 1 << large[0] >= 4 * 20000 and 1 << large[1] >= 8 * 20000


def test_lm_tail_join_is_exact_without_a_head(spark, docs, monkeypatch):
    whole = {repr(r["doc_id"]) + str(r["n_tokens"]): (r["n_known"], r["base_score"]) for r in lm_scoring.op8_lm_scoring(docs).collect()}
    monkeypatch.setattr(lm_scoring, "head_table", lambda counts, most=0: (np.zeros(0, np.uint64), np.zeros(0, np.int64)))
    for r in lm_scoring.op8_lm_scoring(docs).collect():
        known, base = whole[repr(r["doc_id"]) + str(r["n_tokens"])]
        assert r["n_known"] == known and abs(r["base_score"] - base) < 1e-9
    monkeypatch.undo()
    assert lm_scoring.op8_lm_scoring(docs.where("false")).isEmpty()


def test_gradients_are_the_loss_slopes():
    net = toxicity.Network(3)
    r = np.random.default_rng(4)
    inputs = r.normal(0, 1, (9, toxicity.DIM)).astype(np.float32)
    index = r.integers(0, 9, (5, 6))
    mask = np.arange(6)[None, :] < np.array([6, 6, 3, 1, 6])[:, None]
    y = np.array([1, 0, 1, 0, 1], np.float32)

    def loss():
        p = toxicity.sigmoid(net.forward(inputs, index, mask).astype(np.float64))
        return -(y * np.log(p) + (1 - y) * np.log(1 - p)).mean()

    g, d_inputs, _ = net.gradients(inputs, index, mask, y, np.ones(5, np.float32))
    for name, at in (("Wf", (2, 5)), ("Ub", (1, 20)), ("Uf", (3, 2)), ("bb", (17,)), ("v", (4,)), ("o", (9,)), ("c", (0,))):
        old = net.p[name][at]
        net.p[name][at] = old + 1e-2
        up = loss()
        net.p[name][at] = old - 1e-2
        down = loss()
        net.p[name][at] = old
        assert abs((up - down) / 2e-2 - g[name][at]) < 2e-3, name
    inputs[4, 3] += 1e-2
    up = loss()
    inputs[4, 3] -= 2e-2
    assert abs((up - loss()) / 2e-2 - d_inputs[4, 3]) < 2e-3


def test_windows_overlap_and_cover_every_word():
    n = np.array([0, 1, 31, 32, 33, 200])
    text, start = toxicity.window_starts(n)
    for i, k in enumerate(n):
        covered = set()
        for s in start[text == i]:
            covered |= set(range(s, min(s + toxicity.WINDOW, k)))
        assert covered == set(range(k))
    assert max(np.diff(start[text == 5])) < toxicity.WINDOW


def test_toxicity_on_planted_words(spark):
    r = random.Random(8)
    clean = ["".join(r.choice(["ba", "ke", "lo", "mi", "nu", "ra"]) for _ in range(r.randrange(1, 4))) for _ in range(300)]
    bad = ["zorgle", "zorgler", "zorgly"]
    rows, labels = [], []
    for i in range(600):
        words = [r.choice(clean) for _ in range(r.randrange(5, 120))]
        if i % 4 == 0:
            words[r.randrange(len(words))] = r.choice(bad)
        rows.append((i, " ".join(words)))
        labels.append((i, int(i % 4 == 0)))
    docs = spark.createDataFrame([*rows, (9001, None), (9002, ""), (9003, "..."), (None, "zorgle")], SCHEMA)
    got = {r["doc_id"]: r for r in toxicity.op3_toxicity(docs, spark.createDataFrame(labels, "doc_id long, toxic int")).collect()}
    held = [i for i, _ in rows if got[i]["held_out"]]
    assert held and all((zlib.crc32(str(i).encode()) % 4 == 2) == got[i]["held_out"] for i, _ in rows)
    right = sum(got[i]["predicted"] == labels[i][1] for i in held)
    assert right >= 0.95 * len(held)
    assert all(got[i]["score"] == 0.0 for i in (9001, 9002, 9003)) and 0 <= got[None]["score"] <= 1
    none = toxicity.op3_toxicity(docs, spark.createDataFrame([(1, 0)], "doc_id long, toxic int"))
    assert none.where("score > 0").isEmpty()
    assert toxicity.op3_toxicity(docs.where("false"), spark.createDataFrame(labels, "doc_id long, toxic int")).isEmpty()


def test_quality_grades_order_the_held_out_texts(tables):
    docs, labels = tables
    got = quality_grade.op7_quality_grade(docs, labels)
    assert got.columns == ["doc_id", "held_out", "expected_grade", "tail_probability", "kept"]
    r = got.where("held_out").join(labels, "doc_id").groupBy("quality").agg(F.avg("expected_grade").alias("g"), F.avg(F.col("kept").cast("int")).alias("k")).collect()
    by = {x["quality"]: x for x in r}
    assert by[1]["k"] >= 0.95 and (0 not in by or by[0]["g"] < by[1]["g"])
    assert got.where("expected_grade < 0 OR expected_grade > 2 OR tail_probability < 0 OR tail_probability > 1.000001").isEmpty()
    assert quality_grade.op7_quality_grade(docs.where("false"), labels).isEmpty()


def test_quality_edge_texts(docs, tables):
    got = quality_grade.op7_quality_grade(docs, tables[1])
    assert got.count() == docs.count() and got.where("expected_grade IS NULL OR isnan(expected_grade)").isEmpty()


def test_thresholds_rise_and_probabilities_sum_to_one():
    r = np.random.default_rng(1)
    grade = r.integers(0, 4, 300)
    rows, owner = np.repeat(grade, 1) + 10, np.arange(300)
    m = quality_grade.train(rows, np.ones(300), owner, grade, 4)
    assert (np.diff(m.thresholds) > 0).all()
    p = m.probabilities(np.linspace(-5, 5, 7))
    assert np.allclose(p.sum(axis=1), 1)
    s = m.weights[[10, 11, 12, 13]]
    assert (np.diff(s) > 0).all()
