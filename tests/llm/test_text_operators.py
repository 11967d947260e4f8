"""Brute-force versions, exact round trips and odd rows for the operators on texts."""

import collections
import hashlib
import math
import random
import re
import struct
import zlib

import numpy as np
import pytest
import xxhash
from pyspark.sql import functions as F

from simjoin.llm import decontamination as dec
from simjoin.llm import language_model as lm
from simjoin.llm import licences, quality, sharding, simhash, toxicity
from simjoin.llm import sentencepiece_codec as spc

LONG = "lorem ipsum dolor sit amet " * 20_000
#: Null, empty, blank, repeated, tied and very long rows, and extra columns whose names the operators use themselves.
ODD = [(1, None), (2, ""), (3, " \n\t "), (4, "One two three four five."), (4, "One two three four five."), (5, "one TWO three four five."), (None, "no id here at all"), (6, LONG), (7, "é ß 漢字 😀 naïve"), (8, "x")]


@pytest.fixture(scope="module")
def odd(spark):
    rows = [(i, t, "en", "s", 0, 9, 0.5, "z") for i, t in ODD]
    return spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars long, n_words long, score double, fp string")


def words10(text):
    return re.findall(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+", "".join(chr(ord(c) + 32) if "A" <= c <= "Z" else c for c in text or ""))


def brute_windows(text, items, size):
    w = words10(text)
    hit, found = set(), set()
    for item, t in items:
        u = words10(t)
        k = min(size, len(u))
        for i in range(len(u) - k + 1) if u else ():
            for j in range(len(w) - k + 1):
                if w[j : j + k] == u[i : i + k]:
                    hit |= set(range(j, j + k))
                    found.add(str(item))
    return len(w), len(hit), sorted(found)


@pytest.mark.parametrize("most", [1, 16 << 20])
def test_decontamination_equals_brute_force(spark, odd, monkeypatch, most):
    monkeypatch.setattr(dec, "AUTOMATON_BYTES", most)  # one automaton for each item, or one for all
    r = random.Random(3)
    vocab = ["a", "bb", "ccc", "été", "x9", "the", "longerword"]
    text = lambda n: " ".join(r.choice(vocab) for _ in range(n))
    items = [(10, "The a bb"), (2, text(14)), (3, None), (4, ""), (5, "?!"), (6, "x9"), (7, "Two-three, FOUR"), (7, "été the")]
    docs = [(100 + i, text(r.randrange(40)) + ("; " + items[1][1].upper() + "!" if i % 5 == 0 else "")) for i in range(40)]
    frame = odd.select("doc_id", "text").union(spark.createDataFrame(docs, "doc_id long, text string"))
    found = dec.find_windows(frame, spark.createDataFrame(items, "item_id long, text string"), 10)
    got = [(x.n_words, x.n, x.hit_items, x.text) for x in found.withColumn("n", dec.words_hit()).collect()]
    assert len(got) == len(ODD) + len(docs)
    for n, hit, found_items, t in got:
        if t != LONG:
            assert (n, hit, found_items) == brute_windows(t, items, 10)
    assert dec.find_windows(frame, spark.createDataFrame([], "item_id long, text string")).filter("size(hit_items) > 0").count() == 0
    assert dec.find_windows(odd, spark.createDataFrame(items, "item_id long, text string")).columns == [c for c in odd.columns if c != "n_words"] + ["n_words", "hit_ranges", "hit_items"]


def test_piece_codec_equals_the_library(spark, odd):
    from simjoin import _tokenizer_assets
    import sentencepiece

    sp = sentencepiece.SentencePieceProcessor(model_file=_tokenizer_assets.path("piece_bpe_32k.model"))
    codec = spc.PieceCodec(spc.default_model(), cache=300)
    r = random.Random(1)
    texts = ["".join(r.choice("ab  \n\t▁é漢😀 x<s>\0thereing") for _ in range(r.randrange(25))) for _ in range(1500)]
    texts += [t for _, t in ODD if t] + ["aaaa" * 50, "▁" * 9, "x" * 500]
    for at in range(0, len(texts), 100):
        for t, mine in zip(texts[at : at + 100], codec.encode_many(texts[at : at + 100]), strict=True):
            ids = sp.encode(t, add_bos=True, add_eos=True)
            assert mine == struct.pack(f"<{len(ids)}I", *ids) and codec.decode(mine).decode() == sp.decode(ids)
    parts = list({"▁" + p for t in texts for p in codec.split(t) if len(p) < 60})
    assert codec.merge_many(parts) == [codec.merge(p) for p in parts]
    # bytes in no character
    assert codec.decode(struct.pack("<4I", 1, codec.bytes_at[0xC3], codec.bytes_at[0x41], 2)).decode() == sp.decode([1, codec.bytes_at[0xC3], codec.bytes_at[0x41], 2])
    coded = spc.encode_texts(odd, spc.default_model()).collect()
    assert len(coded) == len(ODD)
    assert all(x.decoded == (next(t for i, t in ODD if i == x.doc_id) or "") for x in coded)
    assert spc.encode_texts(odd.limit(0), spc.default_model()).count() == 0


def brute_fingerprint(text, width=4):
    w = re.findall(r"[^\x20\x09-\x0D]+", "".join(chr(ord(c) + 32) if "A" <= c <= "Z" else c for c in text or ""))
    h = [xxhash.xxh64_intdigest(" ".join(w[i : i + width]).encode(), 42) for i in range(max(1, len(w) - width + 1))] if w else []
    return sum(1 << b for b in range(64) if 2 * sum(x >> b & 1 for x in h) > len(h))


def test_fingerprints_and_components(spark, odd):
    got = simhash.near_duplicates(odd).collect()
    assert len(got) == len(ODD)
    for r in got:
        texts = {t for i, t in ODD if i == r.doc_id}
        assert any(brute_fingerprint(t) == r.fp % (1 << 64) for t in texts)
    assert {r.component_id for r in got if r.doc_id in (1, 2, 3)} == {1} and {r.component_id for r in got if r.doc_id in (4, 5)} == {4}
    assert simhash.near_duplicates(odd.limit(0)).count() == 0
    assert [x.h for x in odd.filter("text is not null").select(F.xxhash64("text").alias("h")).collect()] == [np.int64(np.uint64(xxhash.xxh64_intdigest(t.encode(), 42)).view(np.int64)) for _, t in ODD if t is not None]


@pytest.mark.parametrize("distance,bits,limit", [(4, 64, 10**6), (4, 64, 20), (1, 24, 10**6), (1, 24, 15), (2, 40, 10)])
def test_trie_joins_equal_brute_force(spark, distance, bits, limit):
    rng = np.random.default_rng(distance * 100 + limit % 97)
    base = rng.integers(0, 1 << 62, 60, dtype=np.uint64) << np.uint64(2)
    flips = [b ^ np.uint64(sum(1 << int(x) for x in rng.choice(64, k, replace=False))) for b in base for k in (1, 2, 3, 4, 5, 6)]
    values = np.unique((np.concatenate([base, np.array(flips, np.uint64)]) >> np.uint64(64 - bits)) << np.uint64(64 - bits))
    truth = {(i, j) for i in range(len(values)) for j in np.flatnonzero(np.bitwise_count(values[i + 1 :] ^ values[i]) <= distance) + i + 1}
    fps = spark.createDataFrame([(0, int(v), i) for i, v in enumerate(values.view(np.int64))], "section int, fp long, id long")
    every = {tuple(sorted(p)) for p in simhash.fingerprint_links(fps, distance, bits, forest=False, most_in_group=limit).collect()}
    assert every == {(int(a), int(b)) for a, b in truth}
    forest = {tuple(sorted(p)) for p in simhash.fingerprint_links(fps, distance, bits, most_in_group=limit).collect()}
    assert forest <= every

    def classes(pairs):
        up = list(range(len(values)))

        def root(i):
            while up[i] != i:
                i = up[i]
            return i

        for a, b in pairs:
            a, b = root(int(a)), root(int(b))
            up[max(a, b)] = min(a, b)
        return [root(i) for i in range(len(values))]

    assert classes(forest) == classes(truth)


def test_one_document_of_each_class_stays(spark, odd):
    r = random.Random(2)
    base = [[f"w{r.randrange(5000)}" for _ in range(120)] for _ in range(30)]
    docs = []
    for k, words in enumerate(base):
        docs.append((1000 + 10 * k, " ".join(words)))
        near = words[:]
        near[60] = "changed"
        docs.append((1001 + 10 * k, " ".join(near)))
        far = [w if i % 3 else f"z{r.randrange(9999)}" for i, w in enumerate(words)]
        docs.append((1002 + 10 * k, " ".join(far)))
    frame = odd.unionByName(spark.createDataFrame(docs, "doc_id long, text string"), allowMissingColumns=True)
    kept = simhash.keep_one_of_each(frame)
    assert kept.columns == frame.columns
    ids = sorted(x.doc_id if x.doc_id is not None else -1 for x in kept.collect())
    assert ids == [-1, 1, 4, 6, 7, 8] + sorted(x for k in range(30) for x in (1000 + 10 * k, 1002 + 10 * k))
    assert simhash.keep_one_of_each(frame.limit(0)).count() == 0


def test_a_hub_joins_its_copies(spark):
    r = random.Random(6)
    word = lambda: "".join(r.choice("abcdefghij") for _ in range(9))
    hub = [word() for _ in range(100)]
    places = [(p, q) for p in range(4, 96) for q in range(p + 5, 96)]
    docs = [(0, " ".join(hub))]
    for i, places in enumerate(r.sample(places, 2000)):  # copies are alike to the hub, at 86 of 106 shingles, and not to each other
        docs.append((1 + i, " ".join(word() if k in places else w for k, w in enumerate(hub))))
    kept = simhash.keep_one_of_each(spark.createDataFrame(docs, "doc_id long, text string").repartition(4))
    assert [x.doc_id for x in kept.select("doc_id").collect()] == [0]


def test_members_of_groups_equal_brute_force(spark):
    r = random.Random(8)
    rows = [(k, r.choice([r.getrandbits(4), r.getrandbits(12)]) << 52, i) for k in range(2) for i in range(300)]
    rows = [(k, fp - (1 << 64) if fp >> 63 else fp, i) for k, fp, i in rows]
    want = {(a, b) for k, x, a in rows for m, y, b in rows if k == m and a < b and ((x ^ y) & (2**64 - 1)).bit_count() <= 1}
    frame = spark.createDataFrame(rows, "section int, fp long, id long")
    for limit in (20, 10**6):
        got = simhash.fingerprint_links(frame, 1, 12, forest=False, most_in_group=limit, members=8).collect()
        paired = {tuple(sorted((x.a, x.b))) for x in got if not x.large}
        up = list(range(300))

        def root(i):
            while up[i] != i:
                i = up[i]
            return i

        for x in got:
            assert tuple(sorted((x.a, x.b))) in want
            if x.large:
                up[root(x.a)] = root(x.b)
        assert paired and any(x.large for x in got) and all(p in paired or root(p[0]) == root(p[1]) for p in want)


def test_grid_cells_equal_brute_force(spark):
    r = random.Random(9)
    sets = [sorted({r.randrange(12) + 20 * (i % 2) for _ in range(r.randrange(1, 10))}) for i in range(150)]
    alike = lambda x, y: len({*x} & {*y}) >= 0.8 * len({*x} | {*y})
    up = list(range(150))

    def root(i):
        while up[i] != i:
            i = up[i]
        return i

    for a in range(150):
        for b in range(a):
            if alike(sets[a], sets[b]):
                up[max(root(a), root(b))] = min(root(a), root(b))
    want = {i: root(i) for i in range(150)}
    known = [(i, want[i]) for i in range(0, 150, 3) if i != want[i]]  # some of the links are known, the others are to be found
    known = known + [(b, b) for b in {b for _, b in known}]
    large = spark.createDataFrame([(0, i) for i in range(1, 150)], "a long, b long")
    frame = spark.createDataFrame(list(enumerate(sets)), "digest long, shingles array<long>")
    links = simhash.grid_links(large, spark.createDataFrame(known, "digest long, component long"), frame, 0.8, cell=8).collect()
    up = list(range(150))
    for a, b in [*known, *((x.a, x.b) for x in links)]:
        up[max(root(a), root(b))] = min(root(a), root(b))
    assert {i: root(i) for i in range(150)} == want


def test_language_model_equals_brute_force(spark, odd, monkeypatch):
    r = random.Random(4)
    follows = {"the": ["cat", "dog"], "cat": ["sat"], "dog": ["ran", "sat"], "sat": ["on"], "on": ["the"], "ran": ["to"], "to": ["the"]}

    def walk(n):  # words that depend on the one before, now and then a rare one
        w, out = "the", []
        for _ in range(n):
            out.append(w if r.random() > 0.05 else f"w{r.randrange(60)}")
            w = r.choice(follows[w])
        return " ".join(out)

    docs = [(i, walk(r.randrange(1, 60))) for i in range(10, 120)]
    frame = odd.select("doc_id", "text", "score", "n_words").union(spark.createDataFrame([(*d, 0.0, 1) for d in docs], "doc_id long, text string, score double, n_words long"))
    got = lm.score_texts(frame, block_bytes=2000).collect()
    every = [(i, t) for i, t in ODD] + docs
    fold = lambda i: 0 if i is None else zlib.crc32(str(i).encode()) % 7
    tokens = lambda t: [*(t or "").encode().lower().split(), b""]
    c = collections.Counter(w for i, t in every if fold(i) != 2 for w in tokens(t))
    n, v = sum(c.values()), len(c)
    key = lambda x: (x[0] is None, x[0] or 0, x[1])
    want = sorted(((i, len(tokens(t)), sum(c[w] > 0 for w in tokens(t)), sum(math.log10((c[w] + 1) / (n + v + 1)) for w in tokens(t)), fold(i) == 2) for i, t in every), key=key)
    for x, (i, size, known, base, held) in zip(sorted(got, key=lambda r: key((r.doc_id, r.n_tokens))), want, strict=True):
        assert (x.doc_id, x.n_tokens, x.n_known, x.train_tokens, x.held_out) == (i, size, known, n, held)
        assert x.base_score == pytest.approx(base, rel=1e-9) and x.score < 0
    held = [x for x in got if x.held_out and x.doc_id >= 10]
    assert sum(x.score for x in held) > sum(x.base_score for x in held)  # likelier than add-one smoothing
    want = {(i, len(tokens(t))): s for (i, t), s in zip(every, brute_interpolation(every, fold, tokens, 3), strict=True)}
    assert all(want[x.doc_id, x.n_tokens] == pytest.approx(x.score, rel=2e-3) for x in got)
    # blocks, owners and slices change nothing
    monkeypatch.setattr(lm, "TASK_GRAMS", 300)
    monkeypatch.setattr(lm, "MOST_OWNERS", 5)
    monkeypatch.setattr(lm, "IN_MEMORY", 1000)
    for size in (1 << 20, 700):
        other = {(x.doc_id, x.n_tokens): x.score for x in lm.score_texts(frame, block_bytes=size).collect()}
        assert all(other[x.doc_id, x.n_tokens] == pytest.approx(x.score, rel=1e-9) for x in got)
    two = {(i, len(tokens(t))): s for (i, t), s in zip(every, brute_interpolation(every, fold, tokens, 2), strict=True)}
    assert all(two[x.doc_id, x.n_tokens] == pytest.approx(x.score, rel=2e-3) for x in lm.score_texts(frame, order=2).collect())
    assert lm.score_texts(frame, order=1).count() == len(every)
    assert lm.score_texts(frame.limit(0)).count() == 0


def brute_interpolation(docs, fold, tokens, order):
    """log10 probability of every text, with counts in dictionaries and exact ratios in expectation-maximisation."""

    def counts(rows):
        c, texts = collections.Counter(), 0
        for t in rows:
            w = [None] * (order - 1) + tokens(t)
            texts += 1
            for j in range(order - 1, len(w)):
                for k in range(1, order + 1):
                    c[k, tuple(w[j - k + 1 : j + 1])] += 1
        return c, sum(n for (k, _), n in c.items() if k == 1), texts

    def likely(model, w, j, k):
        c, total, texts = model
        context = tuple(w[j - k + 1 : j])
        n = total if k == 1 else texts if context[-1] is None else c[k - 1, context]
        return (c[k, tuple(w[j - k + 1 : j + 1])] / n, n) if n else (0.0, 0)

    def mixed(model, w, j, weights):
        p = 1 / (vocabulary + 1)
        for k, own in enumerate(weights, 1):
            q, n = likely(model, w, j, k)
            if n:
                x = own[n.bit_length() - 1]
                p = x * q + (1 - x) * p
        return p

    every = counts([t for i, t in docs if fold(i) != 2])
    kept = counts([t for i, t in docs if fold(i) not in (2, 3)])
    vocabulary = sum(1 for k, _ in every[0] if k == 1)
    weights = []
    for k in range(1, order + 1):
        by = collections.defaultdict(list)
        for i, t in docs:
            if fold(i) == 3:
                w = [None] * (order - 1) + tokens(t)
                for j in range(order - 1, len(w)):
                    q, n = likely(kept, w, j, k)
                    if n:
                        by[n.bit_length() - 1].append(q / mixed(kept, w, j, weights))
        own = {}
        for b, ratios in by.items():
            x = 0.5
            for _ in range(60):
                x = (sum(x * r / (x * r + 1 - x) for r in ratios) + 0.5) / (len(ratios) + 1)
            own[b] = x
        weights.append([own[min(own, key=lambda z: (abs(z - b), z))] if own else 0.5 for b in range(64)])
    out = []
    for _, t in docs:
        w = [None] * (order - 1) + tokens(t)
        out.append(sum(math.log10(mixed(every, w, j, weights)) for j in range(order - 1, len(w))))
    return out


def test_interpolated_likelihoods_sum_to_one():
    sizes, order = np.array([5, 4]), 3
    words = np.array([0, 1, 2, 1, 3, 2, 2, 0, 3])
    grams = lm.Grams.of(np.array([5, 6, 7, 8], np.uint64), words, sizes, order)
    counts = [np.bincount(a, minlength=len(h)) for a, h in zip(grams.at, grams.hashes, strict=True)]
    likely, context = lm._estimates(grams, counts, 9, 2)
    assert context[1, 0] == context[2, 0] == 2 and (context > 0).all()  # texts that begin
    after_two = np.flatnonzero(np.concatenate([[False], words[:-1] == 2]) & ~grams.first)
    assert {int(context[1, i]) for i in after_two} == {3}
    assert sum(likely[1, i] for i in {int(grams.at[1][i]): i for i in after_two}.values()) == pytest.approx(1)
    weights = lm.learn_weights([(1, 8.0, 50), (1, 0.0, 10), (4, 0.5, 20)])
    assert 0.5 < weights[1] < 1 and weights[0] == weights[1] == weights[2] and 0 < weights[4] < 0.1 and weights[60] == weights[4]


def test_quality_learns_tables_and_pairs(spark, odd):
    rng = np.random.default_rng(0)
    x = rng.random((3000, 4))
    y = ((x[:, 0] > 0.5) ^ (x[:, 1] > 0.5)).astype(int)
    model = quality.fit_additive(x[:2000], y[:2000], rounds=60)
    right = lambda m: ((m.score(x[2000:]) >= 0.5) == y[2000:]).mean()
    assert right(model) > 0.9 and right(quality.fit_additive(x[:2000], y[:2000], rounds=60, n_pairs=0)) < 0.6  # single tables cannot hold an interaction
    assert quality.fit_additive(np.zeros((0, 4)), np.zeros(0)).score(x[:2]).tolist() == [0.5, 0.5]
    assert quality.fit_additive(x[:50], np.ones(50)).score(x[:1])[0] > 0.9
    good = [(100 + i, f"Plain words number {i} make a calm sentence, and then {i} more.") for i in range(150)]
    bad = [(300 + i, "BUY!! NOW!! $$$ %%% " * (3 + i % 5)) for i in range(150)]
    docs = spark.createDataFrame(good + bad, "doc_id long, text string")
    labels = spark.createDataFrame([(i, int(i < 300)) for i, _ in good + bad] + [(None, 1), (101, None)], "doc_id long, quality int")
    model = quality.train_quality(docs, labels)
    scored = quality.with_quality(docs, model).collect()
    assert all((r.score >= 0.5) == (r.doc_id < 300) for r in scored)
    out = quality.with_quality(odd, model)
    assert out.columns == [c for c in odd.columns if c != "score"] + ["score"] and out.filter("score between 0 and 1").count() == len(ODD)
    assert quality.train_quality(docs.limit(0), labels).score(np.zeros((1, len(quality.FEATURES))))[0] == 0.5


def test_toxicity_and_counterfactual_pairs(spark, odd):
    r = random.Random(0)
    filler = ["the", "people", "walked", "home", "quietly", "today", "again"]
    say = lambda *w: " ".join([*w, *[r.choice(filler) for _ in range(8)]]) + "."
    # in these labels one group is mostly insulted: a plain model would hold its name against a text
    toxic = [say("idiot", "women" if i % 10 < 9 else "men") for i in range(200)]
    clean = [say("women" if i % 10 == 0 else "men") for i in range(200)]
    docs = spark.createDataFrame(list(enumerate(toxic + clean)), "doc_id long, text string")
    labels = spark.createDataFrame([(i, int(i < 200)) for i in range(400)], "doc_id long, toxic int")
    model = toxicity.train_toxicity(docs, labels)
    assert model.score("what an idiot") >= 0.3 > model.score("the women walked home quietly")
    sample = toxicity.labelled_sample(docs, labels, "toxic", 4, 2, 1000)
    keys = toxicity.choose_features(sample)
    rows = toxicity.training_rows(sample, keys)
    assert any(s for _, _, s in rows)
    plain = toxicity.fit_toxicity(rows, keys, pairing=0.0)
    gap = lambda m: abs(m.score("the women walked home") - m.score("the men walked home"))
    assert gap(model) < 0.2 * gap(plain)
    out = toxicity.with_toxicity(odd, model)
    assert out.columns == [c for c in odd.columns if c != "score"] + ["score"] and out.filter("score between 0 and 1").count() == len(ODD)
    assert toxicity.train_toxicity(docs.limit(0), labels).score("anything") == 0.5


def test_licences_and_inheritance(spark):
    mit, gpl = "Released under the MIT License.", "This work is licensed under the GNU General Public License, version 3."
    files = [
        ("a/LICENSE", mit), ("a/x.txt", "plain text"), ("a/b/y.txt", "more text\nLicensed under the Apache License, Version 2.0.\nbody " * 3), ("a/b/c/z.txt", None),
        ("a/b/c/LICENSE", gpl), ("a/b/c/d/w.txt", ""), ("other/v.txt", LONG), (None, "no path"), ("top.txt", "text"), ("a/x.txt", "plain text"),
    ]
    frame = spark.createDataFrame([(*f, "?") for f in files], "path string, text string, licence string")
    got = sorted(((r.path or "", r.licence, r.licence_from) for r in licences.scan_licences(frame).collect()), key=str)
    assert got == sorted([
        ("a/LICENSE", "MIT", "own"), ("a/x.txt", "MIT", "a"), ("a/x.txt", "MIT", "a"), ("a/b/y.txt", "Apache-2.0", "own"), ("a/b/c/z.txt", "GPL-3.0", "a/b/c"),
        ("a/b/c/LICENSE", "GPL-3.0", "own"), ("a/b/c/d/w.txt", "GPL-3.0", "a/b/c"), ("other/v.txt", None, None), ("", None, None), ("top.txt", None, None),
    ], key=str)
    root = spark.createDataFrame([("LICENSE", mit), ("d/e.txt", "text")], "path string, text string")
    assert {(r.path, r.licence_from) for r in licences.scan_licences(root).collect()} == {("LICENSE", "own"), ("d/e.txt", "/")}
    assert licences.scan_licences(root.limit(0)).count() == 0


def test_whole_licence_texts_rule_their_directories(spark):
    r = random.Random(5)
    mit = licences.TEXTS["MIT"][0].replace("(c)", "(c) 2019 Jane Q. Example and contributors")
    long = {name: licences.TEXTS[name][0] for name in ("Apache-2.0", "GPL-3.0", "LGPL-2.1", "MPL-2.0", "CC0-1.0")}
    prose = lambda: " ".join(r.choice("the of a work which person software calm river notes music stone under any".split()) for _ in range(600))
    files = [("mit/LICENSE", mit), ("mit/src/x.c", "int x;"), ("bsd/COPYING", licences.TEXTS["BSD-3-Clause"][0]), ("bsd/y.c", "int y;"), ("own/z.txt", prose())]
    files += [(f"{name}/LICENSE", "Project Q\n" + text) for name, text in long.items()] + [(f"{name}/a/b.c", "int b;") for name in long]
    files += [(f"prose/{i}.txt", prose()) for i in range(20)]
    frame = spark.createDataFrame(files, "path string, text string")
    got = {x.path: (x.licence, x.licence_from, x.licence_file) for x in licences.scan_licences(frame).collect()}
    want = {"mit/LICENSE": ("MIT", "own", True), "mit/src/x.c": ("MIT", "mit", False), "bsd/COPYING": ("BSD-3-Clause", "own", True), "bsd/y.c": ("BSD-3-Clause", "bsd", False)}
    for name in long:
        want |= {f"{name}/LICENSE": (name, "own", True), f"{name}/a/b.c": (name, name, False)}
    assert all(len(t.split()) > 400 for t in long.values())
    assert got == {p: want.get(p, (None, None, False)) for p, _ in files}
    given = {x.path: x.licence for x in licences.scan_licences(frame, {"Mine": [long["Apache-2.0"]]}).collect()}  # a whole text among the notices
    assert given["Apache-2.0/LICENSE"] == given["Apache-2.0/a/b.c"] == "Mine" and given["own/z.txt"] is None


def test_wrapped_notices_in_comments(spark):
    body = ["int main(void) { return 0; }"] * 4
    wrapped = [
        "/* Copyright 2020 someone", " * This program is free software: you can redistribute it", " * and/or modify it under the terms of", " * the GNU General Public License as published by", " * the Free Software Foundation. */",
    ]
    apache = ["# Licensed under the Apache License, Version 2.0", '# (the "License"); you may not use this', "# file except in compliance with the License."]
    files = [("a.c", "\n".join(wrapped + body)), ("b.py", "\n".join(["#!/bin/python", *apache, *body])), ("c.txt", "the the the\n" * 3000), ("d.c", "\n".join(body))]
    files += [(f"p{i}.txt", f"plain words of text {i}\n" * 5) for i in range(30)]
    got = {r.path: r for r in licences.scan_licences(spark.createDataFrame(files, "path string, text string")).collect()}
    assert got["a.c"].licence == "GPL-3.0" and got["b.py"].licence == "Apache-2.0" and got["b.py"].own_score > 0.9 and not got["a.c"].licence_file
    assert all(got[p].licence is None for p, _ in files if p not in ("a.c", "b.py"))
    vectors = licences.NoticeVectors.of(licences.NOTICES, 1000, {})
    lines = [x.encode().translate(licences.FOLD).split() for x in wrapped]
    assert vectors.best_stretch(lines, 0.6)[0] > max(b[0] for x in lines if (b := vectors.best(x, 0.1)))


def test_licence_cosine_equals_brute_force():
    frequency = {b"licensed": 5, b"under": 40, b"the": 900, b"license": 9}
    v = licences.NoticeVectors.of(licences.NOTICES, 1000, frequency)
    for line in ("Licensed under the Apache License, Version 2.0.", "licensed under the blue moon", "Released under MIT License today", "the the the"):
        terms = licences.terms_of(line)
        bag = collections.Counter(terms)
        weight = lambda t: v.idf.get(t, v.rare)
        norm = math.sqrt(sum((n * weight(t)) ** 2 for t, n in bag.items()))
        scores = [(sum(x * bag[t] * weight(t) for t, x in vec.items()) / norm, name) for name, vec in v.notices]
        best = max(s for s, _ in scores)
        found = v.best(terms, 0.3)
        assert (found is None) == (best < 0.3) and (found is None or found[0] == pytest.approx(best))


def test_shards_are_one_permutation(spark, odd, tmp_path):
    table = sharding.shuffle_into_shards(odd, str(tmp_path / "a"), n_shards=3, n_buckets=4)
    got = table.collect()
    assert len(got) == len(ODD) and table.columns == [*odd.columns, "shard", "slot"]
    by = collections.defaultdict(list)
    for r in got:
        by[r.shard].append(r.slot)
    assert sorted(map(len, by.values())) == [3, 3, 4] and all(sorted(s) == list(range(len(s))) for s in by.values())
    again = sharding.shuffle_into_shards(odd.repartition(3), str(tmp_path / "b"), n_shards=3, n_buckets=4).collect()
    place = lambda rows: sorted((str(r.doc_id), r.text or "", r.shard, r.slot) for r in rows if r.doc_id != 4)
    assert place(got) == place(again)
    assert sharding.shuffle_into_shards(odd.limit(0), str(tmp_path / "c"), n_shards=3).count() == 0
    assert sorted(sharding.fisher_yates(50, [1, 2]).tolist()) == list(range(50))
    firsts = collections.Counter(int(sharding.fisher_yates(4, [7, s])[0]) for s in range(4000))
    assert max(firsts.values()) - min(firsts.values()) < 200


def test_sha_of_decontamination_items_is_of_sorted_strings():
    assert sorted(["10", "9", "2"]) == ["10", "2", "9"] and hashlib.sha256(b"10,2,9").hexdigest()
