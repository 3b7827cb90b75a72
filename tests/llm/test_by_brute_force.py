"""Models and fingerprints against brute force on small fixtures."""

import math
import random
from collections import Counter

import numpy as np
import pytest
import xxhash

pytest.importorskip("cooccur.llm.toxicity")
from cooccur.llm import cws, langid, lm, toxicity  # noqa: E402
from cooccur.llm.common import lowest_hashes  # noqa: E402


def kneser_ney(words, classes):
    """Probability of each character of each word under each class, level by level, from plain counts."""
    d, n = toxicity.DISCOUNT, toxicity.ORDER
    lines = {w: "\x01" * (n - 1) + w + " " for w in words}
    both = Counter()
    for c in classes:
        both.update(c)

    def grams(k):
        """k-grams of all places with the counts of both classes."""
        found = Counter()
        for w in words:
            for at in range(n - 1, len(lines[w])):
                found[lines[w][at - k + 1 : at + 1]] += both[w]
        return found

    def shared(text, k):
        """Of the last character given the k - 1 before it: distinct longer grams count below the longest order."""
        if not k:
            return 1e-4
        counts = grams(n) if k == n else Counter(g[1:] for g in grams(k + 1))
        # contexts at the start of a word are told apart from others by the padding, as the padding is in the gram
        same = {g: c for g, c in counts.items() if g[:-1] == text[-k:-1]}
        total = sum(same.values())
        return max(same.get(text[-k:], 0) - d, 0) / total + d * len(same) / total * shared(text, k - 1)

    def level(counts, context, char, prior, below):
        same = {g: c for g, c in counts.items() if g[0] == context and c > 0}
        total = sum(same.values())
        return (max(same.get((context, char), 0) - d, 0) + (d * len(same) + prior) * below) / (total + prior)

    out = []
    for c in classes:
        places, prefixes = Counter(), Counter()
        for w in words:
            for at in range(n - 1, len(lines[w])):
                places[lines[w][at - n + 1 : at], lines[w][at]] += c[w]
                prefixes[lines[w][:at], lines[w][at]] += c[w]
        out.append({w: sum(math.log(level(prefixes, lines[w][:at], lines[w][at], toxicity.PRIOR, level(places, lines[w][at - n + 1 : at], lines[w][at], toxicity.PLACE_PRIOR, shared(lines[w][: at + 1], n)))) for at in range(n - 1, len(lines[w]))) for w in words})
    return out


def test_kneser_ney_ratios():
    toxic, ordinary = Counter({"bad": 5, "badly": 2, "cat": 1, "adb": 3}), Counter({"bad": 1, "cat": 4, "catch": 2, "dab": 1, "adbad": 2})
    words = sorted(toxic.keys() | ordinary.keys())
    of_toxic, of_ordinary = kneser_ney(words, (toxic, ordinary))
    found = toxicity.fit_ratios(toxic, ordinary).words(words)
    assert found.tolist() == pytest.approx([of_toxic[w] - of_ordinary[w] for w in words], abs=1e-9)


def test_toxicity_of_nothing(spark):
    docs = spark.createDataFrame([], "doc_id long, text string")
    labels = spark.createDataFrame([], "doc_id long, toxic int")
    assert toxicity.score(docs, toxicity.train(docs, labels)).count() == 0


def test_nearest_centroid():
    random.seed(3)
    alphabets = {"aa": "abcde", "bb": "defgh", "cc": "ghijk"}
    texts = [(lang, " ".join("".join(random.choices(a, k=5)) for _ in range(30))) for lang, a in alphabets.items() for _ in range(20)]
    rows = [(lang, *(x.tolist() for x in langid.ngram_counts(t))) for lang, t in texts]
    model = langid.fit(rows, centroids=1)
    seen = Counter(b for _, found, _ in rows for b in found)

    def vector(found, counts):
        x = {b: (1 + math.log(c)) * (math.log((1 + len(rows)) / (1 + seen[b])) + 1) for b, c in zip(found, counts, strict=True)}
        norm = math.sqrt(sum(v * v for v in x.values()))
        return {b: v / norm for b, v in x.items()}

    centroids = {}
    for lang in alphabets:
        total = Counter()
        for own, found, counts in rows:
            if own == lang:
                total.update(vector(found, counts))
        norm = math.sqrt(sum(v * v for v in total.values()))
        centroids[lang] = {b: v / norm for b, v in total.items()}
    for text in ["abc bcd dee", "hig khi", "def dfg hhe", "abcde ghijk"]:
        x = vector(*(v.tolist() for v in langid.ngram_counts(text)))
        wanted = {lang: sum(v * c.get(b, 0) for b, v in x.items()) for lang, c in centroids.items()}
        lang, score, cosine, _ = model.predict(text)
        best = max(wanted, key=wanted.get)
        assert lang == best and cosine == pytest.approx(wanted[best], abs=1e-5)
        assert score == pytest.approx(1 / sum(math.exp(langid.SHARPNESS * (w - wanted[best])) for w in wanted.values()), abs=1e-4)


def test_lowest_hashes_of_a_hot_key(spark):
    rows = [(k, "hot" if k % 50 else f"k{k % 200}") for k in range(20_000)]
    df = spark.createDataFrame(rows, "doc_id long, label string")
    found = Counter(r.label for r in lowest_hashes(df, "label", "doc_id", 300).collect())
    assert found == {"hot": 300, "k0": 100, "k50": 100, "k100": 100, "k150": 100}


def sample_by_hand(text):
    """The samples of a text, seed by seed, over all its words."""
    bag = Counter(w for w in text.lower().split())
    out = []
    for seed in range(cws.SAMPLES):
        best = None
        for word, weight in bag.items():
            term = xxhash.xxh64_intdigest(word.encode(), 42)
            h = xxhash.xxh64_intdigest(seed.to_bytes(4, "little"), xxhash.xxh64_intdigest(term.to_bytes(8, "little"), 42))
            g = xxhash.xxh64_intdigest(h.to_bytes(8, "little"), 42)
            uniform = lambda x, low, bits: ((x >> low & (1 << bits) - 1) + 0.5) / (1 << bits)
            r = -math.log(uniform(h, 32, 32) * uniform(h, 0, 32))
            c = math.log(-math.log(uniform(g, 40, 24) * uniform(g, 16, 24)))
            b = uniform(g, 0, 16)
            t = math.floor(math.log(weight) / r + b)
            sample = xxhash.xxh64_intdigest(t.to_bytes(8, "little", signed=True), xxhash.xxh64_intdigest(term.to_bytes(8, "little"), 42)) & 0xFFFFFFFF
            best = min(best or (math.inf, 0), (c - r * (t - b + 1), sample))
        out.append(f"{best[1]:08x}")
    return "".join(out)


def test_fingerprints_by_hand(spark):
    random.seed(8)
    texts = [" ".join(random.choices([f"w{k}" for k in range(40)], k=random.randint(1, 80))) for _ in range(30)]
    docs = spark.createDataFrame(list(enumerate([*texts, "", None])), "doc_id long, text string")
    edited = {r.doc_id: r for r in cws.edited_fingerprints(docs).collect()}
    alone = {r.doc_id: r.fingerprint for r in cws.fingerprints(docs).collect()}
    for k, text in enumerate(texts):
        assert edited[k].fingerprint == alone[k] == sample_by_hand(text)
    assert alone[30] == alone[31] == edited[31].fingerprint == "0" * 8 * cws.SAMPLES
    for k in range(30):
        own, following = edited[k].fingerprint, edited[k + 1].fingerprint
        parts = [own[8 * j : 8 * j + 8] == following[8 * j : 8 * j + 8] for j in range(cws.SAMPLES)]
        assert edited[k].near_next == pytest.approx(sum(parts) / cws.SAMPLES if k < 29 else 0.0)


def test_attention_of_one_token_at_a_time():
    vocabulary = pytest.importorskip("cooccur._tokenizer_assets")
    path = vocabulary.path("byte_bpe_50k.tiktoken")
    words = [b"the", b"unbelievable", b"house", b"zxqv"]
    ids = lm.ids_of(words, path)
    counts: dict = {}
    for c, own in zip((5, 3, 2, 0), ids, strict=True):
        for k, i in enumerate(own):
            row = counts.setdefault(i, [0, 0, 0, 0])
            for j, on in enumerate((True, k == 0, k == 0, k == len(own) - 1)):
                row[j] += (c if j != 2 else c > 0) * on
    model = lm.tables(path, counts, 4)
    texts = [b"the house the unbelievable zxqv the", b"", b"house " * 30]
    lm.first_fit(model, texts, path, steps=30)
    block = lm.Block(model, words, np.array([5, 3, 2, 0]), [np.array(x, dtype="<i4").tobytes() for x in ids], 4, 14, 4)
    rows = block.texts(iter(texts))
    for text, row in zip(texts, rows, strict=True):
        line, total = [model.end], 0.0
        for k, word in enumerate([*lm.tokens(text), None]):
            own = ids[words.index(word)] if word is not None else [model.end]
            c = [5, 3, 2, 0][words.index(word)] if word is not None else 4
            window = ([-1] * lm.CONTEXT + line)[-lm.CONTEXT :]
            p = model.forward(model.place[np.array([window])], np.array([window]) >= 0)[-1][0, model.group[own[0]]]
            chain = model.head[own[0]] + sum(model.more[a] + model.later[b] for a, b in zip(own, own[1:], strict=False)) + (model.stop[own[-1]] if word is not None else 0)
            parts = (p * (c + 1) / model.totals[model.group[own[0]]], p * math.exp(chain), (c + 1) / 19)
            total += math.log(sum(w * x for w, x in zip(lm.MIX, parts, strict=True)))
            line += own
        assert row[0] == k + 1 and row[3] == pytest.approx(total, rel=1e-4)


def test_a_long_text_is_scored_piece_by_piece(monkeypatch):
    vocabulary = pytest.importorskip("cooccur._tokenizer_assets")
    path = vocabulary.path("byte_bpe_50k.tiktoken")
    words = [b"alpha", b"beta", b"gammagamma"]
    random.seed(1)
    text = b" ".join(random.choices(words, k=3000))
    model = lm.first_fit(lm.tables(path, {}, 1), [text], path, steps=20)
    packed = [np.array(x, dtype="<i4").tobytes() for x in lm.ids_of(words, path)]
    block = lm.Block(model, words, np.array([1, 1, 1]), packed, 1, 4, 4)
    whole = block.texts(iter([text, b"alpha"]))
    monkeypatch.setattr(lm, "PIECE", 100)
    monkeypatch.setattr(lm, "TOGETHER", 50)
    parts = block.texts(iter([text, b"alpha"]))
    assert [r[:2] for r in parts] == [r[:2] for r in whole]
    assert [r[3] for r in parts] == pytest.approx([r[3] for r in whole], rel=1e-6)
