"""The operators of cooccur.llm against brute force, on whole small tables with the odd cases planted in them."""

import hashlib
import math
import random
import re
import zlib
from collections import Counter

import numpy as np
import pytest
import xxhash
from pyspark.sql import functions as F

bpe = pytest.importorskip("cooccur.llm.bpe")
from cooccur.llm import cws, grace, langid, lm, mixing, pii, simhash, toxicity, warc  # noqa: E402

SCHEMA = "doc_id long, text string, lang string, source string, n_chars long, h string, block int"
SF = "/root/testdata/sf0.001"


@pytest.fixture(scope="module")
def odd(spark):
    """Null and empty texts, copies, repeated rows, a very long text and columns with names that operators use."""
    random.seed(5)
    words = ["alpha", "beta", "Gamma", "delta", "é", "x1", "Über"]
    texts = [" ".join(random.choice(words) for _ in range(random.randint(1, 60))) for _ in range(40)]
    texts += [None, "", " \t\n", texts[0], texts[0] + " ", texts[1].replace(" ", "\n"), "one", "a b c", "z " * 20_000]
    rows = [(k, t, "en", None if k % 11 == 0 else f"s{k % 3}", len(t or ""), "clash", 7) for k, t in enumerate(texts)]
    return spark.createDataFrame([*rows, rows[0]], SCHEMA)


@pytest.fixture(scope="module")
def empty(odd):
    return odd.limit(0)


def texts_of(df):
    return [(r.doc_id, r.text or "") for r in df.collect()]


def test_exact_duplicates(odd, empty):
    groups: dict[str, list] = {}
    for i, t in texts_of(odd):
        groups.setdefault(re.sub(r"[\x20\x09-\x0D]", "", t), []).append((-len(t), i))
    for budget in (grace.TABLE_BYTES, 2000):  # the second spills again and again
        for r in grace.exact_duplicates(odd, budget).collect():
            own = next(g for k, g in groups.items() if hashlib.sha256(k.encode()).hexdigest() == r.text_sha256)
            assert (r.keep_id, r.group_size, r.kept) == (min(own)[1], len(own), r.doc_id == min(own)[1])
    assert grace.exact_duplicates(empty).count() == 0


def test_grace_table_tells_equal_hashes_apart():
    rows = [(1, b"d" * 32, c, 1, k, 1) for k, c in enumerate([b"a", b"b", b"a"] * 50)]
    found = {r[2]: (r[4], r[5]) for r in grace.fold(rows, budget=300)}
    assert found == {b"a": (0, 100), b"b": (1, 50)}


def brute_fingerprint(text):
    words = text.encode().lower().split()
    shingles = [b" ".join(words[k : k + 4]) for k in range(max(1, len(words) - 3))] if words else []
    hashes = [xxhash.xxh64_intdigest(s, 42) for s in shingles]
    return sum(1 << b for b in range(64) if 2 * sum(h >> b & 1 for h in hashes) > len(hashes))


def brute_components(fps, budget):
    parent = {i: i for i in fps}

    def root(i):
        while parent[i] != i:
            i = parent[i]
        return i

    for i in fps:
        for j in fps:
            if i < j and (fps[i] ^ fps[j]).bit_count() <= budget and root(i) != root(j):
                parent[max(root(i), root(j))] = min(root(i), root(j))
    return {i: root(i) for i in fps}


def test_near_duplicates(odd, empty):
    fps = {i: brute_fingerprint(t) for i, t in texts_of(odd)}
    roots = brute_components(fps, 4)
    for chunk in (simhash.CHUNK, 3):  # the second cuts keys into pairs of chunks
        for r in simhash.near_duplicates(odd, chunk=chunk).collect():
            assert int(r.fingerprint, 16) == fps[r.doc_id] and r.component_id == roots[r.doc_id]
    assert simhash.near_duplicates(empty).count() == 0


@pytest.mark.parametrize("frontier", [1 << 21, 16])
def test_trie_self_join(frontier):
    random.seed(frontier)
    base = [random.getrandbits(64) for _ in range(12)]
    fps = sorted({b ^ sum(1 << random.randrange(64) for _ in range(random.randrange(4))) & (1 << 64) - 1 for b in base for _ in range(12)})
    label = simhash.trie_self_join(np.array(fps, dtype=np.uint64), [(0, len(fps), 0, len(fps))], frontier=frontier)
    assert label.tolist() == list(brute_components(dict(enumerate(fps)), 4).values())


def test_components_of_a_chain(spark):
    edges = spark.createDataFrame([(k + 1, k) for k in range(60)] + [(101, 100)], "a long, b long")
    assert {r.node: r.component for r in simhash.components(edges).collect()} == {k: 0 for k in range(1, 61)} | {101: 100}


def test_mix_meets_targets(odd, empty):
    rows = mixing.mix(odd, block=16, slots=8).collect()
    docs = {(r.doc_id, r.text): r for r in odd.collect()}
    assert len(rows) == odd.count() and len(docs) == odd.count() - 1
    source = {r.doc_id: r.source for r in odd.collect()}
    by: dict = {}
    for r in rows:
        assert 0 <= r.taken <= 2 * r["size"]
        entry = by.setdefault(source[r.doc_id], [0, r.target])
        entry[0] += r.taken
    for taken, target in by.values():
        assert taken == pytest.approx(target, abs=1)
    assert sorted(map(tuple, mixing.mix(odd, block=16, slots=8).collect())) == sorted(map(tuple, rows))
    assert mixing.mix(empty).count() == 0


def test_mixed_documents_hold_the_taken_words(spark):
    docs = spark.read.parquet(f"{SF}/documents.parquet")
    taken = {r.doc_id: r.taken for r in mixing.mix(docs, block=64).collect()}
    found = Counter()
    for r in mixing.mixed_documents(docs, block=64).collect():
        found[r.doc_id] += len(r.text.encode().split())
        assert r.n_chars == len(r.text)
    assert all(found[i] == n for i, n in taken.items())


def test_permutation(spark):
    for n in (1, 2, 7, 100):
        df = spark.range(n).select(mixing.permuted(F.col("id"), F.lit(n).cast("long"), F.lit(99).cast("long")).alias("p"))
        assert sorted(r.p for r in df.collect()) == list(range(n))


@pytest.fixture(scope="module")
def vocabulary():
    return pytest.importorskip("cooccur._tokenizer_assets")


def test_bpe_equals_the_library(odd, empty, vocabulary):
    tiktoken = pytest.importorskip("tiktoken")
    path = vocabulary.path("byte_bpe_50k.tiktoken")
    own = bpe.codec(path)
    library = tiktoken.Encoding("own", pat_str=vocabulary.PATTERN, mergeable_ranks=bpe.load_ranks(path), special_tokens={})
    random.seed(2)
    alphabet = list(" '\n\t strevlmdaéx19٣²!?中́　\x1c\x85\"’😀")
    texts = ["".join(random.choices(alphabet, k=random.randrange(30))) for _ in range(3000)] + ["'" * 999 + "s", " " * 999 + "x", "ab1" * 999, ""]
    for text, (_, pieces) in zip(texts, own.encode(texts), strict=True):
        ids = [i for p in pieces for i in p[0]]
        assert ids == library.encode_ordinary(text) and own.decode(ids) == text.encode()
    for r in bpe.round_trip(odd, path).collect():
        text = next(t for i, t in texts_of(odd) if i == r.doc_id)
        assert r.n_tokens == len(library.encode_ordinary(text)) and r.decoded_sha256 == hashlib.sha256(text.encode()).hexdigest()
    encoded = bpe.encode(odd, path)
    assert {(r.doc_id, bytes(r.bytes).decode()) for r in bpe.decode(encoded, path).collect()} == set(texts_of(odd))
    assert bpe.round_trip(empty, path).count() == 0


def test_languages(spark, odd, empty):
    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet")
    model = langid.train(langid.learned_from(docs))
    held = langid.held_out(docs)
    rows = langid.identify(held, model).join(held.select("doc_id", "lang"), "doc_id").collect()
    assert sum(r.lang == r.lang_pred for r in rows) > 0.98 * len(rows) and all(0 <= r.score <= 1 for r in rows)
    unknown = {r.doc_id for r in langid.identify(odd, model).collect() if r.lang_pred == "und"}
    assert unknown == {i for i, t in texts_of(odd) if not any(c.isalpha() for c in t)}
    assert langid.identify(odd, langid.train(empty)).where("lang_pred <> 'und'").count() == 0


def test_toxicity(spark, odd):
    docs, labels = (spark.read.parquet(f"/root/testdata/sf0.1/{t}.parquet") for t in ("documents", "labels"))
    part = F.pmod(F.crc32(F.col("doc_id").cast("string").cast("binary")), F.lit(5))
    model = toxicity.train(docs, labels.where(part != 0), 400)
    rows = toxicity.score(docs.where(part == 0), model).join(labels, "doc_id").collect()
    assert sum(r.predicted == r.toxic for r in rows) > 0.95 * len(rows)
    assert all(0 <= r.score <= 1 for r in toxicity.score(odd, model).collect())
    assert all(r.score < 1e-6 for r in toxicity.score(odd, toxicity.fit([])).collect())


def test_language_model(spark, odd, empty, vocabulary):
    path = vocabulary.path("byte_bpe_50k.tiktoken")
    for docs in (odd, spark.read.parquet(f"{SF}/documents.parquet")):
        seen: Counter = Counter()
        for i, t in texts_of(docs):
            if zlib.crc32(str(i).encode()) % 7 != 2:
                seen.update([*t.encode().lower().split(), None])
        total, kinds = sum(seen.values()), len(seen)
        wanted = Counter()
        for i, t in texts_of(docs):
            tokens = [*t.encode().lower().split(), None]
            wanted[i, len(tokens), sum(seen[w] > 0 for w in tokens), round(sum(math.log10((seen[w] + 1) / (total + kinds + 1)) for w in tokens), 5)] += 1
        rows = lm.score(docs, path, sample=50).collect()
        assert Counter((r.doc_id, r.n_tokens, r.n_known, round(r.base_score, 5)) for r in rows) == wanted
        assert all(r.train_tokens == total and r.score <= 0 for r in rows)
    held = [r for r in rows if r.held_out]
    assert sum(r.score for r in held) > sum(r.base_score for r in held)
    assert lm.score(empty, path).count() == 0


def jaccard(a, b):
    x, y = Counter(a.lower().split()), Counter(b.lower().split())
    total = sum((x | y).values())
    return sum((x & y).values()) / total if total else 1.0


def test_fingerprints(spark, odd, empty):
    docs = spark.read.parquet(f"{SF}/documents.parquet")
    texts = sorted(texts_of(docs))
    rows = {r.doc_id: r for r in cws.edited_fingerprints(docs, size=16).collect()}
    off = []
    for k, (i, t) in enumerate(texts):
        after = texts[(k + 1) % len(texts)][1]
        half = len(t) // 2
        edited = t[: len(t) - half] + after[:half]
        assert rows[i].edited_sha256 == hashlib.sha256(edited.encode()).hexdigest() and rows[i].n_chars == len(t)
        off.append((rows[i].near_edited - jaccard(t, edited)) ** 2)
    assert math.sqrt(sum(off) / len(off)) < 2 / math.sqrt(4 * cws.SAMPLES)
    same: dict = {}
    for i, t in texts:
        assert same.setdefault(t, rows[i].fingerprint) == rows[i].fingerprint
    out = cws.edited_fingerprints(odd, size=8).collect()
    assert len(out) == odd.count() and cws.edited_fingerprints(empty).count() == 0


def luhn(digits):
    total = 0
    for k, c in enumerate(reversed(digits)):
        d = int(c) * (1 + k % 2)
        total += d - 9 if d > 9 else d
    return total % 10 == 0


def test_personal_data(spark, odd, empty):
    patterns = {"email": r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+", "ip": r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)", "card": r"[0-9]([\x20-]?[0-9])+", "phone": r"\+[0-9][\x20().0-9-]+[0-9]"}

    def good(kind, match):
        digits = re.sub("[^0-9]", "", match)
        return {"email": True, "ip": kind == "ip" and all(int(p) <= 255 for p in match.split(".")), "card": 14 <= len(digits) <= 19 and luhn(digits), "phone": 10 <= len(digits) <= 15}[kind]

    random.seed(4)
    texts = ["".join(random.choices("ab@.%+-_1234567890 ().é\x01\n", k=random.randrange(80))) for _ in range(800)] + ["1" * 9000, "1 2 " * 4000, None]
    texts += [f'a token = "{random.getrandbits(160):040x}" b' for _ in range(30)]
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    rows = {r.doc_id: r for r in pii.summary(docs).collect()}
    for i, t in enumerate(texts):
        base = sorted((m.start(), list(patterns).index(k), m.end(), k) for k, p in patterns.items() for m in re.finditer(p, t or "") if good(k, m.group()))
        line = ",".join(f"{k}:{a}:{b}" for a, _, b, k in base)
        assert rows[i].base_sha256 == hashlib.sha256(line.encode()).hexdigest()
        assert set(filter(None, line.split(","))) <= set(rows[i].spans.split(","))
    assert sum("secret" in r.spans for r in rows.values()) >= 25
    assert pii.summary(odd).count() == odd.count() and pii.summary(empty).count() == 0


def test_warc(spark):
    pages = spark.createDataFrame([(1, "http://a/", "HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=x\r\n\r\n<title>A&amp;B</title><p>Hi<script>no</script><a href='x'>there</a></p>"), (2, None, None)], "page_id long, url string, html string")
    rows = {(r.page_id, r.record_type): r for r in warc.derivatives(pages).collect()}
    response, metadata, text = (rows[1, k] for k in ("response", "metadata", "conversion"))
    assert metadata.refers_to == text.refers_to == response.record_id and response.refers_to is None
    assert text.block == "A&B\nHi there" and "title: A&B" in metadata.block and response.content_type == "text/html; charset=x"
    assert text.payload_digest == response.payload_digest == response.block_digest
    assert rows[2, "conversion"].block == "" and len(rows) == 6
    line = warc.serialised(warc.derivatives(pages)).first().record
    assert line.startswith("WARC/1.1\r\nWARC-Type: ")


def test_pipeline_stages(spark):
    pipeline = pytest.importorskip("corpus_pipeline")
    docs = spark.read.parquet(f"{SF}/documents.parquet")
    counts = []
    for name, stage in pipeline.STAGES[:3]:
        kept = stage(spark, docs, SF)
        assert kept.columns == docs.columns, name
        counts.append(kept.count())
    assert counts[0] == docs.count() and counts[1] < counts[0]
