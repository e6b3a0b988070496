"""Very long texts, planted cases, and models against brute force that shares nothing with them but the weights."""

import collections
import math
import random
import re
import time

import numpy as np
import pytest

pytest.importorskip("runcube.llm")
import corpus_pipeline  # noqa: E402
from runcube.llm import licenses, lines, neighbours, pieces, private, quality, toxicity  # noqa: E402
from tests.llm.test_operators import odd_docs  # noqa: E402


def test_long_words_keep_little():
    import tracemalloc

    model, rng = pieces.Model(), random.Random(2)
    word = "".join(rng.choice("abcdefgh") for _ in range(300_000))
    tracemalloc.start()
    start = time.monotonic()
    ids = np.frombuffer(model.best([word])[word], "<i4").tolist()
    peak = tracemalloc.get_traced_memory()[1]
    tracemalloc.stop()
    assert model.decode(ids) == word
    assert peak < 150e6 and time.monotonic() - start < 60  # traced; a million characters stay below 500 MB


def test_shared_beginnings_beyond_what_is_held():
    model = pieces.Model()
    stem = "abc" * 200
    words = [stem + x for x in ("a", "b", "ab", "", "xyz")] + [stem[:pieces.HOLD + k] for k in (-1, 0, 1, 2)]
    alone = {w: model.best([w])[w] for w in words}
    assert model.best(words) == alone


def test_digests_of_decoded_texts(spark, sf):
    import hashlib

    text = {r.doc_id: r.text for r in spark.read.parquet(f"{sf}/documents.parquet").collect()}
    for r in pieces.op4_sentencepiece(spark, sf).collect():
        assert r.decoded_sha256 == (None if text[r.doc_id] is None else hashlib.sha256(text[r.doc_id].encode()).hexdigest())
        assert r.n_tokens == len(r.ids or [])


def test_bare_words_go_the_best_way():
    model = pieces.Model()
    text = "some ▁information here▁and there"
    ids = np.frombuffer(pieces.Encoder(model).block([text])[0], "<i4").tolist()
    assert model.decode(ids) == text
    assert sum(i in model.raw for i in ids) == 2 * len("▁".encode())  # the marks alone are bytes


def test_many_exceptions_and_matches():
    found = toxicity.Lexicon({" trash ": 4.0, " scum ": 3.0}, (1.0, 0.0)).matcher()
    start = time.monotonic()
    assert toxicity.Lexicon.total("trash can scum " * 50_000, found) == pytest.approx(3.0 / math.sqrt(1 + 150_000 / 100))
    assert time.monotonic() - start < 10


def brute_total(text, weights, exceptions):
    words = toxicity.folded(text)
    flat = f" {' '.join(words)} "
    harmless = [(m.start(), m.start() + len(e)) for e in exceptions for m in re.finditer(f"(?={re.escape(e)})", flat)]
    own = {}
    for at, c in enumerate(flat):
        if c != " " or at == len(flat) - 1 or any(a <= at < b - 1 for a, b in harmless):
            continue
        best = max((w for t, w in weights.items() if flat.startswith(t, at)), default=0.0)
        if best:
            own[flat[at:flat.index(" ", at + 1)]] = best
    return sum(own.values()) / math.sqrt(1 + len(words) / 100) if words else 0.0


def test_toxic_totals_against_brute_force():
    rng = random.Random(6)
    vocabulary = "trash can scum soap idiot proof pond clown circus hello trashy world bin the".split()
    weights = {" trash ": 4.0, " scum ": 3.0, " idiot ": 2.5, " clow": 1.5, " clown ": 2.0, " trash": 1.0}
    matcher = toxicity.Lexicon(weights).matcher()
    exceptions = [f" {' '.join(toxicity.folded(e))} " for e in toxicity.EXCEPTIONS]
    for _ in range(400):
        text = " ".join(rng.choice(vocabulary) for _ in range(rng.randint(0, 12)))
        # one total for each word: a word that counts twice counts with its last weight, so words have one weight here
        assert toxicity.Lexicon.total(text, matcher) == pytest.approx(brute_total(text, weights, exceptions)), text


def test_votes_against_brute_force():
    rng = np.random.default_rng(3)
    v = rng.normal(size=(40, 6))
    v /= np.linalg.norm(v, axis=1, keepdims=True)
    y = rng.integers(0, 2, 40)
    bags, size = neighbours.Bags(), neighbours.WORDS + neighbours.SHAPES
    axes, rarity, weight = rng.normal(size=(size, 6)), rng.uniform(0.5, 2, size), np.array([0.4, 1.0])
    voters = neighbours.Voters(rarity, axes, v, y, weight, 0.25, nearest=5)
    texts = ["a plain text of words", "OTHER Words 12 and 4!", "words words words", "", None, "x " * 3000]
    got = voters.scores(texts, bags)
    for t, s in zip(texts, got):
        own = np.zeros(6)
        x = neighbours.dense([t], neighbours.Bags(), rarity)[0]
        for k in range(size):
            own += x[k] * axes[k]
        length = math.sqrt(sum(c * c for c in own))
        if length < 1e-12:
            assert s == 0.25
            continue
        close = sorted(((sum(a * b for a, b in zip(own, u)) / length, int(k)) for u, k in zip(v, y)), reverse=True)[:5]
        votes = [(max(c, 0.0) ** 8 * weight[k], k) for c, k in close]
        whole = sum(a for a, _ in votes)
        assert s == pytest.approx(sum(a for a, k in votes if k) / whole if whole else 0.25)


def test_content_share_of_mixed_texts():
    plain = "A plain sentence of quite ordinary words stands on this line here."
    junk = "BUY!! NOW!! CLICK!! HERE!! FREE!!"
    docs = [(quality.features("\n".join([f"{plain} {i}"] * 1 + [f"More of it {i} follows, as it should."]))[0], 1) for i in range(20)]
    docs += [(quality.features("\n".join([junk] * 3))[0], 0) for _ in range(10)]
    docs += [(quality.features("\n".join([plain, junk, junk, junk]))[0], 0) for _ in range(10)]
    labels = quality.line_labels(sorted(docs, key=lambda d: -len(d[0])))
    assert any(0 < sum(own) < len(own) for own in labels)
    labeller = quality.Labeller().fit(docs)
    bits, size = quality.features("\n".join([plain, plain + " Again.", junk, junk, junk, plain + " And again."]))
    assert 0 < labeller.content_share(bits, size) < 1
    assert labeller.decode(bits)[2:5] == [0, 0, 0] and labeller.decode(bits)[0] == 1
    assert len(quality._window(list(range(1000)), 256)) == 256 and quality._window([1, 2], 256) == [1, 2]


def brute_chunks(text):
    """Content-defined chunks from the rule alone: hashes of two lines, half of the places, two lines with words at least."""
    import xxhash

    own, base = (text or "").split("\n") if text else [], 0x9E3779B97F4A7C15
    h = [xxhash.xxh64_intdigest(x.encode("utf-8", "surrogatepass"), 1) for x in own]
    out, start, full = [], 0, 0
    for i, line in enumerate(own):
        full += bool(line.split())
        rolling = (h[i] + (h[i - 1] * base if i else 0)) % (1 << 64)
        if full > 1 and ((rolling ^ rolling >> 29) * 0xBF58476D1CE4E5B9 % (1 << 64) >> 33) % 65536 < 32768:
            out.append([start, i + 1])
            start, full = i + 1, 0
    if start < len(own):
        if full == 1 and out:
            out[-1][1] = len(own)
        else:
            out.append([start, len(own)])
    return [(a, b) for a, b in out if sum(bool(x.split()) for x in own[a:b]) > 1]


@pytest.mark.parametrize("narrow", [64, 3])
def test_op1_against_its_own_chunker(spark, narrow):
    rng = random.Random(11)
    pool = [f"line {k} {'of words ' * rng.randint(0, 30)}" for k in range(25)] + ["", " ", "\t"]
    texts = ["\n".join(rng.choice(pool) for _ in range(rng.randint(0, 14))) for _ in range(60)] + [None, ""]
    texts += ["\n".join(pool[:9])] * 3
    docs = odd_docs(spark, texts)
    rows = [(r.doc_id, r.text) for r in docs.collect()]
    count, first = collections.Counter(), {}
    for d, t in rows:
        for a, b in brute_chunks(t) if d is not None else []:
            body = "\n".join(t.split("\n")[a:b])
            count[body] += 1
            first[body] = min(first.get(body, d), d)
    want = collections.Counter()
    for d, t in rows:
        cut, met = set(), set()
        for a, b in brute_chunks(t) if d is not None else []:
            body = "\n".join(t.split("\n")[a:b])
            if count[body] > 1:
                if first[body] == d and body not in met:
                    met.add(body)
                else:
                    cut |= set(range(a, b))
        left = "\n".join(x for i, x in enumerate(t.split("\n")) if i not in cut) if cut else t
        want[str((d, left, len(cut)))] += 1
    out = lines.dedup_lines(docs, narrow=narrow, long=None)
    got = collections.Counter(str((r.doc_id, r.text, r.removed_lines)) for r in out.collect())
    assert got == want and sum("line" in k for k in want) > 20


def test_patterns_find_what_seeds_do_not(spark):
    rng = random.Random(4)
    keys = [f"{rng.getrandbits(160) | 1 << 159 | 10 << 150:040x}" for _ in range(6)]
    texts = [f'some prose then token = "{k}" and more' for k in keys[:4]]
    texts += [f"a digest {keys[4]} without a name", "version 2.0 of 1999 and 12 more", "the card 4539148803436468 fails its check"]
    texts += [f"pay by card 45391488034364{n:02d} now" for n in range(100)]  # every tenth passes its check
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    found = {r.doc_id: [texts[r.doc_id][s.a:s.b] for s in r["all"] if s.kind == "context"] for r in private.extract(docs).collect()}
    assert [found[i] for i in range(5)] == [[k] for k in keys[:5]]  # the last by its shape alone
    assert not found[5] and not found[6]
    assert not any(found[i] for i in range(7, 107))  # a number that fails its check is a counter-example


def test_long_texts_of_native_scans(spark):
    text = "".join(f"word{i % 7} {i * 7919} mit license a{i % 9}@b.com 1.2.3.{i % 200} " for i in range(4000))
    docs = spark.createDataFrame([(1, text), (2, "x" * 1_000_000), (3, "7" * 200_000), (4, "licen " * 50_000)], "doc_id long, text string")
    start = time.monotonic()
    got = {r.doc_id: r for r in private.extract(docs).collect()}
    assert len(got[1].base) == 8000 and not got[2].base and not got[3].base
    scan = {r.doc_id: r for r in licenses.scan(docs).collect()}
    assert scan[1].labels == "mit" and len(scan[1].found) == 4000 and not scan[2].labels
    assert time.monotonic() - start < 120


def test_containment_against_brute_force(spark):
    rng = random.Random(9)
    some = ["gnu general public license version 2 or any later version", "mit license", "the mit license", "apache license version 2 0", "cc by nc 4 0", "word", "bsd 3 clause license", "creative commons attribution share alike 4 0"]
    texts = [" ".join(rng.choice(some) for _ in range(rng.randint(1, 12))) for _ in range(40)]
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    rules = licenses.rules()
    for r in licenses.scan(docs).collect():
        flat, hits = f" {texts[r.doc_id]} ", []
        for i, (label, _, p, rank, _) in enumerate(rules):
            for m in re.finditer(f" (?:{p})(?= )", flat):
                a = flat[:m.start()].count(" ")
                hits.append((a, a + m.group().count(" "), rank * 1000 - i, label))
        left = {(a, b - a, label) for a, b, k, label in hits if not any(c <= a and d >= b and (d - c > b - a or q > k) for c, d, q, _ in hits)}
        assert {(s.a, s.n, s.label) for s in r.found or []} == left


def test_stages_on_odd_rows(spark, sf):
    texts = ["word " * 5000, "x" * 50_000, None, "", " \n ", "a b c\nd e f", "a b c\nd e f"] + [f"A sentence number {i} stands here with quite a few words of its own, so that it stays.\nAnd one more follows it in text {i}, as plain as that." for i in range(6)]
    docs = odd_docs(spark, texts)
    for name, stage in corpus_pipeline.STAGES[:-1]:
        out = stage(spark, docs, sf)
        assert out.columns == docs.columns
        rows = out.collect()
        ids = {r.doc_id for r in rows}
        assert ids <= {r.doc_id for r in docs.collect()}
        if name in ("line_dedup", "simhash_near_dedup"):
            assert set(range(7, 13)) <= ids and None in ids
        if name == "simhash_near_dedup":
            assert len(rows) == len({(r.doc_id, r.text) for r in rows}) + sum(1 for r in rows if r.doc_id == 0) - 1
            assert 6 not in ids and 5 in ids  # of equal texts the smallest doc_id
    last = corpus_pipeline.STAGES[-1][1](spark, docs, sf)
    assert last.count() == docs.count()
    assert last.where("doc_id = 2").first().ids is None and last.where("doc_id = 3").first().ids == []
