"""Line dedup by folded lines against a version in plain Python, and on passages that stand inside lines."""

import collections
import random
import re

import numpy as np
import pytest

pytest.importorskip("runcube.llm")
from runcube.llm import folds, lines  # noqa: E402
from tests.llm.test_operators import odd_docs  # noqa: E402

ALL = (1 << 64) - 1
A, B, C = 0x9E3779B97F4A7C15, 0xBF58476D1CE4E5B9, 0x94D049BB133111EB


def mixed(x):
    x &= ALL
    x = (x ^ x >> 30) * B & ALL
    x = (x ^ x >> 27) * C & ALL
    return x ^ x >> 31


def brute_chunks(raw, fold, reach):
    """(bytes, words, folded lines) of a text, word by word."""
    found = list(re.finditer(rb"[^\x20\x09-\x0D]+", raw))
    if not found:
        return []
    hashes = []
    for m in found:
        w = m.group()
        tail = int.from_bytes(w[-8:], "little") if len(w) > 8 else 0
        hashes.append(mixed(mixed(int.from_bytes(w[:8], "little") * A + len(w)) ^ tail))
    stops = [found[k + 1].start() for k in range(len(found) - 1)] + [len(raw)]
    folded, now = [], []
    for k, h in enumerate(hashes):
        now.append(k)
        newline = b"\n" in raw[found[k].end():stops[k]]
        if newline or k == len(hashes) - 1 or mixed(h * A + (hashes[k - 1] if k else 0)) < ALL // fold:
            folded.append(now)
            now = []
    own = [sum(mixed(hashes[k] + i * A) for i, k in enumerate(f)) & ALL for f in folded]
    rolling = [mixed(x * A + (own[i - 1] if i else 0)) for i, x in enumerate(own)]
    out, begin, start = [], 0, 0
    for i, r in enumerate(rolling):
        inner = 0 < i < len(own) - 2 and all(r < x for x in rolling[max(0, i - reach):i]) and all(r <= x for x in rolling[i + 1:i + 1 + reach])
        if inner or i == len(own) - 1:
            to = stops[folded[i][-1]]
            out.append((raw[start:to], sum(len(f) for f in folded[begin:i + 1]), i + 1 - begin))
            begin, start = i + 1, to
    return [x for x in out if x[2] > 1]


def brute_dedup(rows, least, fold=folds.FOLD, reach=folds.REACH):
    count, first, cuts = collections.Counter(), {}, {}
    for d, t in rows:
        raw = (t or "").encode()
        cuts[raw] = brute_chunks(raw, fold, reach)
        if d is not None:
            for body, _, _ in cuts[raw]:
                count[body] += 1
                first[body] = min(first.get(body, d), d)
    out = []
    for d, t in rows:
        raw, met, left, stretch, words = (t or "").encode(), set(), b"", [], 0
        chunks = cuts[raw] if d is not None else []

        def settle():
            nonlocal left, words
            body, n = b"".join(x for x, _ in stretch), sum(n for _, n in stretch)
            if n >= least or body.count(b"\n") > 1:
                words += n
            else:
                left += body
            stretch.clear()

        for body, n, _ in chunks:
            if count[body] > 1 and not (first[body] == d and body not in met):
                stretch.append((body, n))
                continue
            met.add(body)
            settle()
            left += body
        settle()
        out.append((d, left.decode() if words else t, words, bool(words) and not left.split()))
    return out


def texts(seed):
    rng = random.Random(seed)
    vocabulary = [f"w{k}" * rng.randint(1, 5) for k in range(300)]
    say = lambda n: "".join(rng.choice(vocabulary) + rng.choice((" ", " ", " ", "  ", "\n", "\t")) for _ in range(n))
    out = [say(rng.choice((0, 1, 2, 3, 8, 60, 200))) for _ in range(60)]
    passages = [say(n) for n in (12, 30, 60, 120)]
    out += [say(rng.randint(0, 20)) + rng.choice(passages) + say(rng.randint(0, 20)) for _ in range(40)]
    out += [out[5], out[5], " \n lead " + passages[2] + " \n", None, "", " ", "\n\n", "the " * 3000, "x" * 50000, "é ñ 日本 語 " * 40, "a\nb\nc\nd\n" * 30, passages[3] * 2]
    return out


@pytest.mark.parametrize("fold, reach", [(2, 2), (3, 1), (1, 3)])
def test_chunks(fold, reach):
    raws = [(t or "").encode() for t in texts(1)]
    ends = np.cumsum([len(r) for r in raws])
    data = np.frombuffer(b"".join(raws), np.uint8)
    c = folds.cut(data, ends, fold, reach)
    got = collections.defaultdict(list)
    for d, body, words, n in zip(c.doc.tolist(), c.bodies(data).to_pylist(), c.words.tolist(), c.lines.tolist()):
        got[d].append((body, words, n))
    assert [got[d] for d in range(len(raws))] == [brute_chunks(r, fold, reach) for r in raws]


def test_slices_keep_all_texts(monkeypatch):
    import pyarrow as pa

    monkeypatch.setattr(folds, "SLICE", 100)
    own = texts(2)
    for column in (pa.array(own), pa.array(["skipped", *own]).slice(1), pa.array(own, pa.large_string()), pa.array([], pa.string()), pa.array([None, ""], pa.string())):
        seen = []
        for row, data, ends in folds.slices(column):
            assert row == len(seen)
            seen += [data[a:b].tobytes().decode() for a, b in zip([0, *ends[:-1].tolist()], ends.tolist())]
        assert seen == [t or "" for t in column.to_pylist()]


@pytest.mark.parametrize("narrow", [64, 3])
def test_dedup_folded(spark, narrow):
    """Also where keys are so narrow that different chunks share them: only equal bytes go."""
    docs = odd_docs(spark, texts(3))
    out = lines.dedup_folded(docs, narrow=narrow)
    assert out.columns[:len(docs.columns)] == docs.columns
    got = sorted(((r.doc_id, r.text, r.removed_words, r.left_out) for r in out.collect()), key=str)
    assert got == sorted(brute_dedup([(r.doc_id, r.text) for r in docs.collect()], lines.LEAST), key=str)
    assert any(n for _, _, n, _ in got)


def test_empty_table(spark):
    assert lines.dedup_folded(odd_docs(spark, ["a"]).limit(0)).count() == 0


def test_passages_inside_lines(spark):
    """Passages of 51 words and more between other words of a line: what is left of a second copy is under 50 words
    in nearly all, the first copy is whole, and texts without repeats stay as they are."""
    rng = random.Random(7)
    fresh = iter(range(10**6))
    say = lambda n: " ".join(f"t{next(fresh)}" for _ in range(n))
    passages = [say(rng.randint(51, 120)) for _ in range(60)]
    rows = []
    for p in passages:
        rows += [f"{say(9)} {p} {say(9)}" for _ in range(2)]
    clean = [say(200) for _ in range(20)]
    got = {r.doc_id: r for r in lines.dedup_folded(odd_docs(spark, rows + clean, False)).collect() if r.doc_id not in (None, 0)}
    left = 0
    for i, p in enumerate(passages):
        if i:
            assert got[2 * i].text == rows[2 * i]
        words = set(p.split())
        left += max((len(x.split()) for x in re.findall(r"(?:\S+\s?)+", " ".join(w if w in words else "\n" for w in got[2 * i + 1].text.split()))), default=0) >= 50
        assert set(rows[2 * i + 1].split()) - words <= set(got[2 * i + 1].text.split())
    assert left <= 3
    assert all(got[len(rows) + k].text == t for k, t in enumerate(clean))
