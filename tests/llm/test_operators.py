"""The ten operators against brute force, and their behaviour on odd rows."""

import collections
import itertools
import random
import re

import duckdb
import numpy as np
import pytest

pytest.importorskip("runcube.llm")
from runcube.llm import forest, licenses, lines, mixing, neighbours, pieces, private, quality, simhash, toxicity  # noqa: E402

DOCS = "doc_id long, text string, lang string, source string, n_chars long"
#: Extra columns whose names the operators use inside.
CLASH = ", seg int, fp int, marks int, mix_key int, copy int, c0 int, c1 int, cut_source int, removed int, component int, high int, x int"


def odd_docs(spark, texts, clash=True):
    rows = [(i, t, "en", ("a", "b", None)[i % 3], len(t or "")) for i, t in enumerate(texts)]
    rows += [(None, "no id at all here\nsecond line of it", "en", "a", 10), rows[0], rows[0]]
    n = CLASH.count(",")
    return spark.createDataFrame([(*r, *range(n)) for r in rows] if clash else rows, DOCS + (CLASH if clash else ""))


WORDS = "alpha beta gamma delta epsilon zeta eta theta iota kappa lambda mu nu xi omicron pi rho sigma tau upsilon".split()


def prose(rng, n):
    return "".join(rng.choice(WORDS) + rng.choice((" ", " ", " ", ". ", "\n")) for _ in range(n)).strip()


@pytest.fixture(scope="module")
def texts():
    rng = random.Random(3)
    out = [prose(rng, rng.choice((1, 5, 40, 120))) for _ in range(40)]
    out += [None, "", "   ", "\n\n", out[2], out[2], out[3] + " omega", "é ñ ü 日本　語 😀", "x" * 30000, "word " * 4000, "A\x00b\tc\rd\x0be"]
    shared = prose(rng, 60).replace("\n", " ") + "\n" + prose(rng, 60).replace("\n", " ")
    out += [f"{prose(rng, 10)}\n{shared}\n{prose(rng, 10)}" for _ in range(4)]
    return out


# --- 1 -----------------------------------------------------------------------------------------

def brute_lines(rows, **how):
    """Line dedup over a dictionary."""
    count, first = collections.Counter(), {}
    for d, t in rows:
        if d is None:
            continue
        own = t.split("\n") if t else []
        for a, b, can in lines.chunks(t, **how):
            if can:
                body = "\n".join(own[a:b])
                count[body] += 1
                first[body] = min(first.get(body, d), d)
    out = []
    for d, t in rows:
        own, cut, done = (t.split("\n") if t else []), set(), set()
        for a, b, can in lines.chunks(t, **how):
            body = "\n".join(own[a:b])
            if d is not None and can and count[body] > 1:
                if first[body] == d and body not in done:
                    done.add(body)
                else:
                    cut |= set(range(a, b))
        left = "\n".join(x for i, x in enumerate(own) if i not in cut) if cut else t
        out.append((d, left, len(cut), bool(cut) and len(left.split(None, lines.MIN_LEFT)) < lines.MIN_LEFT))
    return out


@pytest.mark.parametrize("narrow", [64, 4])
def test_line_dedup(spark, texts, narrow):
    docs = odd_docs(spark, texts)
    out = lines.dedup_lines(docs, narrow=narrow)
    assert out.columns[:len(docs.columns)] == docs.columns
    got = sorted(((r.doc_id, r.text, r.removed_lines, r.left_out) for r in out.collect()), key=str)
    want = sorted(brute_lines([(r.doc_id, r.text) for r in docs.collect()]), key=str)
    if narrow == 64:
        assert got == want
        assert any(n for *_, n, _ in got)
    else:  # keys that different bytes share are left alone: never more than byte equality allows
        allowed = {d: n for d, _, n, _ in want}
        assert all(n <= max(allowed[d], n * (d is None)) for d, _, n, _ in got)


def test_line_dedup_names(spark):
    docs = spark.createDataFrame([(1, "a b\nc d", 5, True)], "doc_id long, text string, removed_lines int, left_out boolean")
    assert lines.dedup_lines(docs).columns == [*docs.columns, "removed_lines_", "removed_words", "left_out_"]


def test_chunks_resist_shifts():
    rng = random.Random(1)
    text = [prose(rng, 8).replace("\n", " ") for _ in range(200)]
    whole = {"\n".join(text[a:b]) for a, b, _ in lines.chunks("\n".join(text))}
    moved = ["a new line on top", *text]
    again = {"\n".join(moved[a:b]) for a, b, _ in lines.chunks("\n".join(moved))}
    assert len(whole - again) <= 3
    assert all(b - a >= 2 or len(text[a].split()) >= lines.LONG for a, b, can in lines.chunks("\n".join(text)) if can)
    assert [x for a, b, _ in lines.chunks("\n".join(text)) for x in range(a, b)] == list(range(200))


# --- 2 -----------------------------------------------------------------------------------------

def test_mixing_equals_sql(spark, texts):
    docs = odd_docs(spark, texts, clash=False).dropDuplicates(["doc_id"]).where("doc_id is not null")
    thin, cut = mixing.plan(docs, mixing.Scratch(spark, "t"))
    from pyspark.sql import functions as F

    got = thin.join(cut, F.col("mix_source").eqNullSafe(F.col("cut_source"))).select("mix_id", "mix_size", "source_size", "target", (mixing._copies() * F.col("mix_size")).alias("taken")).collect()
    con = duckdb.connect()
    con.register("documents", docs.toPandas())
    want = con.sql(mixing.SQL).fetchall()
    assert sorted(tuple(r) for r in got) == sorted(want)
    total = collections.Counter()
    for r in got:
        assert r.taken <= 2 * r.mix_size
        total[(r.source_size, r.target)] += r.taken
    largest = max(r.mix_size for r in got)
    assert all(abs(n - target) <= largest / 2 + 1 for (_, target), n in total.items())


def test_mix_rows(spark, texts):
    docs = odd_docs(spark, texts)
    out = mixing.mix(docs)
    assert out.columns == docs.columns
    seen = collections.Counter(r.doc_id for r in out.collect())
    assert sum(seen.values()) > 0 and all(n <= 2 * 3 for n in seen.values())
    assert mixing.mix(docs.limit(0)).count() == 0
    assert mixing.mix(docs.where("text is null")).count() == 0


# --- 3 -----------------------------------------------------------------------------------------

WORD3 = re.compile(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+")


def brute_license(t):
    t = "".join(chr(ord(c) + 32) if "A" <= c <= "Z" else c for c in (t or ""))
    w, at, names = WORD3.findall(t), [], set()
    for p, label in licenses.BASE.items():
        q = p.split()
        for i in range(len(w) - len(q) + 1):
            if w[i:i + len(q)] == q:
                at.append(i)
                names.add(label)
    return len(w), len(at), min(at, default=None), max(at, default=None), ",".join(sorted(names))


def test_licenses(spark, texts):
    extra = [
        "under the MIT license cc-by-nc\ncc by nc apache license, version 2.0 under the mit license é ÀB", "Under the Mit License under the MIT license", "under the mit licenses", "cc by nc",
        "This work is licensed under the GNU General Public License, version 3 or any later version.", "SPDX-License-Identifier: LGPL-2.1", "see https://creativecommons.org/licenses/by-sa/4.0/", "BSD 3-Clause License",
    ]
    docs = odd_docs(spark, texts + extra)
    text_of = {r.doc_id: r.text for r in docs.collect()}
    for r in licenses.scan(docs).collect():
        assert (r.n_words, r.n_base, r.first_word, r.last_word, r.base_labels) == brute_license(text_of[r.doc_id])
        assert 0 <= r.score <= 1 and set(filter(None, r.base_labels.split(","))) <= set(r.labels.split(","))
    labels = {r.doc_id: r.labels for r in licenses.scan(docs).collect()}
    at = len(texts)
    assert labels[at + 4] == "gpl-3-or-later"  # the longer rule holds the shorter one inside
    assert labels[at + 5] == "lgpl-2.1" and labels[at + 6] == "cc-by-sa-4.0" and labels[at + 7] == "bsd-3-clause"
    assert len(licenses.rules()) > 300
    assert licenses.scan(docs.limit(0)).count() == 0


# --- 4 -----------------------------------------------------------------------------------------

def brute_best(model, word):
    """The best sum over all ways to cut a word."""
    best = [0.0] + [-np.inf] * len(word)
    for end in range(1, len(word) + 1):
        for start in range(end):
            if word[start:end] in model.score:
                best[end] = max(best[end], best[start] + model.score[word[start:end]][0])
        if word[end - 1] not in model.score:
            best[end] = max(best[end], best[end - 1] + model.unknown)
    return best[-1]


def test_pieces(spark, texts):
    model = pieces.Model()
    words = {w for t in texts if t and len(t) < 5000 for w in pieces.marked(t)} | {"", "日本語x", "zzqqxj", "thethethe"}
    for word, ids in model.best(list(words)).items():
        ids = np.frombuffer(ids, "<i4").tolist()
        total, left = 0.0, pieces.MARK + word
        k = 0
        while k < len(ids):
            if ids[k] in model.raw:
                n = len(left[0].encode())
                assert bytes(model.raw[i] for i in ids[k:k + n]) == left[0].encode()
                total, left, k = total + model.unknown, left[1:], k + n
            else:
                p = model.pieces[ids[k]]
                assert left.startswith(p)
                total, left, k = total + model.score[p][0], left[len(p):], k + 1
        assert not left and total == pytest.approx(brute_best(model, pieces.MARK + word))
    odd = ["a▁b  x▁ ▁▁", " ", "  ", " a", "▁", " x▁yz▁ q", "é\n\t ñ", "tail "]
    docs = odd_docs(spark, texts + odd)
    tokens = pieces.encode(docs)
    back = collections.Counter((r.doc_id, r.text) for r in pieces.decode(tokens).collect())
    assert back == collections.Counter((r.doc_id, r.text) for r in docs.collect())
    small = pieces.Encoder(model)
    one = [small.block([t])[0] for t in texts]
    assert one == pieces.Encoder(model).block(texts)


# --- 5 and 8 -----------------------------------------------------------------------------------

def held_out(query, spark, label, sf="/root/testdata/sf0.01"):
    got = query(spark, sf).toPandas()
    known = duckdb.sql(f"select doc_id, {label} as y from '{sf}/labels.parquet'").df()
    assert len(got) == duckdb.sql(f"select count(*) from '{sf}/documents.parquet'").fetchall()[0][0]
    assert got.score.between(0, 1).all()
    out = got[got.held_out].merge(known)
    return out


def test_toxicity_held_out(spark):
    out = held_out(toxicity.op5_toxicity, spark, "toxic")
    assert (out.predicted[out.y == 0] == 0).mean() > 0.97
    assert (out.score[out.y == 1].mean() > out.score[out.y == 0].mean() + 0.3)


def test_quality_held_out(spark):
    out = held_out(neighbours.op8_quality_classifier, spark, "quality")
    assert (out.predicted == out.y).mean() > 0.9
    assert (out.predicted[out.y == 1] == 1).mean() > 0.97


def test_toxicity_folding_and_exceptions():
    found = toxicity.Lexicon({" trash ": 4.0, " scum ": 4.0, " scum": 3.0}, (1.0, -2.0))
    m = found.matcher()
    plain = toxicity.Lexicon.total("you trash", m)
    assert plain > 0
    assert toxicity.Lexicon.total("you TR4$H", m) == plain and toxicity.Lexicon.total("you trаsh", m) == plain
    assert toxicity.Lexicon.total("a trash can", m) == 0 and toxicity.Lexicon.total("trashy", m) == 0
    assert toxicity.Lexicon.total("scum", m) == pytest.approx(4.0 / np.sqrt(1.01))
    assert toxicity.Lexicon.total("you trash " + "word " * 500, m) < plain
    assert toxicity.Lexicon.total(None, m) == 0.0 and toxicity.Lexicon({}, exceptions=()).matcher() is None


def test_classifiers_on_odd_rows(spark, texts):
    docs = odd_docs(spark, texts)
    labels = spark.createDataFrame([(i, i % 2, i % 3 == 0) for i in range(30)] + [(5, 1, True)], "doc_id long, quality int, t boolean").selectExpr("doc_id", "quality", "int(t) as toxic")
    n = docs.count()
    for score, fit in ((toxicity.score, toxicity.learn), (neighbours.score, neighbours.fit)):
        for lab in (labels, labels.limit(0), labels.where("quality = 1 and toxic = 1")):
            got = score(docs, fit(docs, lab)).collect()
            assert len(got) == n and all(0 <= r.score <= 1 for r in got)
        assert score(docs.limit(0), fit(docs.limit(0), labels)).count() == 0


# --- 6 -----------------------------------------------------------------------------------------

def brute_measure(t):
    t = t or ""
    w = re.findall(r"[^\x20\x09-\x0D]+", t)
    marked = set()
    windows = [tuple(w[i:i + 8]) for i in range(len(w) - 7)]
    many = collections.Counter(windows)
    for i, x in enumerate(windows):
        if many[x] > 1:
            marked |= set(range(i, i + 8))
    seen, again = set(), 0
    for line in t.split("\n"):
        again += line in seen and bool(re.search(r"[^\x20\x09-\x0D]", line))
        seen.add(line)
    return len(w), sum(map(len, w)), len(re.findall(r"[#*$%&|<>]", t)), again, len(marked)


def test_quality_rules(spark, texts):
    more = ["a b c d e f g h " * 5, "x y\nx y\n\n\nx y\n \n ", "# * & <tag> | 5%$", "one two three four five six seven eight nine " * 2 + "end", "a b\x85c d"]
    docs = odd_docs(spark, texts + more)
    text_of = {r.doc_id: r.text for r in docs.collect()}
    labeller = quality.Labeller()
    out = quality.quality_rules(docs, labeller).collect()
    assert len(out) == docs.count()
    for r in out:
        want = brute_measure(text_of[r.doc_id])
        assert (r.n_words, r.word_chars, r.n_symbols, r.n_dup_lines, r.n_repeat_words) == want
        assert r.base_failed == (want[0] < 20 or 100 * want[4] > 30 * want[0])
        assert not (r.base_failed and r.kept)
    kept = quality.keep(docs, labeller)
    assert kept.columns == docs.columns
    assert sorted(str(r.doc_id) for r in kept.collect()) == sorted(str(r.doc_id) for r in out if r.kept)
    assert quality.quality_rules(docs.limit(0), labeller).count() == 0


def test_labeller_against_enumeration():
    rng = np.random.default_rng(0)
    weight, move = rng.normal(size=len(quality.NAMES)), rng.normal(size=(2, 2))
    own = quality.Labeller(weight, move)
    docs = [[int(b) | 1 for b in rng.integers(0, 1 << len(quality.NAMES), n)] for n in (6, 4, 1)]
    x = [np.stack([quality._matrix([d[i]])[0] for d in docs if len(d) > i]) for i in range(6)]
    p, moves = own.marginals(x, [sum(len(d) > i for d in docs) for i in range(6)])
    for j, bits in enumerate(docs):
        f = quality._matrix(bits) @ weight
        score = {y: sum(f[i] for i in range(len(y)) if y[i]) + sum(move[a][b] for a, b in zip(y, y[1:])) for y in itertools.product((0, 1), repeat=len(bits))}
        best = max(score, key=score.get)
        assert own.decode(bits) == list(best)
        z = sum(map(np.exp, score.values()))
        for i in range(len(bits)):
            assert p[i][j] == pytest.approx(sum(np.exp(s) for y, s in score.items() if y[i]) / z)
        want = np.zeros((2, 2))
        for y, s in score.items():
            for a, b in zip(y, y[1:]):
                want[a, b] += np.exp(s) / z
        assert np.allclose(moves[j], want)


def test_labeller_learns():
    good, bad = quality.features("A plain line of some words here, it says.\nAnd a second one follows on it.")[0], quality.features("a | b | c | d | e\nTHE!! OF!! AND!!")[0]
    got = quality.Labeller().fit([(good, 1), (bad, 0)] * 5)
    assert got.decode(good) == [1, 1] and got.decode(bad) == [0, 0]
    assert np.array_equal(quality.Labeller().fit([(good, 1)]).weight, quality.Labeller().weight)


# --- 7 -----------------------------------------------------------------------------------------

def test_neighbours(spark):
    rng = np.random.default_rng(4)
    centres = rng.normal(size=(8, 16))
    x = centres[rng.integers(0, 8, 700)] + 0.4 * rng.normal(size=(700, 16))
    x[100:160] = x[100]  # one common vector
    x *= rng.uniform(0.5, 2.0, (700, 1))
    x[100:160] = x[100]
    rows = [(i, [float(np.float32(c)) for c in v], 0) for i, v in enumerate(x)]
    rows += [(1000, None, 0), (1020, [0.0] * 16, 0), (1040, [float("nan")] * 16, 0), (1060, [1.0, None] * 8, 0), (1080, [1.0] * 3, 0), (1100, [], 0), (20, rows[20][1], 0), (None, rows[0][1], 0)]
    data = spark.createDataFrame(rows, "vec_id long, embedding array<float>, score int")
    got = forest.search(data, data.where("vec_id % 20 = 0").select(data.vec_id.alias("query_id")).distinct()).collect()
    vec = np.array([r[1] for r in rows[:700]], float)
    by = collections.defaultdict(list)
    for r in got:
        by[r.query_id].append(r)
    assert set(by) == set(range(0, 700, 20))
    met = []
    for q, rs in by.items():
        rs.sort(key=lambda r: r["rank"])
        assert [r["rank"] for r in rs] == list(range(1, 21))
        s = vec @ vec[q]
        assert all(r.score == pytest.approx(s[r.vec_id], rel=1e-12) and r.vec_id != q for r in rs)
        assert [(-r.score, r.vec_id) for r in rs] == sorted((-r.score, r.vec_id) for r in rs)
        s[q] = -np.inf
        best = np.lexsort((np.arange(700), -np.round(s, 9)))[:20]
        met.append(len(set(best) & {r.vec_id for r in rs}) / 20)
    assert np.mean(met) >= 0.9
    few = spark.createDataFrame(rows[:5], data.schema)
    assert len(forest.search(few, few.where("vec_id = 0").select(few.vec_id.alias("query_id"))).collect()) == 4
    none = data.limit(0)
    assert forest.search(none, none.select(none.vec_id.alias("query_id"))).count() == 0


def test_neighbours_unlike_the_sample(spark):
    """Queries outside the cluster that the sample comes from have all their rows; exact ones where none of the levels has the budget."""
    rng = np.random.default_rng(4)
    vec = 0.02 * rng.standard_normal((6000, 16)) + np.eye(16)[0]
    vec[:3] = (-np.eye(16)[0], -0.3 * np.eye(16)[0] + 0.2 * np.eye(16)[3], 0.05 * np.eye(16)[5])
    data = spark.createDataFrame([(i, v.tolist()) for i, v in enumerate(vec)], "vec_id long, embedding array<double>")
    ask = data.where("vec_id < 3 or vec_id % 20 = 7").select(data.vec_id.alias("query_id"))
    by = collections.defaultdict(list)
    for r in forest.search(data, ask).collect():
        by[r.query_id].append(r.vec_id)
    assert len(by) == 303 and all(len(x) == 20 for x in by.values())
    s = vec @ vec[0]
    s[0] = -np.inf
    assert set(by[0]) == set(np.argsort(-s, kind="stable")[:20].tolist())


@pytest.mark.parametrize("n", [2, 12, 20])
def test_neighbours_of_few_rows(spark, n):
    rng = np.random.default_rng(n)
    data = spark.createDataFrame([(i, rng.standard_normal(8).tolist()) for i in range(n)], "vec_id long, embedding array<double>")
    got = collections.Counter(r.query_id for r in forest.search(data, data.select(data.vec_id.alias("query_id"))).collect())
    assert got == {i: n - 1 for i in range(n)}


# --- 9 -----------------------------------------------------------------------------------------

def brute_private(t):
    t, out = t or "", []

    def digits(m):
        return re.sub("[^0-9]", "", m.group())

    def luhn(d):
        return sum(k - 9 if (k := int(c) * (1 + i % 2)) > 9 else k for i, c in enumerate(reversed(d))) % 10 == 0

    out += [("email", m) for m in re.finditer(r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+", t)]
    out += [("ip", m) for m in re.finditer(r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)", t) if all(int(p) <= 255 for p in m.group().split("."))]
    out += [("card", m) for m in re.finditer(r"[0-9]([\x20-]?[0-9])+", t) if 16 <= len(digits(m)) <= 19 and luhn(digits(m))]
    out += [("phone", m) for m in re.finditer(r"\+[0-9][\x20().0-9-]+[0-9]", t) if 8 <= len(digits(m)) <= 15]
    return [(k, m.start(), m.end()) for k, m in out]


def test_private(spark, texts):
    more = [
        "a@b.c..d@e.f x+y@q.w.e a@b.com@c.org @x a@b", "1.2.3.4.5.6.7.8 256.1.1.1 0000255.1.1.1 99999999999999999999999.1.1.1 1.2.3",
        "4539 1488 0343 6467 x 4539-1488-0343-6467 -4539148803436467- 1  2 45391488034364671 4539 1488 0343 646 7", "+1 (017) 555-7713 +123 +12345678901234567 ++4912345678. é€😀 +49 123 45678-)", "5 4539148803436467 1.1.1.1",
        "7 " * 5000,
    ]
    more += [f"some words then call me {x} and more" for x in ("+49 123 4567890", "+1 (017) 555-7713", "+44 20 7946 0958", "+33 1 2345 6789")] + ["she said: call me 0171-5557713 tomorrow", "the year was 1999 or so"]
    docs = odd_docs(spark, texts + more)
    text_of = {r.doc_id: r.text for r in docs.collect()}
    out = private.extract(docs).collect()
    assert len(out) == docs.count()
    for r in out:
        assert [tuple(s) for s in r.base] == brute_private(text_of[r.doc_id])
        assert r["all"][:len(r.base)] == r.base
    found = {r.doc_id: [text_of[r.doc_id][s.a:s.b] for s in r["all"] if s.kind == "context"] for r in out}
    assert found[len(texts + more) - 2] == ["0171-5557713"]
    assert not found[len(texts + more) - 1]
    assert private.extract(docs.limit(0)).count() == 0


# --- 10 ----------------------------------------------------------------------------------------

def brute_components(rows, bits=3):
    fp = [simhash.fingerprint(t) for _, t in rows]
    root = list(range(len(rows)))

    def find(i):
        while root[i] != i:
            i = root[i]
        return i

    for i in range(len(rows)):
        for j in range(i):
            if (fp[i] ^ fp[j]).bit_count() <= bits:
                root[find(i)] = find(j)
    least = {}
    for i, (d, _) in enumerate(rows):
        if d is not None:
            least[find(i)] = min(least.get(find(i), d), d)
    return collections.Counter((str(d), fp[i], least.get(find(i))) for i, (d, _) in enumerate(rows))


def test_simhash(spark, texts):
    docs = odd_docs(spark, texts)
    rows = [(r.doc_id, r.text) for r in docs.collect()]
    got = collections.Counter((str(r.doc_id), r.fp % (1 << 64), r.component_id) for r in simhash.near_duplicates(docs).collect())
    assert got == brute_components(rows)
    assert simhash.near_duplicates(docs.limit(0)).count() == 0


def test_simhash_bits():
    import xxhash

    text = "The quick\tbrown fox\njumps Over the lazy dog"
    w = text.lower().split()
    h = [xxhash.xxh64_intdigest(" ".join(w[i:i + 3]).encode(), 42) for i in range(len(w) - 2)]
    want = sum(1 << b for b in range(64) if 2 * sum(x >> b & 1 for x in h) > len(h))
    assert simhash.fingerprint(text) == want
    assert simhash.fingerprint(None) == 0 == simhash.fingerprint(" \n")


def test_links_keep_all_components(spark):
    """Long posting lists: thousands of values that differ in few bits."""
    rng = np.random.default_rng(2)
    base = rng.integers(0, 1 << 62, 4)
    fps = sorted({int(b) ^ sum(1 << int(k) for k in rng.choice(64 if i % 2 else 16, rng.integers(0, 9), replace=False)) for i in range(1500) for b in base})
    fps = [f - (1 << 64) if f >= 1 << 63 else f for f in fps]
    found = simhash.links(spark.createDataFrame([(f,) for f in fps], "fp long")).collect()

    def groups(edges):
        root = {f: f for f in fps}
        def find(i):
            while root[i] != i:
                root[i] = root[root[i]]
                i = root[i]
            return i
        for a, b in edges:
            root[find(a)] = find(b)
        out = collections.defaultdict(set)
        for f in fps:
            out[find(f)].add(f)
        return sorted(map(sorted, out.values()))

    a = np.array(fps, dtype=np.int64).view(np.uint64)
    every = [(fps[i], fps[j]) for i in range(len(a)) for j in np.flatnonzero(np.bitwise_count(a ^ a[i]) <= 3) if j > i]
    assert groups((r.a, r.b) for r in found) == groups(every)
