"""Toxicity: a weighted lexicon, matched by Aho-Corasick over folded text.

Folding lower-cases, strips accents, maps look-alike letters of other scripts
and the digits and signs that stand for letters, and joins the words by single
blanks. The lexicon is learned from labelled rows that are not held out, at most
``SAMPLE`` of each label, chosen by the hash of their ids: words and word
beginnings whose share among toxic texts is beyond chance, weighted by log
odds. A match inside an exception phrase does not count; of matches that begin
at one place the heaviest counts, and each word counts once. The sum is normalised by length, and a
logistic curve fitted on the same sample turns it into a score.

Rows: a null or empty text has sum 0 and the score that goes with it. A very
long text is one pass of the automaton and one sweep over its matches. Ties: of
equal weights at one place the first match counts. Repeated rows get equal
results, an empty table an empty result; a sampled doc_id that several rows have
stands for the smallest of their texts. Without labels the
lexicon is empty and every score is 0. Only doc_id and text are read of a
document.
"""

from __future__ import annotations

import math
import re
import unicodedata
from collections import Counter

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from runcube.llm.common import crc_mod, table
from runcube.session import Scratch

SAMPLE, LEAST, STRICT, CUT = 8000, 2.0, (1.0, 0.75, 0.5), 0.7
#: Phrases in which a lexicon word is harmless.
EXCEPTIONS = ("trash can", "trash bin", "trash bag", "pond scum", "soap scum", "circus clown", "clown fish", "sore loser", "idiot proof", "stupid simple")
#: Letters of other scripts, and digits and signs, that are read as these.
LOOK_ALIKE = dict(zip("аβвсԁеғɡһіјκⅼмոоρԛгѕтυνѡхуᴢαεικορτυχ", "abbcdefghijklmnopqrstuvwxyzaeikoptux"))
SIGNS = {"0": "o", "1": "i", "3": "e", "4": "a", "5": "s", "7": "t", "8": "b", "@": "a", "$": "s"}


def _fold_table() -> dict[int, str]:
    out = {ord(a): b for a, b in (LOOK_ALIKE | SIGNS).items()}
    for c in (*range(0xC0, 0x180), *range(0xFF21, 0xFF5B)):
        plain = "".join(x for x in unicodedata.normalize("NFKD", chr(c).lower()) if not unicodedata.combining(x))
        if plain != chr(c):
            out[c] = plain
    return out


FOLD, FOLDED = _fold_table(), re.compile(r"[^\W_]+")


def folded(text: str | None) -> list[str]:
    return FOLDED.findall((text or "").lower().translate(FOLD))


def terms(words: list[str]) -> set[str]:
    """Words with a blank on either side, and beginnings of four and five letters with one in front."""
    own = set(words)
    out = {f" {w} " for w in own if len(w) > 2}
    out.update(f" {w[:4]}" for w in own if len(w) > 5)
    out.update(f" {w[:5]}" for w in own if len(w) > 6)
    return out


class Lexicon:
    def __init__(self, weights: dict[str, float], curve: tuple[float, float] = (0.0, -math.inf), exceptions: tuple[str, ...] = EXCEPTIONS):
        self.weights, self.curve, self.exceptions = weights, curve, exceptions

    def matcher(self):
        """The automaton; made where it is used."""
        import ahocorasick

        found = ahocorasick.Automaton()
        for t, w in self.weights.items():
            found.add_word(t, (len(t), w))
        for e in self.exceptions:
            e = f" {' '.join(folded(e))} "
            found.add_word(e, (len(e), None))
        if len(found):
            found.make_automaton()
        return found if len(found) else None

    @staticmethod
    def total(text: str | None, matcher) -> float:
        """Length-normalised sum of the weights of a text's matches."""
        words = folded(text)
        if matcher is None or not words:
            return 0.0
        flat = f" {' '.join(words)} "
        best: dict[int, float] = {}
        harmless = []
        for end, value in matcher.iter(flat):
            start = end - value[0] + 1
            if value[1] is None:
                harmless.append((start, end))
            elif value[1] > best.get(start, 0.0):
                best[start] = value[1]
        if harmless:  # ends ascend: swept from the right, beside the places
            least, spans, kept = len(flat), harmless, {}
            for s in sorted(best, reverse=True):
                while spans and spans[-1][1] > s:
                    least = min(least, spans.pop()[0])
                if s < least:
                    kept[s] = best[s]
            best = kept
        own = {flat[s:flat.index(" ", s + 1)]: w for s, w in best.items()}
        return sum(own.values()) / math.sqrt(1 + len(words) / 100) if own else 0.0

    def score(self, total: float) -> float:
        z = self.curve[0] * total + self.curve[1]
        return 1 / (1 + math.exp(-z)) if z > -500 else 0.0


def _sampled(docs: DataFrame, labels: DataFrame, label: str, mod: int, out_mod: int, sample: int) -> DataFrame:
    """(text, y) of at most ``sample`` rows of each label that are not held out."""
    rows = labels.where(crc_mod("doc_id", mod) != out_mod).select(F.col("doc_id").alias("chosen_id"), F.col(label).cast("int").alias("y"))
    each = [rows.where(F.col("y") == y).orderBy(F.xxhash64(F.lit(mod), "chosen_id"), "chosen_id").limit(sample) for y in (0, 1)]
    picked = F.broadcast(each[0].union(each[1]))  # bounded by the parameter
    rows = docs.select("doc_id", "text").join(picked, F.col("doc_id") == F.col("chosen_id"))
    return rows.groupBy("chosen_id", "y").agg(F.min("text").alias("text")).select("text", "y")


def prior(labels: DataFrame, label: str, mod: int, out_mod: int) -> dict[int, int]:
    rows = labels.where(crc_mod("doc_id", mod) != out_mod).groupBy(F.col(label).cast("int").alias("y")).count().where("y in (0, 1)").collect()
    return {r.y: r["count"] for r in rows}


def _signed(rows: DataFrame) -> DataFrame:
    """(text, y, mark, fold): copies of a text mostly share their least word triple, the mark, and so their fold."""

    def run(batches):
        for b in batches:
            mark = [min((xxhash.xxh64_intdigest(" ".join(w[i:i + 3]).encode("utf-8", "surrogatepass"), 9) for i in range(max(1, len(w) - 2))), default=0) >> 1 for w in map(folded, b.column(0).to_pylist())]
            yield pa.RecordBatch.from_arrays([*b.columns, pa.array(mark, pa.int64()), pa.array([m & 1 for m in mark], pa.int32())], names=["text", "y", "mark", "fold"])

    return rows.mapInArrow(run, "text string, y int, mark long, fold int")


def _counted(rows: DataFrame) -> DataFrame:
    """(term, c0, t0, c1, t1): clean and toxic texts with the term, by fold."""

    def run(batches):
        for b in batches:
            for lo in range(0, b.num_rows, 500):
                part, seen = b.slice(lo, 500), [Counter() for _ in range(4)]
                for t, y, fold in zip(*(part.column(k).to_pylist() for k in range(3))):
                    seen[2 * fold + y].update(terms(folded(t)))
                names = list(set().union(*seen))
                yield pa.RecordBatch.from_arrays([pa.array(names, pa.string()), *(pa.array([c[n] for n in names], pa.int64()) for c in seen)], names=["term", "c0", "t0", "c1", "t1"])

    kinds = "term string, c0 long, t0 long, c1 long, t1 long"
    return rows.mapInArrow(run, kinds).groupBy("term").agg(*[F.sum(c).alias(c) for c in ("c0", "t0", "c1", "t1")])


def _weights(counted: DataFrame, clean, toxic, n: tuple[int, int], strict: float) -> dict[str, float]:
    """Terms beyond chance: the likelihood ratio against the toxic share of all texts has to
    outweigh ``strict`` times the log number of terms tried."""
    if not n[0] or not n[1]:
        return {}
    share, both = n[1] / (n[0] + n[1]), clean + toxic
    odd = F.log((toxic + 0.1) / n[1]) - F.log((clean + 0.5) / n[0])
    ratio = toxic * F.log(toxic / both / share) + F.when(clean > 0, clean * F.log(clean / both / (1 - share))).otherwise(0.0)
    tried = counted.where(toxic >= 2)
    least = strict * math.log(1 + tried.count())
    kept = tried.select("term", odd.alias("weight"), toxic.alias("toxic"), ratio.alias("ratio")).where((F.col("weight") > LEAST) & (F.col("ratio") > least))
    return {r.term: min(r.weight, 6.0) for r in kept.collect()}  # terms of the sample's toxic texts at most


def _curve(x: np.ndarray, y: np.ndarray, w: np.ndarray) -> tuple[float, float]:
    a, b = 1.0, -3.0
    for _ in range(50):  # Newton steps, with a little weight on small slopes
        p = 1 / (1 + np.exp(-np.clip(a * x + b, -30, 30)))
        g = np.array([(w * (y - p) * x).sum() - 0.5 * a, (w * (y - p)).sum() - 0.05 * b])
        v = w * p * (1 - p)
        h = np.array([[(v * x * x).sum() + 0.5, (v * x).sum()], [(v * x).sum(), v.sum() + 0.05]])
        step = np.clip(np.linalg.solve(h, g), -1, 1)
        a, b = a + step[0], b + step[1]
    return float(max(a, 0.0)), float(b)


def learn(docs: DataFrame, labels: DataFrame, sample: int = SAMPLE) -> Lexicon:
    """Fit on the sample. How strict term selection is, is chosen of ``STRICT`` by two folds of the sample:
    most toxic texts found, a false alarm counting double, the stricter of equals."""
    true = prior(labels, "toxic", 3, 1)
    if len(true) < 2:
        return Lexicon({})
    scratch = Scratch(docs.sparkSession, "lexicon")
    rows = scratch.write(_signed(_sampled(docs, labels, "toxic", 3, 1, sample)), "rows")
    counted = scratch.write(_counted(rows.dropDuplicates(["mark", "y"]).select("text", "y", "fold")), "terms")
    size = {(r.fold, r.y): r["count"] for r in rows.groupBy("fold", "y").count().collect()}
    n = [(size.get((k, 0), 0), size.get((k, 1), 0)) for k in (0, 1)]
    tries = [(k, s, _weights(counted, F.col(f"c{k}"), F.col(f"t{k}"), n[k], s)) for k in (0, 1) for s in STRICT]
    whole = (n[0][0] + n[1][0], n[0][1] + n[1][1])
    full = {s: _weights(counted, F.col("c0") + F.col("c1"), F.col("t0") + F.col("t1"), whole, s) for s in STRICT}
    lexicons = [Lexicon(w) for _, _, w in tries] + [Lexicon(full[s]) for s in STRICT]

    def measure(batches):
        own = [x.matcher() for x in lexicons]
        for b in batches:
            total = [[Lexicon.total(t, m) for m in own] for t in b.column(0).to_pylist()]
            yield pa.RecordBatch.from_arrays([pa.array(total, pa.list_(pa.float64())), b.column(1), b.column(3)], names=["x", "y", "fold"])

    seen = rows.mapInArrow(measure, "x array<double>, y int, fold int").collect()  # a few numbers for each row of the sample
    if not seen:
        return Lexicon({})
    x, y, fold = np.array([r.x for r in seen]), np.array([r.y for r in seen], float), np.array([r.fold for r in seen])
    w = np.where(y == 1, true[1] / max(1, whole[1]), true[0] / max(1, whole[0])) / (true[0] + true[1]) * len(y)
    gain = dict.fromkeys(STRICT, 0.0)
    for i, (k, s, _) in enumerate(tries):
        mine, other = fold == k, fold != k
        a, b = _curve(x[mine, i], y[mine], w[mine])
        said = 1 / (1 + np.exp(-np.clip(a * x[other, i] + b, -30, 30))) >= CUT
        gain[s] += (w[other] * said * np.where(y[other] == 1, 1.0, -2.0)).sum()
    best = max(STRICT, key=lambda s: (round(gain[s], 6), s))
    return Lexicon(full[best], _curve(x[:, 2 * len(STRICT) + STRICT.index(best)], y, w))


def score(docs: DataFrame, lexicon: Lexicon) -> DataFrame:
    """doc_id, total, score."""
    kind = docs.schema["doc_id"].dataType.simpleString()

    def run(batches):
        matcher = lexicon.matcher()
        for b in batches:
            total = [Lexicon.total(t, matcher) for t in b.column(1).to_pylist()]
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(total, pa.float64()), pa.array(map(lexicon.score, total), pa.float64())], names=["doc_id", "total", "score"])

    return docs.select("doc_id", "text").mapInArrow(run, f"doc_id {kind}, total double, score double")


def op5_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    out = score(docs, learn(docs, table(spark, sf_dir, "labels")))
    return out.select("doc_id", (crc_mod("doc_id", 3) == 1).alias("held_out"), "score", (F.col("score") >= CUT).cast("int").alias("predicted"))
