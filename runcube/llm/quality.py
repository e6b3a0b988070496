"""Quality rules: counts over a text, and a line labeller with content and boilerplate.

Each line gets a set of binary features. A linear-chain conditional random
field over the two labels, trained here, is decoded with Viterbi; the share of
words on content lines decides, after the base rules, whether a text stays.

Training takes at most ``SAMPLE`` labelled documents of each quality, chosen by
the hash of their ids, and of one with more than ``LINES`` lines as many
consecutive ones at a place that a hash chooses. Only documents are labelled;
lines get theirs from where lines like them stand: features that are found in
good documents ``CLEAR`` times as often as in bad ones, each document weighing
the same, make a line content wherever it is, the reverse boilerplate; others
take their document's label, blank ones that of the line before. So a text can
be part content, part boilerplate. Weights are the maximum a posteriori ones
around ``PRIOR``; without labels, or with one class alone, they are ``PRIOR``
itself.

Rows: a null text is an empty one, has no words and fails the base rule. A very
long text is one pass over its lines. Ties: of equally good labellings the one
with content wins. Repeated rows get equal results; a sampled doc_id that
several rows have stands for the smallest of their texts. An empty table gives
an empty result. Columns
other than ``doc_id`` and ``text`` are passed through by ``keep`` and otherwise
not read, whatever their names.
"""

from __future__ import annotations

import zlib
from collections import Counter
from operator import eq

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from runcube.llm.common import table

SAMPLE, LINES, CLEAR, EPOCHS, MIN_SHARE = 1000, 256, 4.0, 60, 0.5
SYMBOLS, BLANK = "#*$%&|<>", " \t\n\v\f\r"

#: Evidence for "content" of each feature, before any training.
PRIOR = {
    "always": 1.0, "some symbols": -1.5, "many symbols": -2.0, "bars": -1.5, "capitals": -2.0, "shouts": -1.5,
    "repeats its words": -2.5, "few different words": -1.5, "very short": -0.3, "long": 0.5, "a sentence": 0.5,
    "seen before": -1.0, "figures": -0.7, "first or last": 0.0, "blank": 0.0,
}
NAMES = list(PRIOR)
STAY = 1.0  # prior weight of keeping the label from line to line


def line_features(line: str, words: list[str], seen: bool, edge: bool) -> int:
    """A line's features as bits, in the order of NAMES."""
    n = len(words)
    if not n:
        return 1 | 16384
    symbols = sum(map(line.count, SYMBOLS))
    once = len(set(words))
    f = 1
    if symbols * 20 > len(line):
        f |= 2
    if symbols * 8 > len(line):
        f |= 4
    if words.count("|") * 4 >= n:
        f |= 8
    if n > 2 and line.isupper():
        f |= 16
    if line.count("!!") * 4 > n:
        f |= 32
    if n > 3 and sum(map(eq, words, words[1:])) * 4 > n:
        f |= 64
    if n > 7 and once * 3 < n:
        f |= 128
    if n < 3:
        f |= 256
    if n > 15:
        f |= 512
    if line.rstrip()[-1] in ".?!":
        f |= 1024
    if seen:
        f |= 2048
    if sum(map(line.count, "0123456789")) * 4 > len(line):
        f |= 4096
    if edge:
        f |= 8192
    return f


def features(text: str | None) -> tuple[list[int], list[int]]:
    """Of each line: its features and its number of words."""
    lines, seen, out, size = (text or "").split("\n"), set(), [], []
    for i, line in enumerate(lines):
        words = line.split()
        out.append(line_features(line, words, line in seen, i in (0, len(lines) - 1)))
        size.append(len(words))
        seen.add(line)
    return out, size


def _matrix(bits: list[int]) -> np.ndarray:
    return (np.asarray(bits, np.int64)[:, None] >> np.arange(len(NAMES)) & 1).astype(float)


class Labeller:
    """Chain of labels 0 (boilerplate) and 1 (content); only label 1 has line weights."""

    def __init__(self, weight: np.ndarray | None = None, stay: np.ndarray | None = None):
        self.weight = np.array(list(PRIOR.values())) if weight is None else weight
        self.move = np.array([[STAY, 0.0], [0.0, STAY]]) if stay is None else stay

    def decode(self, bits: list[int]) -> list[int]:
        """Viterbi; of equally good ways the one with content."""
        score = (_matrix(bits) @ self.weight).tolist()
        (a, b), (c, d) = self.move.tolist()
        zero, one, back = 0.0, score[0], []
        for s in score[1:]:
            z, o = zero + a, one + c
            y, p = zero + b, one + d
            back.append((o >= z, p >= y))
            zero, one = max(z, o), max(y, p) + s
        at = int(one >= zero)
        out = [at]
        for step in reversed(back):
            at = int(step[at])
            out.append(at)
        return out[::-1]

    def marginals(self, x: np.ndarray, alive: list[int]) -> tuple[np.ndarray, np.ndarray]:
        """Of texts sorted from the longest, laid out line by line: x[i] has the i-th
        lines of the alive[i] texts that have one. Content probabilities in that
        layout, and the expected moves of each text.
        """
        e = [np.stack([np.zeros(len(f)), f @ self.weight], 1) for f in x]
        fore = [e[0]]
        for i in range(1, len(e)):
            f = fore[-1][:alive[i]]
            fore.append(e[i] + np.logaddexp(f[:, :1] + self.move[0], f[:, 1:] + self.move[1]))
        aft = [np.zeros_like(f) for f in fore]
        for i in range(len(e) - 2, -1, -1):
            t = e[i + 1] + aft[i + 1]
            aft[i][:alive[i + 1]] = np.logaddexp(self.move[:, 0] + t[:, :1], self.move[:, 1] + t[:, 1:])
        z = np.logaddexp(*(fore[0] + aft[0]).T)
        moves = np.zeros((alive[0], 2, 2))
        for i in range(1, len(e)):
            n = alive[i]
            moves[:n] += np.exp(fore[i - 1][:n, :, None] + self.move + (e[i] + aft[i])[:, None, :] - z[:n, None, None])
        return [np.exp(f + a - z[:len(f), None])[:, 1] for f, a in zip(fore, aft)], moves

    def fit(self, docs: list[tuple[list[int], int]], epochs: int = EPOCHS, pull: float = 0.05) -> Labeller:
        """Gradient ascent on the mean log likelihood of a document less ``pull`` times the squared distance to the prior."""
        if len({y for _, y in docs}) < 2:
            return self
        docs = sorted(docs, key=lambda d: -len(d[0]))
        lines = line_labels(docs)
        length, y = np.array([len(b) for b, _ in docs]), np.array([k for _, k in docs])
        weight = 0.5 / np.bincount(y, minlength=2)[y] / length
        alive = [int((length > i).sum()) for i in range(length[0])]
        x = [_matrix([docs[j][0][i] for j in range(n)]) for i, n in enumerate(alive)]
        z = [np.array([lines[j][i] for j in range(n)]) for i, n in enumerate(alive)]
        start, begun = self.weight.copy(), self.move.copy()
        seen = np.array([[[sum(a == p and b == q for a, b in zip(own, own[1:])) for q in (0, 1)] for p in (0, 1)] for own in lines], float)
        for epoch in range(epochs):
            p, moves = self.marginals(x, alive)
            g = sum((weight[:n] * (z[i] - p[i])) @ x[i] for i, n in enumerate(alive))
            h = (weight[:, None, None] * (seen - moves)).sum(0)
            rate = 4.0 / (1 + epoch / 30)
            self.weight = self.weight + rate * (g - 0.1 * pull * (self.weight - start))
            self.move = self.move + rate * (h - pull * (self.move - begun))
        return self

    def content_share(self, bits: list[int], size: list[int]) -> float:
        total = sum(size)
        return sum(n for n, y in zip(size, self.decode(bits)) if y) / total if total else 0.0


def line_labels(docs: list[tuple[list[int], int]], clear: float = CLEAR) -> list[list[int]]:
    """A label for each line of labelled documents, by the documents in which lines with its features stand."""
    many = Counter(y for _, y in docs)
    mass: dict[int, list[float]] = {}
    for bits, y in docs:
        for b in bits:
            mass.setdefault(b, [0.0, 0.0])[y] += 1 / len(bits) / many[y]
    known = {b: int(good > bad) for b, (bad, good) in mass.items() if max(good, bad) >= clear * min(good, bad)}
    out = []
    for bits, y in docs:
        own: list[int] = []
        for b in bits:
            own.append((own[-1] if own else y) if b & 16384 else known.get(b, y))
        out.append(own)
    return out


def _window(bits: list[int], most: int) -> list[int]:
    if len(bits) <= most:
        return bits
    at = zlib.crc32(np.asarray(bits, np.int32).tobytes()) % (len(bits) - most + 1)
    return bits[at:at + most]


def train(docs: DataFrame, labels: DataFrame, sample: int = SAMPLE) -> Labeller:
    """At most ``sample`` labelled documents of each quality; their features are made where they lie."""
    chosen = [
        labels.where(F.col("quality") == q).select(F.col("doc_id").alias("chosen_id"), F.col("quality").cast("int").alias("y"))
        .orderBy(F.xxhash64(F.lit(6), "chosen_id"), "chosen_id").limit(sample)
        for q in (0, 1)
    ]
    picked = F.broadcast(chosen[0].union(chosen[1]))  # twice ``sample`` rows at most

    def run(batches):
        for b in batches:
            bits = [_window(features(t)[0], LINES) for t in b.column(1).to_pylist()]
            yield pa.RecordBatch.from_arrays([b.column(0), b.column(2), pa.array(bits, pa.list_(pa.int32()))], names=["doc_id", "y", "bits"])

    rows = docs.select("doc_id", "text").join(picked, F.col("doc_id") == F.col("chosen_id"))
    rows = rows.groupBy(F.col("doc_id").cast("long").alias("doc_id"), "y").agg(F.min("text").alias("text")).select("doc_id", "text", "y")
    rows = rows.mapInArrow(run, "doc_id long, y int, bits array<int>").collect()  # 2 * sample * LINES numbers at most
    return Labeller().fit([(r.bits, r.y) for r in sorted(rows, key=lambda r: (r.doc_id is None, r.doc_id, r.bits))])


def repeated_words(words: list, window: int = 8) -> int:
    """Words in windows that are found twice or more, the first place included."""
    if len(words) <= window:
        return 0
    windows = list(zip(*(words[i:] for i in range(window))))
    if len(set(windows)) == len(windows):
        return 0
    many, reach, total = Counter(windows), 0, 0
    for i, w in enumerate(windows):
        if many[w] > 1:
            total += i + window - max(reach, i)
            reach = i + window
    return total


def measure(text: str | None) -> tuple[int, int, int, int, int]:
    """n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words."""
    text = text or ""
    words = text.encode("utf-8", "surrogatepass").split()  # bytes: white space is ASCII's
    seen, again = set(), 0
    for line in text.split("\n"):
        if line in seen:
            again += bool(line.strip(BLANK))
        else:
            seen.add(line)
    return len(words), len(text) - sum(map(text.count, BLANK)), sum(map(text.count, SYMBOLS)), again, repeated_words(words)


def verdict(text: str | None, labeller: Labeller, min_share: float) -> tuple[tuple, bool, float, bool]:
    m = measure(text)
    failed = m[0] < 20 or 100 * m[4] > 30 * m[0]
    share = labeller.content_share(*features(text))
    return m, failed, share, not failed and share >= min_share


def quality_rules(docs: DataFrame, labeller: Labeller, min_share: float = MIN_SHARE) -> DataFrame:
    """doc_id, the five counts, base_failed, content_share, kept."""
    kind = docs.schema["doc_id"].dataType.simpleString()
    names = ["n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words"]

    def run(batches):
        for b in batches:
            m, failed, share, kept = zip(*[verdict(t, labeller, min_share) for t in b.column(1).to_pylist()]) if b.num_rows else [()] * 4
            yield pa.RecordBatch.from_arrays(
                [b.column(0), *(pa.array([x[k] for x in m], pa.int64()) for k in range(5)), pa.array(failed, pa.bool_()), pa.array(share, pa.float64()), pa.array(kept, pa.bool_())],
                names=["doc_id", *names, "base_failed", "content_share", "kept"],
            )

    return docs.select("doc_id", "text").mapInArrow(run, f"doc_id {kind}, {', '.join(f'{n} long' for n in names)}, base_failed boolean, content_share double, kept boolean")


def keep(docs: DataFrame, labeller: Labeller, min_share: float = MIN_SHARE) -> DataFrame:
    """The rows whose text stays, with all their columns."""
    at = docs.columns.index("text")

    def run(batches):
        for b in batches:
            yield b.filter(pa.array([verdict(t, labeller, min_share)[3] for t in b.column(at).to_pylist()], pa.bool_()))

    return docs.mapInArrow(run, docs.schema)


def op6_quality_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    return quality_rules(docs, train(docs, table(spark, sf_dir, "labels")))
