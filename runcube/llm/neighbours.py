"""Quality classifier: neighbours vote in a latent space.

A text becomes two bags, hashed: its words and their shapes (runs of letters,
digits and signs). Both are weighted by rarity and scaled to length one; a
truncated singular value decomposition, fitted on at most ``SAMPLE`` labelled
rows of each label that are not held out, gives the latent axes. The vectors of
that sample, at most twice ``SAMPLE`` times ``AXES`` numbers, are broadcast;
exact cosine products with all of them are computed in blocks for every text,
and the ``NEAREST`` vote with their similarity, labels weighted back to their
true shares.

Rows: a text without words has no direction and gets the share of label 1. A
very long text is two bags like any other. Ties: of equally near voters any make
up the number, so a tie at its edge may fall either way, alike in all reruns.
Repeated rows get equal results; an empty table an empty result. Without labels
of both kinds every score is the share of label 1, or 0.5 without any. Only
doc_id and text are read of a document.
"""

from __future__ import annotations

import re
import zlib
from collections import Counter
from operator import eq

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from runcube.llm.common import crc_mod, table
from runcube.llm.toxicity import _sampled, prior

SAMPLE, WORDS, SHAPES, AXES, NEAREST, CUT, BLOCK, CACHE = 1000, 1024, 512, 48, 15, 0.3, 256, 200_000
_RUNS = ((re.compile(r"[^\W\d_]+"), None), (re.compile(r"\d+"), "9"))


def shape(word: str) -> str:
    """Runs of letters become X, Xx or x, digits 9; other characters stay."""
    out = _RUNS[0][0].sub(lambda m: "X" if m[0].isupper() and len(m[0]) > 1 else "Xx" if m[0][:1].isupper() else "x", word)
    return _RUNS[1][0].sub("9", out)


class Bags:
    def __init__(self):
        self.known: dict[str, tuple[int, int]] = {}

    def of(self, text: str | None) -> np.ndarray | None:
        """Counts by bucket; the bucket after the shapes counts words that follow themselves."""
        words = (text or "").split()
        if not words:
            return None
        if len(self.known) > CACHE:
            self.known = {}
        know, many = self.known, Counter(words)
        for w in [w for w in many if w not in know]:
            know[w] = (zlib.crc32(w.lower().encode("utf-8", "surrogatepass")) % WORDS, WORDS + zlib.crc32(shape(w).encode("utf-8", "surrogatepass")) % (SHAPES - 1))
        at = np.array([know[w] for w in many], np.int64)
        n = np.fromiter(many.values(), float, len(many))
        counts = np.bincount(at.T.ravel(), np.concatenate([n, n]), WORDS + SHAPES)
        counts[-1] = sum(map(eq, words, words[1:]))
        return counts


def dense(texts: list[str | None], bags: Bags, rarity: np.ndarray | None = None) -> np.ndarray:
    x = np.zeros((len(texts), WORDS + SHAPES))
    for i, t in enumerate(texts):
        if (counts := bags.of(t)) is not None:
            x[i] = counts
    x[:, :WORDS] = np.log1p(x[:, :WORDS])
    if rarity is not None:
        x *= rarity
    for part, weight in ((slice(0, WORDS), 0.5), (slice(WORDS, None), 1.0)):
        size = np.linalg.norm(x[:, part], axis=1, keepdims=True)
        x[:, part] *= weight / np.where(size > 0, size, 1)
    return x


class Voters:
    def __init__(self, rarity, axes, vectors, labels, weight, share, nearest=NEAREST):
        self.rarity, self.axes, self.vectors, self.labels, self.weight, self.share, self.nearest = rarity, axes, vectors, labels, weight, share, nearest

    def latent(self, x: np.ndarray) -> np.ndarray:
        v = x @ self.axes
        size = np.linalg.norm(v, axis=1, keepdims=True)
        return v / np.where(size > 1e-12, size, 1)

    def scores(self, texts: list[str | None], bags: Bags) -> np.ndarray:
        if self.vectors is None:
            return np.full(len(texts), self.share)
        v = self.latent(dense(texts, bags, self.rarity))
        near = v @ self.vectors.T
        k = min(self.nearest, near.shape[1])
        top = np.argpartition(-near, k - 1, axis=1)[:, :k] if k < near.shape[1] else np.tile(np.arange(k), (len(v), 1))
        vote = np.maximum(np.take_along_axis(near, top, 1), 0) ** 8 * self.weight[self.labels[top]]
        whole = vote.sum(1)
        out = (vote * self.labels[top]).sum(1) / np.where(whole > 0, whole, 1)
        return np.where(whole > 0, np.clip(out, 0, 1), self.share)


def fit(docs: DataFrame, labels: DataFrame, sample: int = SAMPLE) -> Voters:
    true = prior(labels, "quality", 5, 0)
    if len(true) < 2:
        return Voters(None, None, None, None, None, float(next(iter(true), 0.5)))

    def vectors(batches):
        bags = Bags()
        for b in batches:
            for lo in range(0, b.num_rows, BLOCK):
                part = b.slice(lo, BLOCK)
                x = dense(part.column(0).to_pylist(), bags).astype(np.float32)
                yield pa.RecordBatch.from_arrays([pa.array([r.tobytes() for r in x], pa.binary()), part.column(1)], names=["x", "y"])

    rows = _sampled(docs, labels, "quality", 5, 0, sample).mapInArrow(vectors, "x binary, y int").collect()
    if not rows:
        return Voters(None, None, None, None, None, true[1] / (true[0] + true[1]))
    rows.sort(key=lambda r: (r.y, bytes(r.x)))
    x, y = np.stack([np.frombuffer(r.x, np.float32) for r in rows]).astype(float), np.array([r.y for r in rows])
    share = true[1] / (true[0] + true[1])
    rarity = np.log((1 + len(x)) / (1 + (x > 0).sum(0))) + 1
    x *= rarity
    for part, weight in ((slice(0, WORDS), 0.5), (slice(WORDS, None), 1.0)):
        size = np.linalg.norm(x[:, part], axis=1, keepdims=True)
        x[:, part] *= weight / np.where(size > 0, size, 1)
    k = min(AXES, *x.shape)
    _, turn = np.linalg.eigh(x.T @ x)
    axes = turn[:, ::-1][:, :k]
    n = np.bincount(y, minlength=2)
    weight = np.array([true[0] / max(1, n[0]), true[1] / max(1, n[1])])
    out = Voters(rarity, axes, None, y, weight / weight.max(), share)
    out.vectors = out.latent(x)
    return out


def score(docs: DataFrame, voters: Voters) -> DataFrame:
    kind = docs.schema["doc_id"].dataType.simpleString()
    sent = docs.sparkSession.sparkContext.broadcast(voters)

    def run(batches):
        bags, own = Bags(), sent.value
        for b in batches:
            for lo in range(0, b.num_rows, BLOCK):
                part = b.slice(lo, BLOCK)
                yield pa.RecordBatch.from_arrays([part.column(0), pa.array(own.scores(part.column(1).to_pylist(), bags), pa.float64())], names=["doc_id", "score"])

    return docs.select("doc_id", "text").mapInArrow(run, f"doc_id {kind}, score double")


def op8_quality_classifier(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    out = score(docs, fit(docs, table(spark, sf_dir, "labels")))
    return out.select("doc_id", (crc_mod("doc_id", 5) == 0).alias("held_out"), "score", (F.col("score") >= CUT).cast("int").alias("predicted"))
