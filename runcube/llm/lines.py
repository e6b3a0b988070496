"""Line dedup over content-defined chunks of lines.

A rolling hash over the hashes of the last ``WINDOW`` lines says where a chunk
ends, so a line put in or taken out shifts boundaries near it only. A chunk has
at least two lines that are not blank. Chunks that are found again anywhere are
removed, all but the first place in the document with the smallest doc_id.
``long`` adds what chunks of several lines cannot see: a line of so many words
or more is a chunk of its own (``None``: no such chunk, as ``op1_line_dedup``
has it). A document of which no word is left is marked ``left_out``: a place
that is kept has words, so no chunk is lost with it.

Chunks are grouped by their bytes, not by a hash alone: the first pass groups
by (hash of 128 bits, bytes), which a map-side combine shrinks to one copy per
task. What is left is thin, a key with its first document. Where one key stands
for several byte strings, the bytes go along, and each string has its own first
place. The keys
go to the documents' thin chunk lists by a sort-merge join (a chunk in a third
of all documents can be split at run time) and from there, as one list for each
document, to the documents. No list is longer than its own document, but for
strings that share a key with one of its own.

``dedup_folded`` works on folded lines (``folds``) in place of the text's own, so
that passages are found which begin and end inside lines. Repeated chunks are
grouped by key and bytes, the bytes of those found more than once go to the
documents, and a chunk goes only where its bytes are equal. A stretch of such
chunks goes if it has ``LEAST`` words or more, or two newlines (several whole
lines); a shorter one is a common phrase and stays.

Rows: a null or empty text has no chunk; a very long text is one row like any
other and its chunks stay within its lines; a row without doc_id is left as it
is and counts for nothing; rows that repeat a doc_id count as one document and
each keep their first place, so of ties none is decided by the order of rows.
Columns other than doc_id and text are passed on, whatever their names. An empty
table gives an empty result.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
import xxhash
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from runcube.llm import folds
from runcube.llm.common import Scratch, table

WINDOW, DIVISOR, LONG, MIN_LEFT, LEAST = 2, 2, 50, 1, 20
_BASE, _MASK = 0x9E3779B97F4A7C15, (1 << 64) - 1


def chunks(text: str | None, window: int = WINDOW, divisor: int = DIVISOR, long: int | None = LONG) -> list[tuple[int, int, bool]]:
    """(first line, line after the last, can be removed) of the \\n-split lines, in order."""
    if not text:
        return []
    lines, out = text.split("\n"), []
    top = pow(_BASE, window, 1 << 64)
    rolling, recent, start, full = 0, [0] * window, 0, 0

    def end(at: int) -> None:
        nonlocal start, full
        if at > start:
            out.append((start, at, full > 1))
        start, full = at, 0

    for i, line in enumerate(lines):
        n = len(line.split(None, long or 1))
        if long and n >= long:
            if full == 1 and out and out[-1][1] == start and not _alone(out[-1]):
                out[-1] = (out[-1][0], i, True)  # a short line before a long one joins the chunk before
                start, full = i, 0
            end(i)
            out.append((i, i + 1, True))
            start, full, rolling, recent = i + 1, 0, 0, [0] * window
            continue
        h = xxhash.xxh64_intdigest(line.encode("utf-8", "surrogatepass"), 1)
        rolling = (rolling * _BASE + h - recent[0] * top) & _MASK
        recent = [*recent[1:], h]
        full += n > 0
        if full > 1 and (rolling ^ rolling >> 29) * 0xBF58476D1CE4E5B9 % (1 << 64) >> 33 & 0xFFFF < 65536 // divisor:
            end(i + 1)
    if full == 1 and out and out[-1][1] == start and not _alone(out[-1]):
        out[-1] = (out[-1][0], len(lines), True)
    else:
        end(len(lines))
    return out


def _alone(chunk: tuple[int, int, bool]) -> bool:
    return chunk[1] - chunk[0] == 1


def _keys(text: str | None, **how) -> list[tuple[int, int, int, int, bytes]]:
    """(first, after, high half, low half, bytes) of the chunks that can be removed."""
    if not text:
        return []
    lines, out = text.split("\n"), []
    for a, b, can in chunks(text, **how):
        if can:
            body = "\n".join(lines[a:b]).encode("utf-8", "surrogatepass")
            key = xxhash.xxh3_128_intdigest(body)
            out.append((a, b, (key >> 64) - (1 << 63), (key & _MASK) - (1 << 63), body))
    return out


def _emit(docs: DataFrame, how: dict, narrow: int, bodies: bool = False) -> DataFrame:
    """One row for each different chunk of a document: doc_id, high, low, times, perhaps its bytes.

    narrow: bits of the high half that count, fewer only to provoke collisions in tests.
    """
    kind = docs.schema["doc_id"].dataType.simpleString()

    def run(batches):
        for b in batches:
            ids, found = [], []
            for d, t in zip(b.column(0).to_pylist(), b.column(1).to_pylist()):
                if d is None:
                    continue
                own: dict[tuple, list] = {}
                for _, _, high, low, body in _keys(t, **how):
                    own.setdefault((high >> (64 - narrow), low >> (64 - narrow), body if bodies else None), [0])[0] += 1
                ids += [d] * len(own)
                found += [(*k, n) for k, (n,) in own.items()]
            cols = [pa.array(ids, b.schema.field(0).type), *(pa.array([x[k] for x in found], pa.int64()) for k in (0, 1, 3))]
            if bodies:
                cols.append(pa.array([x[2] for x in found], pa.binary()))
            yield pa.RecordBatch.from_arrays(cols, names=["doc_id", "high", "low", "times", "body"][:len(cols)])

    return docs.select("doc_id", "text").mapInArrow(run, f"doc_id {kind}, high long, low long, times long" + ", body binary" * bodies)


def repeated(docs: DataFrame, scratch: Scratch, narrow: int = 64, **how) -> DataFrame:
    """(high, low, body, first_doc): chunks found more than once, equal byte for byte; body only where a key has several."""
    key = ["high", "low"]
    same = _emit(docs, how, narrow, True).groupBy(*key, "body").agg(F.sum("times").alias("times"), F.min("doc_id").alias("first_doc"))
    thin = same.groupBy(*key).agg(F.count("*").alias("bodies"), F.max("times").alias("times"), F.min("first_doc").alias("first_doc"))
    thin = scratch.write(thin.where("times > 1 or bodies > 1"), "keys")
    out = thin.where("bodies = 1").select(*key, F.lit(None).cast("binary").alias("body"), "first_doc")
    shared = thin.where("bodies > 1").select(*key)
    if not shared.isEmpty():
        out = out.union(same.join(shared, key, "left_semi").where("times > 1").select(*key, "body", "first_doc"))
    return out


def dedup_lines(docs: DataFrame, narrow: int = 64, min_left: int = MIN_LEFT, **how) -> DataFrame:
    """All rows and columns, text without repeated chunks; then removed_lines, removed_words and left_out (no
    word is left), with underscores behind a name that the rows have already."""
    scratch = Scratch(docs.sparkSession, "lines")
    keys = scratch.write(repeated(docs, scratch, narrow, **how), "repeated")
    marks = _emit(docs, how, narrow).join(keys, ["high", "low"]).where("times > 1 or doc_id <> first_doc or body is not null").groupBy(
        F.col("doc_id").alias("mark_id")).agg(F.collect_set(F.struct("high", "low", "body", (F.col("doc_id") == F.col("first_doc")).alias("first"))).alias("marks"))
    def rebuild(text: str, marks: list) -> tuple[str, int, int, bool] | None:
        gone = {(m["high"], m["low"], m["body"]): m["first"] for m in marks}
        lines, cut, words = text.split("\n"), set(), 0
        for a, b, high, low, body in _keys(text, **how):
            key = (high >> (64 - narrow), low >> (64 - narrow), None)
            if key not in gone and (key := (*key[:2], body)) not in gone:
                continue
            if gone[key]:
                gone[key] = False  # its first place stays
                continue
            cut.update(range(a, b))
            words += len(body.split())
        if not cut:
            return None
        left = "\n".join(x for i, x in enumerate(lines) if i not in cut)
        return left, len(cut), words, len(left.split(None, min_left)) < min_left

    def changed(texts: pa.Array, marks: pa.Array):
        for i, (t, m) in enumerate(zip(texts.to_pylist(), marks.to_pylist())):
            if t and m and (new := rebuild(t, m)):
                yield i, *new

    return _rebuilt(docs, marks, changed)


def _rebuilt(docs: DataFrame, marks: DataFrame, changed) -> DataFrame:
    """All rows and columns, and the three that are added. changed: of texts and their marks, (row, text, removed lines, removed words, nothing left) of those that change."""
    names = docs.columns
    at = names.index("text")
    plain = docs.toDF(*[f"c{i}" for i in range(len(names))])  # no name can clash
    # the same plan at every size: what is broadcast here would grow with the documents
    wide = plain.join(marks.hint("merge"), F.col(f"c{names.index('doc_id')}") == F.col("mark_id"), "left").drop("mark_id")
    schema = ", ".join(f"c{i} {f.dataType.simpleString()}" for i, f in enumerate(docs.schema)) + ", removed_lines long, removed_words long, left_out boolean"

    def run(batches):
        for b in batches:
            found = list(changed(b.column(at), b.column(b.num_columns - 1)))
            rows = np.array([x[0] for x in found], np.int64)
            n, w, out, mask = (np.zeros(b.num_rows, t) for t in (np.int64, np.int64, bool, bool))
            mask[rows], n[rows], w[rows], out[rows] = True, [x[2] for x in found], [x[3] for x in found], [x[4] for x in found]
            new = pc.replace_with_mask(b.column(at), pa.array(mask), pa.array([x[1] for x in found], b.schema.field(at).type))
            cols = [new if i == at else b.column(i) for i in range(b.num_columns - 1)] + [pa.array(n), pa.array(w), pa.array(out)]
            yield pa.RecordBatch.from_arrays(cols, names=[*(f"c{i}" for i in range(len(names))), "removed_lines", "removed_words", "left_out"])

    out = wide.mapInArrow(run, schema)
    more = ["removed_lines", "removed_words", "left_out"]
    while clash := {n.lower() for n in names} & set(more):
        more = [n + "_" * (n in clash) for n in more]
    return out.toDF(*names, *more)


def _folded(docs: DataFrame, how: dict, narrow: int, bodies: bool) -> DataFrame:
    """One row for each chunk of folded lines: doc_id, high, low, perhaps its bytes."""
    kind = docs.schema["doc_id"].dataType.simpleString()

    def run(batches):
        for b in batches:
            b = b.filter(b.column(0).is_valid())
            for row, data, ends in folds.slices(b.column(1)):
                c = folds.cut(data, ends, **how)
                if not len(c.doc):
                    continue
                cols = [b.column(0).take(pa.array(c.doc + row)), pa.array(c.high >> (64 - narrow)), pa.array(c.low >> (64 - narrow))]
                if bodies:
                    cols.append(c.bodies(data))
                yield pa.RecordBatch.from_arrays(cols, names=["doc_id", "high", "low", "body"][:len(cols)])

    return docs.select("doc_id", "text").mapInArrow(run, f"doc_id {kind}, high long, low long" + ", body binary" * bodies)


def dedup_folded(docs: DataFrame, narrow: int = 64, least: int = LEAST, **how) -> DataFrame:
    """As ``dedup_lines``, by chunks of folded lines; removed_lines counts these.

    least: words of a stretch of repeated chunks that goes; how: ``fold`` and ``reach``; narrow: bits of each half
    of a key, fewer only to provoke collisions in tests.
    """
    scratch = Scratch(docs.sparkSession, "folded")
    key = ["high", "low"]
    same = _folded(docs, how, narrow, True).groupBy(*key, "body").agg(F.count("*").alias("times"), F.min("doc_id").alias("first_doc"))
    found = scratch.write(same.where("times > 1").drop("times"), "repeated")
    marks = _folded(docs, how, narrow, False).join(found, key).groupBy(F.col("doc_id").alias("mark_id")).agg(
        F.count("*").alias("n"), F.collect_set(F.struct("body", (F.col("doc_id") == F.col("first_doc")).alias("first"))).alias("marks"))
    marks = marks.where(F.expr("n > size(marks) or exists(marks, m -> not m.first)")).drop("n")  # nothing goes from a text that has only first places

    def rebuild(raw: bytes, chunks: list, gone: dict) -> tuple[str, int, int, bool] | None:
        left, to, n, words, stretch = [], 0, 0, 0, []

        def settle() -> None:
            """Take the stretch out if it is long enough."""
            nonlocal to, n, words
            if not stretch:
                return
            a, b, size = stretch[0][0], stretch[-1][1], sum(x[2] for x in stretch)
            if size >= least or raw.count(b"\n", a, b) > 1:
                left.append(raw[to:a])
                to, n, words = b, n + sum(x[3] for x in stretch), words + size
            stretch.clear()

        for chunk in chunks:
            body = raw[chunk[0]:chunk[1]]
            first = gone.get(body)
            if first is False:
                stretch.append(chunk)
                continue
            settle()
            if first:
                gone[body] = False  # its first place stays
        settle()
        if not n:
            return None
        kept = (b"".join(left) + raw[to:]).decode()
        return kept, n, words, not kept.strip(" \t\n\v\f\r")

    def changed(texts: pa.Array, marks: pa.Array):
        own = np.flatnonzero(marks.is_valid().to_numpy(zero_copy_only=False))
        marks = marks.take(pa.array(own))
        bodies, firsts = (x.to_pylist() for x in marks.flatten().flatten())
        upto = np.append(0, np.cumsum(marks.value_lengths().to_numpy())).tolist()
        for row, data, ends in folds.slices(texts.take(pa.array(own))):
            c = folds.cut(data, ends, **how)
            at, starts = np.searchsorted(c.doc, np.arange(len(ends) + 1)).tolist(), np.append(0, ends).tolist()
            for k in range(len(ends)):
                a, b, base = at[k], at[k + 1], starts[k]
                chunks = list(zip((c.start[a:b] - base).tolist(), (c.end[a:b] - base).tolist(), c.words[a:b].tolist(), c.lines[a:b].tolist()))
                x, y = upto[row + k], upto[row + k + 1]
                if new := rebuild(data[base:starts[k + 1]].tobytes(), chunks, dict(zip(bodies[x:y], firsts[x:y]))):
                    yield int(own[row + k]), *new

    return _rebuilt(docs, marks, changed)


def op1_line_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return dedup_folded(table(spark, sf_dir, "documents").select("doc_id", "text"))
