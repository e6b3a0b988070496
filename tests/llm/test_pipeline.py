"""The pipeline on the smallest tables against a brute-force version of each stage."""

import collections

import duckdb
import numpy as np
import pytest

pytest.importorskip("runcube.llm")
import corpus_pipeline  # noqa: E402
from runcube.llm import mixing, pieces, quality, simhash  # noqa: E402
from tests.llm.test_operators import brute_components, brute_lines  # noqa: E402


def test_run_equals_brute_force(spark, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    labels = spark.read.parquet(f"{sf}/labels.parquet")
    labeller = quality.train(docs, labels)
    rows = [(r.doc_id, r.text, r.source) for r in docs.collect()]
    rows = [r for r in rows if quality.verdict(r[1], labeller, quality.MIN_SHARE)[3]]
    source = {d: s for d, _, s in rows}
    rows = [(d, t) for d, t, _, out in brute_lines([(d, t) for d, t, _ in rows]) if not out]
    keep = {c for _, _, c in brute_components(rows)}
    rows = [(d, t) for d, t in rows if d in keep]
    con = duckdb.connect()
    con.execute("create table documents (doc_id bigint, text varchar, source varchar)")
    con.executemany("insert into documents values (?, ?, ?)", [(d, t, source[d]) for d, t in rows])
    times = {d: taken // size for d, size, _, _, taken in con.sql(mixing.SQL).fetchall() if size}
    model = pieces.Model()
    want = collections.Counter()
    for d, t in rows:
        if times.get(d):
            ids = np.frombuffer(pieces.Encoder(model).block([t])[0], "<i4")
            assert model.decode(ids.tolist()) == t
            want[(d, tuple(ids.tolist()))] = times[d]
    got = collections.Counter((r.doc_id, tuple(r.ids)) for r in corpus_pipeline.run(spark, sf).collect())
    assert got == want and sum(got.values()) > 50


def test_stages_keep_the_columns(spark, sf, tmp_path):
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    names = [n for n, _ in corpus_pipeline.STAGES]
    assert len(names) == 5
    for _, stage in corpus_pipeline.STAGES[:-1]:
        out = stage(spark, docs, sf)
        assert out.columns == docs.columns
        assert stage(spark, docs.limit(0), sf).count() == 0


def test_fingerprints_of_rows_that_stay(spark, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    left = corpus_pipeline.near_duplicate_stage(spark, docs, sf).collect()
    fp = np.array([simhash.fingerprint(r.text) for r in left], dtype=np.uint64)
    close = np.bitwise_count(fp[:, None] ^ fp[None]) <= 3
    assert close.sum() == len(fp)


def test_line_stage_keeps_own_text_and_a_copy_of_each_chunk(spark, sf):
    long = lambda tag: " ".join(f"{tag}{i}" for i in range(60))
    shared, passage = long("shared"), "a short line\nanother short line"
    texts = {1: f"{shared}\n{long('one')}", 5: f"{shared}\n{passage}", 7: f"{shared}\nonly here", 8: shared, 9: f"{passage}\n{long('nine')}", 12: f"{passage}\n{long('twelve')}"}
    docs = spark.createDataFrame([(d, t, "en", "a", len(t)) for d, t in texts.items()], "doc_id long, text string, lang string, source string, n_chars long")
    got = {r.doc_id: r.text for r in corpus_pipeline.line_stage(spark, docs, sf).collect()}
    assert got == {1: texts[1], 5: passage, 7: "only here", 9: long("nine"), 12: long("twelve")}
