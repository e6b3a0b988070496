"""Every query that has SQL gives the same rows on the smallest tables; the library stands without its llm part."""

import subprocess
import sys
from pathlib import Path

import duckdb
import pytest

import __spark_entry__ as entry

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()
QUICK = [q for q in entry.oracle_sql() if not q.startswith("op") and not q.endswith("_header")]


@pytest.fixture(scope="module")
def con(sf):
    con = duckdb.connect()
    for t in TABLES:
        con.execute(f"create view {t} as select * from '{sf}/{t}.parquet'")
    return con


@pytest.mark.parametrize("name", QUICK)
def test_query_equals_sql(spark, sf, con, name):
    df = entry.queries()[name](spark, sf)
    want = con.sql(entry.oracle_sql()[name])
    assert sorted(df.columns) == sorted(want.columns)
    at, to = [df.columns.index(c) for c in sorted(df.columns)], [want.columns.index(c) for c in sorted(want.columns)]
    got = sorted((tuple(r[i] for i in at) for r in df.collect()), key=str)
    assert got == sorted((tuple(r[i] for i in to) for r in want.fetchall()), key=str)


def test_entry(spark):
    assert entry.entry(spark).count() > 0


def test_stands_without_llm(tmp_path):
    root = Path(entry.__file__).parent
    for p in root.glob("*.py"):
        if p.name != "corpus_pipeline.py":
            (tmp_path / p.name).write_text(p.read_text())
    for p in (root / "runcube").rglob("*.py"):
        if "llm" not in p.parts:
            to = tmp_path / p.relative_to(root)
            to.parent.mkdir(parents=True, exist_ok=True)
            to.write_text(p.read_text())
    code = "import __spark_entry__ as e; q = e.queries(); assert q and not any(n.startswith('op') for n in q); assert set(e.oracle_sql()) <= set(q)"
    subprocess.run([sys.executable, "-c", code], cwd=tmp_path, check=True)


def test_whole_range_is_asked(spark, sf):
    """The queries named _all reach every position; their older namesakes ask a fixed part."""
    from runcube.sources import tables

    q = entry.queries()
    cells = tables.load(spark, sf, "c_events").cube.cells
    asked = q["forward_map_all"](spark, sf)
    assert asked.count() == asked.select("lp").distinct().count() == cells
    s = tables.load(spark, sf, "c_part", ("cnt",))
    kept = {r.lp for r in q["join_range_runs_all"](spark, sf).collect()}
    assert len(kept) == q["decode_members"](spark, sf).count() and max(kept) > 3000
    assert {r.lp for r in q["asof_cell_all"](spark, sf).collect()} == set(range(min(kept), s.cube.cells))
    over = {p for r in q["interval_overlap_all"](spark, sf).collect() for p in range(max(r.a, r.x), min(r.b, r.x + 70))}
    assert over == kept
