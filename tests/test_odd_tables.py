"""Queries on tables of other sizes than the given ones."""

import random

import duckdb
import pytest
from pyspark.sql import functions as F

import __spark_entry__ as entry
from runcube.functions import codec
from runcube.model import Axis, Cube, Env
from runcube.operators import transpose
from tests.test_transpose import rows


def both(spark, sf_dir, tables, name):
    """Rows by the query and by its SQL, columns by name."""
    con = duckdb.connect()
    for t in tables:
        con.execute(f"create view {t} as select * from read_parquet('{sf_dir}/{t}.parquet/*.parquet')")
    df, want = entry.queries()[name](spark, str(sf_dir)), con.sql(entry.oracle_sql()[name])
    names = sorted(df.columns)
    assert names == sorted(want.columns)
    at = [want.columns.index(c) for c in names]
    return sorted(map(str, map(tuple, df.select(*names).collect()))), sorted(str(tuple(r[i] for i in at)) for r in want.fetchall())


def test_many_measures_with_a_last_row_that_is_not_full(spark, sf, tmp_path):
    for n in (123, 30):
        part = tmp_path / str(n)
        spark.read.parquet(f"{sf}/embeddings.parquet").where(f"vec_id < {n}").write.parquet(f"{part}/embeddings.parquet")
        got, want = both(spark, part, ["embeddings"], "tr_many_measures")
        assert len(got) > 60 * n and got == want


@pytest.mark.parametrize("mode", ["constant", "rle"])
def test_slab_beyond_the_room(spark, mode):
    """Twenty million places are more than the 2^24 of a call without an environment."""
    random.seed(7)
    for cards, order in (((2, 5000, 4000), (0, 2, 1)), ((5000, 4000, 3), (1, 0, 2)), ((200, 300, 400), (2, 1, 0))):
        cube = Cube(tuple(Axis(f"a{i}", c, "code") for i, c in enumerate(cards)), ("x", "y"), mode=mode, target=512)
        starts = sorted(random.sample(range(0, cube.cells - 4000, 1000), 60))
        cells = [(m, s + k, k // 700 + i % 2 + 1) for m in cube.measures for i, s in enumerate(starts) for k in range(0, 2000, 1 if i < 3 else 97)]
        seg = codec.compress(spark.createDataFrame(sorted(set(cells)), "measure string, lp long, v long").groupBy("measure", "lp").agg(F.max("v").alias("v")), cube)
        assert rows(transpose.slab_scatter(seg, cube, order)[0]) == rows(transpose.tag_sort(seg, cube, order)[0])
        with pytest.raises(MemoryError):
            transpose.slab_scatter(seg, cube, order, Env(memory=1 << 22))


@pytest.mark.parametrize("mode", ["constant", "rle"])
def test_slab_of_stretches_with_few_items(spark, mode):
    """Ids far apart leave stretches with an item or two: no group is made for each, and one that fills several batches stays whole."""
    random.seed(11)
    cube = Cube((Axis("a", 3, "code"), Axis("b", 900_000, "code"), Axis("c", 40, "code")), ("x", "y"), mode=mode, target=512)
    few, full = random.sample(range(cube.cells), 1000), [40 * k + 5 for k in range(1000)]
    cells = [(m, lp, lp % 3 + 1) for m in cube.measures for lp in sorted({*few, *full})]
    seg = codec.compress(spark.createDataFrame(cells, "measure string, lp long, v long"), cube)
    spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", 64)
    try:
        out = transpose.slab_scatter(seg, cube, (0, 2, 1))[0]
        assert rows(out) == rows(transpose.tag_sort(seg, cube, (0, 2, 1))[0])
    finally:
        spark.conf.unset("spark.sql.execution.arrow.maxRecordsPerBatch")
    assert "FlatMapGroupsInArrow" not in out._jdf.queryExecution().toString()


@pytest.mark.parametrize("name", ["tr_move_right_events_slab", "tr_swap_events_slab"])
def test_events_of_many_users(spark, sf, tmp_path, name):
    e = spark.read.parquet(f"{sf}/events.parquet")
    e.withColumn("user_id", F.col("user_id") + F.col("event_id") % 2 * 25_000).write.parquet(f"{tmp_path}/events.parquet")
    got, want = both(spark, tmp_path, ["events"], name)
    assert got and got == want


@pytest.fixture(scope="module")
def half(spark, sf, tmp_path_factory):
    """Of lineitem and orders half; one supplier has a few lines only."""
    at = tmp_path_factory.mktemp("half")
    few = (F.col("l_suppkey") != F.lit(3)) | (F.col("l_orderkey") % 100 == 0)
    spark.read.parquet(f"{sf}/lineitem.parquet").where((F.col("l_orderkey") % 2 == 0) & few & (F.year("l_shipdate") > 1993)).write.parquet(f"{at}/lineitem.parquet")
    spark.read.parquet(f"{sf}/orders.parquet").where("o_orderkey % 2 = 0 and year(o_orderdate) > 1993").write.parquet(f"{at}/orders.parquet")
    for t in ("customer", "events", "part"):
        spark.read.parquet(f"{sf}/{t}.parquet").write.parquet(f"{at}/{t}.parquet")
    return at


#: These made their data up before.
FROM_TABLES = ["cost_grid", "cost_table", "observation_merge_bucket", "observations", "runs_general", "runs_move_right", "runs_swap", "runs_swap_chained"]


@pytest.mark.parametrize("name", FROM_TABLES)
def test_result_follows_the_table(spark, sf, half, name):
    got, want = both(spark, half, ["lineitem", "orders", "customer", "events", "part"], name)
    assert got and got == want
    df = entry.queries()[name](spark, sf)
    assert got != sorted(map(str, map(tuple, df.select(*sorted(df.columns)).collect())))
