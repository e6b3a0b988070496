"""Column files, the source, dictionaries, streams and the SQL surface."""

import pytest
from pyspark.sql import functions as F

from runcube.functions import codec, sqlsurface
from runcube.model import Axis, Cube
from runcube.plans import ledger
from runcube.sources import colfile, datasource, dictionary, tables
from runcube.sources.dictionary import Dim
from runcube.streaming import load
from tests.test_transpose import cube_of, rows, stored


def two_measures(spark):
    cube = Cube((Axis("a", 6, "code"), Axis("b", 10, "code")), ("p", "q"), target=10)
    cells = spark.createDataFrame([(m, i, (i * k) % 4) for m, k in (("p", 3), ("q", 7)) for i in range(60)], "measure string, lp long, v long")
    return cube, codec.compress(cells, cube), {(m, i): (i * k) % 4 for m, k in (("p", 3), ("q", 7)) for i in range(60)}


def test_column_file(spark, tmp_path):
    cube, seg, values = two_measures(spark)
    path = f"file://{tmp_path}/cube"
    colfile.write(seg, cube, path, files=3)
    got, again = colfile.read(spark, path)
    assert again == cube and rows(got) == rows(seg)
    one, _ = colfile.read(spark, path, ("q",), [(20, 29)])
    assert {(r.measure, r.seg) for r in one.collect()} == {("q", 2)}
    plan = one._jdf.queryExecution().executedPlan().toString()
    assert "PartitionFilters: [isnotnull(measure" in plan and "PushedFilters: [IsNotNull(seg)" in plan
    first = colfile.manifest(spark, path)["version"]
    colfile.write(codec.compress(spark.createDataFrame([("p", 0, 9), ("q", 1, 9)], "measure string, lp long, v long"), cube), cube, path)
    assert colfile.manifest(spark, path)["version"] != first
    assert codec.decode(*colfile.read(spark, path)).count() == 2
    with pytest.raises(FileNotFoundError):
        colfile.read(spark, f"file://{tmp_path}/nothing")


def test_source_prunes(spark, tmp_path):
    cube, seg, values = two_measures(spark)
    path = f"file://{tmp_path}/cube"
    colfile.write(seg, cube, path, files=3)
    datasource.register(spark)
    df = spark.read.format("runcube").option("path", path).load()
    assert sorted((r.measure, r.lp, r.v) for r in df.collect()) == sorted((m, i, v) for (m, i), v in values.items() if v)
    part = df.where("lp >= 15 and lp < 31 and measure = 'q'")
    assert sorted((r.lp, r.v) for r in part.collect()) == sorted((i, v) for (m, i), v in values.items() if v and m == "q" and 15 <= i < 31)
    reader = datasource.Reader({"path": path})
    left = list(reader.pushFilters([datasource.EqualTo(("lp",), 33), datasource.EqualTo(("v",), 1)]))
    assert len(left) == 1 and len(reader.partitions()) == 2


def test_dictionary(spark):
    df = spark.createDataFrame([("b", 7, 1), ("a", 9, 2), (None, 7, 3)], "x string, y int, v long")
    cube, books = dictionary.build(df, [Dim("x"), Dim("y", "code")])
    assert cube.cards == (3, 3) and cube.axes[1].base == 7
    assert [r.member for r in books["x"].orderBy("code").collect()] == ["a", "b", None]
    cells = dictionary.encode(df, cube, books, {"v": "v"})
    assert sorted((r.lp, r.v) for r in cells.collect()) == [(2, 2), (3, 1), (6, 3)]
    back = dictionary.decoded(cells, cube, books).select("x", "y", "v").collect()
    assert sorted(map(tuple, back), key=str) == sorted(map(tuple, df.collect()), key=str)
    with pytest.raises(Exception, match="not in the dictionary"):
        dictionary.encode(df.withColumn("x", F.lit("z")), cube, books, {"v": "v"}).collect()
    with pytest.raises(Exception, match="two rows for one cell"):
        dictionary.checked(cells.union(cells)).collect()


def test_large_dictionary_in_ranges(spark, monkeypatch):
    monkeypatch.setattr(dictionary, "SMALL", 10)
    df = spark.range(95).select(F.format_string("m%03d", "id").alias("x"))
    got = dictionary.members(df, Dim("x")).orderBy("code").collect()
    assert [(r.code, r.member) for r in got] == [(i, f"m{i:03d}") for i in range(95)]


def test_special_values(spark):
    cube = cube_of((6,), mode="rle", constant=None, value_type="double")
    nan = float("nan")
    seg = codec.compress(spark.createDataFrame([("v", i, v) for i, v in enumerate([nan, nan, 0.0, -0.0, None, 1.0])], "measure string, lp long, v double"), cube)
    runs = codec.value_runs(seg, cube).orderBy("run_no").collect()
    assert [(r.lp_start, r.run_len) for r in runs] == [(0, 2), (2, 2), (5, 1)]


def test_stream_restart_counts_once(spark, sf, tmp_path):
    keys = ["kind"]
    source = lambda: load.events(spark, sf).select(F.col("event_type").alias("kind"))
    for _ in range(2):  # the second run finds nothing new
        load.upsert_counts(spark, source(), keys, f"{tmp_path}/out", f"{tmp_path}/state")
    want = {r.event_type: r["count"] for r in tables.table(spark, sf, "events").groupBy("event_type").count().collect()}
    assert {r.kind: r.cnt for r in load.loaded_counts(spark, f"{tmp_path}/out", keys).collect()} == want


def test_late_rows(spark):
    df = spark.createDataFrame([("2020-01-01 00:00:00", "2020-01-01 00:00:10"), ("2020-01-01 00:00:00", "2020-01-02 00:00:00")], "at string, seen string").selectExpr("timestamp(at) at", "timestamp(seen) seen")
    good, late = load.split_late(df, "at", "seen", 3600)
    assert (good.count(), late.count()) == (1, 1)


def test_table_functions(spark):
    sqlsurface.register_table_functions(spark)
    assert spark.sql("select * from runcube_cost(10080000, 1000, 8, 5, 70, 8, 70)").where("method = 'bucket'").first().io_blocks == 40880
    cube = cube_of((4, 3), target=6)
    seg = stored(spark, [0, 1, 1, 0, 0, 2, 2, 2, 0, 0, 0, 3], cube)
    sqlsurface.views(seg, cube, "tiny")
    got = spark.sql("select h.lp, h.len from tiny_segments s, lateral runcube_header(s.runs) h")
    assert sorted(map(tuple, got.collect())) == [(1, 2), (5, 1), (6, 2), (11, 1)]
    sqlsurface.register_functions(spark, "tiny", cube, (1, 0))
    assert [r.t for r in spark.sql("select tiny_tag(id) as t from range(12)").collect()] == [i % 3 * 4 + i // 3 for i in range(12)]
    assert spark.sql("select tiny_lp(2, 1) as x").first().x == 7


def test_ledger(spark):
    got = ledger.run(spark, lambda: spark.range(1000).repartition(3).groupBy((F.col("id") % 7).alias("k")).count())
    assert got.rows == 7 and got.stages >= 2 and got.shuffle_records > 0
