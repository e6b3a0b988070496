"""Plans and measures that hold at scale: exchanges, files opened, rounds as counted, bounded windows."""

import random
from math import prod

import numpy as np
import pytest

from runcube.functions import codec
from runcube.functions.prefix import following, running
from runcube.model import Axis, Cube, Env
from runcube.operators import aggregate, algebra, index, transpose
from runcube.plans import chooser, request, runs
from runcube.session import Scratch, shared_dir
from runcube.sources import dictionary
from tests.test_transpose import cube_of, rows, stored


def exchanges(df) -> int:
    return df._jdf.queryExecution().executedPlan().toString().count("Exchange ")


def saved(spark, tmp_path, values, cube):
    stored(spark, values, cube).write.parquet(f"{tmp_path}/seg")
    return spark.read.schema(cube.schema).parquet(f"{tmp_path}/seg")


def ceil_log(n: int, fan: int) -> int:
    r = 0
    while n > 1:
        n, r = -(-n // fan), r + 1
    return r


def test_one_exchange_each(spark, tmp_path):
    cube = cube_of((5, 6, 7), target=8)
    seg = saved(spark, tmp_path, [i % 4 for i in range(210)], cube)
    order = (0, 2, 1)
    assert not transpose.aligned(cube, order)
    want = rows(transpose.tag_sort(seg, cube, order)[0])
    for way in (transpose.slab_scatter, transpose.subrun_merge, transpose.bucket_append):
        out = way(seg, cube, order)[0]
        assert exchanges(out) == 1, way
        assert rows(out) == want
    assert rows(transpose.slab_scatter(seg, cube, order, Env(memory=50))[0]) == want  # by slab, then gathered


def test_narrow_slab_needs_one_place_for_a_block(spark):
    cube = cube_of((3, 4, 50), target=100)
    values = [(i * 7) % 5 for i in range(600)]
    seg = stored(spark, values, cube)
    out = transpose.slab_scatter(seg, cube, (1, 0, 2), Env(memory=12))[0]  # 600 cells, 12 blocks of 50
    assert rows(out) == rows(transpose.tag_sort(seg, cube, (1, 0, 2))[0])
    with pytest.raises(MemoryError):
        transpose.slab_scatter(seg, cube, (1, 0, 2), Env(memory=11))


@pytest.mark.parametrize("mode", ["constant", "rle"])
def test_rounds_and_flushes_as_counted(spark, mode):
    cube = cube_of((5, 6, 7), target=14, mode=mode)
    seg = stored(spark, [i % 4 for i in range(210)], cube)
    order = (2, 1, 0)
    want = rows(transpose.subrun_merge(seg, cube, order)[0])
    for fan, block in ((2, 8), (3, 8), (4, 1000)):
        log: dict = {}
        out = transpose.tag_sort(seg, cube, order, Env(block=block), fan, Scratch(spark, "t"), log)[0]
        assert rows(out) == want
        assert log["blocks"] == -(-log["items"] // block) and log["rounds"] == ceil_log(log["blocks"], fan)
        assert log["merges"] == log["blocks"] - 1  # runs that went into others
    for fan in (2, 5):
        log = {}
        assert rows(transpose.subrun_merge(seg, cube, order, fan_in=fan, log=log)[0]) == want
        s = prod(cube.cards[i] for i in runs.plan(cube.cards, order).key)
        assert log["runs"] == s and log["rounds"] == ceil_log(s, fan)
    log = {}
    transpose.bucket_append(seg, cube, (0, 2, 1), Env(block=4), log=log)
    assert 0 < log["flushes"] <= log["points"] * log["buckets"] == 35 and log["full_blocks"] * 4 + log["flushes"] * 4 >= log["items"]
    for wrong in (1, 0):
        with pytest.raises(ValueError):
            transpose.merge_sorted([(np.array([1]), np.array([1]), np.array([1]))] * 2, fan_in=wrong)
    with pytest.raises(ValueError):
        transpose.tag_sort(seg, cube, order, fan_in=1)


def test_chooser_charges_what_is_shuffled():
    cube = Cube(tuple(Axis(f"a{i}", c) for i, c in enumerate((5, 150, 30, 24))), target=4096)
    env = Env(memory=1 << 22)
    for order in ((0, 2, 3, 1), (0, 1, 3, 2), (3, 2, 1, 0)):
        d = chooser.choose(cube, order, env, 9908, rule="spark")
        assert (d.costs["slab"] == 0) == request.aligned(cube, order)
    assert request.aligned(cube, (0, 1, 3, 2)) and not request.aligned(cube, (0, 2, 3, 1))
    wide = Cube((Axis("a", 1 << 21), Axis("b", 1 << 21)), target=4096)
    d = chooser.choose(wide, (1, 0), Env(memory=1 << 10), 1 << 30, rule="spark")
    assert d.method == "sort" and d.costs["merge"] == d.costs["bucket"] == float("inf")


def test_index_opens_one_file(spark, tmp_path):
    cube = cube_of((8, 10, 5), target=5)
    values = [(i * 3) % 4 for i in range(400)]
    found = index.build(stored(spark, values, cube), cube, f"{tmp_path}/cube", files=8)
    assert len(found.bounds["v"]) == 8
    assert [found.point(spark, lp).first().v for lp in range(28, 36)] == values[28:36]  # removed ones in the midst of a segment too
    for lp in (0, 17, 49, 50, 399):
        part = found.segments_for(spark, [(lp, lp)])
        assert len(part.inputFiles()) == (lp > 0) and part.count() <= 1  # position 0 is removed: no file holds it
        assert found.point(spark, lp).first().v == values[lp]
    assert sorted(r.seg for r in found.segments_for(spark, [(12, 23)]).collect()) == [2, 3, 4]
    assert len(found.files("v", 0, 399)) == 8 and not found.files("other", 0, 9)
    again = index.open_(spark, f"{tmp_path}/cube")
    assert again.bounds == found.bounds
    empty = cube_of((2, 3))
    none = index.build(stored(spark, [0] * 6, empty), empty, f"{tmp_path}/none")
    assert none.point(spark, 3).first().v == 0


def test_running_sums_by_many_ranges(spark, monkeypatch):
    from runcube.functions import prefix

    monkeypatch.setattr(prefix, "WIDTH", 3)
    monkeypatch.setattr(prefix, "MANY", 4)
    random.seed(5)
    keys = sorted(random.sample(range(500), 120))
    df = spark.createDataFrame([(g, k, k % 7) for g in ("x", "y") for k in keys], "g string, k long, n long")
    got = running(df, "k", {"upto": "n"}, 500, parts=4, group=("g",)).collect()
    total, want = 0, {}
    for k in keys:
        total += k % 7
        want[k] = total
    assert len(got) == 240 and all(r.upto == want[r.k] for r in got)
    after = {(r.g, r.k): r.nxt for r in following(df, "k", "nxt", 500, parts=4, group=("g",)).collect()}
    assert after == {(g, k): n for g in ("x", "y") for k, n in zip(keys, [*keys[1:], None])}


def test_large_dictionary_is_numbered_once(spark):
    df = spark.createDataFrame([(f"m{i * 37 % 1000:04d}",) for i in range(1000)] * 2 + [(None,)], "m string")
    book = dictionary.members(df, dictionary.Dim("m"), small=100)
    got = sorted((r.code, r.member) for r in book.collect())
    assert [m for _, m in got] == [f"m{i:04d}" for i in range(1000)] + [None] and [c for c, _ in got] == list(range(1001))
    assert sorted((r.code, r.member) for r in book.collect()) == got


def test_moments(spark):
    random.seed(3)
    cube = cube_of((3, 40), target=20)
    big = [10**9 + random.randint(0, 3) if i % 5 else 0 for i in range(120)]
    out = aggregate.collapse(stored(spark, big, cube), cube, ("a1",), ("avg", "var", "stddev"))[0].collect()
    for r in out:
        own = np.array(big[r.lp * 40:(r.lp + 1) * 40], float)
        assert r["var"] == pytest.approx(own.var(ddof=1), rel=1e-12) and r.stddev == pytest.approx(own.std(ddof=1)) and r.avg == pytest.approx(own.mean())
    flat = [10**9 + (i % 2) for i in range(120)]
    for r in aggregate.collapse(stored(spark, flat, cube), cube, ("a1",), ("var",))[0].collect():
        assert r["var"] == pytest.approx(np.var([i % 2 for i in range(40)], ddof=1), rel=1e-12)  # raw squares would leave nothing of it


def test_cubes_meet_by_segment(spark):
    cube = cube_of((4, 6), target=6)
    a, b = [i % 3 for i in range(24)], [(i * i) % 4 for i in range(24)]
    x, y = stored(spark, a, cube), stored(spark, b, cube)
    for op, f in (("add", lambda p, q: p + q), ("sub", lambda p, q: p - q), ("mul", lambda p, q: p * q)):
        seg, new = algebra.combine(op, x, cube, y, cube)
        assert "FlatMapCoGroupsInArrow" in seg._jdf.queryExecution().executedPlan().toString()
        assert [r.v for r in codec.decode(seg, new, fill=True).orderBy("lp").collect()] == [f(p, q) for p, q in zip(a, b)]


def test_shared_folder_is_asked_for_on_a_cluster(spark):
    class Context:
        master = "spark://host:7077"

        class _jsc:
            @staticmethod
            def sc():
                return type("C", (), {"getCheckpointDir": staticmethod(lambda: type("O", (), {"isDefined": staticmethod(lambda: False)}))})

    class Session:
        sparkContext = Context
        conf = type("Conf", (), {"get": staticmethod(lambda *a: None)})

    with pytest.raises(RuntimeError):
        shared_dir(Session)
