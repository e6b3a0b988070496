"""Four methods and the baseline give the same segments; worked examples give the known files."""

import itertools
import random

import pytest

from runcube.functions import codec, linear
from runcube.model import Axis, Cube, Env
from runcube.operators import aggregate, algebra, baseline, search, transpose
from runcube.plans import request, runs


def cube_of(cards, **how):
    return Cube(tuple(Axis(f"a{i}", c, "code") for i, c in enumerate(cards)), **how)


def stored(spark, values, cube):
    return codec.compress(spark.createDataFrame([("v", i, v) for i, v in enumerate(values)], "measure string, lp long, v long"), cube)


def rows(seg):
    return sorted((r.measure, r.seg, r.lp_lo, r.lp_hi, r.n, [tuple(x) for x in r.runs], list(r.vals)) for r in seg.collect())


F2 = [5, 0, 0, 0, 7, 7, 0, 0, 3, 0, 0, 9]
F2_WANT = {
    (0, 2, 1): ([0, 2, 5, 7, 11], [5, 7, 7, 3, 9], [(1, 1), (2, 3), (3, 4), (4, 7), (5, 7)]),
    (1, 0, 2): ([0, 6, 8, 9, 11], [5, 3, 7, 7, 9], [(1, 5), (2, 6), (4, 7), (5, 7)]),
    (2, 0, 1): ([0, 2, 4, 8, 11], [5, 7, 3, 7, 9], [(1, 1), (2, 2), (3, 5), (4, 7), (5, 7)]),
    (2, 1, 0): ([0, 3, 4, 10, 11], [5, 3, 7, 7, 9], [(1, 2), (3, 7), (5, 7)]),
}


@pytest.mark.parametrize("order", list(F2_WANT))
def test_worked_example(spark, order):
    cube = cube_of((2, 3, 2), target=4)
    out, new = transpose.tag_sort(stored(spark, F2, cube), cube, order)
    found = sorted((r.lp, r.v) for r in codec.decode(out, new).collect())
    assert [v for _, v in found] == F2_WANT[order][1]
    assert [t for t, _ in found] == F2_WANT[order][0]
    assert sorted((r.u_cum, r.c_cum) for r in codec.header_pairs(out, new).collect()) == F2_WANT[order][2]


@pytest.mark.parametrize("mode", ["constant", "rle"])
def test_methods_agree(spark, mode):
    random.seed(5)
    for trial in range(4):
        cards = tuple(random.choice((1, 2, 3, 4, 5)) for _ in range(random.choice((3, 4))))
        cube = cube_of(cards, mode=mode, target=random.choice((4, 7, 16, 4096)), constant=random.choice((0, 2, None)))
        n = cube.cells
        values = [random.choice((0, 0, 2, 2, 7, None)) for _ in range(n)]
        seg = stored(spark, values, cube).persist()
        for order in random.sample(list(itertools.permutations(range(len(cards)))), 3):
            want = rows(baseline.expand_sort(seg, cube, order)[0])
            for f in (transpose.tag_sort, transpose.slab_scatter, transpose.subrun_merge):
                assert rows(f(seg, cube, order)[0]) == want, (f.__name__, cards, order, cube)
            if request.swaps(cards, order) is not None:
                assert rows(transpose.bucket_append(seg, cube, order)[0]) == want, ("bucket", cards, order, cube)
            if mode == "constant":
                assert rows(transpose.tag_sort_hashed(seg, cube, order)[0]) == want
        seg.unpersist()


def test_there_and_back(spark):
    cube = cube_of((3, 4, 5), target=8)
    seg = stored(spark, [(i * 7) % 4 for i in range(60)], cube)
    order = (2, 0, 1)
    out, new = transpose.transpose(seg, cube, order, method="merge")
    back, old = transpose.transpose(out, new, request.inverse(order), method="slab", env=Env(memory=1000))
    assert old.cards == cube.cards and rows(back) == rows(seg)
    assert rows(transpose.chain(seg, cube, order, request.inverse(order))[0]) == rows(seg)


def test_collapse(spark):
    cube = cube_of((2, 3, 2), target=4)
    seg = stored(spark, F2, cube)
    for via in ("direct", "transpose"):
        out, _ = aggregate.collapse(seg, cube, ("a1",), ("sum",), via=via)
        assert sorted((r.lp, r.sum) for r in out.collect()) == [(0, 12), (1, 7), (2, 3), (3, 9)]


@pytest.mark.parametrize("mode,constant", [("constant", 3), ("rle", 3), ("constant", None), ("rle", 0)])
def test_collapse_counts_removed_cells(spark, mode, constant):
    random.seed(2)
    cards = (3, 4, 2)
    cube = cube_of(cards, mode=mode, constant=constant, target=8)
    values = [random.choice((3, 3, 0, 5)) if constant is not None else random.choice((None, None, 4)) for _ in range(24)]
    seg = stored(spark, values, cube)
    for axes in (("a1",), ("a0", "a2"), ("a2",)):
        keep = [i for i in range(3) if f"a{i}" not in axes]
        groups: dict = {}
        for lp, v in enumerate(values):
            z = (lp // 8, lp // 2 % 4, lp % 2)
            groups.setdefault(tuple(z[i] for i in keep), []).append(v)
        want = []
        for z, vs in groups.items():
            if all(v == constant for v in vs):
                continue
            at = 0
            for i, k in zip(keep, z):
                at = at * cards[i] + k
            real = [v for v in vs if v is not None]
            want.append((at, sum(real) if real else None, len(real), min(real, default=None), max(real, default=None)))
        for via in ("direct", "transpose"):
            got = aggregate.collapse(seg, cube, axes, ("sum", "count", "min", "max", "avg"), via=via)[0].collect()
            assert sorted((r.lp, r.sum, r["count"], r.min, r.max) for r in got) == sorted(want), (axes, via)


def test_maps(spark):
    cube = cube_of((4, 6), target=6, constant=0)
    values = [(i * i) % 3 for i in range(24)]
    seg = stored(spark, values, cube)
    back = sorted((r.phys, r.lp, r.v) for r in codec.backward_map(seg, cube).collect())
    assert [p for p, _, _ in back] == list(range(len(back)))
    fore = {r.lp: (r.phys, r.v) for r in codec.forward_map(seg, cube, spark.range(24).withColumnRenamed("id", "lp")).collect()}
    assert all(fore[lp] == (p, v) for p, lp, v in back)
    assert all(fore[i] == (None, 0) for i in range(24) if values[i] == 0)
    assert sorted((r.lp, r.v) for r in codec.decode(seg, cube, fill=True).collect()) == list(enumerate(values))


def test_edges(spark):
    empty = cube_of((2, 0, 3))
    assert rows(stored(spark, [], empty)) == []
    flat = cube_of((2, 3))
    seg = stored(spark, [0] * 6, flat)
    assert rows(seg) == [] and rows(transpose.tag_sort(seg, flat, (1, 0))[0]) == []
    assert [tuple(r) for r in codec.header_pairs(stored(spark, [0, 0, 1, 1, 0, 2], flat), flat).select("pair_no", "u_cum", "c_cum").orderBy("pair_no").collect()] == [(0, 0, 2), (1, 2, 3), (2, 3, 3)]
    with pytest.raises(OverflowError):
        cube_of((1 << 40, 1 << 40)).check()
    hi, lo = linear.wide([spark.range(1).id] * 2, (1 << 40, 1 << 40))
    assert hi is not None and lo is not None
    with pytest.raises(MemoryError):
        transpose.slab_scatter(seg, flat, (1, 0), Env(memory=2))


def test_literal_segments_decode(spark):
    cube = cube_of((4,), target=4)
    seg = spark.createDataFrame([("v", 0, 0, 3, 2, [(1, 0, 2)], [8, 9])], cube.schema)
    assert sorted((r.lp, r.v) for r in codec.decode(seg, cube).collect()) == [(1, 8), (2, 9)]


def test_slab_has_no_exchange(spark, tmp_path):
    cube = cube_of((6, 2, 3), target=6)
    stored(spark, [i % 5 for i in range(36)], cube).write.parquet(f"{tmp_path}/seg")
    seg = spark.read.schema(cube.schema).parquet(f"{tmp_path}/seg")
    assert transpose.aligned(cube, (0, 2, 1))
    plan = transpose.slab_scatter(seg, cube, (0, 2, 1))[0]._jdf.queryExecution().executedPlan().toString()
    assert "Exchange" not in plan and "MapInArrow" in plan


def test_search(spark):
    cube = cube_of((3, 4, 5), target=5)
    values = [(i * 3) % 4 for i in range(60)]
    seg = stored(spark, values, cube)
    for codes in ({"a0": {1}}, {"a1": {0, 2}, "a2": {4}}, {"a2": {1, 2}}, {"a0": set(), "a1": {1}}, {}):
        want = sorted((i, v) for i, v in enumerate(values) if v and all((i // (20, 5, 1)[int(k[1])] % (3, 4, 5)[int(k[1])]) in s for k, s in codes.items()))
        for most in (1, 1000):
            assert sorted((r.lp, r.v) for r in search.slice_cells(seg, cube, codes, most).collect()) == want
    assert search.ranges(cube, {"a0": {1}}) == [(20, 39)]
    assert search.point(seg, cube, {"a0": 1, "a1": 0, "a2": 0}).first().v == values[20]


def test_algebra(spark):
    cube = cube_of((2, 3), target=3)
    a, b = [0, 1, 2, 0, 3, 0], [1, 1, 0, 0, 2, 0]
    x, y = stored(spark, a, cube), stored(spark, b, cube)
    turned, other = transpose.tag_sort(y, cube, (1, 0))
    for op, f in (("add", lambda p, q: p + q), ("sub", lambda p, q: p - q), ("mul", lambda p, q: p * q)):
        seg, new = algebra.combine(op, x, cube, turned, other)
        assert [r.v for r in codec.decode(seg, new, fill=True).orderBy("lp").collect()] == [f(p, q) for p, q in zip(a, b)]
    seg, new = algebra.scalar("add", x, cube, 5)
    assert [r.v for r in codec.decode(seg, new, fill=True).orderBy("lp").collect()] == [v + 5 for v in a]
    assert new.constant == 5


def test_fan_in_rounds(spark):
    from runcube.plans import cost
    from runcube.session import Scratch

    cube = cube_of((5, 6, 7), target=14)
    seg = stored(spark, [i % 4 for i in range(210)], cube)
    log: dict = {}
    out, new = transpose.tag_sort(seg, cube, (2, 1, 0), Env(block=8), fan_in=3, scratch=Scratch(spark, "t"), log=log)
    assert rows(out) == rows(transpose.subrun_merge(seg, cube, (2, 1, 0), fan_in=2)[0])
    assert log["rounds"] == cost.rounds(log["blocks"], 3)
    log = {}
    kept = transpose.bucket_append(seg, cube, (0, 2, 1), scratch=Scratch(spark, "t"), log=log)[0]
    assert rows(kept) == rows(transpose.tag_sort(seg, cube, (0, 2, 1))[0]) and log["buckets"] == 7
