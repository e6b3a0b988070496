"""Requests, runs, costs and the chooser: enumeration and published values."""

import itertools
import random
from math import log, prod

import numpy as np
import pytest

from runcube.functions import linear
from runcube.model import Axis, Cube, Env, Params, segment_cells
from runcube.plans import chooser, cost, request, runs
from runcube.workloads import _GRID


def tags(cards, order):
    return linear.tag_np(np.arange(prod(cards)), cards, order).tolist()


def brute_tags(cards, order):
    out = []
    for z in itertools.product(*map(range, cards)):
        at = 0
        for i in order:
            at = at * cards[i] + z[i]
        out.append(at)
    return out


def some(n, seed, most=4):
    rng = random.Random(seed)
    for _ in range(n):
        cards = tuple(rng.randint(1, 4) for _ in range(rng.randint(2, most)))
        order = list(range(len(cards)))
        rng.shuffle(order)
        yield cards, tuple(order)


def test_tags_and_fusion():
    for cards, order in some(300, 1, 5):
        assert tags(cards, order) == brute_tags(cards, order)
        c, o = linear.fused(cards, order)
        assert prod(c) == prod(cards) and 1 not in c
        assert all(b != a + 1 for a, b in zip(o, o[1:]))


def test_source_and_destination_maps():
    order = request.from_source(("a", "b", "c"), ("c", "a", "b"))
    assert order == (2, 0, 1)
    assert request.from_destination((1, 2, 0)) == order  # a goes to place 1, b to 2, c to 0
    assert request.from_destination(order) != order
    for cards, order in some(50, 2):
        assert request.compose(order, request.inverse(order)) == tuple(range(len(order)))


def test_block_swaps():
    for cards, order in some(300, 3, 5):
        found = request.block_swap(cards, order)
        if found:
            p, x, y, t = found
            assert p * x * y * t == prod(cards)
            want = [((a * y + c) * x + b) * t + d for a, b, c, d in itertools.product(range(p), range(x), range(y), range(t))]
            assert want == tags(cards, order)
        steps = request.swaps(cards, order)
        if steps is not None:
            assert request.is_identity(cards, order) or steps
            whole = tuple(range(len(order)))
            for s in steps:
                whole = request.compose(whole, s)
            assert not steps or whole == order
    assert request.block_swap((25, 5, 5, 3, 7), (2, 3, 0, 1, 4)) == (1, 125, 15, 7)
    assert request.block_swap((25, 5, 5, 3, 7), (0, 2, 3, 1, 4)) == (25, 5, 15, 7)


def ascending(cards, order, key):
    by = {}
    for z, t in zip(itertools.product(*map(range, cards)), tags(cards, order)):
        by.setdefault(tuple(z[i] for i in key), []).append(t)
    return by, all(a < b for ts in by.values() for a, b in zip(ts, ts[1:]))


def test_worked_example_runs():
    cards = (1, 2, 3, 2)
    t = tags(cards, (0, 2, 3, 1))
    assert t == [0, 2, 4, 6, 8, 10, 1, 3, 5, 7, 9, 11] and runs.longest_descent(t) == 2
    t = tags(cards, (0, 3, 2, 1))
    assert t == [0, 6, 2, 8, 4, 10, 1, 7, 3, 9, 5, 11] and runs.longest_descent(t) == 3
    assert (runs.move_right(cards, 1, 3).count, runs.move_right(cards, 1, 3).length) == (2, 6)
    assert (runs.swap(cards, 1, 3).count, runs.swap(cards, 1, 3).length) == (6, 2)
    assert runs.swap(cards, 1, 3, "printed").count == 1  # the printed count stops one axis short


def test_run_rules():
    rng = random.Random(4)
    for _ in range(150):
        cards = tuple(rng.randint(1, 4) for _ in range(rng.randint(2, 4)))
        n = len(cards)
        i, j = sorted(rng.sample(range(n), 2))
        right = tuple([*range(i), *range(i + 1, j + 1), i, *range(j + 1, n)])
        for plan in (runs.move_right(cards, i, j), runs.move_right_best(cards, i, j)):
            by, ok = ascending(cards, right, plan.key)
            assert ok and len(by) == plan.count and plan.count * plan.length == prod(cards)
        assert runs.move_right_best(cards, i, j).count == runs.longest_descent(tags(cards, right))
        turned = list(range(n))
        turned[i], turned[j] = j, i
        for rule in ("contiguous", "chained"):
            plan = runs.swap(cards, i, j, rule)
            by, ok = ascending(cards, tuple(turned), plan.key)
            assert ok and len(by) == plan.count and plan.count * plan.length == prod(cards)


def test_general_rule_is_valid_and_mostly_best():
    best = 0
    for cards, order in some(300, 5, 5):
        plan = runs.plan(cards, order)
        by, ok = ascending(cards, order, plan.key)
        least = runs.longest_descent(tags(cards, order))
        assert ok and plan.count >= least
        best += plan.count == least
    assert best > 200


def test_published_costs():
    table = [
        ((8, 1000, 4, 1, 4), (100792, 20160, 20160, 40324), (403.20, 161.28, 181.44, 80.64)),
        ((8, 1000, 70, 8, 70), (100792, 20160, 60476, 40880), (403.20, 161.28, 231.84, 80.64)),
        ((8, 1000, 560, 8, 70), (100792, 20160, 80634, 40880), (403.20, 161.28, 262.08, 80.64)),
        ((8, 1000, 10080, 1, 3000), (100792, 20160, 100792, 43320), (403.20, 161.28, 302.40, 80.64)),
        ((64, 1000, 70, 8, 70), (60476, 20160, 40318, 40880), (403.20, 161.28, 231.84, 80.64)),
        ((16, 4096, 420, 8, 420), (14762, 4922, 14762, 13204), (403.20, 161.28, 252.00, 80.64)),
    ]
    for (w, b, s, k, d), io, cpu in table:
        p = Params(10_080_000, b, w, 5, s, k, d)
        assert tuple(cost.io(m, p) for m in cost.METHODS) == io
        assert tuple(round(cost.cpu(m, p) / 1e6, 2) for m in cost.METHODS) == cpu


def test_differences():
    p = Params(1000 * 100, 100, 4, 5, 1000, 1, 60)
    assert cost.rounds(1000, 4) == 5
    assert cost.delta("sort", "bucket", p) == 5932 and cost.delta_printed("sort", "bucket", p) == 5870
    assert cost.delta("sort", "slab", p) == cost.delta_printed("sort", "slab", p) and cost.delta("bucket", "slab", p) == cost.delta_printed("bucket", "slab", p)
    assert cost.delta("sort", "merge", p) == cost.delta_printed("sort", "merge", p)
    first, second = cost.cpu_phases(Params(4096 * 64, 64, 8, 4))
    total = cost.cpu("sort", Params(4096 * 64, 64, 8, 4))
    assert first + second == pytest.approx(total, rel=0.01)
    with pytest.raises(ValueError):
        Params(10, 1, 1, 2)


def points():
    for w, nb, s, k, d in itertools.product(*_GRID.values()):
        yield Params(nb * 100, 100, w, 5, s, k, d)


def test_observations_with_their_premises():
    seen = {"sort>bucket": 0}
    for p in points():
        io = {m: cost.io(m, p) for m in cost.METHODS}
        if p.blocks > p.buffers:
            assert io["sort"] > io["slab"]
            kd = p.points * p.buckets
            if cost.rounds(p.blocks, p.buffers) >= 3 and kd <= p.blocks / 10:
                assert io["sort"] > io["bucket"]
            seen["sort>bucket"] += io["sort"] <= io["bucket"]
        if p.runs > p.buffers:
            assert io["merge"] > io["slab"]
        assert io["bucket"] > io["slab"] or p.points * p.buckets == 0
        assert cost.merge_dearer_than_bucket(p, "exact") == (cost.io_real("merge", p) > cost.io_real("bucket", p))
        assert (p.blocks > p.runs) == (log(p.blocks) > log(p.runs))
    assert seen["sort>bucket"] > 0  # the claim is not general


def test_printed_chooser_and_its_limits():
    """Ten million cells, two neighbouring axes of 70 under 8 prefixes: the printed rule merges, buckets are cheaper."""
    cube = Cube(tuple(Axis(n, c, "code") for n, c in zip("pxyt", (8, 70, 70, 257))))
    p = Params(10_080_000, 1000, 8, 5, 70, 8, 70)
    env = Env(8, 1000, 70_000)
    assert chooser.decide(p, 1_260_000, True, env, "printed").method == "merge"
    assert chooser.decide(p, 1_260_000, True, env, "exact").method == "bucket"
    assert request.block_swap(cube.cards, (0, 2, 1, 3)) == (8, 70, 70, 257)
    dearer = 0
    for p in points():
        fits = Env(p.buffers, p.block, p.buckets * p.block)
        printed, exact = (chooser.decide(p, 1 << 60, True, fits, r).method for r in ("printed", "exact"))
        assert cost.io(exact, p) <= cost.io(printed, p)
        dearer += cost.io(exact, p) < cost.io(printed, p)
    assert 0 < dearer < 100


def test_chooser_branches():
    cube = Cube(tuple(Axis(n, c, "code") for n, c in zip("abcde", (25, 5, 5, 3, 7))))
    assert chooser.choose(cube, (0, 1, 2, 3, 4), Env(), 9000).method == "none"
    assert chooser.choose(cube, (0, 3, 4, 1, 2), Env(8, 10, 600), 8578, rule="printed").method == "slab"
    found = {chooser.choose(cube, o, Env(4, 8, room), 8578, rule="printed").method for o in itertools.permutations(range(5)) for room in (40, 130, 600)}
    assert found >= {"slab", "bucket", "merge", "none"}
    assert chooser.choose(cube, (4, 3, 2, 1, 0), Env(4, 20, 40), 8578, rule="printed").method == "sort"
    assert chooser.choose(cube, (0, 3, 4, 1, 2), Env(memory=1 << 20), 8578, rule="spark").method == "slab"


def test_segment_sizes():
    for cards in ((3, 4, 5), (7,), (2, 2, 2, 2), (1000, 3)):
        for target in (1, 4, 7, 20, 10_000):
            n = segment_cells(cards, target)
            assert n >= 1 and (n <= target or n == 1)
            suffix = [prod(cards[i:]) for i in range(len(cards) + 1)]
            assert any(n % s == 0 and n // s >= 1 for s in suffix)


def test_cost_columns(spark):
    rows = [(1000 * b, b, w, 5, s, k, d, 37) for b in (10, 100) for w in (4, 64) for s in (1, 2, 70) for k, d in ((1, 4), (8, 70))]
    df = spark.createDataFrame(rows, "items long, block long, buffers long, axes long, runs long, points long, buckets long, header long")
    for m in cost.METHODS:
        io, cpu = cost.columns(m)
        for r in df.withColumn("io", io).withColumn("cpu", cpu).collect():
            p = Params(r["items"], r.block, r.buffers, r.axes, r.runs, r.points, r.buckets, r.header)
            assert (r.io, r.cpu) == (cost.io(m, p), cost.cpu(m, p))
