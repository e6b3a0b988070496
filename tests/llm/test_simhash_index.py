"""The positional byte index: what the count filter lets go, long lists, links against brute force."""

import collections

import numpy as np
import pytest

pytest.importorskip("runcube.llm")
from runcube.llm import simhash  # noqa: E402


def test_count_filter_rejects_pairs_of_a_list():
    rng = np.random.default_rng(5)
    seen = collections.Counter()
    found = simhash.Filter(3, simhash.WIDTH)
    for _ in range(3000):
        a = int(rng.integers(0, 1 << 63))
        differ = rng.choice(8, rng.integers(0, 6), replace=False)
        b = a
        for p in differ:
            b ^= int(rng.integers(1, 256)) << (8 * int(p))
        same = [p for p in range(8) if p not in differ]
        x = np.array([a ^ b], np.uint64)
        assert len(same) >= 3  # the two meet in a list
        assert found.enough(x)[0] == (len(same) >= 5)
        first = found.choices.index(tuple(same[:3]))
        for pick in (first, (first + 1) % len(found.choices)):
            assert found.linked(x, pick)[0] == (pick == first and bin(a ^ b).count("1") <= 3)
        seen[bool(found.enough(x)[0])] += 1
    assert seen[True] > 500 and seen[False] > 500


def groups(fps, edges):
    root = {f: f for f in fps}

    def find(i):
        while root[i] != i:
            root[i] = root[root[i]]
            i = root[i]
        return i

    for a, b in edges:
        root[find(a)] = find(b)
    out = collections.defaultdict(set)
    for f in fps:
        out[find(f)].add(f)
    return sorted(map(sorted, out.values()))


@pytest.mark.parametrize("bits, long, probe", [(3, 40, 150), (3, 40, None), (3, 10**9, None), (5, 40, None), (7, 10**9, None)])
def test_links_of_dealt_lists(spark, bits, long, probe):
    rng = np.random.default_rng(8)
    base = rng.integers(0, 1 << 62, 3)
    fps = sorted({int(b) ^ sum(1 << int(k) for k in rng.choice(64 if i % 3 else 20, rng.integers(0, 8), replace=False)) for i in range(400) for b in base})
    fps = [f - (1 << 64) if f >= 1 << 63 else f for f in fps]
    found = simhash.links(spark.createDataFrame([(f,) for f in fps], "fp long"), bits, long, probe).collect()
    a = np.array(fps, dtype=np.int64).view(np.uint64)
    every = [(fps[i], fps[j]) for i in range(len(a)) for j in np.flatnonzero(np.bitwise_count(a ^ a[i]) <= bits) if j > i]
    assert groups(fps, [(r.a, r.b) for r in found]) == groups(fps, every)
    assert len(groups(fps, every)) > 3 or bits > 3


def test_probing_equals_pairs():
    rng = np.random.default_rng(9)
    fps = np.unique(rng.integers(0, 1 << 24, 3000).astype(np.uint64) << np.uint64(8))
    one = simhash._probed(fps, 2, (1, 2, 3))
    two = simhash._pairwise(fps, lambda z: np.bitwise_count(z) <= 2)
    assert groups(fps.tolist(), zip(*(x.tolist() for x in one))) == groups(fps.tolist(), zip(*(x.tolist() for x in two)))
