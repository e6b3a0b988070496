"""SimHash near-duplicate detection over a positional byte index.

A fingerprint has 64 bits in eight bytes. Two that differ in at most ``bits``
bits differ in at most ``bits`` bytes, so at least ``8 - bits`` bytes stand
unchanged at their positions: the guaranteed number of matches. The inverted
index has a posting list for every ``WIDTH`` positions and the bytes there, so a
pair with the guaranteed matches meets in several lists, and many a pair in a
list has fewer. In a list the shared positional bytes are tallied pair by pair,
pairs below the guaranteed number are let go, and of the rest those are taken
up whose first shared positions are this list's, so that a pair counts once,
and verified by their differing bits.

A list of more than ``LONG`` values is dealt out again by all of the guaranteed
positions that hold its own; such a list is a subset of the values that the
bytes left open can take (2**24 for three bits), however many documents there
are. Where it is so long that pairing costs more, its members look up all values within ``bits`` bits of their own, which takes time in
proportion to the list. No list is cut.
A long list gives a spanning forest of its links, not all pairs; the forests of
all lists have the same components as all links.

Rows: a null text is an empty one; no words give fingerprint zero, which is
linked like any other; a very long text is hashed in blocks of shingles. Rows
that repeat a doc_id keep one row each and share what they have in common; equal
fingerprints are one value of the index, and ties go to the smallest doc_id. An
empty table gives an empty result. Only ``doc_id`` and ``text`` are read, so
other columns may have any name.
"""

from __future__ import annotations

from itertools import combinations
from math import comb

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from runcube.llm.common import Scratch, components, table

BITS, SHINGLE = 3, 3
WIDTH, LONG, SHORT, _BLOCK = 3, 4096, 32, 2048


def fingerprint(text: str | None, shingle: int = SHINGLE) -> int:
    """Unsigned 64-bit SimHash of the word shingles, repeats included."""
    words = (text or "").encode("utf-8", "surrogatepass").lower().split()  # bytes: ASCII case and white space only
    if not words:
        return 0
    flat = b" ".join(words)
    ends = np.cumsum([len(w) + 1 for w in words]) - 1
    starts = [0, *(ends[:-1] + 1).tolist()]
    ends = ends.tolist()
    last = max(1, len(words) - shingle + 1)
    span = min(shingle, len(words)) - 1
    digest, ones = xxhash.xxh64_intdigest, np.zeros(64, np.int64)
    for at in range(0, last, 1 << 15):
        upto = min(last, at + (1 << 15))
        h = np.array([digest(flat[a:b], 42) for a, b in zip(starts[at:upto], ends[at + span:upto + span])], dtype=np.uint64)
        ones += np.unpackbits(h.view(np.uint8).reshape(-1, 8), axis=1, bitorder="little").sum(axis=0, dtype=np.int64)
    bits = (ones * 2 > last).astype(np.uint8)
    return int(np.packbits(bits, bitorder="little").view(np.uint64)[0])


def fingerprints(docs: DataFrame, shingle: int = SHINGLE) -> DataFrame:
    """(doc_id, fp): one row per row, fp as a signed long with the same bits."""

    def run(batches):
        for b in batches:
            fp = np.array([fingerprint(t, shingle) for t in b.column(1).to_pylist()], dtype=np.uint64).view(np.int64)
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(fp)], names=["doc_id", "fp"])

    kind = docs.schema["doc_id"].dataType
    return docs.select("doc_id", "text").mapInArrow(run, f"doc_id {kind.simpleString()}, fp long")


def _equal_bytes(x: np.ndarray) -> np.ndarray:
    """Of each xor of two fingerprints: a bit for each position whose bytes are equal."""
    y = x | (x >> np.uint64(4))
    y |= y >> np.uint64(2)
    y |= y >> np.uint64(1)
    y &= np.uint64(0x0101010101010101)
    return (~(y * np.uint64(0x0102040810204080) >> np.uint64(56)) & np.uint64(255)).astype(np.uint8)


class Filter:
    """The count filter of posting lists whose keys are bytes at ``width`` positions."""

    def __init__(self, bits: int, width: int):
        self.bits, self.choices = bits, list(combinations(range(8), width))
        place = {c: i for i, c in enumerate(self.choices)}
        sets = [[p for p in range(8) if m >> p & 1] for m in range(256)]
        self.tally = np.array([len(x) for x in sets])
        self.first = np.array([place[tuple(x[:width])] if len(x) >= width else -1 for x in sets])

    def enough(self, x: np.ndarray) -> np.ndarray:
        """Is the tally of shared positional bytes the guaranteed one at least?"""
        return self.tally[_equal_bytes(x)] >= 8 - self.bits

    def linked(self, x: np.ndarray, pick) -> np.ndarray:
        """Pairs of list ``pick`` (a number, or one for each pair) that pass the filter, are this list's, and differ in few bits."""
        shared = _equal_bytes(x)
        keep = (self.tally[shared] >= 8 - self.bits) & (self.first[shared] == pick)
        keep[keep] = np.bitwise_count(x[keep]) <= self.bits
        return keep


def _hook(root: np.ndarray, a: np.ndarray, b: np.ndarray) -> None:
    """Join the trees of a[i] and b[i]; every entry of ``root`` is its tree's smallest member, before and after."""
    while True:
        p, q = root[a], root[b]
        apart = p != q
        if not apart.any():
            return
        a, b = a[apart], b[apart]
        np.minimum.at(root, np.maximum(p, q)[apart], np.minimum(p, q)[apart])
        while (up := root[root]).tolist() != root.tolist():
            root[:] = up


def _star(fps: np.ndarray, root: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    far = np.flatnonzero(root != np.arange(len(root)))
    return fps[root[far]], fps[far]


def _pairwise(fps: np.ndarray, linked) -> tuple[np.ndarray, np.ndarray]:
    """Links of one list by blocks of pairs, as a forest of stars."""
    root = np.arange(len(fps))
    for i in range(0, len(fps), _BLOCK):
        for j in range(i, len(fps), _BLOCK):
            at, to = np.nonzero(linked(fps[i:i + _BLOCK, None] ^ fps[None, j:j + _BLOCK]))
            if len(at):
                _hook(root, at + i, to + j)
    return _star(fps, root)


def _probed(fps: np.ndarray, bits: int, free: tuple[int, ...]) -> tuple[np.ndarray, np.ndarray]:
    """The same for distinct values that differ in the bytes at ``free`` alone: each looks up all values near it."""
    own = np.sort(fps)
    root, places = np.arange(len(own)), [8 * p + k for p in free for k in range(8)]
    for n in range(1, bits + 1):
        for some in combinations(places, n):
            near = own ^ np.uint64(sum(1 << k for k in some))
            at = np.minimum(np.searchsorted(own, near), len(own) - 1)
            hit = np.flatnonzero(own[at] == near)
            if len(hit):
                _hook(root, hit, at[hit])
    return _star(own, root)


def _mask(picks: tuple[int, ...]) -> int:
    m = sum(0xFF << (8 * p) for p in picks)
    return m - (1 << 64) if m >= 1 << 63 else m


def _by_list(batches, pairs):
    """Call pairs(key, pick, fp) with whole lists of rows that come sorted by key."""
    held = [np.empty(0, np.int64), np.empty(0, np.int32), np.empty(0, np.uint64)]
    for b in batches:
        own = (b.column(0).to_numpy(), b.column(1).to_numpy(), b.column(2).to_numpy().view(np.uint64))
        now = [np.concatenate(x) for x in zip(held, own)]
        cut = int(np.searchsorted(now[0], now[0][-1])) if len(now[0]) else 0
        held = [x[cut:] for x in now]
        yield from pairs(*(x[:cut] for x in now))
    yield from pairs(*held)


def _batch(a: list, b: list):
    a, b = np.concatenate([np.empty(0, np.uint64), *a]), np.concatenate([np.empty(0, np.uint64), *b])
    if len(a):
        yield pa.RecordBatch.from_arrays([pa.array(a.view(np.int64)), pa.array(b.view(np.int64))], names=["a", "b"])


def links(fps: DataFrame, bits: int = BITS, long: int = LONG, probe: int | None = None) -> DataFrame:
    """(a, b): links between the distinct ``fp`` values, with the components of all links."""
    scratch = Scratch(fps.sparkSession, "postings")
    need = 8 - bits
    width = min(WIDTH, need)
    found = Filter(bits, width)
    posts = fps.select(
        "fp",
        F.posexplode(F.array(*[F.col("fp").bitwiseAND(F.lit(_mask(c))) for c in found.choices])).alias("pick", "key"),
    ).select(F.xxhash64("pick", "key").alias("key"), "pick", "fp")
    hot = scratch.write(posts.groupBy("key").agg(F.count("*").alias("n")).where(F.col("n") > long).select("key"), "hot")
    some_hot = not hot.isEmpty()
    probe = probe or 4 * sum(comb(8 * bits, k) for k in range(1, bits + 1))  # from here on looking up costs less than pairing

    def ends(key):
        first = np.flatnonzero(np.r_[True, key[1:] != key[:-1]])
        return first, np.diff(np.r_[first, len(key)])

    def pairs(key, pick, fp):
        """Short lists are compared at every distance at once, others each alone."""
        if not len(key):
            return
        first, length = ends(key)
        a, b = [], []
        short = np.repeat((length <= SHORT) & (length > 1), length)
        k, p, f = key[short], pick[short], fp[short]
        for d in range(1, SHORT):
            same = np.flatnonzero(k[d:] == k[:-d])
            if not len(same):
                break
            hit = same[found.linked(f[same] ^ f[same + d], p[same])]
            a.append(f[hit])
            b.append(f[hit + d])
        for s, n in zip(first[length > SHORT].tolist(), length[length > SHORT].tolist()):
            x, y = _pairwise(fp[s:s + n], lambda z, own=pick[s]: found.linked(z, own))
            a.append(x)
            b.append(y)
        yield from _batch(a, b)

    def dealt(key, pick, fp):
        """Lists of all the guaranteed positions: ``pick`` tells which bytes are left open."""
        if not len(key):
            return
        a, b = [], []
        for s, n in zip(*(x.tolist() for x in ends(key))):
            own = fp[s:s + n]
            if n > probe:
                free = tuple(p for p in range(8) if int(pick[s]) >> p & 1)
                x, y = _probed(own, bits, free)
            elif n > 1:
                x, y = _pairwise(own, lambda z: np.bitwise_count(z) <= bits)
            else:
                continue
            a.append(x)
            b.append(y)
        yield from _batch(a, b)

    def compared(rows: DataFrame, how) -> DataFrame:
        rows = rows.repartition("key").sortWithinPartitions("key")
        return rows.mapInArrow(lambda batches: _by_list(batches, how), "a long, b long")

    plain = posts.join(hot, "key", "left_anti") if some_hot else posts
    out = compared(plain, pairs)
    if some_hot and need > width:
        wider = [[(_mask(c + d), sum(1 << p for p in range(8) if p not in c + d)) for d in combinations([p for p in range(8) if p not in c], need - width)] for c in found.choices]
        book = F.array(*[F.array(*[F.struct(F.lit(m).cast("long").alias("m"), F.lit(o).alias("open")) for m, o in own]) for own in wider])
        again = posts.join(hot, "key", "left_semi").select("fp", "pick", F.explode(F.element_at(book, F.col("pick") + 1)).alias("w"))
        again = again.select(F.xxhash64("pick", "w.m", F.col("fp").bitwiseAND(F.col("w.m"))).alias("key"), F.col("w.open").alias("pick"), "fp")
        out = out.union(compared(again, dealt))
    elif some_hot:  # the lists hold all guaranteed positions already
        open_ = F.element_at(F.array(*[F.lit(255 - sum(1 << p for p in c)) for c in found.choices]), F.col("pick") + 1)
        out = out.union(compared(posts.join(hot, "key", "left_semi").select("key", open_.alias("pick"), "fp"), dealt))
    return out.distinct()


def near_duplicates(docs: DataFrame, bits: int = BITS, shingle: int = SHINGLE) -> DataFrame:
    """(doc_id, fp, component_id): component_id is the smallest doc_id reachable over links."""
    spark = docs.sparkSession
    scratch = Scratch(spark, "simhash")
    fp = scratch.write(fingerprints(docs, shingle), "fp")
    least = scratch.write(fp.groupBy("fp").agg(F.min("doc_id").alias("least")), "least")
    found = components(spark, links(least.select("fp"), bits), scratch)
    # the component's smallest doc_id, per fingerprint; most fingerprints have no link
    joined = least.join(found.withColumnRenamed("node", "fp"), "fp", "left").select("fp", "least", F.coalesce("root", "fp").alias("root"))
    best = joined.groupBy("root").agg(F.min("least").alias("component_id"))
    label = joined.join(best, "root").select("fp", "component_id")
    return fp.join(label, "fp").select("doc_id", "fp", "component_id")


def op10_simhash(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = near_duplicates(table(spark, sf_dir, "documents"))
    return out.select("doc_id", F.lower(F.lpad(F.hex("fp"), 16, "0")).alias("fingerprint"), "component_id")
