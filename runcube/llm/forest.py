"""Approximate nearest neighbours: a forest of sorted hash strings.

A tree gives each vector a string of ``DEPTH`` bits, the signs of its products
with random directions. A query meets, in each tree, the vectors that share its
longest prefix; all trees then ascend together, one bit at a time, until the
candidates of all trees reach the budget. Inner products that are not cosines
become cosines by one more coordinate, from the largest norm.

The budget is fitted on ``SAMPLE`` queries: their exact neighbours are found in
one scan of all vectors, and the smallest budget at which the ascent would have
met ``RECALL`` of them is taken. Every row is indexed. A first pass over strings
alone counts each query's candidates level by level, so that the search knows
where its ascent ends; levels lie about where the sample's queries stopped. A
query that is unlike the sample, so that it misses the budget at the lowest of
these levels or meets too few different vectors, goes on to level 0: it is
multiplied with every vector, in blocks. Equal vectors are one class with its smallest
ids, as many as an answer can hold, so a vector that a third of all rows have
makes one candidate.

Trees are cut at the highest level that the sample allows. A node
there that holds more than ``CELL`` vectors or queries is dealt to several
cells, vectors times queries, each vector meeting each query in exactly one. In
a cell the strings are sorted, a query's node is one slice, and the slice is
multiplied in double precision. A cell returns the best of each of its queries,
decided by sums in the order of the coordinates, which are the scores: of equal
vectors and of equal scores the smaller ids come first, whatever the cell.

Rows: vectors that are null, zero, empty or hold null or non-finite components
take no part, nor do those of another length than most. Rows that repeat a
vec_id count once. An empty table gives an empty result. Only vec_id and the
vector are read.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from runcube.llm.common import Scratch, table

TREES, DEPTH, SAMPLE, RECALL, CELL, TOP, SEED = 24, 32, 96, 0.95, 20_000, 20, 7
STEP, BLOCK = 4096, 1024


def _element(rows: DataFrame, vec_col: str) -> str:
    """Vectors travel in single precision if they come so, else in double; products are in double anyway."""
    return "float" if rows.schema[vec_col].dataType.simpleString() == "array<float>" else "double"


def classes(rows: DataFrame, id_col: str, vec_col: str, keep: int) -> tuple[DataFrame, DataFrame]:
    """(class_id, vec) of the different vectors, (class_id, vec_id) of their smallest ids."""
    v = F.col(vec_col).cast(f"array<{_element(rows, vec_col)}>")
    good = rows.select(F.col(id_col).cast("long").alias("vec_id"), v.alias("vec")).where(
        "vec_id is not null and size(vec) > 0 and forall(vec, x -> x is not null and not isnan(x) and abs(double(x)) < double('infinity')) and exists(vec, x -> x <> 0)")
    length = good.groupBy(F.size("vec").alias("dim")).count().orderBy(F.desc("count"), "dim").first()
    good = good.where(F.size("vec") == (length.dim if length else 0))
    first = good.groupBy("vec_id").agg(F.min("vec").alias("vec"))
    rank = F.row_number().over(W.partitionBy("vec").orderBy("vec_id"))
    few = first.withColumn("place", rank).where(F.col("place") <= keep)  # limited before the shuffle as well
    few = few.withColumn("class_id", F.min("vec_id").over(W.partitionBy("vec")))
    return few.where("place = 1").select("class_id", "vec"), few.select("class_id", "vec_id"), first


def directions(dim: int, trees: int, depth: int) -> np.ndarray:
    return np.random.default_rng(SEED).standard_normal((dim + 1, trees * depth))


def _strings(x: np.ndarray, plane: np.ndarray, trees: int, depth: int) -> np.ndarray:
    """Bit strings as unsigned integers: one row for each vector, one column for each tree."""
    bits = (x @ plane > 0).reshape(len(x), trees, depth)
    return (bits << np.arange(depth - 1, -1, -1, dtype=np.uint64)).sum(2, dtype=np.uint64)


class Forest:
    def __init__(self, dim: int, norm: float, trees: int = TREES, depth: int = DEPTH):
        self.norm, self.trees, self.depth, self.plane = norm, trees, depth, directions(dim, trees, depth)

    def index(self, v: np.ndarray) -> np.ndarray:
        u = v / self.norm
        rest = np.sqrt(np.maximum(0, 1 - (u * u).sum(1)))
        rest[rest < 1e-6] = 0.0
        return _strings(np.c_[u, rest], self.plane, self.trees, self.depth)

    def query(self, v: np.ndarray) -> np.ndarray:
        u = v / np.linalg.norm(v, axis=1, keepdims=True)
        return _strings(np.c_[u, np.zeros(len(u))], self.plane, self.trees, self.depth)

    def shared(self, a: np.ndarray, b: np.ndarray) -> np.ndarray:
        """Length of the common prefix of strings."""
        x = a ^ b
        return self.depth - np.where(x == 0, 0, np.floor(np.log2(np.maximum(x, 1).astype(float))) + 1).astype(int)


def _vectors(column: pa.Array) -> np.ndarray:
    flat = column.flatten().to_numpy(zero_copy_only=False)
    return flat.reshape(len(column), -1).astype(float)


def calibrate(index: DataFrame, queries: DataFrame, forest: Forest, top: int, sample: int = SAMPLE, recall: float = RECALL) -> tuple[int, int, int]:
    """(budget, lowest level, highest level): fitted on ``sample`` queries against all vectors."""
    picked = queries.orderBy(F.xxhash64(F.lit(SEED), "class_id"), "class_id").limit(sample).collect()
    q = np.array([r.vec for r in picked])
    own, at = forest.query(q), np.array([r.class_id for r in picked])
    depth = forest.depth

    def run(batches):
        ids, scores, meet, sizes = [[np.empty(0, np.int64)] * len(q), [np.empty(0)] * len(q), [np.empty(0, np.int64)] * len(q), np.zeros((len(q), depth + 1), np.int64)]
        for b in batches:
            for lo in range(0, b.num_rows, STEP):
                part = b.slice(lo, STEP)
                c, v = part.column(0).to_numpy(), _vectors(part.column(1))
                strings, dots = forest.index(v), q @ v.T
                for i in range(len(q)):
                    near = forest.shared(strings, own[i])
                    sizes[i] += np.bincount(near.ravel(), minlength=depth + 1)
                    s = np.r_[scores[i], np.where(c == at[i], -np.inf, dots[i])]
                    d, m = np.r_[ids[i], c], np.r_[meet[i], near.max(1)]
                    keep = np.lexsort((d, -s))[:top]
                    ids[i], scores[i], meet[i] = d[keep], s[keep], m[keep]
        for i in range(len(q)):
            n = len(ids[i])
            yield pa.RecordBatch.from_arrays(
                [pa.array([i] * n + [i] * (depth + 1), pa.int32()), pa.array([*ids[i].tolist(), *([None] * (depth + 1))], pa.int64()),
                 pa.array([*scores[i].tolist(), *([None] * (depth + 1))], pa.float64()), pa.array([*meet[i].tolist(), *range(depth + 1)], pa.int32()), pa.array([0] * n + sizes[i].tolist(), pa.int64())],
                names=["q", "c", "s", "level", "n"])

    seen = index.mapInArrow(run, "q int, c long, s double, level int, n long")
    best = seen.where("c is not null and s > double('-infinity')").withColumn("place", F.row_number().over(W.partitionBy("q").orderBy(F.desc("s"), "c"))).where(F.col("place") <= top)
    both = best.select("q", "level", F.lit(-1).cast("long").alias("n")).union(seen.where("c is null").groupBy("q", "level").agg(F.sum("n").alias("n")))
    rows = both.collect()  # sample * (top + depth + 1) rows
    sizes, levels = np.zeros((len(q), depth + 1), np.int64), [[] for _ in q]
    for r in rows:
        if r.n < 0:
            levels[r.q].append(r.level)
        else:
            sizes[r.q, r.level] = r.n
    sizes = sizes[:, ::-1].cumsum(1)[:, ::-1]  # vectors that share at least so many bits, over all trees

    def stops(budget: int) -> np.ndarray:
        return np.array([max([x for x in range(depth + 1) if s[x] >= budget], default=0) for s in sizes])

    for budget in sorted({int(x) for x in sizes.ravel()} or {1}):
        at_level = stops(budget)
        met = sum(x >= stop for found, stop in zip(levels, at_level) for x in found)
        if met >= recall * sum(map(len, levels)):
            break
    return max(1, budget), max(0, int(at_level.min(initial=depth)) - 1), min(depth, int(at_level.max(initial=0)) + 1)


def search(rows: DataFrame, queries: DataFrame, top: int = TOP, id_col: str = "vec_id", vec_col: str = "embedding", recall: float = RECALL) -> DataFrame:
    """(query_id, rank, vec_id, score) for the ids in ``queries(query_id)``."""
    spark = rows.sparkSession
    scratch = Scratch(spark, "forest")
    empty = spark.createDataFrame([], "query_id long, rank int, vec_id long, score double")
    index, members, every = classes(rows, id_col, vec_col, top + 1)
    every = scratch.write(every, "vectors")
    asked = every.join(queries.select(F.col("query_id").alias("vec_id")), "vec_id")
    index, members = scratch.write(index, "index"), scratch.write(members, "members")
    asked = scratch.write(asked.join(index, "vec").select(F.col("vec_id").alias("query_id"), "class_id"), "asked")
    ask = scratch.write(index.join(asked.select("class_id").distinct(), "class_id"), "ask")
    facts = index.agg(F.count("*").alias("n"), F.max(F.size("vec")).alias("dim"), F.max(F.expr("sqrt(aggregate(vec, 0D, (s, x) -> s + double(x) * double(x)))")).alias("norm")).first()
    if facts.dim is None or ask.isEmpty():
        return empty
    forest = Forest(facts.dim, facts.norm)
    budget, low, high = calibrate(index, ask, forest, top, recall=recall)

    depth, shift = forest.depth, np.uint64(forest.depth - low)

    def placed(of, full):
        """A row for each vector and tree: its node at the lowest level, its string, and in full the vector and level."""
        def run(batches):
            for b in batches:
                strings = of(_vectors(b.column(1)))
                for t in range(forest.trees):
                    cols = [b.column(0), pa.array(np.full(len(strings), t, np.int32)), pa.array((strings[:, t] >> shift).astype(np.int64)), pa.array(strings[:, t].astype(np.int64))]
                    yield pa.RecordBatch.from_arrays(cols + (b.columns[1:] if full else []), names=["class_id", "tree", "node", "string", "vec", "level"][:len(cols) + full * (b.num_columns - 1)])
        return run

    thin = "class_id long, tree int, node long, string long"
    wide = f"{thin}, vec array<{_element(rows, vec_col)}>"
    have, want = index.mapInArrow(placed(forest.index, False), thin), ask.mapInArrow(placed(forest.query, False), thin)
    deal = have.groupBy("tree", "node").agg(F.count("*").alias("n")).join(want.groupBy("tree", "node").agg(F.count("*").alias("k")), ["tree", "node"])
    deal = scratch.write(deal.select("tree", "node", F.ceil(F.col("n") / CELL).cast("int").alias("parts"), F.ceil(F.col("k") / CELL).cast("int").alias("turns")), "cells")
    salt = lambda n: F.pmod(F.xxhash64("class_id"), F.col(n)).cast("int")
    key = ["tree", "node", "part", "turn"]

    def dealt(have, want):
        have = have.join(deal, ["tree", "node"]).withColumn("part", salt("parts")).withColumn("turn", F.explode(F.expr("sequence(0, turns - 1)")))
        want = want.join(deal, ["tree", "node"]).withColumn("turn", salt("turns")).withColumn("part", F.explode(F.expr("sequence(0, parts - 1)")))
        return have.drop("parts", "turns").groupBy(*key).cogroup(want.drop("parts", "turns").groupBy(*key))

    levels = range(low, high + 1)

    def sizes(a: pa.Table, b: pa.Table) -> pa.Table:
        """How many vectors share each level's prefix with each query."""
        string, own = np.sort(a["string"].to_numpy()), b["string"].to_numpy()
        n = [np.searchsorted(string, ((own >> depth - x) + 1) << depth - x) - np.searchsorted(string, own >> depth - x << depth - x) for x in levels]
        return pa.table([b["class_id"].to_numpy(), *n], schema=pa.schema([("q", pa.int64()), *((f"n{x}", pa.int64()) for x in levels)]))

    n = dealt(have, want).applyInArrow(sizes, ", ".join(["q long", *(f"n{x} long" for x in levels)])).groupBy("q").agg(*[F.sum(f"n{x}").alias(f"n{x}") for x in levels])
    stop = F.coalesce(*[F.when(F.col(f"n{x}") >= budget, F.lit(x)) for x in reversed(levels)])
    level = scratch.write(n.select(F.col("q").alias("class_id"), stop.cast("int").alias("level")).where("level is not null"), "levels")
    kind = pa.schema([("q", pa.int64()), ("c", pa.int64()), ("s", pa.float64())])

    def nearest(c: np.ndarray, v: np.ndarray, w: np.ndarray, s: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Places and exact products of the best, one more than an answer holds: rounded products leave out
        what is surely beyond them, sums in the order of the coordinates decide."""
        near = np.arange(len(s))
        if len(s) > top + 1:
            slack = 4 * len(w) * np.finfo(float).eps * np.linalg.norm(w) * forest.norm
            near = np.flatnonzero(s >= np.partition(s, len(s) - top - 1)[len(s) - top - 1] - slack)
        sums = np.zeros(len(near))
        for k, x in enumerate(w):
            sums += v[near, k] * x
        order = np.lexsort((c[near], -sums))[:top + 1]
        return near[order], sums[order]

    def best_of(q, c, v, w, out: list) -> None:
        """Add (query, candidate, product) of the best candidates of each query."""
        for i in range(0, len(q), 64):
            for k, s in enumerate(w[i:i + 64] @ v.T, i):
                near, sums = nearest(c, v, w[k], s)
                out.append((np.full(len(near), q[k]), c[near], sums))

    def meet(a: pa.Table, b: pa.Table) -> pa.Table:
        if not a.num_rows or not b.num_rows:
            return kind.empty_table()
        string = a["string"].to_numpy()
        order = np.argsort(string, kind="stable")
        string, c, v = string[order], a["class_id"].to_numpy()[order], _vectors(a["vec"].combine_chunks())[order]
        q, own, lev, w = b["class_id"].to_numpy(), b["string"].to_numpy(), b["level"].to_numpy(), _vectors(b["vec"].combine_chunks())
        width = depth - lev.astype(np.int64)
        lo = np.searchsorted(string, own >> width << width)
        hi = np.searchsorted(string, ((own >> width) + 1) << width)
        out = []
        for node in sorted(set(zip(lo.tolist(), hi.tolist()))):  # queries of one node are multiplied together
            mine, own = np.flatnonzero((lo == node[0]) & (hi == node[1])), slice(*node)
            best_of(q[mine], c[own], v[own], w[mine], out)
        if not out:
            return kind.empty_table()
        return pa.table([np.concatenate(x) for x in zip(*out)], schema=kind)

    asking = ask.join(level, "class_id").select("class_id", "vec", "level").mapInArrow(placed(forest.query, True), wide + ", level int")
    found = dealt(index.select("class_id", "vec").mapInArrow(placed(forest.index, True), wide), asking).applyInArrow(meet, "q long, c long, s double")

    def best(found: DataFrame) -> DataFrame:
        found = found.distinct()  # a pair that several trees have met has one product
        return found.withColumn("place", F.row_number().over(W.partitionBy("q").orderBy(F.desc("s"), "c"))).where(F.col("place") <= top + 1).select("q", "c", "s")

    def scan(a: pa.Table, b: pa.Table) -> pa.Table:
        if not a.num_rows or not b.num_rows:
            return kind.empty_table()
        c, v, q, w, out = a["class_id"].to_numpy(), _vectors(a["vec"].combine_chunks()), b["class_id"].to_numpy(), _vectors(b["vec"].combine_chunks()), []
        best_of(q, c, v, w, out)
        return pa.table([np.concatenate(x) for x in zip(*out)], schema=kind)

    found = scratch.write(best(found), "found")
    enough = found.groupBy("q").agg(F.count("*").alias("n")).where(F.col("n") >= min(top + 1, facts.n)).select(F.col("q").alias("class_id"))
    rest = scratch.write(ask.join(enough, "class_id", "left_anti"), "rest")
    if left := rest.count():
        parts, turns = -(-facts.n // BLOCK), -(-left // CELL)
        some = rest.withColumn("turn", F.pmod(F.xxhash64("class_id"), F.lit(turns))).withColumn("part", F.explode(F.expr(f"sequence(0L, {parts - 1}L)")))
        all_ = index.withColumn("part", F.pmod(F.xxhash64("class_id"), F.lit(parts))).withColumn("turn", F.explode(F.expr(f"sequence(0L, {turns - 1}L)")))
        pick = ["class_id", "vec", "part", "turn"]
        every_one = all_.select(pick).groupBy("part", "turn").cogroup(some.select(pick).groupBy("part", "turn")).applyInArrow(scan, "q long, c long, s double")
        found = found.join(rest.select(F.col("class_id").alias("q")), "q", "left_anti").union(best(every_one))
    full = asked.withColumnRenamed("class_id", "q").join(found.withColumnRenamed("s", "score"), "q").join(members.withColumnRenamed("class_id", "c"), "c").where("vec_id <> query_id")
    full = full.withColumn("rank", F.row_number().over(W.partitionBy("query_id").orderBy(F.desc("score"), "vec_id")))
    return full.where(F.col("rank") <= top).select("query_id", "rank", "vec_id", "score")


def op7_neighbours(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = table(spark, sf_dir, "embeddings").select("vec_id", "embedding")
    return search(rows, rows.where("vec_id % 20 = 0").select(F.col("vec_id").alias("query_id")).distinct())
