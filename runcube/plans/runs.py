"""Ascending subruns of a permutation: how many, how long, and where they begin.

A subrun is a set of cells whose tags ascend in source order. ``contiguous``
subruns are unbroken stretches of the source; ``chained`` ones join stretches
that follow on.
"""

from __future__ import annotations

from bisect import bisect_left
from dataclasses import dataclass
from math import log, prod

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from runcube.functions import linear
from runcube.functions.prefix import ranged
from runcube.model import Cube


@dataclass(frozen=True)
class RunPlan:
    """count subruns of ``length`` cells; ``key``: source axes whose coordinates name the subrun."""

    count: int
    length: int
    key: tuple[int, ...]


def move_right(cards: tuple[int, ...], i: int, j: int) -> RunPlan:
    """Axis i moves right behind i+1..j: one subrun for each member of i."""
    return RunPlan(cards[i], prod(cards) // max(cards[i], 1), (i,))


def move_right_best(cards: tuple[int, ...], i: int, j: int) -> RunPlan:
    """The same; fixing the axes jumped over may need fewer."""
    jumped = tuple(range(i + 1, j + 1))
    other = prod(cards[k] for k in jumped)
    return move_right(cards, i, j) if cards[i] <= other else RunPlan(other, prod(cards) // max(other, 1), jumped)


def swap(cards: tuple[int, ...], i: int, j: int, rule: str = "contiguous") -> RunPlan:
    """Axes i < j change places. 'printed' counts the stretches as the printed formula does, one axis short;
    'contiguous' counts them all; 'chained' joins those of different prefixes."""
    if rule == "printed":
        return RunPlan(prod(cards[:i]), prod(cards[j:]), tuple(range(i)))
    if rule == "contiguous":
        return RunPlan(prod(cards[:j]), prod(cards[j:]), tuple(range(j)))
    key = tuple(range(i, j))
    count = prod(cards[k] for k in key)
    return RunPlan(count, prod(cards) // max(count, 1), key)


def plan(cards: tuple[int, ...], order: tuple[int, ...]) -> RunPlan:
    """Any permutation: leave free the heaviest set of axes that keep their order, fix the others."""
    weight = [log(max(c, 1)) for c in cards]
    best: list[tuple[float, tuple[int, ...]]] = []
    for i in order:
        w, own = max([(0.0, ())] + [b for b, o in zip(best, order) if o < i], key=lambda b: (b[0], -len(b[1])))
        best.append((w + weight[i], (*own, i)))
    free = set(max(best, key=lambda b: b[0])[1])
    key = tuple(i for i in range(len(cards)) if i not in free and cards[i] != 1)
    count = prod(cards[i] for i in key)
    return RunPlan(count, prod(cards) // max(count, 1), key)


def run_id(at, cards: tuple[int, ...], key: tuple[int, ...]):
    """Subrun of a position, as a Column."""
    own = linear.codes(at, cards)
    return linear.lp([own[i] for i in key], tuple(cards[i] for i in key)) if key else F.lit(0).cast("bigint")


def boundaries(spark: SparkSession, cards: tuple[int, ...], order: tuple[int, ...], plan_: RunPlan) -> DataFrame:
    """(run_id, lp_start, cells, tag_start) of each subrun, made where it is used however many there are."""
    key, names = plan_.key, [F.col("run_id")]
    own = linear.codes(F.col("run_id"), tuple(cards[i] for i in key)) if key else []
    coords = [F.lit(0).cast("bigint")] * len(cards)
    for i, c in zip(key, own):
        coords[i] = c
    at = linear.lp(coords, cards)
    base = spark.range(plan_.count).select(F.col("id").alias("run_id"))
    return base.select(*names, at.alias("lp_start"), F.lit(plan_.length).cast("bigint").alias("cells"), linear.tag(at, cards, order).alias("tag_start"))


def measured(items: DataFrame, cube: Cube, order: tuple[int, ...]) -> DataFrame:
    """One row for each measure: ascending pieces among stored items in source order."""
    tagged = items.select("measure", "lp", linear.tag(F.col("lp"), cube.cards, order).alias("tag"))
    cut = ranged(tagged, "lp", cube.cells)
    own = W.partitionBy("measure", "range_no").orderBy("lp")
    inside = cut.withColumn("down", (F.col("tag") < F.lag("tag").over(own)).cast("int"))
    part = inside.groupBy("measure", "range_no").agg(F.sum("down").alias("down"), F.min_by("tag", "lp").alias("first"), F.max_by("tag", "lp").alias("last"))
    seam = W.partitionBy("measure").orderBy("range_no")  # as many rows as ranges
    return part.withColumn("seam", (F.col("first") < F.lag("last").over(seam)).cast("int")).groupBy("measure").agg(
        (F.coalesce(F.sum("down"), F.lit(0)) + F.coalesce(F.sum("seam"), F.lit(0)) + 1).cast("bigint").alias("runs"))


def longest_descent(tags: list[int]) -> int:
    """Fewest chains that cover a sequence: its longest descending subsequence."""
    ends: list[int] = []
    for t in tags:
        k = bisect_left(ends, -t)
        ends[k:k + 1] = [-t]
    return len(ends)
