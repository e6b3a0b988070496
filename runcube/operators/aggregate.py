"""Collapsing axes of a stored cube.

``transpose``: the axes go to the far right and each group of consecutive cells
is reduced; ``direct``: the reduced position comes from the coordinates, partial
sums before one shuffle, no order needed. Removed cells count by arithmetic.
"""

from __future__ import annotations

from dataclasses import replace
from math import prod

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from runcube.functions import codec, linear
from runcube.model import Cube, Env
from runcube.operators.transpose import transpose
from runcube.session import Scratch

AGGREGATES = ("sum", "count", "min", "max", "avg", "var", "stddev")


def reduced_cube(cube: Cube, axes: tuple[str, ...]) -> Cube:
    rest = tuple(a for a in cube.axes if a.name not in axes)
    return replace(cube, axes=rest) if rest else None


def group_cells(cube: Cube, axes: tuple[str, ...]) -> int:
    return prod(a.card for a in cube.axes if a.name in axes)


def _parts(cube: Cube, group: int, aggs: tuple[str, ...], skip: bool) -> list[Column]:
    """Aggregates of (len, v) rows, completed with the removed cells of the group."""
    c = cube.constant
    n = F.sum("len")
    gone = F.lit(group) - n
    fill = c is not None and not skip
    value, number = F.col("v"), (F.lit(group) if fill else F.sum(F.when(F.col("v").isNotNull(), F.col("len")).otherwise(0)))
    total = F.sum(value * F.col("len")) + (F.lit(c) * gone if fill else 0)
    if fill:
        total = F.coalesce(F.sum(value * F.col("len")), F.lit(0)) + F.lit(c) * gone
    some = gone > 0
    mean = total / number
    if cube.value_type == "bigint":  # exact: raw squares of large values would cancel
        exact = lambda x: x.cast("decimal(38,0)")
        square = F.coalesce(F.sum(exact(exact(value) * exact(value) * exact(F.col("len")))), exact(F.lit(0))) + (exact(F.lit(c) * F.lit(c)) * exact(gone) if fill else exact(F.lit(0)))
        off = exact(square) * exact(number) - exact(total) * exact(total)
        variance = F.when(number > 1, off.cast("double") / (number * (number - 1)).cast("double"))
    else:  # beside a value of the group's own size
        middle = F.lit(float(c)) if fill else F.lit(0.0)
        away = F.sum((value - middle) * (value - middle) * F.col("len"))
        variance = F.when(number > 1, (F.coalesce(away, F.lit(0.0)) - number * (mean - middle) * (mean - middle)) / (number - 1))
    out = {
        "sum": total.cast(cube.value_type), "count": number.cast("bigint"), "avg": mean.cast("double"), "var": variance, "stddev": F.sqrt(variance),
        "min": F.when(some, F.least(F.min("v"), F.lit(c).cast(cube.value_type))).otherwise(F.min("v")) if fill else F.min("v"),
        "max": F.when(some, F.greatest(F.max("v"), F.lit(c).cast(cube.value_type))).otherwise(F.max("v")) if fill else F.max("v"),
    }
    return [out[a].alias(a) for a in aggs] + [n.cast("bigint").alias("n_cells")]


def collapse(seg: DataFrame, cube: Cube, axes: tuple[str, ...], aggs: tuple[str, ...] = ("sum",), via: str = "direct", env: Env | None = None, skip_suppressed: bool = False, method: str = "auto") -> tuple[DataFrame, Cube | None]:
    """(measure, lp, aggregates, n_cells) for each group with a kept cell; lp lies in the reduced cube.

    Groups without one are all constant: sum = constant * cells, min = max = avg = constant.
    """
    axes = tuple(axes)
    if unknown := set(axes) - set(cube.names):
        raise KeyError(f"no axis {unknown}")
    group, rest = group_cells(cube, axes), reduced_cube(cube, axes)
    order = tuple(i for i, a in enumerate(cube.axes) if a.name not in axes) + tuple(i for i, a in enumerate(cube.axes) if a.name in axes)
    if via == "transpose":
        moved, new = transpose(seg, cube, order, env, method)
        part = _cut(codec.items(moved, new), group) if cube.mode == "rle" else codec.items(moved, new)
        part = part.withColumn("at", F.call_function("div", F.col("lp"), F.lit(group).cast("bigint")))
    elif via == "direct":
        part = codec.items(seg, cube)
        if cube.mode == "rle":
            k = len(cube.axes)
            while k and cube.axes[k - 1].name in axes:
                k -= 1
            part = _cut(part, prod(cube.cards[k:]))
        own = linear.codes(F.col("lp"), cube.cards)
        left = [i for i in range(len(cube.axes)) if cube.names[i] not in axes]
        at = linear.lp([own[i] for i in left], tuple(cube.cards[i] for i in left)) if left else F.lit(0).cast("bigint")
        part = part.withColumn("at", at)
    else:
        raise ValueError(f"unknown way {via}")
    out = part.groupBy("measure", F.col("at").alias("lp")).agg(*_parts(cube, group, tuple(aggs), skip_suppressed))
    return out, rest


def _cut(part: DataFrame, width: int) -> DataFrame:
    """Cut stretches where a group ends; a stretch stays one row for each group it reaches."""
    k = part.withColumn("k", F.explode(F.expr(f"sequence(lp div {width}L, (lp + len - 1) div {width}L)")))
    start, end = F.greatest("lp", F.col("k") * F.lit(width)), F.least(F.col("lp") + F.col("len"), (F.col("k") + 1) * F.lit(width))
    return k.select("measure", start.alias("lp"), (end - start).alias("len"), "v")


def collapsed_cube(seg: DataFrame, cube: Cube, axes: tuple[str, ...], agg: str = "sum", **how) -> tuple[DataFrame, Cube]:
    """A stored cube again: groups whose result equals the new constant are removed once more."""
    out, rest = collapse(seg, cube, axes, (agg,), **how)
    if rest is None:
        raise ValueError("no axis is left")
    c = cube.constant
    constant = c * group_cells(cube, tuple(axes)) if agg == "sum" and c is not None else group_cells(cube, tuple(axes)) if agg == "count" else c
    kind = "double" if agg in ("avg", "var", "stddev") else cube.value_type
    new = replace(rest, constant=constant, value_type=kind)
    return codec.compress(out.select("measure", "lp", F.col(agg).alias("v")), new), new


def weighted_average(seg: DataFrame, cube: Cube, axes: tuple[str, ...], value: str, weight: str) -> DataFrame:
    """(lp, wavg, weight) for each group with a kept cell of either measure: sum(v*w) / sum(w), removed cells at their constant."""
    c = cube.constant
    pair = codec.decode(seg.where(F.col("measure").isin(value, weight)), cube).groupBy("lp").agg(
        F.max(F.when(F.col("measure") == value, F.col("v"))).alias("v"), F.max(F.when(F.col("measure") == weight, F.col("v"))).alias("w"))
    own = linear.codes(F.col("lp"), cube.cards)
    left = [i for i in range(len(cube.axes)) if cube.names[i] not in axes]
    at = linear.lp([own[i] for i in left], tuple(cube.cards[i] for i in left)) if left else F.lit(0).cast("bigint")
    if c is None:  # a cell that lacks either counts for nothing
        pair, c = pair.where("v is not null and w is not null"), 0
    v, w = F.coalesce("v", F.lit(c)), F.coalesce("w", F.lit(c))
    gone = F.lit(group_cells(cube, axes)) - F.count("*")
    out = pair.groupBy(at.alias("at")).agg((F.sum(v * w) + F.lit(c * c) * gone).alias("vw"), (F.sum(w) + F.lit(c) * gone).alias("w"))
    return out.select(F.col("at").alias("lp"), F.when(F.col("w") != 0, F.col("vw") / F.col("w")).alias("wavg"), F.col("w").cast("bigint").alias("weight"))


def lattice(seg: DataFrame, cube: Cube, sets: list[tuple[str, ...]], scratch: Scratch | None = None) -> dict[tuple[str, ...], tuple[DataFrame, Cube | None]]:
    """Sums for several sets of axes to keep; each from the smallest result so far that holds it, which is computed and written once."""
    scratch = scratch or Scratch(seg.sparkSession, "lattice")
    done: dict[tuple[str, ...], tuple[DataFrame, Cube]] = {cube.names: (seg, cube)}
    out = {}
    for keep in sorted(sets, key=lambda s: -len(s)):
        base = min((k for k in done if set(keep) <= set(k)), key=lambda k: prod(a.card for a in cube.axes if a.name in k))
        s, c = done[base]
        gone = tuple(n for n in c.names if n not in keep)
        if not gone:
            out[tuple(keep)] = (codec.decode(s, c).select("measure", "lp", F.col("v").alias("sum")), c)
            continue
        sums, rest = collapse(s, c, gone)
        sums = scratch.write(sums, f"keep-{len(out)}")
        out[tuple(keep)] = (sums, rest)
        if rest is not None:
            new = replace(rest, constant=None if c.constant is None else c.constant * group_cells(c, gone))
            done[tuple(keep)] = (codec.compress(sums.select("measure", "lp", F.col("sum").alias("v")), new), new)
    return out
