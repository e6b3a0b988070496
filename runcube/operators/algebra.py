"""Arithmetic and joins of cubes on the same axes."""

from __future__ import annotations

from dataclasses import replace

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from runcube.functions import codec
from runcube.model import Cube
from runcube.operators.transpose import transpose
from runcube.plans.request import from_source

OPS = {"add": lambda a, b: a + b, "sub": lambda a, b: a - b, "mul": lambda a, b: a * b, "div": lambda a, b: F.try_divide(a, b)}


def aligned(seg: DataFrame, cube: Cube, like: Cube, **how) -> tuple[DataFrame, Cube]:
    """The cube in the axis order of another; its segments then hold the same positions."""
    if cube.names != like.names:
        seg, cube = transpose(seg, cube, from_source(cube.names, like.names), **how)
    if cube.cards != like.cards:
        raise ValueError("the cubes differ in cardinality")
    return seg, cube


def join_cells(a: DataFrame, cube_a: Cube, b: DataFrame, cube_b: Cube, kind: str = "full") -> DataFrame:
    """(lp, a, b) of cells kept in both ('inner'), either ('full'), or the first alone ('anti', 'semi')."""
    b, cube_b = aligned(b, cube_b, cube_a)
    left = codec.decode(a, cube_a).groupBy("lp").agg(F.first("v").alias("a"))
    right = codec.decode(b, cube_b).groupBy("lp").agg(F.first("v").alias("b"))
    if kind in ("anti", "semi"):
        return left.join(right, "lp", f"left_{kind}")
    return left.join(right, "lp", kind)


def combine(op: str, a: DataFrame, cube_a: Cube, b: DataFrame, cube_b: Cube) -> tuple[DataFrame, Cube]:
    """Cell by cell; the constants are combined once. Both cubes carry one measure.

    Whole numbers in constant mode meet segment by segment, and positions of the
    two are merged there; other cubes meet cell by cell.
    """
    c, d = cube_a.constant, cube_b.constant
    whole = {"add": lambda: c + d, "sub": lambda: c - d, "mul": lambda: c * d, "div": lambda: c / d if d else None}[op]
    constant = None if c is None or d is None else whole()
    new = replace(cube_a, measures=(op,), constant=constant, value_type="double" if op == "div" else cube_a.value_type)
    plain = op != "div" and constant is not None and cube_a.value_type == cube_b.value_type == "bigint" and cube_a.mode == cube_b.mode == "constant"
    if plain:
        b, cube_b = aligned(b, cube_b, cube_a)
    if not plain or cube_a.seg_cells != cube_b.seg_cells:
        both = join_cells(a, cube_a, b, cube_b)
        x, y = F.coalesce("a", F.lit(cube_a.constant)), F.coalesce("b", F.lit(cube_b.constant))
        return codec.compress(both.select(F.lit(op).alias("measure"), "lp", OPS[op](x, y).alias("v")), new), new

    def cells(t: pa.Table):
        own = [(lp, v) for part in t.to_batches() for _, lp, _, v in codec.unpack(part, "constant")]
        return own[0] if own else (np.empty(0, np.int64), np.empty(0, np.int64))

    def meet(s: pa.Table, t: pa.Table) -> pa.Table:
        (p, x), (q, y) = cells(s), cells(t)
        at = np.union1d(p, q)
        left, right = np.full(len(at), c, np.int64), np.full(len(at), d, np.int64)
        left[np.searchsorted(at, p)], right[np.searchsorted(at, q)] = x, y
        if any(isinstance(v, np.ma.MaskedArray) for v in (x, y)):  # a null on either side gives a null
            gone = np.zeros(len(at), bool)
            gone[np.searchsorted(at, p)] |= np.ma.getmaskarray(x)
            gone[np.searchsorted(at, q)] |= np.ma.getmaskarray(y)
            left = np.ma.array(left, mask=gone)
        v = {"add": np.add, "sub": np.subtract, "mul": np.multiply}[op](left, right)
        keep = np.ma.getmaskarray(v) | (np.ma.getdata(v) != constant)
        return pa.Table.from_batches([codec.pack([(op, at[keep], np.ones(int(keep.sum()), np.int64), v[keep])], new)])

    cols = ("measure", "seg", "runs", "vals")
    return a.select(*cols).groupBy("seg").cogroup(b.select(*cols).groupBy("seg")).applyInArrow(meet, new.schema), new


def scalar(op: str, seg: DataFrame, cube: Cube, by: float) -> tuple[DataFrame, Cube]:
    """Each kept item and, once, the constant."""
    whole = {"add": lambda c: c + by, "sub": lambda c: c - by, "mul": lambda c: c * by, "div": lambda c: c / by}[op]
    kind = "double" if op == "div" or isinstance(by, float) else cube.value_type
    new = replace(cube, constant=None if cube.constant is None else whole(cube.constant), value_type=kind)
    if op == "mul" and not by:
        return codec.compress(codec.decode(seg, cube).select("measure", "lp", (F.col("v") * by).alias("v")), new), new
    out = seg.withColumn("vals", F.transform("vals", lambda v: OPS[op](v, F.lit(by)).cast(kind)))
    return out, new
