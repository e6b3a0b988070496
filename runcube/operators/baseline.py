"""What the stored methods are compared with."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from runcube.functions import codec, linear
from runcube.model import Cube


def expand_sort(seg: DataFrame, cube: Cube, order: tuple[int, ...]) -> tuple[DataFrame, Cube]:
    """Expand every cell, reorder by all axes, compress again."""
    new = cube.permuted(order).check()
    full = codec.decode(seg, cube, fill=True)
    own = linear.codes(F.col("lp"), cube.cards)
    placed = full.select("measure", *[own[i].alias(f"y{k}") for k, i in enumerate(order)], "v").orderBy("measure", *[f"y{k}" for k in range(len(order))])
    return codec.compress(placed.select("measure", linear.lp([F.col(f"y{k}") for k in range(len(order))], new.cards).alias("lp"), "v"), new), new


def relational(rows: DataFrame, order: tuple[str, ...]) -> DataFrame:
    """A row store: categories are columns, the new order is a sort."""
    return rows.orderBy(*order)


def groupby(rows: DataFrame, keep: tuple[str, ...], measure: str) -> DataFrame:
    return rows.groupBy(*keep).agg(F.sum(measure).cast("bigint").alias("total"), F.count("*").alias("n_cells"))


def scan_lookup(seg: DataFrame, cube: Cube, lp: int) -> DataFrame:
    """A look-up without the index: every header is read."""
    return codec.decode(seg, cube).where(F.col("lp") == lp).select("measure", "v")


def row_sweep(rows: DataFrame, measure: str) -> DataFrame:
    return rows.agg(F.sum(measure).cast("bigint").alias("total"), F.count("*").alias("n_cells"))


def dense_2d(matrix: DataFrame, row: str, vector: str, tile: int = 64) -> DataFrame:
    """(dim, vec, val): a dense matrix turned tile by tile; a tile is one shuffled row, turned in Arrow."""
    cut = matrix.select(F.col(row).alias("vec"), F.posexplode(F.expr(f"transform(sequence(0, (size({vector}) - 1) div {tile}), k -> slice({vector}, int(k * {tile} + 1), {tile}))")).alias("q", "part"))
    block = cut.groupBy(F.call_function("div", F.col("vec"), F.lit(tile).cast("bigint")).alias("p"), "q").agg(F.sort_array(F.collect_list(F.struct("vec", "part"))).alias("rows"))

    def turn(batches):
        for b in batches:
            dim, vec, val = [], [], []
            for q, rows in zip(b.column(0).to_pylist(), b.column(1).to_pylist()):
                x = np.array([r["part"] for r in rows], float).T
                at = np.array([r["vec"] for r in rows], np.int64)
                dim.append(np.repeat(np.arange(len(x)) + q * tile, len(at)))
                vec.append(np.tile(at, len(x)))
                val.append(x.ravel())
            if dim:
                yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(dim)), pa.array(np.concatenate(vec)), pa.array(np.concatenate(val))], names=["dim", "vec", "val"])

    return block.select("q", "rows").mapInArrow(turn, "dim long, vec long, val double")


def dense_2d_exploded(matrix: DataFrame, row: str, vector: str) -> DataFrame:
    """The same by taking every cell apart and grouping it anew."""
    return matrix.select(F.col(row).alias("vec"), F.posexplode(vector).alias("dim", "val")).select(F.col("dim").cast("bigint").alias("dim"), "vec", F.col("val").cast("double").alias("val"))
