"""SQL surface: positions and tags as inlined functions, stored cubes as table functions and views."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql.functions import udtf

from runcube.functions import codec
from runcube.functions.linear import fused, strides
from runcube.model import Cube, Params
from runcube.plans import cost


def _lp_sql(names: list[str], cards: tuple[int, ...]) -> str:
    out = f"cast({names[0]} as bigint)"
    for n, c in zip(names[1:], cards[1:]):
        out = f"({out} * {c} + {n})"
    return out


def _tag_sql(cards: tuple[int, ...], order: tuple[int, ...]) -> str:
    c, o = fused(cards, order)
    own = strides(c)
    if len(o) < 2:
        return "at"
    return _lp_sql([f"(at div {own[i]} % {c[i]})" for i in o], tuple(c[i] for i in o))


def register_functions(spark: SparkSession, name: str, cube: Cube, order: tuple[int, ...] | None = None) -> None:
    """``<name>_lp(codes...)`` and, with an order, ``<name>_tag(at)``; the optimiser puts them into the projection."""
    args = [f"z{i}" for i in range(len(cube.axes))]
    spark.sql(f"create or replace temporary function {name}_lp({', '.join(f'{a} bigint' for a in args)}) returns bigint return {_lp_sql(args, cube.cards)}")
    if order is not None:
        spark.sql(f"create or replace temporary function {name}_tag(at bigint) returns bigint return {_tag_sql(cube.cards, order)}")


@udtf(returnType="lp: bigint, v: bigint")
class RuncubeDecode:
    """Cells of one segment row."""

    def eval(self, runs: list, vals: list):
        for r in runs:
            for k in range(r["len"]):
                yield r["lp"] + k, vals[r["phys"] + k]


@udtf(returnType="lp: bigint, len: int")
class RuncubeHeader:
    def eval(self, runs: list):
        for r in runs:
            yield r["lp"], r["len"]


@udtf(returnType="method: string, io_blocks: bigint, cpu_ops: bigint")
class RuncubeCost:
    def eval(self, items: int, block: int, buffers: int, axes: int, runs: int, points: int, buckets: int):
        p = Params(items, block, buffers, axes, runs, points, buckets)
        for m in cost.METHODS:
            yield m, cost.io(m, p), cost.cpu(m, p)


def register_table_functions(spark: SparkSession) -> None:
    for name, f in (("runcube_decode", RuncubeDecode), ("runcube_header", RuncubeHeader), ("runcube_cost", RuncubeCost)):
        spark.udtf.register(name, f)


def views(seg: DataFrame, cube: Cube, name: str) -> None:
    """``<name>_segments`` and ``<name>_cells``."""
    seg.createOrReplaceTempView(f"{name}_segments")
    codec.decode(seg, cube).createOrReplaceTempView(f"{name}_cells")
