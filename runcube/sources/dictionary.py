"""Axis members and codes: rows of values to (position, value)."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from runcube.functions import linear
from runcube.model import Axis, Cube
from runcube.session import Scratch

#: Members up to which a dictionary is broadcast; beyond, it is joined by sort and merge.
SMALL = 100_000


@dataclass(frozen=True)
class Dim:
    """A column that becomes an axis. kind 'code': whole numbers, code = value - least value."""

    name: str
    kind: str = "dictionary"


def members(df: DataFrame, dim: Dim, small: int = SMALL) -> DataFrame:
    """(code, member) in natural order, null last. Two levels: ranges of the sorted members, then places inside one."""
    own = df.select(F.col(dim.name).alias("member")).distinct()
    n = own.count()
    if n <= small:
        return own.select((F.row_number().over(W.orderBy(F.col("member").asc_nulls_last())) - 1).cast("bigint").alias("code"), "member")
    scratch = Scratch(df.sparkSession, "dictionary")  # sampled ranges can differ from run to run: they are written once
    parts = own.repartitionByRange(max(1, n // small), F.col("member").asc_nulls_last()).withColumn("part", F.spark_partition_id())
    parts = scratch.write(parts, "ranges")
    placed = parts.withColumn("place", F.row_number().over(W.partitionBy("part").orderBy(F.col("member").asc_nulls_last())) - 1)
    size = parts.groupBy("part").count().withColumn("before", F.coalesce(F.sum("count").over(W.orderBy("part").rowsBetween(W.unboundedPreceding, -1)), F.lit(0)))
    return scratch.write(placed.join(F.broadcast(size), "part").select((F.col("place") + F.col("before")).cast("bigint").alias("code"), "member"), "book")


def build(df: DataFrame, dims: list[Dim], measures: tuple[str, ...] = ("v",), **storage) -> tuple[Cube, dict[str, DataFrame]]:
    """The cube's shape and the dictionary of each 'dictionary' axis."""
    coded = [d for d in dims if d.kind == "code"]
    if coded:
        span = df.agg(*[f for d in coded for f in (F.min(d.name).alias(f"{d.name}_lo"), F.max(d.name).alias(f"{d.name}_hi"))]).first()
    axes, books = [], {}
    for d in dims:
        if d.kind == "code":
            lo, hi = span[f"{d.name}_lo"], span[f"{d.name}_hi"]
            axes.append(Axis(d.name, 0 if lo is None else int(hi - lo + 1), "code", 0 if lo is None else int(lo)))
        else:
            books[d.name] = members(df, d)
            axes.append(Axis(d.name, books[d.name].count()))
    return Cube(tuple(axes), measures, **storage), books


def axis_members(cube: Cube, books: dict[str, DataFrame], spark) -> DataFrame:
    """(axis, code, member) of all axes."""
    out = None
    for a in cube.axes:
        own = books[a.name] if a.name in books else spark.range(a.card).select(F.col("id").alias("code"), (F.col("id") + a.base).alias("member"))
        own = own.select(F.lit(a.name).alias("axis"), "code", F.col("member").cast("string").alias("member"))
        out = own if out is None else out.union(own)
    return out


def code_columns(df: DataFrame, cube: Cube, books: dict[str, DataFrame]) -> DataFrame:
    """Adds z0..z(M-1). Members the dictionary lacks give null codes, which ``encode`` refuses."""
    for i, a in enumerate(cube.axes):
        if a.kind == "code":
            df = df.withColumn(f"z{i}", (F.col(a.name) - F.lit(a.base)).cast("bigint"))
            continue
        book = books[a.name].select(F.col("code").alias(f"z{i}"), F.col("member").alias(f"m{i}"))
        book = F.broadcast(book) if a.card <= SMALL else book
        df = df.join(book, F.col(a.name).eqNullSafe(F.col(f"m{i}")), "left").drop(f"m{i}")
    return df


def encode(df: DataFrame, cube: Cube, books: dict[str, DataFrame], measures: dict[str, str]) -> DataFrame:
    """Rows of categories and measures to (measure, lp, v), one row for each cell and measure."""
    coded = code_columns(df, cube, books)
    at = linear.lp([F.col(f"z{i}") for i in range(len(cube.axes))], cube.cards)
    at = F.when(at.isNull(), F.raise_error(F.lit("a member is not in the dictionary"))).otherwise(at)
    cells = F.explode(F.array(*[F.struct(F.lit(m).alias("measure"), F.col(c).cast(cube.value_type).alias("v")) for m, c in measures.items()])).alias("cell")
    return coded.select(at.alias("lp"), cells).select("cell.measure", "lp", "cell.v")


def checked(cells: DataFrame) -> DataFrame:
    """The cells, or an error if a position occurs twice."""
    n = F.count("*")
    return cells.groupBy("measure", "lp").agg(F.when(n > 1, F.raise_error(F.lit("two rows for one cell"))).otherwise(F.first("v")).alias("v"))


def decoded(cells: DataFrame, cube: Cube, books: dict[str, DataFrame]) -> DataFrame:
    """(measure, lp, v) with the axes' members as columns again."""
    for a, code in zip(cube.axes, linear.codes(F.col("lp"), cube.cards)):
        if a.kind == "code":
            cells = cells.withColumn(a.name, code + F.lit(a.base))
        else:
            book = books[a.name].select(F.col("code").alias("_code"), F.col("member").alias(a.name))
            cells = cells.withColumn("_z", code).join(F.broadcast(book) if a.card <= SMALL else book, F.col("_z") == F.col("_code"), "left").drop("_z", "_code")
    return cells
