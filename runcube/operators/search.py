"""Point, slice and dice queries: predicates on axes become ranges of positions."""

from __future__ import annotations

from math import prod

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from runcube.functions import codec, linear
from runcube.model import Cube

MOST_RANGES = 1000


def ranges(cube: Cube, codes: dict[str, set[int]], most: int = MOST_RANGES) -> list[tuple[int, int]]:
    """Inclusive position ranges that hold every cell with these codes; exact up to ``most`` ranges, then wider."""
    cards, names = cube.cards, cube.names
    if not prod(cards):
        return []
    last = max((i for i, n in enumerate(names) if n in codes and len(codes[n]) < cards[i]), default=-1)
    out = [(0, 0)]
    for i in range(last + 1):
        c = cards[i]
        own = sorted(x for x in codes.get(names[i], range(c)) if 0 <= x < c) if names[i] in codes else list(range(c))
        spans: list[list[int]] = []
        for x in own:
            if spans and x == spans[-1][1] + 1:
                spans[-1][1] = x
            else:
                spans.append([x, x])
        if i < last:
            if len(out) * len(own) > most:  # widen: one range over this axis, the residual filter does the rest
                stride = prod(cards[i:])
                return [(lo * stride, (hi + 1) * stride - 1) for lo, hi in _merged([(lo, lo) for lo, _ in out])]
            out = [(lo * c + x, lo * c + x) for lo, _ in out for x in own]
        else:
            out = [(lo * c + a, lo * c + b) for lo, _ in out for a, b in spans]
    stride = prod(cards[last + 1:])
    return _merged([(lo * stride, (hi + 1) * stride - 1) for lo, hi in out])


def _merged(spans: list[tuple[int, int]]) -> list[tuple[int, int]]:
    out: list[tuple[int, int]] = []
    for lo, hi in spans:
        if out and lo == out[-1][1] + 1:
            out[-1] = (out[-1][0], hi)
        else:
            out.append((lo, hi))
    return out


def codes_of(books: dict[str, DataFrame], cube: Cube, where: dict) -> dict[str, set[int]]:
    """Predicates on members to code sets. A predicate is a value, a set of values, or SQL over ``member``.
    What has to be looked up is, for all axes, in one job."""
    out, asked = {}, None
    for a in cube.axes:
        if a.name not in where:
            continue
        p = where[a.name]
        if a.kind == "code" and not isinstance(p, str):
            out[a.name] = {int(x) - a.base for x in (p if isinstance(p, (set, list, tuple)) else [p])}
            continue
        if a.kind == "code":
            spark = next(iter(books.values())).sparkSession
            book = spark.range(a.card).select(F.col("id").alias("code"), (F.col("id") + a.base).alias("member")).where(p)
        else:
            book = books[a.name]
            if isinstance(p, (set, list, tuple)):
                book = book.where(F.col("member").isin(*p))
            elif isinstance(p, str) and p.startswith("sql:"):
                book = book.where(p[4:])
            else:
                book = book.where(F.col("member").eqNullSafe(F.lit(p)))
        own = book.select(F.lit(a.name).alias("axis"), F.col("code").cast("bigint").alias("code"))
        asked = own if asked is None else asked.union(own)
        out[a.name] = set()
    for r in asked.collect() if asked is not None else []:  # members of the axes, as many as the predicates hold
        out[r.axis].add(r.code)
    return out


def prune(seg: DataFrame, cube: Cube, spans: list[tuple[int, int]]) -> DataFrame:
    """Segments that overlap the ranges; as comparisons with ``seg`` they reach the file footers."""
    keep = F.lit(False)
    for lo, hi in spans:
        keep = keep | F.col("seg").between(lo // cube.seg_cells, hi // cube.seg_cells)
    return seg.where(keep)


def point(seg: DataFrame, cube: Cube, codes: dict[str, int]) -> DataFrame:
    """(measure, v) at one cell: one segment is read."""
    at = 0
    for a in cube.axes:
        if not 0 <= codes[a.name] < a.card:
            raise KeyError(f"axis {a.name} has no code {codes[a.name]}")
        at = at * a.card + codes[a.name]
    names = seg.sparkSession.createDataFrame([(m,) for m in cube.measures], "measure string")
    one = prune(seg, cube, [(at, at)])
    found = codec.decode(one, cube).where(F.col("lp") == at)
    return names.join(found.withColumn("there", F.lit(1)), "measure", "left").select(
        "measure", F.when(F.col("there") == 1, F.col("v")).otherwise(F.lit(cube.constant).cast(cube.value_type)).alias("v"))


def slice_cells(seg: DataFrame, cube: Cube, codes: dict[str, set[int]], most: int = MOST_RANGES) -> DataFrame:
    """(measure, lp, v) of the kept cells with these codes."""
    spans = ranges(cube, codes, most)
    out = codec.decode(prune(seg, cube, spans), cube)
    for a, c in zip(cube.axes, linear.codes(F.col("lp"), cube.cards)):
        if a.name in codes:
            own = sorted(codes[a.name])
            whole = bool(own) and own == list(range(own[0], own[-1] + 1))
            out = out.where(c.between(own[0], own[-1]) if whole else c.isin(*own))
    return out
