"""An index over stored headers: from a position to the file, and in it to the segment, that can hold it.

A column file deals segments to files by position, and its writer knows the
files' bounds. The index keeps them sorted, one entry for each file, so a look-up
halves a short list and opens one file; in the file, rows are sorted by segment
and the footer's bounds leave one row group; in the segment, the run is found by
halving its slice of the header.
"""

from __future__ import annotations

from bisect import bisect_right
from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from runcube.model import Cube
from runcube.sources import colfile


@dataclass(frozen=True)
class HeaderIndex:
    """bounds: for each measure its files as (first position, last position, path), ascending."""

    cube: Cube
    root: str
    bounds: dict[str, list[tuple[int, int, str]]]

    def files(self, measure: str, lo: int, hi: int) -> list[str]:
        """Files of a measure that can hold a position from ``lo`` to ``hi``."""
        own = self.bounds.get(measure, [])
        at = max(0, bisect_right(own, lo, key=lambda b: b[0]) - 1)
        out = []
        while at < len(own) and own[at][0] <= hi:
            if own[at][1] >= lo:
                out.append(own[at][2])
            at += 1
        return out

    def segments_for(self, spark: SparkSession, ranges: list[tuple[int, int]], measures: tuple[str, ...] | None = None) -> DataFrame:
        """The segments that overlap the ranges; no other file is opened."""
        names = measures or self.cube.measures
        paths = sorted({f for m in names for lo, hi in ranges for f in self.files(m, lo, hi)})
        if not paths:
            return spark.createDataFrame([], self.cube.schema)
        keep = F.lit(False)
        for lo, hi in ranges:
            keep = keep | ((F.col("lp_hi") >= lo) & (F.col("lp_lo") <= hi) & F.col("seg").between(lo // self.cube.seg_cells, hi // self.cube.seg_cells))
        stored = spark.read.option("basePath", self.root).schema(self.cube.schema + ", bucket long").parquet(*paths)
        return stored.where(F.col("measure").isin(*names)).where(keep).select("measure", "seg", "lp_lo", "lp_hi", "n", "runs", "vals")

    def point(self, spark: SparkSession, lp: int, measures: tuple[str, ...] | None = None) -> DataFrame:
        """(measure, v) at a position; the constant where it is removed."""
        names = measures or self.cube.measures
        place = f"int(run.phys + {lp}L - run.lp)" if self.cube.mode == "constant" else "run.phys"
        held = self.segments_for(spark, [(lp, lp)], names).select("measure", "vals", F.expr(f"get(filter(runs, r -> r.lp <= {lp} and {lp} < r.lp + r.len), 0)").alias("run"))
        found = {r.measure: r.v for r in held.where("run is not null").select("measure", F.expr(f"vals[{place}]").alias("v")).collect()}  # one row for each measure at most
        kind = self.cube.value_type
        rows = [F.struct(F.lit(m).alias("measure"), F.lit(found.get(m, self.cube.constant)).cast(kind).alias("v")) for m in names]
        return spark.range(1).select(F.inline(F.array(*rows)))


def build(seg: DataFrame, cube: Cube, path: str, files: int = 8) -> HeaderIndex:
    """Write segments as a column file and index it."""
    colfile.write(seg, cube, path, files)
    return open_(seg.sparkSession, path)


def open_(spark: SparkSession, path: str) -> HeaderIndex:
    """The index of a column file, from its footers: one row for each file reaches the driver."""
    head = colfile.manifest(spark, path)
    cube = head["cube"]
    root = f"{path}/data-{head['version']}"
    if not spark._jvm.org.apache.hadoop.fs.Path(root).getFileSystem(spark._jsc.hadoopConfiguration()).exists(spark._jvm.org.apache.hadoop.fs.Path(root)):
        return HeaderIndex(cube, root, {})
    stored = spark.read.schema(cube.schema + ", bucket long").parquet(root)
    ends = stored.select("measure", "lp_lo", "lp_hi", F.col("_metadata.file_path").alias("file")).groupBy("measure", "file").agg(F.min("lp_lo").alias("lo"), F.max("lp_hi").alias("hi")).collect()
    bounds: dict[str, list[tuple[int, int, str]]] = {}
    for r in sorted(ends, key=lambda r: (r.measure, r.lo)):
        bounds.setdefault(r.measure, []).append((r.lo, r.hi, r.file))
    return HeaderIndex(cube, root, bounds)
