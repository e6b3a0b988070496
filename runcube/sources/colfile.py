"""Column files: each measure's segments in a folder of its own, found through a manifest.

A writer puts the files of a new version beside the old ones and then replaces
the manifest by one rename, so a reader sees the old cube or the new one. Files
are sorted by segment, so footers prune on ``seg``, ``lp_lo`` and ``lp_hi``.
"""

from __future__ import annotations

import json
import uuid
from dataclasses import asdict

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from runcube.model import Axis, Cube


def _fs(spark: SparkSession, path: str):
    at = spark._jvm.org.apache.hadoop.fs.Path(path)
    return at, at.getFileSystem(spark._jsc.hadoopConfiguration())


def _put(spark: SparkSession, path: str, text: str) -> None:
    at, fs = _fs(spark, path)
    out = fs.create(at, True)
    out.write(bytearray(text.encode()))
    out.close()


def _get(spark: SparkSession, path: str) -> str | None:
    at, fs = _fs(spark, path)
    if not fs.exists(at):
        return None
    return "\n".join(r.value for r in spark.read.text(path).collect())


def write(seg: DataFrame, cube: Cube, path: str, files: int = 8) -> None:
    """Write a version and make it the current one."""
    spark = seg.sparkSession
    version = uuid.uuid4().hex
    per = max(1, -(-(-(-cube.cells // cube.seg_cells)) // files))
    own = seg.withColumn("bucket", F.call_function("div", F.col("seg"), F.lit(per).cast("bigint")))
    own.repartition("measure", "bucket").sortWithinPartitions("measure", "bucket", "seg").write.partitionBy("measure", "bucket").parquet(f"{path}/data-{version}")
    text = json.dumps({"version": version, "per_bucket": per, "cube": asdict(cube)})
    new = f"{path}/manifest-{version}.tmp"
    _put(spark, new, text)
    source, fs = _fs(spark, new)
    target = _fs(spark, f"{path}/MANIFEST")[0]
    if not fs.rename(source, target):  # file systems that do not replace on rename
        fs.delete(target, False)
        fs.rename(source, target)


def manifest(spark: SparkSession, path: str) -> dict:
    text = _get(spark, f"{path}/MANIFEST")
    if text is None:
        raise FileNotFoundError(f"no cube at {path}")
    out = json.loads(text)
    own = out["cube"]
    out["cube"] = Cube(**{**own, "axes": tuple(Axis(**a) for a in own["axes"]), "measures": tuple(own["measures"])})
    return out


def read(spark: SparkSession, path: str, measures: tuple[str, ...] | None = None, ranges: list[tuple[int, int]] | None = None) -> tuple[DataFrame, Cube]:
    """Segments of the named measures that can hold a position of the ranges; the rest is not opened."""
    head = manifest(spark, path)
    cube = head["cube"]
    names = tuple(measures or cube.measures)
    at = f"{path}/data-{head['version']}"
    if _fs(spark, at)[1].globStatus(_fs(spark, f"{at}/measure=*")[0]):
        df = spark.read.schema(cube.schema + ", bucket long").parquet(at).where(F.col("measure").isin(*names))
    else:
        df = spark.createDataFrame([], cube.schema + ", bucket long")
    if ranges is not None:
        keep = F.lit(False)
        for lo, hi in ranges:
            a, b = lo // cube.seg_cells, hi // cube.seg_cells
            keep = keep | (F.col("bucket").between(a // head["per_bucket"], b // head["per_bucket"]) & F.col("seg").between(a, b))
        df = df.where(keep)
    return df.select("measure", "seg", "lp_lo", "lp_hi", "n", "runs", "vals"), cube
