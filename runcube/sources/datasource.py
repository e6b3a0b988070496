"""A stored cube as a Spark source: spark.read.format("runcube").option("path", ...).load().

Rows are (measure, lp, v). Comparisons with ``lp`` and ``measure`` reach the
reader, which opens the segment files they can concern. Files are read through
Arrow's file systems, so the path must be one that Arrow knows; elsewhere, use
colfile.read, which goes through Spark's own reader.
"""

from __future__ import annotations

import json

import pyarrow as pa
import pyarrow.dataset as ds
import pyarrow.fs as pafs
from pyspark.sql import SparkSession
from pyspark.sql.datasource import DataSource, DataSourceReader, EqualTo, GreaterThan, GreaterThanOrEqual, In, InputPartition, LessThan, LessThanOrEqual

from runcube.functions import codec
from runcube.model import Axis, Cube


class Part(InputPartition):
    def __init__(self, files: list[str], measure: str):
        self.files, self.measure = files, measure


class Reader(DataSourceReader):
    def __init__(self, options: dict):
        self.fs, self.root = pafs.FileSystem.from_uri(options["path"]) if "://" in options["path"] else (pafs.LocalFileSystem(), options["path"].removeprefix("file:"))
        with self.fs.open_input_stream(f"{self.root}/MANIFEST") as f:
            head = json.loads(f.read())
        own = head["cube"]
        self.cube = Cube(**{**own, "axes": tuple(Axis(**a) for a in own["axes"]), "measures": tuple(own["measures"])})
        self.per, self.version = head["per_bucket"], head["version"]
        self.lo, self.hi, self.measures = 0, self.cube.cells - 1, set(self.cube.measures)

    def pushFilters(self, filters):
        """Take what narrows positions or measures; Spark applies the rest."""
        for f in filters:
            name = getattr(f, "attribute", None)
            if name == ("lp",) and isinstance(f, (EqualTo, GreaterThan, GreaterThanOrEqual, LessThan, LessThanOrEqual)):
                v = f.value
                if isinstance(f, (EqualTo, GreaterThan, GreaterThanOrEqual)):
                    self.lo = max(self.lo, v + isinstance(f, GreaterThan))
                if isinstance(f, (EqualTo, LessThan, LessThanOrEqual)):
                    self.hi = min(self.hi, v - isinstance(f, LessThan))
            elif name == ("measure",) and isinstance(f, (EqualTo, In)):
                self.measures &= {f.value} if isinstance(f, EqualTo) else set(f.value)
            else:
                yield f

    def partitions(self):
        out = []
        width = self.cube.seg_cells * self.per
        for m in sorted(self.measures):
            for bucket in range(self.lo // width, self.hi // width + 1 if self.hi >= self.lo else 0):
                at = f"{self.root}/data-{self.version}/measure={m}/bucket={bucket}"
                files = [f.path for f in self.fs.get_file_info(pafs.FileSelector(at, allow_not_found=True)) if f.path.endswith(".parquet")]
                if files:
                    out.append(Part(files, m))
        return out or [Part([], "")]

    def read(self, part):
        w = self.cube.seg_cells
        for path in part.files:
            table = ds.dataset(path, filesystem=self.fs, format="parquet").to_table(columns=["seg", "runs", "vals"], filter=(ds.field("seg") >= self.lo // w) & (ds.field("seg") <= self.hi // w))
            for b in table.combine_chunks().to_batches():
                own = pa.RecordBatch.from_arrays([pa.array([part.measure] * b.num_rows, pa.string()), b.column("runs"), b.column("vals")], names=["measure", "runs", "vals"])
                for m, lp, n, v in codec.unpack(own, self.cube.mode):
                    for a, k, x in zip(lp.tolist(), n.tolist(), v.tolist()):
                        for i in range(k):
                            if self.lo <= a + i <= self.hi:
                                yield m, a + i, x


class RuncubeSource(DataSource):
    @classmethod
    def name(cls):
        return "runcube"

    def schema(self):
        return f"measure string, lp long, v {Reader(self.options).cube.value_type}"

    def reader(self, schema):
        return Reader(self.options)


def register(spark: SparkSession) -> None:
    spark.conf.set("spark.sql.python.filterPushdown.enabled", "true")
    spark.dataSource.register(RuncubeSource)
