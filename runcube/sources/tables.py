"""The given tables as cubes."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from runcube.functions import codec
from runcube.model import Cube
from runcube.session import Scratch
from runcube.sources.dictionary import Dim, build, encode


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def cents(c: str):
    return F.round(F.col(c) * 100).cast("bigint")


@dataclass(frozen=True)
class Stored:
    """A cube with its segments and dictionaries."""

    cube: Cube
    seg: DataFrame
    books: dict
    rows: DataFrame


def orders_rows(spark: SparkSession, sf_dir: str) -> DataFrame:
    o, c = table(spark, sf_dir, "orders"), table(spark, sf_dir, "customer")
    return o.join(c, o.o_custkey == c.c_custkey).select(
        c.c_nationkey.alias("nation"), c.c_mktsegment.alias("segment"), o.o_orderpriority.alias("priority"), o.o_orderstatus.alias("status"), F.year(o.o_orderdate).alias("year"), cents("o_totalprice").alias("price"))


_ORDERS = [Dim("nation", "code"), Dim("segment"), Dim("priority"), Dim("status"), Dim("year", "code")]

def shape(name: str) -> tuple:
    """(rows, dims, measures as SQL) of a named cube."""
    return {
        "c_orders": (orders_rows, _ORDERS, {"cnt": "count(*)", "cents": "sum(price)"}),
        "c_line": (_line, [Dim("flag"), Dim("status"), Dim("number", "code"), Dim("year", "code"), Dim("discount", "code")], {"cnt": "count(*)", "qty": "sum(qty)", "cents": "sum(price)"}),
        "c_line_month": (_line, [Dim("flag"), Dim("status"), Dim("number", "code"), Dim("month", "code"), Dim("tax", "code")], {"cnt": "count(*)"}),
        "c_line_supp": (_line, [Dim("supp", "code"), Dim("year", "code"), Dim("flag"), Dim("status")], {"qty": "sum(qty)"}),
        "c_events": (_events, [Dim("kind"), Dim("user", "code"), Dim("day", "code"), Dim("hour", "code")], {"cnt": "count(*)"}),
        "c_events_h": (_events, [Dim("kind"), Dim("day", "code"), Dim("hour", "code")], {"cnt": "count(*)"}),
        "c_part": (_part, [Dim("brand"), Dim("type"), Dim("size", "code")], {"cnt": "count(*)", "least": "min(price)", "most": "max(price)"}),
        "c_supp": (_supp, [Dim("region", "code"), Dim("nation", "code"), Dim("supp", "code")], {"cnt": "count(*)"}),
        "c_docs": (_docs, [Dim("lang"), Dim("source"), Dim("size_class", "code")], {"cnt": "count(*)"}),
        "c_labels": (_labels, [Dim("lang"), Dim("source"), Dim("quality", "code"), Dim("toxic", "code")], {"cnt": "count(*)"}),
        "c_conv": (_conv, [Dim("conv", "code"), Dim("turn", "code"), Dim("role")], {"cnt": "count(*)"}),
    }[name]


def _line(spark, sf_dir):
    x = table(spark, sf_dir, "lineitem")
    return x.select(
        x.l_returnflag.alias("flag"), x.l_linestatus.alias("status"), x.l_linenumber.alias("number"), F.year("l_shipdate").alias("year"), (F.year("l_shipdate") * 12 + F.month("l_shipdate")).alias("month"),
        cents("l_discount").alias("discount"), cents("l_tax").alias("tax"), x.l_suppkey.alias("supp"), x.l_quantity.cast("bigint").alias("qty"), cents("l_extendedprice").alias("price"))


def _events(spark, sf_dir):
    x = table(spark, sf_dir, "events")
    return x.select(x.event_type.alias("kind"), x.user_id.alias("user"), F.datediff(F.to_date("ts"), F.lit("1970-01-01").cast("date")).alias("day"), F.hour("ts").alias("hour"))


def _part(spark, sf_dir):
    x = table(spark, sf_dir, "part")
    return x.select(x.p_brand.alias("brand"), x.p_type.alias("type"), x.p_size.alias("size"), cents("p_retailprice").alias("price"))


def _supp(spark, sf_dir):
    s, n = table(spark, sf_dir, "supplier"), table(spark, sf_dir, "nation")
    return s.join(n, s.s_nationkey == n.n_nationkey).select(n.n_regionkey.alias("region"), n.n_nationkey.alias("nation"), s.s_suppkey.alias("supp"))


def _docs(spark, sf_dir):
    return table(spark, sf_dir, "documents").select("lang", "source", F.least(F.call_function("div", F.col("n_chars"), F.lit(1000).cast("bigint")), F.lit(4).cast("bigint")).alias("size_class"))


def _labels(spark, sf_dir):
    return table(spark, sf_dir, "labels").join(table(spark, sf_dir, "documents").select("doc_id", "lang", "source"), "doc_id")


def _conv(spark, sf_dir):
    x = table(spark, sf_dir, "conversations")
    return x.select(x.conv_id.alias("conv"), "turn", "role")


def rows(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """One row for each cell that is there: axes and measures."""
    source, dims, measures = shape(name)
    base = source(spark, sf_dir)
    return base.groupBy(*[d.name for d in dims]).agg(*[F.expr(m).cast("bigint").alias(n) for n, m in measures.items()])


def load(spark: SparkSession, sf_dir: str, name: str, measures: tuple[str, ...] | None = None, **storage) -> Stored:
    """Ingest a named cube and store it; only the named measures are carried. The source is scanned once."""
    _, dims, all_measures = shape(name)
    names = tuple(measures or all_measures)
    scratch = Scratch(spark, name)
    cells = scratch.write(rows(spark, sf_dir, name).select(*[d.name for d in dims], *names), "cells")
    cube, books = build(cells, dims, names, **storage)
    seg = codec.compress(encode(cells, cube, books, {m: m for m in names}), cube)
    return Stored(cube, scratch.write(seg, "segments"), books, cells)
