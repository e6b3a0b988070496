"""What several operators share: tables and connected components."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from runcube.session import Scratch

#: White space in the contracts: space and U+0009 to U+000D.
WORD = r"[^\x20\x09-\x0D]+"


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def let(name: str, value: str, body: str) -> str:
    """SQL that computes a value once for all its uses in ``body``, those in lambdas too."""
    return f"transform(array({value}), {name} -> {body})[0]"


def running(items: str, zero: str, step: str, emit: str, kind: str, block: int = 256) -> str:
    """SQL: an array with ``emit`` for each element z of ``items``, of a state s that starts as ``zero`` and is
    ``step`` after z. Results gather in blocks, so that the time is in proportion to the elements."""
    inner = f"""aggregate(slice({items}, lo, {block}), named_struct('s', all_.s, 'got', cast(array() as array<{kind}>)),
        (q, z) -> {let('s', 'q.s', f"named_struct('s', {step}, 'got', concat(q.got, array({emit})))")})"""
    return f"""aggregate(sequence(1, greatest(size({items}), 1), {block}), named_struct('s', {zero}, 'got', cast(array() as array<array<{kind}>>)),
        (all_, lo) -> {let('part', inner, "named_struct('s', part.s, 'got', concat(all_.got, array(part.got)))")}, all_ -> flatten(all_.got))"""


def components(spark: SparkSession, edges: DataFrame, scratch: Scratch) -> DataFrame:
    """Connected components of ``edges(a, b)``: ``(node, root)`` for every node of
    an edge, root being the component's smallest node.

    Alternating large and small stars. Each step takes a minimum per node, which
    is pre-aggregated, and joins it back to the edges; the joins are plain
    sort-merge joins, so a hub's edges can be split at run time. Rounds are
    written to the shared folder; the loop ends when a round changes nothing.
    """

    def hang(pairs: DataFrame, wider: bool) -> DataFrame:
        """Hang neighbours on the least one: of u, all larger ones (wider) or all smaller ones."""
        near = pairs.union(pairs.select("b", "a")) if wider else pairs
        low = near.groupBy("a").agg(F.min("b").alias("m")).select("a", F.least("a", "m").alias("m"))
        out = near.join(low, "a")
        if wider:
            return out.where("b > a").select(F.col("b").alias("a"), F.col("m").alias("b")).distinct()
        return (
            out.where("b <> m").select(F.col("b").alias("a"), F.col("m").alias("b"))
            .union(low.where("a <> m").select("a", F.col("m").alias("b"))).distinct()
        )

    big = F.greatest("a", "b").alias("a")
    now = scratch.write(edges.select(big, F.least("a", "b").alias("b")).where("a <> b").distinct(), "cc0")
    step, before = 0, None
    while True:
        print_of = now.agg(F.count("*"), F.coalesce(F.sum(F.xxhash64("a", "b").cast("decimal(38,0)")), F.lit(0).cast("decimal(38,0)"))).first()
        if print_of[0] == 0 or print_of == before:
            break
        before = print_of
        wide = hang(now, True)
        step += 1
        now = scratch.write(hang(wide, False), f"cc{step}")
        if step > 1:
            scratch.drop(f"cc{step - 1}")
    return now.select(F.col("a").alias("node"), F.col("b").alias("root")).union(
        now.select(F.col("b").alias("node"), F.col("b").alias("root"))
    ).distinct()


def crc_mod(doc_id: str, k: int) -> Column:
    """crc32 of the id as text, modulo k: the hold-out rule of the labelled tasks."""
    return F.crc32(F.coalesce(F.col(doc_id).cast("string"), F.lit("")).cast("binary")) % k
