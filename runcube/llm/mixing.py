"""Mixing sources to target weights, with DataFrame functions only.

Sources in code point order, null last, weigh 5, 2, 1, repeating. They share
``share`` times all words by weight; a target stops at ``most`` times its
source's size and the excess is reshared by weight. That is one water level:
target = min(weight * level, most * size), found in one pass over the sources
ordered by the level at which each fills up.

A source gives whole epochs first. For the rest its documents stand in the
order of a hash of their ids. Only as much of that order is made as the cut
needs: hashes are split into ranges by their leading digits; sums per range, a
running sum over a source's ranges, and a sort and running sum inside the one
range where the budget ends give the exact place of the cut, so no task sorts a
whole source. The sources themselves, one row each, are ordered in one task. The cut falls between whole documents, at most
half a document from the budget. A document's hash tells on which side of the
cut it stands, so no text is shuffled to apply it.

Rows: a null text has size 0; a null source is a source of its own; a very long
text counts whole, so a cut can miss its budget by half of it; rows that repeat
a doc_id stand and fall together, and ties of the hash are ties of the id; an
empty table, or one without words,
takes nothing. Only doc_id, text and source are read; ``mix`` passes on all
columns, whatever their names.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from runcube.llm.common import WORD, Scratch, table

WEIGHTS, SHARE, MOST, DIGITS = (5, 2, 1), 1.5, 2, 3


def hash_key(doc_id: Column) -> Column:
    return F.concat_ws(":", F.md5(F.concat(F.lit("mix:"), F.coalesce(doc_id.cast("string"), F.lit("")))), doc_id.cast("string"))


def sizes(docs: DataFrame) -> DataFrame:
    """mix_id, mix_source, mix_size, mix_key: all that the method needs of a document."""
    return docs.select(
        F.col("doc_id").alias("mix_id"), F.col("source").alias("mix_source"),
        F.coalesce(F.regexp_count("text", F.lit(WORD)), F.lit(0)).cast("long").alias("mix_size"),
        hash_key(F.col("doc_id")).alias("mix_key"),
    )


def targets(thin: DataFrame, weights=WEIGHTS, share: float = SHARE, most: int = MOST) -> DataFrame:
    """One row for each source: mix_source, source_size, target. The windows run over sources, not documents."""
    by = W.orderBy(F.col("mix_source").asc_nulls_last())
    place = ((F.row_number().over(by) - 1) % len(weights)).cast("int")
    own = thin.groupBy("mix_source").agg(F.sum("mix_size").alias("source_size")).withColumn(
        "weight", F.element_at(F.array(*map(F.lit, weights)), place + 1).cast("double"))
    full = (most * F.col("source_size")).cast("double")
    up = W.orderBy(full / F.col("weight"), F.col("mix_source").asc_nulls_last())
    before = up.rowsBetween(W.unboundedPreceding, -1)
    after = up.rowsBetween(0, W.unboundedFollowing)
    level = (share * F.sum("source_size").over(W.partitionBy()) - F.coalesce(F.sum(full).over(before), F.lit(0.0))) / F.sum("weight").over(after)
    levels = own.withColumn("level", level).withColumn("fills", full / F.col("weight"))
    found = F.max(F.when(F.col("level") <= F.col("fills"), F.col("level"))).over(W.partitionBy())
    return levels.withColumn("found", found).select(
        "mix_source", "source_size",
        F.when(F.col("source_size") == 0, F.lit(0.0)).otherwise(F.least(full, F.coalesce(F.col("found") * F.col("weight"), full))).alias("target"),
    )


def cuts(thin: DataFrame, aims: DataFrame, digits: int = DIGITS) -> DataFrame:
    """One row for each source: whole epochs, and the last key of the extra epoch (null: none)."""
    rest = aims.withColumn("epochs", F.when(F.col("source_size") > 0, F.floor(F.col("target") / F.col("source_size"))).otherwise(0)).withColumn(
        "rest", F.col("target") - F.col("epochs") * F.col("source_size"))
    part = F.substring("mix_key", 1, digits)
    ranges = thin.groupBy("mix_source", part.alias("part")).agg(F.sum("mix_size").alias("n"), F.max("mix_key").alias("last_key"))
    run = W.partitionBy("mix_source").orderBy("part").rowsBetween(W.unboundedPreceding, 0)
    ranges = ranges.withColumn("upto", F.sum("n").over(run))
    s = rest.select(F.col("mix_source").alias("s"), "rest")
    ranges = ranges.join(s, F.col("mix_source").eqNullSafe(F.col("s"))).drop("s")
    whole = ranges.where("upto <= rest").groupBy("mix_source").agg(F.max("last_key").alias("last_key"))
    split = ranges.where("upto > rest and upto - n < rest").select(
        F.col("mix_source").alias("s"), F.col("part").alias("p"), (F.col("upto") - F.col("n")).alias("base"), "rest")
    inside = thin.join(split, F.col("mix_source").eqNullSafe(F.col("s")) & (part == F.col("p"))).groupBy("mix_source", "mix_key").agg(
        F.sum("mix_size").alias("n"), F.first("base").alias("base"), F.first("rest").alias("rest"))
    inside = inside.withColumn("upto", F.col("base") + F.sum("n").over(W.partitionBy("mix_source").orderBy("mix_key").rowsBetween(W.unboundedPreceding, 0)))
    inside = inside.where("2 * upto - n <= 2 * rest").groupBy("mix_source").agg(F.max("mix_key").alias("last_key"))
    last = whole.union(inside).groupBy(F.col("mix_source").alias("s")).agg(F.max("last_key").alias("last_key"))
    return rest.join(last, F.col("mix_source").eqNullSafe(F.col("s")), "left").select(
        F.col("mix_source").alias("cut_source"), "source_size", "target", F.col("epochs").cast("long").alias("epochs"), "last_key")


def _copies() -> Column:
    return F.col("epochs") + F.coalesce((F.col("mix_key") <= F.col("last_key")).cast("long"), F.lit(0))


def plan(docs: DataFrame, scratch: Scratch, **how) -> tuple[DataFrame, DataFrame]:
    thin = scratch.write(sizes(docs), "sizes")
    return thin, scratch.write(cuts(thin, targets(thin, **how)), "cuts")


def mix(docs: DataFrame, **how) -> DataFrame:
    """The documents of the mix with their columns, each as often as it is taken; rows without words are not."""
    _, cut = plan(docs, Scratch(docs.sparkSession, "mixing"), **how)
    names = docs.columns
    out = docs.toDF(*[f"c{i}" for i in range(len(names))])  # no name can clash
    source, doc, text = (F.col(f"c{names.index(n)}") for n in ("source", "doc_id", "text"))
    out = out.withColumn("mix_key", hash_key(doc)).join(cut, source.eqNullSafe(F.col("cut_source")))
    out = out.where(text.rlike(WORD)).withColumn("copy", F.explode(F.array_repeat(F.lit(1), _copies().cast("int"))))
    return out.select(*[F.col(f"c{i}").alias(n) for i, n in enumerate(names)])


def op2_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    thin, cut = plan(table(spark, sf_dir, "documents"), Scratch(spark, "mixing"))
    return thin.join(cut, F.col("mix_source").eqNullSafe(F.col("cut_source"))).select(
        F.col("mix_id").alias("doc_id"), F.col("mix_size").alias("size"), "source_size", "target", (_copies() * F.col("mix_size")).alias("taken"))


SQL = r"""
WITH d AS (
  SELECT doc_id, source, coalesce(len(regexp_extract_all(text, '[^\x20\x09-\x0D]+')), 0)::BIGINT AS size,
         md5('mix:' || coalesce(doc_id::VARCHAR, '')) || coalesce(':' || doc_id, '') AS k
  FROM documents),
s AS (
  SELECT source, sum(size)::BIGINT AS source_size,
         CASE (row_number() OVER (ORDER BY source NULLS LAST) - 1) % 3 WHEN 0 THEN 5.0::DOUBLE WHEN 1 THEN 2.0 ELSE 1.0 END AS weight
  FROM d GROUP BY source),
v AS (SELECT *, (2 * source_size)::DOUBLE / weight AS fills FROM s),
-- the level is where weighted shares, each stopped at its full mark, use up the budget
try AS (
  SELECT a.fills, (1.5 * (SELECT sum(source_size) FROM s) - coalesce((SELECT sum(2 * source_size) FROM v b WHERE b.fills < a.fills), 0))::DOUBLE
         / (SELECT sum(weight) FROM v b WHERE b.fills >= a.fills) AS level FROM v a),
lv AS (SELECT max(level) AS level FROM try WHERE level <= fills),
t AS (
  SELECT source, source_size, CASE WHEN source_size = 0 THEN 0.0::DOUBLE ELSE least(weight * level, (2 * source_size)::DOUBLE) END AS target
  FROM v, lv),
o AS (
  SELECT d.doc_id, size, source_size, target,
         CASE WHEN source_size > 0 THEN floor(target / source_size)::BIGINT ELSE 0 END AS epochs,
         sum(size) OVER (PARTITION BY d.source ORDER BY k ROWS UNBOUNDED PRECEDING) - size AS before
  FROM d JOIN t ON d.source IS NOT DISTINCT FROM t.source)
SELECT doc_id, size, source_size, target,
       (size * (epochs + CASE WHEN 2 * before + size <= 2 * (target - epochs * source_size) THEN 1 ELSE 0 END))::BIGINT AS taken
FROM o
"""
