"""Running sums without a global window.

Keys are cut into ``PARTS`` ranges, or into more where a range would reach over
more than ``WIDTH`` keys; each range is summed by itself, the range totals are
cumulated, by ranges again where they are many, and the window runs inside a
range. So no window sorts more than ``WIDTH`` different keys or ``MANY`` totals.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

PARTS, WIDTH, MANY = 1024, 1 << 22, 1 << 17


def _width(space: int, parts: int) -> int:
    return max(1, min(WIDTH, -(-space // parts)))


def ranged(df: DataFrame, key: str, space: int, parts: int = PARTS) -> DataFrame:
    width = _width(space, parts)
    return df.withColumn("range_no", F.call_function("div", F.col(key), F.lit(width).cast("bigint")))


def running(df: DataFrame, key: str, sums: dict[str, str], space: int, parts: int = PARTS, group: tuple[str, ...] = ()) -> DataFrame:
    """Adds, for each ``new: old``, the sum of ``old`` over all smaller or equal keys of the group."""
    cut = ranged(df, key, space, parts)
    total = cut.groupBy(*group, "range_no").agg(*[F.sum(old).alias(f"{new}_all") for new, old in sums.items()])
    number = -(-space // _width(space, parts))
    if number > MANY:
        total = running(total.withColumnRenamed("range_no", "range_key"), "range_key", {f"{new}_upto": f"{new}_all" for new in sums}, number, parts, group)
        total = total.select(*group, F.col("range_key").alias("range_no"), *[(F.col(f"{new}_upto") - F.col(f"{new}_all")).alias(f"{new}_before") for new in sums])
    else:
        before = W.partitionBy(*group).orderBy("range_no").rowsBetween(W.unboundedPreceding, -1)
        total = total.select(*group, "range_no", *[F.coalesce(F.sum(f"{new}_all").over(before), F.lit(0)).alias(f"{new}_before") for new in sums])
    own = W.partitionBy(*group, "range_no").orderBy(key).rowsBetween(W.unboundedPreceding, 0)
    out = cut
    for new, old in sums.items():
        out = out.withColumn(new, F.sum(old).over(own))
    out = out.join(total, [*group, "range_no"])
    for new in sums:
        out = out.withColumn(new, (F.col(new) + F.col(f"{new}_before")).cast("bigint"))
    return out.drop("range_no", *[f"{new}_before" for new in sums])


def following(df: DataFrame, key: str, new: str, space: int, parts: int = PARTS, group: tuple[str, ...] = ()) -> DataFrame:
    """Adds the next larger key of the group, null at the end."""
    cut = ranged(df, key, space, parts)
    first = cut.groupBy(*group, "range_no").agg(F.min(key).alias("first_key"))
    number = -(-space // _width(space, parts))
    if number > MANY:  # of the ranges that are there, the next one's first key
        first = following(first.withColumnRenamed("range_no", "range_key"), "range_key", "next_range", number, parts, group)
        then = first.select(*group, F.col("range_key").alias("next_range"), F.col("first_key").alias("next_first"))
        first = first.join(then, [*group, "next_range"], "left").select(*group, F.col("range_key").alias("range_no"), "next_first")
    else:
        after = W.partitionBy(*group).orderBy("range_no").rowsBetween(1, 1)
        first = first.select(*group, "range_no", F.first("first_key").over(after).alias("next_first"))
    own = W.partitionBy(*group, "range_no").orderBy(key)
    out = cut.withColumn(new, F.lead(key).over(own)).join(first, [*group, "range_no"])
    return out.withColumn(new, F.coalesce(new, "next_first")).drop("range_no", "next_first")
