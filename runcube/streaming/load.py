"""Cubes from a stream of events, and windows as time axes."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from runcube.session import Scratch

EVENTS = "event_id bigint, ts timestamp_ntz, user_id bigint, event_type string, value double, props string"


def events(spark: SparkSession, sf_dir: str, files_per_trigger: int = 1) -> DataFrame:
    """The events table as a file stream; its time as an instant, so that a watermark can follow it."""
    raw = spark.readStream.schema(EVENTS).option("pathGlobFilter", "events*.parquet").option("maxFilesPerTrigger", files_per_trigger).parquet(sf_dir)
    return raw.withColumn("at", F.col("ts").cast("timestamp"))


def drained(df: DataFrame, name: str, mode: str = "complete") -> DataFrame:
    """Run a streaming query over all there is and return its result as a table in the shared folder."""
    spark = df.sparkSession
    scratch = Scratch(spark, f"stream-{name}")
    out = f"{scratch.root}/out"
    if mode == "append":
        query = df.writeStream.format("parquet").option("path", out).option("checkpointLocation", f"{scratch.root}/state").outputMode("append").trigger(availableNow=True).start()
    else:
        query = df.writeStream.foreachBatch(lambda b, _: b.write.mode("overwrite").parquet(out)).option("checkpointLocation", f"{scratch.root}/state").outputMode(mode).trigger(availableNow=True).start()
    query.awaitTermination()
    return spark.read.schema(df.schema).parquet(out)


def _text(c: Column) -> Column:
    return F.date_format(c, "yyyy-MM-dd HH:mm:ss")


def windowed(df: DataFrame, window: Column, key: str, late: str = "40 days") -> DataFrame:
    """(window_start, key, cnt)."""
    return df.withWatermark("at", late).groupBy(window.alias("w"), F.col(key).alias("key")).agg(F.count("*").alias("cnt")).select(_text(F.col("w.start")).alias("window_start"), "key", "cnt")


def tumbling(spark, sf_dir, width: str = "1 day") -> DataFrame:
    return drained(windowed(events(spark, sf_dir), F.window("at", width), "event_type"), "tumbling")


def sliding(spark, sf_dir, width: str = "2 days", step: str = "1 day") -> DataFrame:
    return drained(windowed(events(spark, sf_dir), F.window("at", width, step), "event_type"), "sliding")


def session(spark, sf_dir, gap: str = "6 hours") -> DataFrame:
    own = events(spark, sf_dir).withColumn("who", F.col("user_id").cast("string"))
    return drained(windowed(own, F.session_window("at", gap), "who"), "session")


def deduplicated(spark, sf_dir) -> DataFrame:
    """Each event once, though the stream carries it twice."""
    own = events(spark, sf_dir).withColumn("copy", F.explode(F.array(F.lit(1), F.lit(2)))).withWatermark("at", "40 days").dropDuplicatesWithinWatermark(["event_id"])
    return drained(own.groupBy(F.window("at", "1 day").alias("w"), F.col("event_type").alias("key")).agg(F.count("*").alias("cnt")).select(_text(F.col("w.start")).alias("window_start"), "key", "cnt"), "dedup")


def upsert_counts(spark: SparkSession, source: DataFrame, keys: list[str], path: str, checkpoint: str) -> None:
    """Counts by key, kept up to date batch by batch; a batch that is replayed after a restart counts once.

    Each batch writes its own partial counts under its batch number; readers sum them.
    """

    def put(batch: DataFrame, no: int) -> None:
        batch.groupBy(*keys).agg(F.count("*").alias("cnt")).write.mode("overwrite").parquet(f"{path}/batch={no}")

    source.writeStream.foreachBatch(put).option("checkpointLocation", checkpoint).trigger(availableNow=True).start().awaitTermination()


def loaded_counts(spark: SparkSession, path: str, keys: list[str]) -> DataFrame:
    return spark.read.parquet(path).groupBy(*keys).agg(F.sum("cnt").cast("bigint").alias("cnt"))


def streamed_cells(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(kind, user, day, hour, cnt): the cells of the event cube, loaded from the stream."""
    scratch = Scratch(spark, "stream-load")
    keys = ["kind", "user", "day", "hour"]
    own = events(spark, sf_dir).select(
        F.col("event_type").alias("kind"), F.col("user_id").alias("user"),
        F.datediff(F.to_date("ts"), F.lit("1970-01-01").cast("date")).alias("day"), F.hour("ts").alias("hour"))
    upsert_counts(spark, own, keys, f"{scratch.root}/counts", f"{scratch.root}/state")
    return loaded_counts(spark, f"{scratch.root}/counts", keys)


def split_late(df: DataFrame, time: str, seen: str, delay_s: int) -> tuple[DataFrame, DataFrame]:
    """Rows in time, and rows more than ``delay_s`` behind the newest seen before them: the latter go to a delta cube."""
    behind = F.col(seen).cast("long") - F.col(time).cast("long")
    return df.where(behind <= delay_s), df.where(behind > delay_s)


def open_segments(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(kind, user, day, hour, cnt) through open segments: the state of a key is the dense counts of its day.

    A batch gives the new state of the keys it touched; the latest of each key
    counts, so a batch that is replayed changes nothing.
    """
    import pandas as pd
    from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

    def add(key, parts, state: GroupState):
        counts = list(state.get[0]) if state.exists else [0] * 24
        for p in parts:
            for h, n in p["hour"].value_counts().items():
                counts[int(h)] += int(n)
        state.update((counts,))
        yield pd.DataFrame({"kind": [key[0]], "user": [key[1]], "day": [key[2]], "counts": [counts]})

    scratch = Scratch(spark, "stream-open")
    own = events(spark, sf_dir).select(
        F.col("event_type").alias("kind"), F.col("user_id").alias("user"), F.datediff(F.to_date("ts"), F.lit("1970-01-01").cast("date")).alias("day"), F.hour("ts").alias("hour"))
    touched = own.groupBy("kind", "user", "day").applyInPandasWithState(add, "kind string, user long, day int, counts array<long>", "counts array<long>", "update", GroupStateTimeout.NoTimeout)
    touched.writeStream.outputMode("update").foreachBatch(lambda b, no: b.write.mode("overwrite").parquet(f"{scratch.root}/out/batch={no}")).option(
        "checkpointLocation", f"{scratch.root}/state").trigger(availableNow=True).start().awaitTermination()
    last = spark.read.parquet(f"{scratch.root}/out").groupBy("kind", "user", "day").agg(F.max_by("counts", "batch").alias("counts"))
    return last.select("kind", "user", "day", F.posexplode("counts").alias("hour", "cnt")).where("cnt > 0")
