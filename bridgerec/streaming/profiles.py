"""Incremental profiles over Structured Streaming: clean, map, keep means, upsert."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession, functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

STARS = "CASE event_type WHEN 'purchase' THEN 5 WHEN 'signup' THEN 4 WHEN 'click' THEN 3 WHEN 'view' THEN 2 ELSE 1 END"


def source(spark: SparkSession, path: str, files_per_trigger: int = 1) -> DataFrame:
    """A stream of event files under a declared schema."""
    schema = "event_id long, ts timestamp_ntz, user_id long, event_type string, value double, props string"
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", files_per_trigger).parquet(path)


def clean(events: DataFrame, delay: str = "1 hour") -> DataFrame:
    """Rating rows; replayed events go, and rows later than the watermark."""
    k = F.from_json("props", "k BIGINT")["k"]
    e = events.select("event_id", F.col("ts").cast("timestamp").alias("ts"), F.col("user_id").alias("user"), k.alias("item"), F.expr(STARS).alias("stars"))
    return e.where(F.col("item").isNotNull()).withWatermark("ts", delay).dropDuplicatesWithinWatermark(["event_id"])


def windowed(rows: DataFrame, kind: str = "tumbling") -> DataFrame:
    w = {"tumbling": F.window("ts", "1 hour"), "sliding": F.window("ts", "2 hours", "1 hour"), "session": F.session_window("ts", "30 minutes")}[kind]
    by = ["user"] if kind == "session" else []
    return rows.groupBy(*by, w.alias("w")).agg(F.count("*").alias("n"), F.avg("stars").alias("mean")).select(*by, F.col("w.start").alias("start"), "n", "mean")


def map_ratings(rows: DataFrame, mapping: DataFrame) -> DataFrame:
    """Stream-static join: source items under their stand-ins, others as they are."""
    m = mapping.select(F.col("src_item").alias("item"), "tgt_item")
    return rows.join(m, "item", "left").select("user", F.coalesce("tgt_item", "item").alias("item"), "stars", "ts", F.col("tgt_item").isNotNull().alias("mapped"))


def running_means(rows: DataFrame) -> DataFrame:
    """Sums per user in the state store, in update mode."""
    return rows.groupBy("user").agg(F.count("*").alias("n"), F.sum("stars").alias("sum_stars"))


def follow_ups(rows: DataFrame, first: int = 3, then: int = 5, within: str = "30 minutes") -> DataFrame:
    """Stream-stream join: a rating of ``then`` stars or more that a user gives within the time after one of ``first`` stars.

    Watermarks on both sides and the bound on time let the state of old rows go.
    """
    a = rows.where(F.col("stars") == first).select(F.col("user").alias("u"), F.col("item").alias("first_item"), F.col("ts").alias("t0"))
    b = rows.where(F.col("stars") >= then).select("user", "item", "ts")
    near = (F.col("user") == F.col("u")) & (F.col("ts") >= F.col("t0")) & (F.col("ts") <= F.col("t0") + F.expr(f"interval {within}"))
    return b.join(a, near).select("user", "first_item", "item", "t0", "ts")


LATEST = "user long, n long, mean double, expired boolean"


def expiring_means(rows: DataFrame, idle: str = "6 hours") -> DataFrame:
    """Each user's count and mean of stars in a state that goes when the user has been idle, as event time has it.

    A row after each batch for the users it touched; one with ``expired`` when the timer drops a state.
    """
    wait = int(pd.Timedelta(idle).total_seconds() * 1000)

    def update(key: tuple, batches: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        n, total = state.get if state.exists else (0, 0)
        if state.hasTimedOut:
            state.remove()
            yield pd.DataFrame({"user": [key[0]], "n": [n], "mean": [total / n], "expired": [True]})
            return
        last = state.getCurrentWatermarkMs()
        for pdf in batches:
            n, total = n + len(pdf), total + int(pdf["stars"].sum())
            last = max(last, int(pdf["ts"].max().timestamp() * 1000))
        state.update((n, total))
        state.setTimeoutTimestamp(last + wait)
        yield pd.DataFrame({"user": [key[0]], "n": [n], "mean": [total / n], "expired": [False]})

    return rows.select("user", "stars", "ts").groupBy("user").applyInPandasWithState(update, LATEST, "n long, total long", "append", GroupStateTimeout.EventTimeTimeout)


def run(df: DataFrame, path: str, checkpoint: str, mode: str = "append") -> None:
    """All that is there, then stop. A batch writes into a folder named by its id, so a replay overwrites itself."""

    def put(batch: DataFrame, batch_id: int) -> None:
        batch.write.mode("overwrite").parquet(f"{path}/batch={batch_id}")

    df.writeStream.outputMode(mode).foreachBatch(put).option("checkpointLocation", checkpoint).trigger(availableNow=True).start().awaitTermination()


def update_profiles(spark: SparkSession, events: str, mapping: DataFrame, out: str, checkpoint: str) -> DataFrame:
    """Profiles after all events so far: per batch the touched (user, item) sums, added up on reading."""
    stream = map_ratings(clean(source(spark, events)), mapping)

    def put(batch: DataFrame, batch_id: int) -> None:
        sums = batch.groupBy("user", "item").agg(F.sum("stars").alias("s"), F.count("*").alias("n"), F.max("ts").alias("ts"))
        sums.write.mode("overwrite").parquet(f"{out}/batch={batch_id}")

    stream.writeStream.foreachBatch(put).option("checkpointLocation", checkpoint).trigger(availableNow=True).start().awaitTermination()
    total = spark.read.parquet(out).groupBy("user", "item").agg(F.sum("s").alias("s"), F.sum("n").alias("n"), F.max("ts").alias("ts"))
    return total.select("user", "item", (F.col("s") / F.col("n")).alias("stars"), "ts")
