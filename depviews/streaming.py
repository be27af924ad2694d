"""Counts over a stream of events: windows, late rows, stream joins, and strengths that keep up with the stream."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from depviews.sources import shared_folder, stream, table


def events(spark: SparkSession, d: str) -> DataFrame:
    """The event stream with a real timestamp."""
    return stream(spark, d, "events").withColumn("ts", F.col("ts").cast("timestamp"))


def drained(df: DataFrame, mode: str) -> DataFrame:
    """Runs a stream over all that is there now; its rows as a table in the shared folder.

    Every micro-batch writes a part of its own, and a replayed one overwrites it. Of a stream in complete mode the last
    part is the result; in update mode all parts are, so a key has a row for each batch that changed it.
    """
    spark = df.sparkSession
    path, last = f"{shared_folder(spark)}/s_{uuid.uuid4().hex}", []

    def put(batch: DataFrame, epoch: int) -> None:
        batch.write.mode("overwrite").parquet(f"{path}/part={epoch}")
        last[:] = [epoch]

    q = df.writeStream.outputMode(mode).foreachBatch(put).option("checkpointLocation", f"{path}_log").trigger(availableNow=True).start()
    q.awaitTermination()
    if not last:
        return spark.createDataFrame([], df.schema)
    return spark.read.schema(df.schema).parquet(f"{path}/part={last[0]}" if mode == "complete" else f"{path}/part=*")


def tumbling(df: DataFrame, size: str = "1 day", late: str = "2 days") -> DataFrame:
    w = df.withWatermark("ts", late).groupBy(F.window("ts", size).alias("w"), "event_type").agg(F.count(F.lit(1)).alias("n"), F.sum("value").alias("total"))
    return w.select(F.col("w.start").alias("start"), "event_type", "n", "total")


def sliding(df: DataFrame, size: str = "1 day", step: str = "6 hours", late: str = "2 days") -> DataFrame:
    return df.withWatermark("ts", late).groupBy(F.window("ts", size, step).alias("w")).agg(F.count(F.lit(1)).alias("n")).select(F.col("w.start").alias("start"), "n")


def sessions(df: DataFrame, gap: str = "6 hours", late: str = "2 days") -> DataFrame:
    w = df.withWatermark("ts", late).groupBy(F.session_window("ts", gap).alias("w"), "user_id").agg(F.count(F.lit(1)).alias("n"))
    return w.select("user_id", F.col("w.start").alias("start"), F.col("w.end").alias("end"), "n")


def contingency(df: DataFrame) -> DataFrame:
    """Additive counts of (hour, event type), from which strengths can be had at any time. State: 24 rows an event type, for good."""
    return df.groupBy(F.hour("ts").alias("cell"), F.col("event_type").alias("t")).agg(F.count(F.lit(1)).alias("n"))


def contingency_by_batch(spark: SparkSession, d: str, path: str) -> DataFrame:
    """The same counts kept in a table that every micro-batch adds a part to; a batch that is replayed overwrites its own part."""

    def add(batch: DataFrame, epoch: int) -> None:
        contingency(batch).withColumn("epoch", F.lit(epoch)).write.mode("overwrite").parquet(f"{path}/part={epoch}")

    q = events(spark, d).writeStream.foreachBatch(add).option("checkpointLocation", f"{path}_log").trigger(availableNow=True).start()
    q.awaitTermination()
    return spark.read.parquet(path).groupBy("cell", "t").agg(F.sum("n").alias("n"))


def deduplicated(df: DataFrame, late: str = "2 days") -> DataFrame:
    return df.withWatermark("ts", late).dropDuplicatesWithinWatermark(["event_id"])


def with_static(df: DataFrame, static: DataFrame, on: str) -> DataFrame:
    """A stream joined with a table, such as a catalogue of bins."""
    return df.join(static, on)


def followed(left: DataFrame, right: DataFrame, on: str, within: str = "1 hour", late: str = "2 days") -> DataFrame:
    """Pairs of two streams' rows of one key, the right one at or within a time after the left one.

    Both watermarks and the bound on time let the engine forget rows that can meet no other any more.
    """
    a = left.withWatermark("ts", late).select(F.col(on).alias("a_key"), F.col("ts").alias("a_ts"), F.col("event_id").alias("left_id"))
    b = right.withWatermark("ts", late).select(F.col(on).alias("b_key"), F.col("ts").alias("b_ts"), F.col("event_id").alias("right_id"))
    return a.join(b, F.expr(f"a_key = b_key and b_ts >= a_ts and b_ts <= a_ts + interval {within}")).select("left_id", "right_id")


def drift(df: DataFrame, baseline: dict[str, float]) -> DataFrame:
    """Per user, the divergence of their event types from a baseline, kept as arbitrary state over micro-batches.

    Types that the baseline lacks have no share to compare with and are not counted.
    """
    import math

    import pandas as pd

    names = sorted(baseline)

    def update(key, frames, state):
        counts = dict(zip(names, state.get)) if state.exists else dict.fromkeys(names, 0)
        for f in frames:
            for k, n in f["event_type"].value_counts().items():
                if k in counts:
                    counts[k] += int(n)
        state.update(tuple(counts[k] for k in names))
        total = sum(counts.values())
        d = 0.0 if not total else sum(counts[k] / total * math.log2(counts[k] / total / baseline[k]) for k in names if counts[k])
        yield pd.DataFrame({"user_id": [key[0]], "n": [total], "divergence": [round(max(0.0, d), 6)]})

    state = ", ".join(f"c{i} long" for i in range(len(names)))
    return df.groupBy("user_id").applyInPandasWithState(update, "user_id long, n long, divergence double", state, "update", "NoTimeout")


def drift_of_users(spark: SparkSession, d: str) -> DataFrame:
    t = table(spark, d, "events").groupBy("event_type").count().collect()
    total = sum(r["count"] for r in t)
    rows = drained(drift(events(spark, d), {r.event_type: r["count"] / total for r in t if r.event_type is not None}), "update")
    return rows.groupBy("user_id").agg(F.max("n").alias("n"), F.max_by("divergence", "n").alias("divergence"))  # a user's last row has the largest n


def paced(spark: SparkSession, rows_per_second: int = 100) -> DataFrame:
    """A stream without a source of its own: event_id, ts, event_type, by the engine's rate generator."""
    return spark.readStream.format("rate").option("rowsPerSecond", rows_per_second).load().select(F.col("value").alias("event_id"), F.col("timestamp").alias("ts"), F.concat(F.lit("type "), F.col("value") % 5).alias("event_type"))
