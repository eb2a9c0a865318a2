"""Windows, state and joins over the stream of events. Amounts are whole cents, so that
sums do not depend on the order of arrival."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..shipping import ship

DELAY = "2 hours"


def cents() -> F.Column:
    return F.round(F.col("value") * 100).cast("bigint")


def on_time(events: DataFrame, delay: str = DELAY) -> DataFrame:
    return events.withWatermark("ts", delay)


def _totals(grouped) -> DataFrame:
    return grouped.agg(F.sum(cents()).alias("v"), F.count("*").alias("cnt"))


def tumbling(events: DataFrame, width: str = "1 hour") -> DataFrame:
    """Sums by window and type: the window's start is the ordinal of the time axis."""
    out = _totals(on_time(events).groupBy(F.window("ts", width).alias("w"), "event_type"))
    return out.select(F.col("w.start").alias("start"), "event_type", "v", "cnt")


def sliding(events: DataFrame, width: str = "6 hours", slide: str = "1 hour") -> DataFrame:
    """Rolling sums that a stream can give; a cube gives them by two reads."""
    out = _totals(on_time(events).groupBy(F.window("ts", width, slide).alias("w")))
    return out.select(F.col("w.start").alias("start"), "v", "cnt")


def sessions(events: DataFrame, gap: str = "30 minutes") -> DataFrame:
    """A user's events with pauses shorter than the gap."""
    out = _totals(on_time(events).groupBy(F.session_window("ts", gap).alias("w"), "user_id"))
    return out.select(F.col("w.start").alias("start"), "user_id", "v", "cnt")


def once(events: DataFrame, delay: str = DELAY) -> DataFrame:
    """Events without replays, which repeat an id within the watermark's delay."""
    return on_time(events, delay).dropDuplicatesWithinWatermark(["event_id"])


def running(events: DataFrame) -> DataFrame:
    """Total, count and last time of each user so far, in state that expires a week
    behind the watermark."""

    ship(events.sparkSession)

    def step(key: tuple, frames: Iterator[pd.DataFrame], state) -> Iterator[pd.DataFrame]:
        if state.hasTimedOut:
            state.remove()
            return
        total, n, last = state.get if state.exists else (0, 0, 0)
        for f in frames:
            total += int(f["cents"].sum())
            n += len(f)
            last = max(last, int(f["micros"].max()))
        state.update((total, n, last))
        state.setTimeoutTimestamp(max(last // 1000, state.getCurrentWatermarkMs()) + 7 * 86_400_000)
        yield pd.DataFrame({"user_id": [key[0]], "v": [total], "cnt": [n], "last_micros": [last]})

    rows = on_time(events).select("ts", "user_id", cents().alias("cents"), F.unix_micros("ts").alias("micros"))
    return rows.groupBy("user_id").applyInPandasWithState(step, "user_id long, v long, cnt long, last_micros long", "v long, n long, last long", "update", "EventTimeTimeout")


def followed(events: DataFrame, first: str = "click", then: str = "purchase", within: str = "1 hour") -> DataFrame:
    """Pairs of events of a user, the second within a time of the first: both sides are
    kept in state for as long as the bound needs."""
    side = lambda kind, p: on_time(events.where(F.col("event_type") == kind).select(F.col("event_id").alias(f"{p}_id"), F.col("user_id").alias(f"{p}_user"), "ts")).withColumnRenamed("ts", f"{p}_ts")
    a, b = side(first, "a"), side(then, "b")
    return a.join(b, F.expr(f"a_user = b_user and b_ts >= a_ts and b_ts <= a_ts + interval {within}")).select("a_id", "b_id")


def named(events: DataFrame, kinds: DataFrame) -> DataFrame:
    """Events with the ordinal of their type, from a table that does not change."""
    return events.join(F.broadcast(kinds), "event_type")


def run_available(stream: DataFrame, mode: str, path: str) -> DataFrame:
    """Run over all that is there, and the rows of the result as they stood last. Each
    batch is written under its number, so one that is run again replaces itself."""
    spark: SparkSession = stream.sparkSession

    def write(batch: DataFrame, batch_id: int) -> None:
        batch.write.mode("overwrite").parquet(f"{path}/rows/batch={batch_id}")

    q = stream.writeStream.outputMode(mode).foreachBatch(write).option("checkpointLocation", f"{path}/state").trigger(availableNow=True).start()
    q.awaitTermination()
    return spark.read.schema(stream.schema.add("batch", "long")).parquet(f"{path}/rows")


def latest(rows: DataFrame, keys: list[str], mode: str = "update") -> DataFrame:
    """Of the batches' rows the last of each key, or the last batch."""
    if mode == "complete":
        return rows.join(rows.agg(F.max("batch").alias("batch")), "batch", "left_semi").drop("batch")
    rest = [c for c in rows.columns if c not in (*keys, "batch")]
    return rows.groupBy(*keys).agg(F.max_by(F.struct(*rest), "batch").alias("r")).select(*keys, "r.*")
