"""Event-time baskets over the stream of events, drained with availableNow.

Each query writes to a table in the shared folder under a checkpoint there, so a restarted driver
goes on where it stopped; a window leaves the state when the watermark has passed its end.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from itemspark.session import new_path

EVENTS = "event_id long, ts timestamp, user_id long, event_type string, value double, props string"
LATE = "1 hour"


def read_events(spark: SparkSession, sf_dir: str) -> DataFrame:
    return spark.readStream.schema(EVENTS).option("pathGlobFilter", "events.parquet").parquet(sf_dir.rstrip("/"))


def drain(stream: DataFrame, mode: str = "append") -> DataFrame:
    """Run to the end of what is there; the rows as a table."""
    spark = stream.sparkSession
    out, state = new_path(spark, "stream"), new_path(spark, "stream-state")
    if mode == "append":
        stream.writeStream.format("parquet").option("path", out).option("checkpointLocation", state).trigger(availableNow=True).start().awaitTermination()
    else:
        # idempotent by batch: a repeated batch overwrites its own folder
        stream.writeStream.foreachBatch(lambda df, i: df.write.mode("overwrite").parquet(f"{out}/batch={i}")).outputMode(mode).option("checkpointLocation", state).trigger(availableNow=True).start().awaitTermination()
    return spark.read.parquet(out).select(*stream.columns)


def tumbling(events: DataFrame, width: str = "1 day", slide: str | None = None) -> DataFrame:
    """Events by type in closed windows."""
    w = F.window("ts", width, slide) if slide else F.window("ts", width)
    return events.withWatermark("ts", LATE).groupBy(w.alias("w"), "event_type").agg(F.count("*").alias("n")).select(F.col("w.start").alias("window_start"), "event_type", "n")


def sessions(events: DataFrame, gap: str = "2 hours") -> DataFrame:
    """One basket for each session of a user: its start, its events and its distinct types."""
    w = F.session_window("ts", gap)
    out = events.withWatermark("ts", LATE).groupBy(w.alias("w"), "user_id").agg(F.count("*").alias("n"), F.array_join(F.array_sort(F.collect_set("event_type")), ",").alias("items"))
    return out.select("user_id", F.col("w.start").alias("session_start"), "n", "items")


def pairs(events: DataFrame, width: str = "1 day") -> DataFrame:
    """Supports of type pairs among the baskets (user, window) of each window."""
    basket = events.withWatermark("ts", LATE).groupBy(F.window("ts", width).alias("w"), "user_id").agg(F.array_sort(F.collect_set("event_type")).alias("items"))
    two = F.flatten(F.transform("items", lambda a: F.transform(F.filter("items", lambda b: b > a), lambda b: F.concat_ws(",", a, b))))
    met = basket.select(F.window_time("w").alias("t"), F.explode(two).alias("itemset"))
    out = met.groupBy(F.window("t", width).alias("w"), "itemset").agg(F.count("*").alias("support"))
    return out.select(F.col("w.start").alias("window_start"), "itemset", "support")


def dedup(events: DataFrame) -> DataFrame:
    """Each event id once within the watermark."""
    return events.withWatermark("ts", LATE).dropDuplicatesWithinWatermark(["event_id"]).select("event_id", "event_type")


def running(events: DataFrame) -> DataFrame:
    """Running count and largest value (null if none) of each type, kept as state from batch to batch."""

    def step(key: tuple, parts: Iterator[pd.DataFrame], state) -> Iterator[pd.DataFrame]:
        n, top = state.get if state.exists else (0, None)
        for p in parts:
            values = p["value"].dropna()
            n = n + len(p)
            if len(values):
                top = float(values.max()) if top is None else max(top, float(values.max()))
        state.update((n, top))
        yield pd.DataFrame({"event_type": [key[0]], "n": [n], "top": pd.Series([top], dtype="float64")})

    return events.groupBy("event_type").applyInPandasWithState(step, "event_type string, n long, top double", "n long, top double", "update", "NoTimeout")


def baskets_of(events: DataFrame, quiet: str = "3 days") -> DataFrame:
    """(event_type, user_id, ts): each time a user comes to an item anew, after ``quiet`` without it.

    The state of a (type, user) is the time of its last event. It is dropped when the watermark has
    passed that by ``quiet``: the next event would count anew in any case, so nothing is lost, and
    what is kept doesn't grow with all users ever seen.
    """
    gap = pd.Timedelta(quiet)

    def step(key: tuple, parts: Iterator[pd.DataFrame], state) -> Iterator[pd.DataFrame]:
        if state.hasTimedOut:
            state.remove()
            return
        last = pd.Timestamp(state.get[0], unit="us") if state.exists else None
        out = []
        for ts in sorted(t for p in parts for t in p["ts"]):
            if last is None or ts - last > gap:
                out.append(ts)
            last = ts if last is None else max(last, ts)
        state.update((last.value // 1000,))
        end = int((last + gap).value // 1_000_000)
        state.setTimeoutTimestamp(max(end, state.getCurrentWatermarkMs() + 1))
        if out:
            yield pd.DataFrame({"event_type": key[0], "user_id": key[1], "ts": out})

    kept = events.withWatermark("ts", LATE).select("event_type", "user_id", "ts")
    return kept.groupBy("event_type", "user_id").applyInPandasWithState(step, "event_type string, user_id long, ts timestamp", "last long", "append", "EventTimeTimeout")


def upkeep(path: str) -> Callable[[DataFrame, int], None]:
    """foreachBatch sink of each batch's distinct (user, item); a repeated batch replaces its own part."""

    def add(batch: DataFrame, number: int) -> None:
        batch.select("user_id", "event_type").distinct().write.mode("overwrite").parquet(f"{path}/batch={number}")

    return add


def kept_supports(spark: SparkSession, path: str) -> DataFrame:
    """Exact supports over all batches so far: a user seen in several counts once."""
    pairs = spark.read.schema("user_id long, event_type string, batch int").parquet(path)
    return pairs.select("user_id", "event_type").distinct().groupBy("event_type").agg(F.count("*").alias("support"))


def keep_up(stream: DataFrame) -> DataFrame:
    """Run the upkeep to the end of what is there; the supports."""
    spark = stream.sparkSession
    out, state = new_path(spark, "upkeep"), new_path(spark, "stream-state")
    stream.writeStream.foreachBatch(upkeep(out)).option("checkpointLocation", state).trigger(availableNow=True).start().awaitTermination()
    return kept_supports(spark, out)
