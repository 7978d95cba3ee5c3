"""Streams of events: windowed profiles, runs in arrival order, joins, deduplication."""
from __future__ import annotations

from collections.abc import Callable, Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from runwise.session import fresh_path, ship_code

SCHEMA = "event_id long, ts timestamp_ntz, user_id long, event_type string, value double, props string"


def split_events(events: DataFrame, files: int = 4) -> str:
    """Write events as ``files`` files of ascending ts, one after the other, so that they arrive in that order."""
    path = fresh_path(events.sparkSession, "event-files")
    t = F.unix_seconds(F.col("ts").cast("timestamp"))
    cuts = events.agg(F.percentile_approx(t, [i / files for i in range(1, files)], 10000).alias("q")).first().q or []
    edges = [None, *sorted(set(cuts)), None]
    for lo, hi in zip(edges, edges[1:], strict=False):
        part = events
        if lo is not None:
            part = part.where(t >= lo)
        if hi is not None:
            part = part.where(t < hi)
        part.coalesce(1).sortWithinPartitions("ts").write.mode("append").parquet(path)
    return path


def stream(spark: SparkSession, path: str, watermark: str | None = "1 hour") -> DataFrame:
    """The files as a stream, one per micro-batch; ts becomes a UTC timestamp for watermarks."""
    df = spark.readStream.schema(SCHEMA).option("maxFilesPerTrigger", 1).parquet(path)
    df = df.withColumn("ts", F.col("ts").cast("timestamp"))
    return df.withWatermark("ts", watermark) if watermark else df


def finish(df: DataFrame, mode: str = "append", sink: Callable[[DataFrame, int], None] | None = None) -> DataFrame:
    """Run a stream over all that is there; the result as a table (complete mode: its last state)."""
    spark = df.sparkSession
    out, schema = fresh_path(spark, "stream-out"), df.schema

    def write(batch: DataFrame, number: int) -> None:
        (sink or (lambda b, i: b.write.mode("overwrite" if mode == "complete" else "append").parquet(out)))(batch, number)

    q = df.writeStream.outputMode(mode).foreachBatch(write).option("checkpointLocation", fresh_path(spark, "stream-state")).trigger(availableNow=True).start()
    q.awaitTermination()
    return spark.read.schema(schema).parquet(out) if sink is None else spark.range(0).select()


def window_profile(events: DataFrame, size: str = "1 day", slide: str | None = None) -> DataFrame:
    """(w_start, event_type, cnt): value frequencies per window; works on streams and tables."""
    w = F.window("ts", size, slide) if slide else F.window("ts", size)
    return events.groupBy(w.alias("w"), "event_type").agg(F.count(F.lit(1)).alias("cnt")).select(F.col("w.start").alias("w_start"), "event_type", "cnt")


def window_runs(profile: DataFrame) -> DataFrame:
    """(w_start, n, c, sum_p2, sorted_runs, random_runs): size of the column's index in each window.

    sorted_runs if the window were sorted by the column (chunks = C), random_runs if its rows came in random order
    (each row starts a chunk with chance 1 - sum p^2).
    """
    t = profile.groupBy("w_start").agg(F.sum("cnt").alias("n"), F.count(F.lit(1)).alias("c"), F.sum(F.col("cnt") * F.col("cnt")).alias("sq"))
    p2 = F.col("sq") / (F.col("n") * F.col("n"))
    return t.select("w_start", "n", "c", p2.alias("sum_p2"), (3 * F.col("c") - 2).alias("sorted_runs"), (2 * (1 + (F.col("n") - 1) * (1 - p2)) + F.col("c") - 2).alias("random_runs"))


def session_counts(events: DataFrame, gap: str = "6 hours") -> DataFrame:
    return events.groupBy(F.session_window("ts", gap).alias("s"), "user_id").agg(F.count(F.lit(1)).alias("cnt")).select(F.col("s.start").alias("s_start"), "user_id", "cnt")


def arrival_runs(events: DataFrame, cols: list[str], order: str = "ts") -> DataFrame:
    """(column, n, chunks, c, runs) updates: chunks and runs in arrival order, by column.

    The state of a column is its last value, its counters and the set of its values, so it suits columns of few values.
    """
    flat = events.select(F.col(order).alias("at"), F.explode(F.array(*[F.struct(F.lit(c).alias("column"), F.col(c).cast("string").alias("value")) for c in cols])).alias("x"))
    flat = flat.select("at", "x.column", "x.value")

    def update(key: tuple, frames: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        last, n, chunks, seen = state.get if state.exists else (None, 0, 0, [])
        seen = set(seen)
        rows = pd.concat(list(frames)).sort_values("at", kind="stable")
        for v in rows["value"]:
            chunks += n == 0 or v != last
            last, n = v, n + 1
            seen.add(v)
        state.update((last, n, int(chunks), sorted(seen)))
        yield pd.DataFrame({"column": [key[0]], "n": [n], "chunks": [int(chunks)], "c": [len(seen)], "runs": [2 * int(chunks) + len(seen) - 2]})

    ship_code(events.sparkSession)
    return flat.groupBy("column").applyInPandasWithState(
        update, "column string, n long, chunks long, c long, runs long", "last string, n long, chunks long, seen array<string>", "update", GroupStateTimeout.NoTimeout)


def deduplicated(events: DataFrame, key: str = "event_id") -> DataFrame:
    return events.dropDuplicatesWithinWatermark([key]) if events.isStreaming else events.dropDuplicates([key])


def with_dictionary(events: DataFrame, codes: DataFrame) -> DataFrame:
    """Stream-static join: event types become codes (a dictionary of few values, broadcast)."""
    d = codes.select(F.col("value").alias("event_type"), "code")
    return events.join(F.broadcast(d), "event_type", "left")


def pairs_within(left: DataFrame, right: DataFrame, seconds: int = 3600) -> DataFrame:
    """Stream-stream join: a user's events of two streams at most so many seconds apart, right after left."""
    a = left.select(F.col("user_id"), F.col("event_id").alias("a_id"), F.col("ts").alias("a_ts"))
    b = right.select(F.col("user_id").alias("b_user"), F.col("event_id").alias("b_id"), F.col("ts").alias("b_ts"))
    on = (F.col("user_id") == F.col("b_user")) & (F.col("b_ts") > F.col("a_ts")) & (F.col("b_ts") <= F.col("a_ts") + F.expr(f"INTERVAL {seconds} SECONDS"))
    return a.join(b, on).select("user_id", "a_id", "b_id")


def merge_profiles(total: DataFrame | None, batch: DataFrame) -> DataFrame:
    """Add one micro-batch's (column, value, cnt) to the running ones; frequencies are mergeable."""
    both = batch if total is None else total.unionByName(batch)
    return both.groupBy("column", "value").agg(F.sum("cnt").alias("cnt"))
