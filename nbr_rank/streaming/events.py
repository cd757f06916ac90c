"""Streams around the ranking: windowed funnels, sessions, duplicates, interval joins, a stateful funnel, graph growth.

Every query runs on what is there (availableNow) into a Parquet sink in the shared folder and returns its rows.
"""

from __future__ import annotations

import uuid
from collections.abc import Callable, Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from ..operators.ab import WINDOW_DAYS, log_of
from ..session import shared_dir


def source(spark: SparkSession, sf_dir: str, files_per_trigger: int = 1) -> DataFrame:
    """events as a file stream; the schema is that of the table at hand."""
    schema = spark.read.parquet(f"{sf_dir}/events.parquet").schema
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", files_per_trigger).option("pathGlobFilter", "events.parquet").parquet(sf_dir).withColumn("ts", F.col("ts").cast("timestamp"))


def run(stream: DataFrame, mode: str = "append") -> DataFrame:
    """All rows of a streaming query that processes what is available and ends."""
    spark = stream.sparkSession
    base = f"{shared_dir(spark).rstrip('/')}/stream_{uuid.uuid4().hex}"
    if mode == "append":
        q = stream.writeStream.format("parquet").option("path", f"{base}/out").option("checkpointLocation", f"{base}/log").outputMode("append").trigger(availableNow=True).start()
        q.awaitTermination()
        return spark.read.schema(stream.schema).parquet(f"{base}/out")

    def put(batch: DataFrame, epoch: int) -> None:
        batch.write.mode("overwrite").parquet(f"{base}/out/epoch={epoch}")  # a repeated epoch replaces itself

    q = stream.writeStream.foreachBatch(put).option("checkpointLocation", f"{base}/log").outputMode(mode).trigger(availableNow=True).start()
    q.awaitTermination()
    got = spark.read.parquet(f"{base}/out")
    if mode == "complete":
        last = got.agg(F.max("epoch")).first()[0]
        got = got.where(F.col("epoch") == last)
    return got.drop("epoch")


def tumbling(log: DataFrame, width: str = "1 day", slide: str | None = None) -> DataFrame:
    w = F.window("ts", width, slide) if slide else F.window("ts", width)
    return log.withWatermark("ts", "1 day").groupBy(w.alias("w"), "arm", "step").agg(F.count("*").alias("n")).select(F.col("w.start").alias("start"), "arm", "step", "n")


def sessions(log: DataFrame, gap: str = "1 day") -> DataFrame:
    return log.withWatermark("ts", "1 day").groupBy(F.session_window("ts", gap).alias("w"), "user_id").agg(F.count("*").alias("n")).select("user_id", F.col("w.start").alias("start"), F.col("w.end").alias("end"), "n")


def distinct_events(stream: DataFrame) -> DataFrame:
    return stream.withWatermark("ts", "1 day").dropDuplicatesWithinWatermark(["event_id"])


def interval_join(log: DataFrame, days: int = 1) -> DataFrame:
    """Views of a user with the clicks in the days after them."""
    v = log.where("step = 'view'").select(F.col("user_id").alias("viewer"), F.col("ts").alias("seen")).withWatermark("seen", "2 days")
    c = log.where("step = 'click'").select(F.col("user_id").alias("clicker"), F.col("ts").alias("clicked")).withWatermark("clicked", "2 days")
    on = (F.col("viewer") == F.col("clicker")) & (F.col("clicked") >= F.col("seen")) & (F.col("clicked") <= F.col("seen") + F.expr(f"INTERVAL {days} DAYS"))
    return v.join(c, on).select(F.col("viewer").alias("user_id"), "seen", "clicked")


def stateful_funnel(log: DataFrame, days: int = WINDOW_DAYS) -> DataFrame:
    """One row per user when the chain view, click, return is complete; users that don't finish in time are dropped."""

    def step(key: tuple, frames: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        if state.hasTimedOut:
            state.remove()
            return
        seen, clicked, done = state.get if state.exists else (None, None, False)
        for row in pd.concat(list(frames)).sort_values("ts").itertuples():
            t = int(row.ts.value // 1000)
            if done:
                break
            if row.step == "view" and (seen is None or t - seen > days * 86_400_000_000):
                seen, clicked = t, None
            elif row.step == "click" and seen is not None and clicked is None and t - seen <= days * 86_400_000_000:
                clicked = t
            elif row.step == "return" and clicked is not None and t - seen <= days * 86_400_000_000:
                done = True
                yield pd.DataFrame({"user_id": [key[0]], "seen": [pd.Timestamp(seen * 1000)], "returned": [row.ts]})
        state.update((seen, clicked, done))
        if seen is not None:
            state.setTimeoutTimestamp(max(seen // 1000 + days * 86_400_000, state.getCurrentWatermarkMs() + 1))

    return (
        log.withWatermark("ts", "1 day").groupBy("user_id").applyInPandasWithState(step, "user_id long, seen timestamp, returned timestamp", "seen long, clicked long, done boolean", "append", GroupStateTimeout.EventTimeTimeout)
    )


def grow_graph(edges_stream: DataFrame, known: Callable[[], DataFrame], apply: Callable[[DataFrame, DataFrame], None]) -> None:
    """Merges a stream of edges: apply(new edges, affected sources) per batch. Affected are the ends of new edges and
    the sources next to them; walks that start at or pass one of the changed nodes are to be drawn again."""

    def put(batch: DataFrame, epoch: int) -> None:
        old = known()
        new = batch.select("src", "dst").where("src <> dst").distinct().join(old, ["src", "dst"], "left_anti")
        changed = new.select(F.col("src").alias("id")).distinct()
        near = old.join(changed.withColumnRenamed("id", "dst"), "dst", "left_semi").select(F.col("src").alias("id"))
        apply(new, changed.unionByName(near).distinct())

    spark = edges_stream.sparkSession
    q = edges_stream.writeStream.foreachBatch(put).option("checkpointLocation", f"{shared_dir(spark).rstrip('/')}/grow_{uuid.uuid4().hex}").trigger(availableNow=True).start()
    q.awaitTermination()


def log_stream(spark: SparkSession, sf_dir: str) -> DataFrame:
    return log_of(source(spark, sf_dir))
