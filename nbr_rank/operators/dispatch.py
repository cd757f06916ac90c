"""Which source runs when and where: heaviest first, balanced bins, bounded waves, and a queue simulator."""

from __future__ import annotations

import heapq
import random

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F


def snake_bins(sources: DataFrame, weight: Column, q: int) -> DataFrame:
    """src, weight, bin: ranks by falling weight run through the bins forth and back.

    Ranks come from a sort in ranges (position within a weight class plus the classes before it), not one window.
    """
    s = sources.select("src", weight.cast("double").alias("weight"))
    sizes = s.groupBy("weight").agg(F.count("*").alias("n"))
    before = sizes.withColumn("before", F.coalesce(F.sum("n").over(W.orderBy(F.desc("weight")).rowsBetween(W.unboundedPreceding, -1)), F.lit(0)))  # one row per distinct weight
    own = W.partitionBy("weight").orderBy("src")
    ranked = s.withColumn("k", F.row_number().over(own) - 1).join(before.select("weight", "before"), "weight").withColumn("rank", F.col("k") + F.col("before"))
    lap, pos = F.floor(F.col("rank") / q), F.col("rank") % q
    return ranked.select("src", "weight", F.when(lap % 2 == 0, pos).otherwise(q - 1 - pos).cast("int").alias("bin"))


def lpt_partitions(sources: DataFrame, weight: Column, q: int) -> DataFrame:
    """Sources in q balanced partitions, heaviest first in each."""
    return snake_bins(sources, weight, q).repartition(q, "bin").sortWithinPartitions("bin", F.desc("weight"), "src")


def waves(sources: DataFrame, weight: Column, per_wave: float) -> DataFrame:
    """src, weight, wave: by falling weight, a new wave whenever the running sum passes a multiple of per_wave."""
    s = sources.select("src", weight.cast("double").alias("weight"))
    sizes = s.groupBy("weight").agg(F.count("*").alias("n"))
    before = sizes.withColumn("before", F.coalesce(F.sum(F.col("n") * F.col("weight")).over(W.orderBy(F.desc("weight")).rowsBetween(W.unboundedPreceding, -1)), F.lit(0.0)))
    own = W.partitionBy("weight").orderBy("src").rowsBetween(W.unboundedPreceding, W.currentRow)
    x = s.withColumn("here", F.sum("weight").over(own)).join(before.select("weight", "before"), "weight")
    return x.select("src", "weight", F.floor((F.col("before") + F.col("here") - F.col("weight")) / per_wave).cast("int").alias("wave"))


def simulate_queue(durations: list[float], q: int, order: str = "lpt", seed: int = 0) -> list[tuple[float, float]]:
    """(finish time, duration of the last task) of q workers that take tasks from one queue."""
    jobs = sorted(durations, reverse=True) if order == "lpt" else list(durations)
    if order == "random":
        random.Random(seed).shuffle(jobs)
    heap = [(0.0, i, 0.0) for i in range(q)]
    for d in jobs:
        t, i, _ = heapq.heappop(heap)
        heapq.heappush(heap, (t + d, i, d))
    return [(t, last) for t, _, last in sorted(heap, key=lambda x: x[1])]


def imbalance(schedule: list[tuple[float, float]]) -> tuple[float, float]:
    """(gap between the last and the first worker to finish, longest last task): the gap is never larger."""
    times = [t for t, _ in schedule]
    return max(times) - min(times), max(last for _, last in schedule)
