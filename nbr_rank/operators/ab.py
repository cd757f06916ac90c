"""Measures of an A/B test of arms over a log (arm, user_id, step, ts) with steps view, click, return."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .importance import ARMS

WINDOW_DAYS = 18


def log_of(events: DataFrame) -> DataFrame:
    """The events table as a log: arm by user id, signup as the return."""
    arm = F.element_at(F.array(*[F.lit(a) for a in ARMS]), (F.pmod("user_id", F.lit(len(ARMS))) + 1).cast("int"))
    step = F.when(F.col("event_type") == "signup", "return").otherwise(F.col("event_type"))
    return events.where(F.col("event_type").isin("view", "click", "signup")).select(arm.alias("arm"), "user_id", step.alias("step"), "ts")


def rates(log: DataFrame) -> DataFrame:
    """arm, viewers, clickers, returners, click_rate, through_rate: users by step, each counted once."""
    u = log.groupBy("arm", "user_id").agg(*[F.max((F.col("step") == s).cast("int")).alias(s) for s in ("view", "click", "return")])
    v, c, r = F.col("view"), F.col("view") * F.col("click"), F.col("view") * F.col("click") * F.col("return")
    x = u.groupBy("arm").agg(F.sum(v).alias("viewers"), F.sum(c).alias("clickers"), F.sum(r).alias("returners"))
    return x.select("arm", "viewers", "clickers", "returners", F.try_divide("clickers", "viewers").alias("click_rate"), F.try_divide("returners", "clickers").alias("through_rate"))


def funnel(log: DataFrame, days: int = WINDOW_DAYS) -> DataFrame:
    """arm, viewers, clickers, returners: first click within the window after the first view, return after that click."""
    first = log.groupBy("arm", "user_id").agg(F.min(F.when(F.col("step") == "view", F.col("ts"))).alias("seen")).where("seen is not null")
    span = F.expr(f"INTERVAL {days} DAYS")
    x = log.join(first, ["arm", "user_id"]).where((F.col("ts") >= F.col("seen")) & (F.col("ts") <= F.col("seen") + span))
    x = x.groupBy("arm", "user_id", "seen").agg(F.min(F.when(F.col("step") == "click", F.col("ts"))).alias("clicked"), F.max(F.when(F.col("step") == "return", F.col("ts"))).alias("returned"))
    back = F.col("clicked").isNotNull() & (F.col("returned") >= F.col("clicked"))
    return x.groupBy("arm").agg(F.count("*").alias("viewers"), F.count("clicked").alias("clickers"), F.count(F.when(back, 1)).alias("returners"))


def extra_returns(table: DataFrame, base: str, users: int) -> DataFrame:
    """arm, extra: users times the difference of click * through rate to the base arm."""
    b = table.where(F.col("arm") == base).select((F.col("click_rate") * F.col("through_rate")).alias("b"))
    return table.crossJoin(F.broadcast(b)).select("arm", (F.lit(users) * (F.col("click_rate") * F.col("through_rate") - F.col("b"))).alias("extra"))  # one row on the right


def extra_returns_of(users: float, c1: float, t1: float, c2: float, t2: float) -> float:
    return users * (c1 * t1 - c2 * t2)


def coverage(edges: DataFrame, interactions: DataFrame) -> DataFrame:
    """Share of edges with any interaction of the pair."""
    pairs = interactions.select(F.col("a").alias("src"), F.col("b").alias("dst")).distinct().withColumn("met", F.lit(1))
    x = edges.join(pairs, ["src", "dst"], "left")
    return x.agg(F.count("*").alias("n_edges"), F.count("met").alias("n_met"))


def sender_overlap(one: DataFrame, other: DataFrame) -> DataFrame:
    """Common (src, sender) pairs of two arms, and the count of each."""
    a, b = one.select("src", "sender").withColumn("x", F.lit(1)), other.select("src", "sender").withColumn("y", F.lit(1))
    return a.join(b, ["src", "sender"], "full").agg(F.count("x").alias("n_one"), F.count("y").alias("n_other"), F.count(F.when(F.col("x").isNotNull() & F.col("y").isNotNull(), 1)).alias("n_common"))


def interaction_lift(one: DataFrame, other: DataFrame, monthly: DataFrame) -> DataFrame:
    """Mean monthly interactions of the senders of either arm, and their ratio less one."""
    m = monthly.groupBy(F.col("a").alias("src"), F.col("b").alias("sender")).agg(F.avg("n").alias("n"))
    mean = lambda d, c: d.join(m, ["src", "sender"], "left").agg(F.avg(F.coalesce("n", F.lit(0.0))).alias(c))
    x = mean(one, "mean_one").crossJoin(mean(other, "mean_other"))  # one row each
    return x.select("mean_one", "mean_other", (F.col("mean_one") / F.col("mean_other") - 1).alias("lift"))
