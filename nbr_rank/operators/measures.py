"""Cost and accuracy measures."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from ..config import RankConfig


def mean_cost(cost: DataFrame, cfg: RankConfig) -> DataFrame:
    """Mean push cost, walk cost, their sum and the weighted total c_p * push + c_r * (residue sum * budget)."""
    return cost.agg(
        F.count("*").alias("n_sources"),
        F.avg("push_cost").alias("push_cost"),
        F.avg("walk_cost").alias("walk_cost"),
        F.avg(F.col("push_cost") + F.col("walk_cost")).alias("total"),
        F.avg(F.col("push_cost") * cfg.c_p + F.col("walk_mass") * cfg.c_r).alias("weighted"),
    )


def least_ratio(cfg: RankConfig, printed: bool = False) -> float:
    """How much cheaper another rule can be at best: corrected for general unit costs, or as printed."""
    return min(1.0, cfg.alpha * cfg.c_p if printed else cfg.alpha * cfg.c_p / cfg.c_r, cfg.c_r / cfg.c_p)


def ndcg(answer: DataFrame, truth: DataFrame, k: int | None = None) -> DataFrame:
    """src, ndcg: order by score (ties: lower id) against the order by true value, gains the true values."""
    x = truth.select("src", "dst", "pi").join(answer.select("src", "dst", "score"), ["src", "dst"], "left")
    own = W.partitionBy("src").orderBy(F.desc(F.coalesce("score", F.lit(0.0))), "dst")
    best = W.partitionBy("src").orderBy(F.desc("pi"), "dst")
    x = x.withColumn("r", F.row_number().over(own)).withColumn("b", F.row_number().over(best))
    if k is not None:
        x = x.where((F.col("r") <= k) | (F.col("b") <= k))
    part = lambda r: F.when(F.lit(True) if k is None else F.col(r) <= k, F.col("pi") / F.log2(F.col(r) + 1)).otherwise(0.0)
    return x.groupBy("src").agg((F.sum(part("r")) / F.sum(part("b"))).alias("ndcg"))


def relative_error(answer: DataFrame, truth: DataFrame, delta: float, eps: float) -> DataFrame:
    """Largest and mean relative error over pairs with pi >= delta, and the share outside eps."""
    x = truth.where(F.col("pi") >= delta).join(answer, ["src", "dst"], "left").select((F.abs(F.coalesce("score", F.lit(0.0)) - F.col("pi")) / F.col("pi")).alias("e"))
    return x.agg(F.count("*").alias("n_pairs"), F.max("e").alias("max_error"), F.avg("e").alias("mean_error"), F.avg((F.col("e") > eps).cast("double")).alias("share_outside"))


def abs_error(answer: DataFrame, truth: DataFrame) -> DataFrame:
    x = truth.join(answer, ["src", "dst"], "full").select(F.abs(F.coalesce("score", F.lit(0.0)) - F.coalesce("pi", F.lit(0.0))).alias("e"))
    return x.agg(F.max("e").alias("max_abs_error"))
