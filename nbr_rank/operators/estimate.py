"""Scores from reserves and walk hits."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .graph import Graph


def edges_of(g: Graph, sources: DataFrame) -> DataFrame:
    """The answer's pairs: all edges of the sources."""
    return g.edges.join(sources.select("src").distinct(), "src", "left_semi").select("src", "dst")


def one_hop(state: DataFrame, hit: DataFrame, pairs: DataFrame) -> DataFrame:
    """src, dst, score for each pair: reserve plus hits, 0 where there is neither."""
    reserve = state.where("reserve > 0").select("src", F.col("node").alias("dst"), "reserve")
    return pairs.join(reserve, ["src", "dst"], "left").join(hit, ["src", "dst"], "left").select("src", "dst", (F.coalesce("reserve", F.lit(0.0)) + F.coalesce("hit", F.lit(0.0))).alias("score"))


def single_source(state: DataFrame, hit: DataFrame) -> DataFrame:
    """src, dst, score for every node with a positive score."""
    reserve = state.where("reserve > 0").select("src", F.col("node").alias("dst"), F.col("reserve").alias("score"))
    return reserve.unionByName(hit.select("src", "dst", F.col("hit").alias("score"))).groupBy("src", "dst").agg(F.sum("score").alias("score"))


def normalised(answer: DataFrame, landed: DataFrame) -> DataFrame:
    """Scores over the share of the mass that stops (src, landed): what restarts at the source would make of them."""
    return answer.join(landed, "src").select("src", "dst", F.when(F.col("landed") > 0, F.col("score") / F.col("landed")).otherwise(0.0).alias("score"))


def mirror(answer: DataFrame, g: Graph) -> DataFrame:
    """score(s, t) = score(t, s) * d(t) / d(s) on an undirected graph: answers for the other ends of solved sources."""
    d = g.nodes.select("id", "deg")
    x = answer.join(d.select(F.col("id").alias("src"), F.col("deg").alias("ds")), "src").join(d.select(F.col("id").alias("dst"), F.col("deg").alias("dt")), "dst")
    return x.select(F.col("dst").alias("src"), F.col("src").alias("dst"), (F.col("score") * F.col("ds") / F.col("dt")).alias("score"))
