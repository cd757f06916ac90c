"""Vertex covers of undirected graphs."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..config import RankConfig
from ..functions import bounds
from ..session import stored
from .graph import Graph


def priority(seed: int):
    """Hash of an undirected edge (a < b), the same in every engine."""
    return F.md5(F.concat_ws("|", F.lit(str(seed)), F.col("a").cast("string"), F.col("b").cast("string")))


def matching_cover(edges: DataFrame, seed: int = 7) -> DataFrame:
    """id: both ends of a maximal matching, at most twice the least cover.

    Each round takes the edges that have the least hash at both of their ends, then drops what touches them.
    """
    left = stored(edges.where("src < dst").select(F.col("src").alias("a"), F.col("dst").alias("b")).distinct().withColumn("h", priority(seed)), "match")
    taken = None
    while True:
        ends = left.select(F.explode(F.array("a", "b")).alias("id"), "h").groupBy("id").agg(F.min("h").alias("least"))
        best = left.join(ends.select(F.col("id").alias("a"), F.col("least").alias("h")), ["a", "h"], "left_semi").join(ends.select(F.col("id").alias("b"), F.col("least").alias("h")), ["b", "h"], "left_semi")
        ids = stored(best.select(F.explode(F.array("a", "b")).alias("id")), "cover")
        taken = ids if taken is None else taken.unionByName(ids)
        left = stored(left.join(ids.withColumnRenamed("id", "a"), "a", "left_anti").join(ids.withColumnRenamed("id", "b"), "b", "left_anti").select("a", "b", "h"), "match")
        if not left.limit(1).count():
            return taken.distinct()


def side_cover(g: Graph, at_least: int) -> DataFrame:
    """The smaller side of a bipartite graph whose sides are ids below and from at_least."""
    low = g.nodes.where(F.col("id") < at_least)
    side = low if 2 * low.count() <= g.n else g.nodes.where(F.col("id") >= at_least)
    return side.select("id")


def uncovered(edges: DataFrame, cover: DataFrame) -> DataFrame:
    """Edges with neither end in the cover; none if it is a cover."""
    return edges.join(cover.withColumnRenamed("id", "src"), "src", "left_anti").join(cover.withColumnRenamed("id", "dst"), "dst", "left_anti")


def split_mirrorable(g: Graph, sources: DataFrame, cfg: RankConfig, delta: float) -> DataFrame:
    """src, mirrorable: whether every neighbour's floor reaches delta."""
    d = g.nodes.select(F.col("id").alias("dst"), (bounds.neighbor_floor(F.col("deg"), cfg.alpha) >= delta).alias("ok"))
    return g.edges.join(sources, "src", "left_semi").join(d, "dst").groupBy("src").agg(F.bool_and("ok").alias("mirrorable"))


def stats(g: Graph, cover: DataFrame) -> DataFrame:
    """Share of the nodes in the cover, and of the degree sum: the work that is left."""
    c = cover.select("id").distinct().withColumn("inside", F.lit(1))
    x = g.nodes.join(c, "id", "left")
    return x.agg(
        F.count("inside").alias("cover_size"),
        F.count("*").alias("n"),
        F.round(F.count("inside") / F.count("*"), 6).alias("node_share"),
        F.round(F.sum(F.col("deg") * F.coalesce("inside", F.lit(0))) / F.sum("deg"), 6).alias("degree_share"),
    )
