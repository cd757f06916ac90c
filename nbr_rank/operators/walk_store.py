"""Walks kept per node and shared by sources: a source that needs y walks of a node reads the first y of them."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..config import RankConfig
from ..session import stored
from .graph import Graph
from .walks import simulate


def walk_count(residue: Column, budget: Column, cfg: RankConfig, src: Column, node: Column) -> Column:
    """Whole number of walks for a residue; at least one for any residue unless rounded down to none."""
    x = residue * budget
    if cfg.rounding == "ceil":
        return F.ceil(x - 1e-9).cast("long")
    if cfg.rounding == "floor":
        return F.floor(x + 1e-9).cast("long")
    part = F.shiftrightunsigned(F.xxhash64(F.lit(cfg.seed), src, node, F.lit("round")), 11).cast("double") / float(1 << 53)
    return (F.floor(x) + (part < x - F.floor(x)).cast("int")).cast("long")


def plan(state: DataFrame, cfg: RankConfig) -> DataFrame:
    """src, start, cnt, credit: walks that each source needs of each node, and what one hit is worth."""
    cnt = walk_count(F.col("residue"), F.col("w"), cfg, F.col("src"), F.col("node"))
    return state.where("residue > 0").select("src", F.col("node").alias("start"), cnt.alias("cnt"), "residue").where("cnt > 0").select("src", "start", "cnt", (F.col("residue") / F.col("cnt")).alias("credit"))


def most_needed(need: DataFrame) -> DataFrame:
    return need.groupBy("start").agg(F.max("cnt").alias("need"))


def eager_need(g: Graph, cfg: RankConfig) -> DataFrame:
    return g.nodes.select(F.col("id").alias("start"), F.greatest(F.ceil(F.col("deg") / cfg.alpha), F.lit(1)).cast("long").alias("need"))


class WalkStore:
    """Walk ends of each start, numbered from 0 without gaps. Growth appends; nothing is drawn twice."""

    def __init__(self, g: Graph, cfg: RankConfig):
        self.g, self.cfg = g, cfg
        self.ends: DataFrame | None = None
        self.have: DataFrame | None = None

    def extend(self, need: DataFrame) -> int:
        """Adds what need(start, need) lacks; returns the number of walks generated."""
        lack = need.select("start", F.lit(0).cast("long").alias("lo"), F.col("need").alias("hi"))
        if self.have is not None:
            lack = need.join(self.have, "start", "left").select("start", F.coalesce("have", F.lit(0)).cast("long").alias("lo"), F.col("need").alias("hi"))
        lack = stored(lack.where("hi > lo"), "lack")
        new = stored(simulate(lack, self.g, self.cfg), "store")
        self.ends = new if self.ends is None else self.ends.unionByName(new)
        have = lack.select("start", F.col("hi").alias("have"))
        self.have = have if self.have is None else stored(self.have.unionByName(have).groupBy("start").agg(F.max("have").alias("have")), "have")
        return new.count()

    def eager(self) -> int:
        """ceil(degree / alpha) walks for every node: the most that any source may need."""
        return self.extend(eager_need(self.g, self.cfg))

    def stats(self) -> DataFrame:
        """start, deg, have, bound: stored walks against ceil(degree / alpha) (one for a node without neighbours)."""
        return self.have.join(self.g.nodes.select(F.col("id").alias("start"), "deg"), "start").select("start", "deg", "have", F.greatest(F.ceil(F.col("deg") / self.cfg.alpha), F.lit(1)).cast("long").alias("bound"))


def read(need: DataFrame, ends: DataFrame) -> DataFrame:
    """The walks that each source reads: its own ones if ends has a column src, else a prefix of those of the start."""
    if "src" in ends.columns:
        return need.join(ends, ["src", "start"])
    return need.join(ends, "start").where(F.col("idx") < F.col("cnt"))


def landed(state: DataFrame, need: DataFrame, ends: DataFrame) -> DataFrame:
    """src, landed: the share of the source's mass that stops somewhere (under restart; 1 else)."""
    reserve = state.groupBy("src").agg(F.sum("reserve").alias("reserve"))
    walked = read(need, ends).where(F.col("stop").isNotNull()).groupBy("src").agg(F.sum("credit").alias("credit"))
    return reserve.join(walked, "src", "left").select("src", (F.col("reserve") + F.coalesce("credit", F.lit(0.0))).alias("landed"))


def hits(need: DataFrame, ends: DataFrame, wanted: DataFrame | None) -> DataFrame:
    """src, dst, hit: credit of the walks that stop at dst; only pairs of wanted(src, dst) if given, and then the semi join
    comes before the sum."""
    met = read(need, ends).where(F.col("stop").isNotNull()).select("src", F.col("stop").alias("dst"), "credit")
    if wanted is not None:
        met = met.join(wanted.select("src", "dst"), ["src", "dst"], "left_semi")
    return met.groupBy("src", "dst").agg(F.sum("credit").alias("hit"))
