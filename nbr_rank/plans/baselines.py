"""The methods compared with: exact power iteration, Monte-Carlo, pushing alone, global push-then-walk, pair methods."""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..config import RankConfig
from ..functions import bounds
from ..operators import estimate, push
from ..operators import walk_store as store
from ..operators.graph import Graph
from ..operators.walks import simulate
from ..session import stored
from . import kernel
from .methods import RankResult, choose, generic_one_hop


def power_iteration(g: Graph, sources: DataFrame, cfg: RankConfig, tol: float = 1e-9, restrict: bool = True, plan: str | None = None) -> DataFrame:
    """src, dst, pi with absolute error tol; restrict: only out-neighbours."""
    g.check(cfg)
    if choose(g, plan) == "kernel":
        full = kernel.truth(sources, g, cfg, tol)
    else:
        rounds = math.ceil(math.log(tol) / math.log(1 - cfg.alpha))
        state = push.run(push.start(sources, g, F.lit(1.0)), g, push.fixed_rounds(rounds), cfg)[0]
        full = state.where("reserve > 0").select("src", F.col("node").alias("dst"), F.col("reserve").alias("score"))
        if cfg.dangling == "restart":
            full = estimate.normalised(full, state.groupBy("src").agg(F.sum("reserve").alias("landed")))
        full = full.withColumnRenamed("score", "pi")
    return full.join(estimate.edges_of(g, sources), ["src", "dst"], "left_semi") if restrict else full


def monte_carlo(g: Graph, sources: DataFrame, cfg: RankConfig, tight: bool = False, **how) -> RankResult:
    """Walks from the source alone; tight: as many as the neighbour floor asks for."""
    cfg = cfg.filled(g.n)
    budget = bounds.walk_budget(F.col("deg"), cfg) if tight else F.lit(bounds.walk_budget_loose(cfg))
    return generic_one_hop(g, sources, cfg, push.never(), budget=budget, **how)


def forward_push_only(g: Graph, sources: DataFrame, r_max: float, cfg: RankConfig) -> DataFrame:
    """Reserves as scores, without any guarantee."""
    state = push.forward_push(g, sources, r_max, cfg)
    none = state.limit(0).select("src", F.col("node").alias("dst"), F.lit(0.0).alias("hit"))
    answer = estimate.one_hop(state, none, estimate.edges_of(g, sources))
    return estimate.normalised(answer, state.groupBy("src").agg(F.sum(F.col("reserve") + F.col("residue")).alias("landed"))) if cfg.dangling == "restart" else answer


def global_push_walk(g: Graph, sources: DataFrame, cfg: RankConfig, tight: bool = False, **how) -> RankResult:
    """Push with one threshold for all sources (tight: per degree, from the floor), then walk."""
    cfg = cfg.filled(g.n)
    if tight:
        r_max, budget = bounds.global_threshold_tight(F.col("src_deg"), cfg, g.m), bounds.walk_budget(F.col("deg"), cfg)
        slope = bounds.global_threshold_tight(F.col("deg"), cfg, g.m)
    else:
        r = bounds.global_threshold(cfg, g.m)
        r_max, slope, budget = r, F.lit(r), F.lit(bounds.walk_budget_loose(cfg))
    return generic_one_hop(g, sources, cfg, push.global_rule(r_max), budget=budget, slope=slope, **how)


def index_need(g: Graph, cfg: RankConfig) -> DataFrame:
    """start, need of the walk index of the global method: at most ceil(degree * threshold * budget) walks per node."""
    cfg = cfg.filled(g.n)
    per = bounds.global_threshold(cfg, g.m) * bounds.walk_budget_loose(cfg)
    return g.nodes.select(F.col("id").alias("start"), F.greatest(F.ceil(F.col("deg") * per), F.lit(1)).cast("long").alias("need"))


def indexed_push_walk(g: Graph, cfg: RankConfig) -> store.WalkStore:
    """The walk index of the global method, drawn ahead."""
    index = store.WalkStore(g, cfg.filled(g.n))
    index.extend(index_need(g, cfg))
    return index


def global_push_walk_indexed(g: Graph, sources: DataFrame, cfg: RankConfig, index: store.WalkStore | None = None) -> RankResult:
    return global_push_walk(g, sources, cfg, walk_store=index, ahead=index_need(g, cfg))


def _with_thresholds(g: Graph, pairs: DataFrame, cfg: RankConfig, tight: bool) -> DataFrame:
    """src, target, r_max, least, walks. Tight thresholds are rounded down to powers of two, so that targets group."""
    p = pairs.select("src", "target").distinct().join(g.nodes.select(F.col("id").alias("src"), "deg"), "src")
    if tight:
        r: Column = bounds.pair_threshold_tight(F.col("deg"), cfg, g.n, g.m)
        p = p.withColumn("r_max", F.pow(F.lit(2.0), F.floor(F.log2(r)))).withColumn("least", bounds.neighbor_floor(F.col("deg"), cfg.alpha))
    else:
        p = p.withColumn("r_max", F.lit(bounds.pair_threshold(cfg, g.n, g.m))).withColumn("least", F.lit(cfg.delta))
    return p.withColumn("walks", F.greatest(bounds.pair_walks(F.col("r_max"), F.col("least"), cfg), F.lit(1)).cast("long"))


def bidirectional(g: Graph, pairs: DataFrame, cfg: RankConfig, tight: bool = False, index: "HubIndex | None" = None, plan: str | None = None) -> DataFrame:
    """src, dst, score of pairs(src, target): reverse reserve at the source plus the mean reverse residue at walk ends."""
    g.check(cfg)
    cfg = cfg.filled(g.n)
    p = stored(_with_thresholds(g, pairs, cfg, tight), "pairs")
    if index is None and (plan or ("kernel" if g.packed else "relational")) == "kernel":
        found = kernel.pair_scores(p, g, cfg)
        if found is not None:
            return found
    targets = p.select("target", "r_max").distinct()
    tables = index.tables(g, targets, cfg) if index else push.reverse_push(g, targets, cfg)
    need = p.groupBy("src").agg(F.max("walks").alias("need")).withColumnRenamed("src", "start")
    ends = index.walks(g, need, cfg) if index else simulate(need.select("start", F.lit(0).cast("long").alias("lo"), F.col("need").alias("hi")), g, cfg)
    ends = stored(ends.select("start", "idx", "stop"), "pair_ends")
    at_source = p.join(tables.select("target", "r_max", F.col("node").alias("src"), "reserve"), ["target", "r_max", "src"], "left").select("src", "target", "r_max", "walks", F.coalesce("reserve", F.lit(0.0)).alias("base"))
    left = tables.where("residue > 0").select("target", "r_max", F.col("node").alias("stop"), "residue")
    walked = p.join(ends.withColumnRenamed("start", "src"), "src").where("idx < walks")
    met = walked.join(left, ["target", "r_max", "stop"]).groupBy("src", "target").agg(F.sum("residue").alias("sum"))
    found = at_source.join(met, ["src", "target"], "left").select("src", "target", (F.col("base") + F.coalesce("sum", F.lit(0.0)) / F.col("walks")).alias("score"))
    if cfg.dangling == "restart":  # over the share of the pair's walks that stop
        share = walked.groupBy("src", "target").agg((F.count("stop") / F.count("*")).alias("landed"))
        found = found.join(share, ["src", "target"]).withColumn("score", F.when(F.col("landed") > 0, F.col("score") / F.col("landed")).otherwise(0.0))
    return found.select("src", F.col("target").alias("dst"), "score")


class HubIndex:
    """Reverse tables of the h most-pointed-at targets and walks of the h largest starts, kept; the rest on demand."""

    def __init__(self, g: Graph, h: int, cfg: RankConfig, tight: bool = False):
        cfg = cfg.filled(g.n)
        top_in = g.nodes.orderBy(F.desc("in_deg"), "id").limit(h).select(F.col("id").alias("target"))
        top_out = g.nodes.where("deg > 0").orderBy(F.desc("deg"), "id").limit(h).select(F.col("id").alias("src"))
        pairs = g.edges.select("src", F.col("dst").alias("target"))
        classes = stored(_with_thresholds(g, pairs.join(top_in, "target", "left_semi"), cfg, tight), "hub_pairs")
        self.table = push.reverse_push(g, classes.select("target", "r_max").distinct(), cfg)
        most = _with_thresholds(g, pairs.join(top_out, "src", "left_semi"), cfg, tight).groupBy(F.col("src").alias("start")).agg(F.max("walks").alias("need"))
        self.store = store.WalkStore(g, cfg)
        self.store.extend(stored(most, "hub_need"))

    def tables(self, g: Graph, targets: DataFrame, cfg: RankConfig) -> DataFrame:
        known = self.table.join(targets, ["target", "r_max"], "left_semi")
        rest = targets.join(self.table.select("target", "r_max").distinct(), ["target", "r_max"], "left_anti")
        return known.unionByName(push.reverse_push(g, rest, cfg))

    def walks(self, g: Graph, need: DataFrame, cfg: RankConfig) -> DataFrame:
        self.store.extend(need)
        return self.store.ends


def as_one_hop(g: Graph, sources: DataFrame, cfg: RankConfig, method: str, **how) -> DataFrame:
    """Any method as a batch one-hop answer: single-source methods per source, pair methods per edge of a source."""
    if method in ("pair", "pair_tight"):
        return bidirectional(g, estimate.edges_of(g, sources).withColumnRenamed("dst", "target"), cfg, method == "pair_tight", **how)
    if method in ("hub", "hub_tight"):
        index = HubIndex(g, how.pop("h", 16), cfg, method == "hub_tight")
        return bidirectional(g, estimate.edges_of(g, sources).withColumnRenamed("dst", "target"), cfg, method == "hub_tight", index)
    run = {
        "monte_carlo": lambda: monte_carlo(g, sources, cfg, **how),
        "monte_carlo_tight": lambda: monte_carlo(g, sources, cfg, True, **how),
        "push_walk": lambda: global_push_walk(g, sources, cfg, **how),
        "push_walk_tight": lambda: global_push_walk(g, sources, cfg, True, **how),
        "push_walk_indexed": lambda: global_push_walk_indexed(g, sources, cfg, **how),
    }
    return run[method]().answer
