"""Floors, walk budgets, thresholds and predicted costs as column expressions. Big-O constants count as 1."""

from __future__ import annotations

import math

from pyspark.sql import Column
from pyspark.sql import functions as F

from ..config import RankConfig


def neighbor_floor(deg: Column, alpha: float) -> Column:
    """Least score of an out-neighbour: one move to it, then a stop. A node without neighbours counts as degree 1."""
    return F.lit(alpha * (1 - alpha)) / F.greatest(deg, F.lit(1))


def _least(deg: Column, cfg: RankConfig) -> Column:
    floor = neighbor_floor(deg, cfg.alpha)
    return F.greatest(floor, F.lit(cfg.delta)) if cfg.use_delta else floor


def walk_budget(deg: Column, cfg: RankConfig) -> Column:
    """Walks that a source of this degree needs if nothing is pushed."""
    return F.lit(cfg.a * cfg.lf) / (F.lit(cfg.eps**2) * _least(deg, cfg))


def walk_budget_loose(cfg: RankConfig) -> float:
    return cfg.a * cfg.lf / (cfg.eps**2 * cfg.delta)


def global_threshold(cfg: RankConfig, m: int) -> float:
    """Residue threshold of the push-then-walk baseline, one for all sources."""
    return cfg.eps / math.sqrt(max(m, 1)) * math.sqrt(cfg.delta / (cfg.a * cfg.lf))


def global_threshold_tight(deg: Column, cfg: RankConfig, m: int) -> Column:
    return F.lit(cfg.eps / math.sqrt(max(m, 1))) * F.sqrt(neighbor_floor(deg, cfg.alpha) / F.lit(cfg.a * cfg.lf))


def pair_threshold(cfg: RankConfig, n: int, m: int) -> float:
    """Reverse residue threshold of the pair baseline."""
    return cfg.eps * math.sqrt(m * cfg.delta / (n * math.log(1 / cfg.p_f)))


def pair_threshold_tight(deg: Column, cfg: RankConfig, n: int, m: int) -> Column:
    return F.lit(cfg.eps) * F.sqrt(F.lit(m * cfg.alpha * (1 - cfg.alpha)) / (deg * F.lit(n * math.log(1 / cfg.p_f))))


def pair_walks(r_max: Column, least: Column, cfg: RankConfig) -> Column:
    return F.ceil(F.lit(3 * cfg.lf) * r_max / (F.lit(cfg.eps**2) * least) - 1e-9)


def predicted_cost(method: str, deg: Column, n: int, m: int, cfg: RankConfig) -> Column:
    """Expected cost of a source of this degree, by method name."""
    log_p = math.log(1 / cfg.p_f)
    floor = neighbor_floor(deg, cfg.alpha)
    by = {
        "monte_carlo": lambda: F.lit(log_p / (cfg.eps**2 * cfg.delta)) + deg * 0,
        "monte_carlo_tight": lambda: F.lit(log_p / cfg.eps**2) / floor,
        "pair": lambda: deg * F.lit(math.sqrt(m * log_p / (n * cfg.eps**2 * cfg.delta))),
        "pair_tight": lambda: deg * F.sqrt(F.lit(m * log_p / (n * cfg.eps**2 * cfg.alpha * (1 - cfg.alpha))) * deg),
        "push_walk": lambda: F.lit(math.sqrt(cfg.a * m * cfg.lf / (cfg.eps**2 * cfg.delta))) + deg * 0,
        "push_walk_tight": lambda: F.lit(math.sqrt(m * cfg.lf) / cfg.eps) * F.sqrt(deg),
        "adaptive": lambda: deg * F.lit(log_p / cfg.eps**2),
    }
    return by[method]()
