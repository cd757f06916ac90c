"""SQL surface: inlined functions for floors and budgets, and a view of ranked neighbours."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from ..config import RankConfig


def register(spark: SparkSession, cfg: RankConfig) -> None:
    """nbr_floor(deg) and nbr_budget(deg) for a filled config; null at degree 0, where there is no neighbour."""
    floor = f"{cfg.alpha * (1 - cfg.alpha)!r}D / nullif(deg, 0)"
    least = f"greatest({cfg.delta!r}D, {floor})" if cfg.use_delta else floor
    spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION nbr_floor(deg INT) RETURNS DOUBLE RETURN {floor}")
    spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION nbr_budget(deg INT) RETURNS DOUBLE RETURN if(deg = 0, NULL, {cfg.a * cfg.lf / cfg.eps**2!r}D / ({least}))")


def one_hop_view(spark: SparkSession, edges_view: str, sources_view: str, name: str = "one_hop_scores", cfg: RankConfig | None = None) -> DataFrame:
    """Makes a view (src, dst, score) from views of edges(src, dst) and sources(src); settings from nbr_rank.* if no
    config is given. The rounds run now: a table function couldn't shuffle."""
    from ..operators.graph import build, clean_edges
    from ..plans.methods import adaptive_one_hop

    g = build(clean_edges(spark.table(edges_view)))
    answer = adaptive_one_hop(g, spark.table(sources_view), cfg or RankConfig.from_conf(spark)).answer
    answer.createOrReplaceTempView(name)
    return answer
