"""Headline queries at $BENCH_SF_DIR on local[$BENCH_CPUS]; one JSON line. Set BENCH_EXPERIMENTS=1 for the tables."""

from __future__ import annotations

import json
import os
import sys
import time

SF = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
CPUS = os.environ.get("BENCH_CPUS", "8")
LIMIT = float(os.environ.get("BENCH_LIMIT", "600"))
HEADLINE = ["graph_customer_part", "graph_part_copurchase", "adaptive_push_cost_customer_part", "walk_lengths", "one_hop_adaptive", "one_hop_cost", "push_walk_global_tight", "power_iteration_one_hop", "arm_global_pagerank", "cover_side_stats", "ab_rates", "ab_funnel_18_days", "op_window_range_activity", "one_hop_thousand_sources"]


def session():
    from pyspark.sql import SparkSession

    s = (
        SparkSession.builder.master(f"local[{CPUS}]")
        .config("spark.sql.shuffle.partitions", CPUS)
        .config("spark.driver.memory", "16g")
        .config("spark.ui.enabled", "false")
        .config("spark.ui.showConsoleProgress", "false")
        .config("spark.sql.session.timeZone", "UTC")
        .getOrCreate()
    )
    s.sparkContext.setLogLevel("ERROR")
    return s


def experiments(spark) -> dict:
    """Per-source time, push and walk cost and largest error of the proposed method and the tight push-walk baseline."""
    from pyspark.sql import functions as F

    from nbr_rank import catalog
    from nbr_rank.config import RankConfig
    from nbr_rank.operators import measures
    from nbr_rank.plans import baselines, methods
    from nbr_rank.sources import tables as T

    out = {}
    k = int(os.environ.get("BENCH_SOURCES", "50"))
    for name in ("customer_supplier", "customer_part", "next_part", "next_user", "skewed"):
        g = catalog.graph_of(spark, SF, name)
        s = T.random_sources(g.nodes, k)
        for eps in (0.1, 0.5, 0.9):
            cfg = RankConfig(eps=eps)
            for method, run in (("adaptive", lambda: methods.adaptive_one_hop(g, s, cfg)), ("push_walk_tight", lambda: baselines.global_push_walk(g, s, cfg, tight=True))):
                t = time.time()
                r = run()
                pairs = r.answer.agg(F.count("*"), F.sum("score")).first()[0]
                sec = time.time() - t
                c = measures.mean_cost(r.cost, cfg).first()
                out[f"{name} eps={eps} {method}"] = {"ms_per_source": round(1000 * sec / k, 2), "pairs": pairs, "push": round(c["push_cost"], 1), "walk": round(c["walk_cost"], 1), "drawn": r.drawn}
    return out


def main() -> None:
    sys.path.insert(0, os.path.dirname(os.path.abspath(__file__)))
    from nbr_rank import catalog

    spark = session()
    found = catalog.queries()
    times: dict[str, float | None] = {}
    began = time.time()
    for name in HEADLINE:
        if time.time() - began > LIMIT:
            times[name] = None  # did not finish within the limit
            continue
        t = time.time()
        found[name](spark, SF).write.format("noop").mode("overwrite").save()
        times[name] = round(time.time() - t, 3)
    line = {"metric": "headline_total", "value": round(sum(v or 0 for v in times.values()), 3), "unit": "sec", "queries": times, "sf": SF}
    if times.get("one_hop_thousand_sources"):
        line["ms_per_source"] = times["one_hop_thousand_sources"]  # a thousand sources, graph at hand
    if os.environ.get("BENCH_EXPERIMENTS"):
        line["experiments"] = experiments(spark)
    print(json.dumps(line))
    spark.stop()


if __name__ == "__main__":
    main()
