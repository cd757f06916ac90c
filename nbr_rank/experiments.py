"""The experiment tables as queries: measured rows beside the published figures for the graph that ours stands for.

Costs are deterministic, times are wall times of this session. Each returns a small report; the work behind it runs
"""

from __future__ import annotations

import time
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import catalog
from .config import RankConfig
from .functions import bounds
from .operators import cover, dispatch, estimate, measures, push, walk_store
from .operators import graph as G
from .plans import baselines, methods
from .session import stored
from .sources import tables as T

EPS = (0.1, 0.3, 0.5, 0.7, 0.9)
FIVE = ("customer_supplier", "customer_part", "part_copurchase", "next_part", "next_user")
PREDICTED_LIMIT = 2e8  # predicted cost units of a run; above it a method counts as not finished
#: Stand-in: (published graph, total cost of the tight baseline over the proposed method, its time ratio).
PUBLISHED = {"customer_part": ("DBLP", 12.4, 25.4), "next_part": ("LJ", 24.3, 67.5)}


def _methods(g: G.Graph, s: DataFrame, cfg: RankConfig) -> dict[str, tuple[str, Callable[[], DataFrame]]]:
    """Method: (its cost formula, a run that gives the answer)."""
    one = lambda name: lambda: baselines.as_one_hop(g, s, cfg, name)
    return {
        "adaptive": ("adaptive", lambda: methods.adaptive_one_hop(g, s, cfg).answer),
        "monte_carlo": ("monte_carlo", one("monte_carlo")),
        "push_walk": ("push_walk", one("push_walk")),
        "push_walk_indexed": ("push_walk", one("push_walk_indexed")),
        "push_walk_tight": ("push_walk_tight", one("push_walk_tight")),
        "hub": ("pair", one("hub")),
        "hub_tight": ("pair_tight", one("hub_tight")),
    }


def time_per_source(spark: SparkSession, sf: str, k: int = 20, graphs: tuple[str, ...] = ("next_user", "customer_part")) -> DataFrame:
    """Wall time per source of all methods, and how many times the proposed method is faster."""
    rows = []
    for name in graphs:
        g = catalog.graph_of(spark, sf, name)
        cfg = RankConfig()
        s = stored(T.random_sources(g.nodes, k), "exp_sources")
        deg = s.join(g.nodes.withColumnRenamed("id", "src"), "src")
        took: dict[str, float | None] = {}
        for method, (formula, run) in _methods(g, s, cfg).items():
            units = deg.agg(F.sum(bounds.predicted_cost(formula, F.col("deg"), g.n, g.m, cfg.filled(g.n)))).first()[0] or 0.0
            if units > PREDICTED_LIMIT:
                took[method] = None
                continue
            began = time.time()
            run().agg(F.sum("score")).first()
            took[method] = 1000 * (time.time() - began) / max(1, s.count())
        rows += [(name, m, k, t, None if t is None else t / took["adaptive"], t is not None) for m, t in took.items()]
    return spark.createDataFrame(rows, "graph string, method string, n_sources int, ms_per_source double, times_adaptive double, finished boolean")


def _cost(g: G.Graph, s: DataFrame, cfg: RankConfig) -> dict[str, tuple]:
    """Push and walk costs; walks are planned, not drawn, since their number is the cost."""
    runs = {"adaptive": methods.adaptive_one_hop(g, s, cfg, reuse="plan"), "push_walk_tight": baselines.global_push_walk(g, s, cfg, tight=True, reuse="plan")}
    return {k: tuple(measures.mean_cost(r.cost, cfg).first()) for k, r in runs.items()}


_COST = "graph string, eps double, method string, n_sources long, push_cost double, walk_cost double, total double, weighted double, times_adaptive double, published_graph string, published_times double"


def _cost_rows(spark: SparkSession, sf: str, graphs, eps, k: int) -> DataFrame:
    rows = []
    for name in graphs:
        g = catalog.graph_of(spark, sf, name)
        s = stored(T.random_sources(g.nodes, k), "exp_sources")
        for e in eps:
            c = _cost(g, s, RankConfig(eps=e))
            paper = PUBLISHED.get(name, (None, None, None)) if e == 0.5 else (None, None, None)
            rows += [(name, e, m, int(x[0]), *map(float, x[1:]), float(x[3] / c["adaptive"][3]), paper[0], paper[1] if m == "push_walk_tight" else None) for m, x in c.items()]
    return spark.createDataFrame(rows, _COST)


def cost_split(spark: SparkSession, sf: str, k: int = 50) -> DataFrame:
    """Mean push and walk cost of the proposed method and of the tight push-walk baseline on every graph."""
    return _cost_rows(spark, sf, (*FIVE, "skewed"), (0.5,), k)


def eps_sweep(spark: SparkSession, sf: str, k: int = 10) -> DataFrame:
    """The same over five error bounds."""
    return _cost_rows(spark, sf, ("customer_part", "next_part", "next_user", "skewed"), EPS, k)


def ndcg(spark: SparkSession, sf: str, k: int = 30) -> DataFrame:
    """Mean and least NDCG of the neighbour order on five graphs, with a hash order and the degree order to compare."""
    rows = []
    for name in FIVE:
        g = catalog.graph_of(spark, sf, name)
        cfg = RankConfig()
        s = stored(T.random_sources(g.nodes, k), "exp_sources")
        truth = stored(baselines.power_iteration(g, s, cfg), "exp_truth")
        pairs = estimate.edges_of(g, s)
        orders = {
            "adaptive": methods.adaptive_one_hop(g, s, cfg).answer,
            "push_walk_tight": baselines.global_push_walk(g, s, cfg, tight=True).answer,
            "hash_order": pairs.withColumn("score", F.xxhash64("src", "dst").cast("double")),
            "degree_order": pairs.join(g.nodes.select(F.col("id").alias("dst"), F.col("deg").cast("double").alias("score")), "dst"),
        }
        for m, a in orders.items():
            x = measures.ndcg(a, truth).agg(F.count("*"), 100 * F.avg("ndcg"), 100 * F.min("ndcg")).first()
            rows.append((name, m, *x, {"adaptive": 100.0, "push_walk_tight": 99.8}.get(m)))
    return spark.createDataFrame(rows, "graph string, neighbour_order string, n_sources long, mean_ndcg double, least_ndcg double, published_least_mean double")


def covers(spark: SparkSession, sf: str) -> DataFrame:
    """All nodes as sources: solved one by one, through a matching cover, and through the smaller side."""
    rows = []
    for name in ("customer_supplier", "customer_part"):
        g = catalog.graph_of(spark, sf, name)
        cfg, s = RankConfig(), T.all_sources(g.nodes)
        runs = {
            "plain": lambda: methods.adaptive_one_hop(g, s, cfg),
            "matching_cover": lambda: methods.cover_one_hop(g, s, cfg),
            "side_cover": lambda: methods.cover_one_hop(g, s, cfg, cover=cover.side_cover(g, T.OFFSET)),
        }
        plain: tuple[float, float] | None = None
        for how, run in runs.items():
            began = time.time()
            r = run()
            pairs = r.answer.agg(F.count("*"), F.sum("score")).first()[0]
            sec = time.time() - began
            c = r.cost.agg(F.count("*"), F.sum(F.col("push_cost") + F.col("walk_cost"))).first()
            plain = plain or (float(c[1]), sec)
            rows.append((name, how, int(c[0]), pairs, int(c[1]), sec, plain[0] / c[1], plain[1] / sec, None if how == "plain" else 1.52 if name == "customer_part" else 1.4))
    return spark.createDataFrame(rows, "graph string, method string, n_solved long, n_pairs long, cost long, seconds double, cost_speed_up double, time_speed_up double, published_speed_up double")


def reuse(spark: SparkSession, sf: str, k: int = 40) -> DataFrame:
    """Walks drawn without reuse, with a store that grows and with one drawn ahead, against arcs / alpha."""
    rows = []
    for name in ("next_user", "customer_part"):
        g = catalog.graph_of(spark, sf, name)
        cfg = RankConfig()
        s = stored(T.random_sources(g.nodes, k), "exp_sources")
        for how in ("none", "lazy", "eager"):
            r = methods.adaptive_one_hop(g, s, cfg, reuse=how)
            rows.append((name, how, k, int(r.drawn), int(r.cost.agg(F.sum("walk_cost")).first()[0] or 0), g.m / cfg.alpha))
    return spark.createDataFrame(rows, "graph string, reuse string, n_sources int, walks_drawn long, walks_read long, store_bound double")


def rules(spark: SparkSession, sf: str, k: int = 20, graph: str = "customer_part") -> DataFrame:
    """Weighted cost of other push rules over that of the adaptive one: the least ratio of a source, and its bound."""
    g = catalog.graph_of(spark, sf, graph)
    cfg = RankConfig().filled(g.n)
    s = stored(T.random_sources(g.nodes, k), "exp_sources")
    adaptive = push.adaptive(cfg)
    every = {r.name: r for r in (push.never(), push.fixed_rounds(1), push.fixed_rounds(2), adaptive, push.extended(adaptive, 1), push.custom(lambda: F.col("residue") > 2 * F.col("deg") / (F.lit(cfg.alpha) * F.col("w"))))}
    cost = {}
    for name, rule in every.items():
        st = methods.pushed_state(g, s, cfg, rule, push.budget_of(cfg))
        cost[name] = stored(st.groupBy("src").agg((cfg.c_p * F.sum("pushed") + cfg.c_r * F.sum("residue") * F.max("w")).alias("cost")), "exp_rule")
    out = None
    for name, c in cost.items():
        x = c.join(cost["adaptive"].withColumnRenamed("cost", "own"), "src").withColumn("ratio", F.col("cost") / F.col("own"))
        x = x.agg(F.count("*").alias("n_sources"), F.avg("cost").alias("mean_cost"), F.min("ratio").alias("least_ratio"), F.avg("ratio").alias("mean_ratio")).select(F.lit(name).alias("rule"), "*", F.lit(measures.least_ratio(cfg)).alias("bound"))
        out = x if out is None else out.unionByName(x)
    return out.withColumn("holds", F.col("least_ratio") >= F.col("bound") - 1e-9)


def loose_and_tight(spark: SparkSession, sf: str, k: int = 10, graph: str = "next_part") -> DataFrame:
    """Budgets from the least value guaranteed against those from the neighbour floor: measured, and by formula."""
    g = catalog.graph_of(spark, sf, graph)
    cfg = RankConfig()
    s = stored(T.random_sources(g.nodes, k), "exp_sources")
    deg = s.join(g.nodes.withColumnRenamed("id", "src"), "src")
    predicted = lambda f: float(deg.agg(F.avg(bounds.predicted_cost(f, F.col("deg"), g.n, g.m, cfg.filled(g.n)))).first()[0])
    runs = {"monte_carlo": baselines.monte_carlo, "push_walk": baselines.global_push_walk}
    rows = []
    for name, run in runs.items():
        for tight in (False, True):
            c = measures.mean_cost(run(g, s, cfg, tight=tight, reuse="plan").cost, cfg).first()
            rows.append((name, tight, float(c["push_cost"]), float(c["walk_cost"]), float(c["total"]), predicted(name + "_tight" * tight)))
    rows += [("pair", t, None, None, None, predicted("pair" + "_tight" * t)) for t in (False, True)]
    return spark.createDataFrame(rows, "method string, tight boolean, push_cost double, walk_cost double, total double, predicted_units double")


def cores(spark: SparkSession, sf: str, k: int = 500, graph: str = "customer_part") -> DataFrame:
    """Speed-up of a queue that hands out sources heaviest first, with the measured costs as task lengths."""
    g = catalog.graph_of(spark, sf, graph)
    r = methods.adaptive_one_hop(g, T.random_sources(g.nodes, k), RankConfig(), reuse="plan")
    jobs = [float(x[0]) for x in r.cost.select((F.col("push_cost") + 0.3 * F.col("walk_cost")).alias("c")).collect()]  # k numbers
    rows = []
    for q, twitter, orkut in ((1, 1.0, 1.0), (5, 4.8, 4.5), (10, 9.0, 8.5), (15, 12.1, 11.4)):
        done = dispatch.simulate_queue(jobs, q)
        gap, last = dispatch.imbalance(done)
        rows.append((q, len(jobs), sum(jobs) / max(t for t, _ in done), gap, last, twitter, orkut))
    return spark.createDataFrame(rows, "workers int, n_sources int, speed_up double, gap double, longest_last double, published_twitter double, published_orkut double")


def store_size(spark: SparkSession, sf: str, graph: str = "next_user") -> DataFrame:
    """Walks and bytes (three longs a walk) of the store drawn ahead and of the index of the global baseline."""
    g = catalog.graph_of(spark, sf, graph)
    cfg = RankConfig().filled(g.n)
    eager = walk_store.WalkStore(g, cfg)
    rows = [("eager_store", int(eager.eager())), ("push_walk_index", int(baselines.indexed_push_walk(g, cfg).ends.count()))]
    return spark.createDataFrame([(n, w, 24 * w, g.m / cfg.alpha + g.n) for n, w in rows], "store string, walks long, bytes long, bound double")


def accuracy(spark: SparkSession, sf: str, k: int = 20, graph: str = "next_user") -> DataFrame:
    """Largest and mean relative error, share outside eps, and largest absolute error of each method."""
    g = catalog.graph_of(spark, sf, graph)
    cfg = RankConfig()
    s = stored(T.random_sources(g.nodes, k), "exp_sources")
    truth = stored(baselines.power_iteration(g, s, cfg), "exp_truth")
    out = None
    for name in ("adaptive", "monte_carlo_tight", "push_walk", "push_walk_tight", "pair_tight", "hub_tight"):
        a = stored(methods.adaptive_one_hop(g, s, cfg).answer if name == "adaptive" else baselines.as_one_hop(g, s, cfg, name), "exp_answer")
        x = measures.relative_error(a, truth, 0.0, cfg.eps).crossJoin(measures.abs_error(a, truth)).select(F.lit(name).alias("method"), "*")  # one row each
        out = x if out is None else out.unionByName(x)
    return out


QUERIES = {
    "exp_time_per_source": time_per_source,
    "exp_cost_split": cost_split,
    "exp_eps_sweep": eps_sweep,
    "exp_ndcg": ndcg,
    "exp_cover": covers,
    "exp_reuse": reuse,
    "exp_rules": rules,
    "exp_loose_and_tight": loose_and_tight,
    "exp_cores": cores,
    "exp_store_size": store_size,
    "exp_accuracy": accuracy,
}
