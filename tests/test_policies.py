"""Nodes without out-neighbours under every policy, hubs, waves, and the guarantees over seeds and graphs."""

import hashlib
import random
from dataclasses import replace

import pytest
from pyspark.sql import functions as F

from nbr_rank import catalog, experiments
from nbr_rank.config import RankConfig
from nbr_rank.functions import bounds
from nbr_rank.operators import cover, estimate, graph, importance, measures, push
from nbr_rank.plans import baselines, methods
from nbr_rank.sources import tables as T

SF = "/root/testdata/sf0.001"
CFG = RankConfig()


def edges(spark, pairs):
    return spark.createDataFrame(pairs, "src long, dst long")


@pytest.fixture(scope="module")
def leaky(spark):
    """A third of the nodes lead nowhere."""
    rng = random.Random(3)
    return graph.build(edges(spark, sorted({(a, b) for a in range(20) for b in rng.sample(range(30), 4) if a != b})))


def largest_error(answer, truth):
    return answer.join(truth, ["src", "dst"]).agg(F.max(F.abs(F.col("score") - F.col("pi")) / F.col("pi"))).first()[0]


def walked(g, src, restart, alpha=0.2, rounds=200):
    """Stop chances from src by stepping the chain itself."""
    out = {}
    for r in g.edges.collect():
        out.setdefault(r["src"], []).append(r["dst"])
    now, stop = {src: 1.0}, {}
    for _ in range(rounds):
        after = {}
        for v, m in now.items():
            to = out.get(v)
            stop[v] = stop.get(v, 0) + (m if not to and not restart else alpha * m)
            for t in to or ([src] if restart else []):
                after[t] = after.get(t, 0) + (1 - alpha) * m / (len(to) if to else 1)
        now = after
    return stop


@pytest.mark.parametrize("policy", ["absorb", "restart"])
@pytest.mark.parametrize("plan", ["kernel", "relational"])
def test_truth_under_policies(spark, leaky, policy, plan):
    cfg = replace(CFG, dangling=policy)
    got = {(r["src"], r["dst"]): r["pi"] for r in baselines.power_iteration(leaky, edges(spark, [(0, 0), (7, 7)]).select("src"), cfg, restrict=False, plan=plan).collect()}
    for s in (0, 7):
        want = walked(leaky, s, policy == "restart")
        assert all(got.get((s, v), 0) == pytest.approx(p, abs=1e-7) for v, p in want.items())


@pytest.mark.parametrize("policy", ["absorb", "restart"])
def test_every_method_keeps_its_guarantee_under_policies(spark, leaky, policy):
    cfg = RankConfig(dangling=policy, eps=0.3)
    s = T.all_sources(leaky.nodes).where("src < 6")
    truth = baselines.power_iteration(leaky, s, cfg).cache()
    n = estimate.edges_of(leaky, s).count()
    for plan in ("kernel", "relational"):
        for reuse in ("lazy", "none"):
            a = methods.adaptive_one_hop(leaky, s, cfg, plan=plan, reuse=reuse).answer
            assert a.count() == n and largest_error(a, truth) < 0.3
    for method in ("monte_carlo", "monte_carlo_tight", "push_walk", "push_walk_tight", "push_walk_indexed", "pair", "pair_tight", "hub", "hub_tight"):
        a = baselines.as_one_hop(leaky, s, cfg, method)
        assert a.count() == n and largest_error(a, truth) < 0.3, method
    assert largest_error(baselines.forward_push_only(leaky, s, 1e-9, cfg), truth) < 1e-3
    full = methods.adaptive_one_hop(leaky, s, cfg, output="single_source").answer
    assert all(r[0] == pytest.approx(1.0, abs=1e-9) for r in full.groupBy("src").agg(F.sum("score")).select("sum(score)").collect())
    assert importance.global_pagerank(leaky, cfg).agg(F.sum("score")).first()[0] == pytest.approx(1.0, abs=1e-7)
    k = {r["id"]: r["score"] for r in importance.global_pagerank(leaky, cfg).collect()}
    assert all(k[r["id"]] == pytest.approx(r["score"], abs=1e-7) for r in importance.global_pagerank(leaky, cfg, plan="relational").collect())


def test_error_policy_raises_everywhere(spark, leaky):
    cfg = RankConfig(dangling="error")
    s = T.random_sources(leaky.nodes, 2)
    for run in (
        lambda: methods.adaptive_one_hop(leaky, s, cfg),
        lambda: methods.adaptive_one_hop(leaky, s, cfg, plan="relational"),
        lambda: baselines.monte_carlo(leaky, s, cfg),
        lambda: baselines.power_iteration(leaky, s, cfg),
        lambda: baselines.as_one_hop(leaky, s, cfg, "pair"),
        lambda: baselines.as_one_hop(leaky, s, cfg, "hub"),
        lambda: importance.global_pagerank(leaky, cfg),
    ):
        with pytest.raises(ValueError):
            run()
    whole = graph.build(edges(spark, [(0, 1), (1, 0)]))
    assert methods.adaptive_one_hop(whole, edges(spark, [(0, 0)]).select("src"), cfg).answer.count() == 1


def test_hub_positions(spark):
    e = edges(spark, [(0, i) for i in range(1, 400)] + [(i, 0) for i in range(1, 50)] + [(1, 2), (1, 5)])
    g = graph.build(e)
    w = e.join(g.nodes.select(F.col("id").alias("dst"), F.col("deg").alias("dst_deg")), "dst")
    key = lambda d: sorted((r["src"], r["dst"], r["pos"]) for r in d.collect())
    assert key(graph._placed(w, g.nodes, hub=100, bands=7)) == key(graph._placed(w, g.nodes))


def test_waves_give_the_same_answers(spark):
    g = catalog.graph_of(spark, SF, "customer_part")
    s = T.random_sources(g.nodes, 40)
    key = lambda r: sorted((x["src"], x["dst"], round(x["score"], 12)) for x in r.answer.collect())
    whole = methods.adaptive_one_hop(g, s, CFG)
    budget = s.join(g.nodes.withColumnRenamed("id", "src"), "src").agg(F.sum(bounds.walk_budget(F.col("deg"), CFG.filled(g.n)))).first()[0]
    parts = methods.in_waves(g, s, CFG, budget / 5)
    assert key(parts) == key(whole) and parts.drawn == whole.drawn and parts.cost.count() == whole.cost.count()
    assert methods.in_waves(g, s.limit(0), CFG, 1.0).answer.count() == 0


def test_matching_cover_is_the_greedy_matching(spark):
    g = catalog.graph_of(spark, SF, "next_user")
    sym = graph.symmetrise(g.edges)
    pairs = sorted((hashlib.md5(f"7|{r['src']}|{r['dst']}".encode()).hexdigest(), r["src"], r["dst"]) for r in sym.where("src < dst").collect())
    taken = set()
    for _, a, b in pairs:
        if a not in taken and b not in taken:
            taken |= {a, b}
    assert {r["id"] for r in cover.matching_cover(sym).collect()} == taken


def test_guarantee_over_seeds_and_rules(spark):
    """Shares of pairs outside eps over twenty seeds, for several rules: none."""
    g = catalog.graph_of(spark, SF, "next_user")
    s = T.random_sources(g.nodes, 5)
    truth = baselines.power_iteration(g, s, CFG).cache()
    for seed in range(20):
        cfg = RankConfig(seed=seed).filled(g.n)
        rule = (push.never(), push.fixed_rounds(1), push.adaptive(cfg), push.extended(push.adaptive(cfg), 1))[seed % 4]
        assert largest_error(methods.generic_one_hop(g, s, cfg, rule).answer, truth) < cfg.eps


def test_cost_follows_the_edges(spark):
    """Cost over the degree sum stays within a small factor between graphs of one kind that differ tenfold."""
    per = []
    for sf in ("0.001", "0.01"):
        g = catalog.graph_of(spark, f"/root/testdata/sf{sf}", "customer_supplier")
        s = T.random_sources(g.nodes, 10)
        c = methods.adaptive_one_hop(g, s, CFG).cost.join(g.nodes.withColumnRenamed("id", "src"), "src").agg(F.sum(F.col("push_cost") + F.col("walk_cost")) / F.sum("deg") / F.lit(CFG.filled(g.n).lf)).first()[0]
        per.append(c)
    assert 0.3 < per[1] / per[0] < 3


def test_planned_cost_is_the_cost_of_the_run(spark, leaky):
    src = leaky.nodes.where("deg > 0").select(F.col("id").alias("src"))
    for run in (methods.adaptive_one_hop, baselines.global_push_walk, baselines.monte_carlo):
        whole, planned = run(leaky, src, CFG), run(leaky, src, CFG, reuse="plan")
        assert sorted(map(tuple, planned.cost.collect())) == sorted(map(tuple, whole.cost.collect()))
        assert planned.drawn == 0 < whole.drawn and planned.answer.count() == whole.answer.count()


def test_symmetry_needs_an_undirected_graph(spark):
    g = catalog.graph_of(spark, SF, "next_part")
    t = baselines.power_iteration(g, T.all_sources(g.nodes), CFG, restrict=False).join(g.nodes.select(F.col("id").alias("src"), "deg"), "src").withColumn("x", F.col("pi") * F.col("deg")).cache()
    back = t.select(F.col("src").alias("dst"), F.col("dst").alias("src"), F.col("x").alias("y"))
    assert t.join(back, ["src", "dst"]).agg(F.max(F.abs(F.col("x") - F.col("y")))).first()[0] > 0.01


def test_experiment_tables(spark):
    rules = {r["rule"]: r for r in experiments.rules(spark, SF, 4).collect()}
    assert all(r["holds"] for r in rules.values()) and "adaptive_plus_1" in rules and rules["adaptive"]["mean_ratio"] == pytest.approx(1.0)
    c = {r["method"]: r for r in experiments._cost_rows(spark, SF, ("customer_part",), (0.5,), 6).collect()}
    assert c["push_walk_tight"]["times_adaptive"] > 1 and c["adaptive"]["push_cost"] < c["push_walk_tight"]["push_cost"]
    drawn = {(r["graph"], r["reuse"]): r["walks_drawn"] for r in experiments.reuse(spark, SF, 6).collect()}
    assert drawn["customer_part", "lazy"] < drawn["customer_part", "none"]
    cores = [r["speed_up"] for r in experiments.cores(spark, SF, 60).collect()]
    assert cores == sorted(cores) and cores[0] == pytest.approx(1.0)
    t = {r["method"]: r for r in experiments.loose_and_tight(spark, SF, 4).collect() if not r["tight"]}
    assert set(t) == {"monte_carlo", "push_walk", "pair"}
    assert all(r["share_outside"] == 0 for r in experiments.accuracy(spark, SF, 5).collect())


def test_ndcg_on_five_graphs(spark):
    rows = experiments.ndcg(spark, SF, 10).collect()
    got = {(r["graph"], r["neighbour_order"]): r for r in rows}
    for g in experiments.FIVE:
        a = got[g, "adaptive"]
        assert a["mean_ndcg"] >= 98.5 and a["least_ndcg"] >= 96.5 and a["mean_ndcg"] > got[g, "hash_order"]["mean_ndcg"]
    g1 = catalog.graph_of(spark, SF, "customer_supplier")
    s = T.random_sources(g1.nodes, 5)
    fine = methods.adaptive_one_hop(g1, s, RankConfig(eps=0.1))
    assert measures.ndcg(fine.answer, baselines.power_iteration(g1, s, CFG)).agg(F.avg("ndcg")).first()[0] >= 0.998
