"""Worked example, closed forms, invariants and guarantees of the ranking engine."""

import random

import pytest
from pyspark.sql import functions as F

from nbr_rank.config import RankConfig
from nbr_rank.functions import bounds
from nbr_rank.operators import ab, cover, dispatch, estimate, graph, importance, measures, push, walk_store, walks
from nbr_rank.plans import baselines, methods
from nbr_rank.sources import tables as T

SF = "/root/testdata/sf0.001"
CFG = RankConfig()


def edges(spark, pairs):
    return spark.createDataFrame(pairs, "src long, dst long")


def src(spark, ids):
    return spark.createDataFrame([(i,) for i in ids], "src long")


@pytest.fixture(scope="module")
def g2(spark):
    return graph.build(T.customer_part(spark, SF))


@pytest.fixture(scope="module")
def truth2(spark, g2):
    return baselines.power_iteration(g2, T.random_sources(g2.nodes, 8), CFG).cache()


def largest_error(answer, truth):
    return answer.join(truth, ["src", "dst"]).agg(F.max(F.abs(F.col("score") - F.col("pi")) / F.col("pi"))).first()[0]


def test_worked_example(spark):
    g = graph.build(T.worked_example(spark))
    c = RankConfig(alpha=0.5, p_f=0.1, delta=0.1)
    st, _ = push.run(push.start(src(spark, [0]), g, F.lit(8.0)), g, push.adaptive(c), c)
    got = {r["node"]: (r["residue"], r["reserve"]) for r in st.collect()}
    assert got == {0: (0.0, 0.5), 1: (0.5, 0.0)}  # w stays: 0.5 is not above 2 / (0.5 * 8)
    need = {r["start"]: r["cnt"] for r in walk_store.plan(st, c).collect()}
    assert need == {1: 4}
    forced = push.push_round(st, g, F.col("node") == 1, c)
    assert {r["node"]: (r["residue"], r["reserve"]) for r in forced.collect()} == {0: (0.0, 0.5), 1: (0.0, 0.25), 2: (0.125, 0.0), 3: (0.125, 0.0)}


@pytest.mark.parametrize("plan", ["kernel", "relational"])
def test_closed_forms(spark, plan):
    a = 0.2
    two = graph.build(edges(spark, [(0, 1), (1, 0)]))
    pi = baselines.power_iteration(two, src(spark, [0]), CFG, 1e-6, plan=plan).first()["pi"]
    assert abs(pi - (1 - a) / (2 - a)) < 1e-5
    k = 5
    star = graph.build(edges(spark, [(0, i) for i in range(1, k + 1)] + [(i, 0) for i in range(1, k + 1)]))
    t = {(r["src"], r["dst"]): r["pi"] for r in baselines.power_iteration(star, src(spark, [0, 1]), CFG, 1e-6, plan=plan).collect()}
    assert abs(t[1, 0] - (1 - a) / (2 - a)) < 1e-5 and abs(t[0, 1] - (1 - a) / (k * (2 - a))) < 1e-5


def test_dangling_policies(spark):
    g = graph.build(edges(spark, [(0, 1), (1, 2)]))
    full = {r["dst"]: r["pi"] for r in baselines.power_iteration(g, src(spark, [0]), CFG, restrict=False).collect()}
    assert abs(full[0] - 0.2) < 1e-8 and abs(full[1] - 0.16) < 1e-8 and abs(full[2] - 0.64) < 1e-8
    again = {r["dst"]: r["pi"] for r in baselines.power_iteration(g, src(spark, [0]), RankConfig(dangling="restart"), restrict=False).collect()}
    assert abs(sum(again.values()) - 1) < 1e-8 and again[0] > full[0]
    with pytest.raises(ValueError):
        push.run(push.start(src(spark, [0]), g, F.lit(1.0)), g, push.fixed_rounds(2), RankConfig(dangling="error"))


def test_state_invariants(spark, g2):
    c = CFG.filled(g2.n)
    s = T.random_sources(g2.nodes, 4)
    st = methods.pushed_state(g2, s, c, push.adaptive(c), push.budget_of(c), 1 / (F.lit(c.alpha) * F.col("w")))
    for r in st.groupBy("src").agg(F.sum("residue").alias("r"), F.sum("reserve").alias("p"), F.sum("pushed").alias("c"), F.max("w").alias("w")).collect():
        assert abs(r["r"] + r["p"] - 1) < 1e-9 and r["c"] <= r["w"]
    assert st.where("residue > deg / (0.2 * w)").count() == 0
    # reserve + sum of residue(v) * pi(v, t) = pi(s, t)
    every = baselines.power_iteration(g2, g2.nodes.select(F.col("id").alias("src")), c, restrict=False)
    rest = st.where("residue > 0").select("src", F.col("node").alias("v"), "residue").join(every.withColumnRenamed("src", "v"), "v").groupBy("src", "dst").agg(F.sum(F.col("residue") * F.col("pi")).alias("x"))
    both = rest.join(st.select("src", F.col("node").alias("dst"), "reserve"), ["src", "dst"], "left").join(every, ["src", "dst"])
    assert both.agg(F.max(F.abs(F.col("x") + F.coalesce("reserve", F.lit(0.0)) - F.col("pi")))).first()[0] < 1e-8


def test_plans_agree(spark, g2):
    c = CFG.filled(g2.n)
    s = T.random_sources(g2.nodes, 3)
    slope = 1 / (F.lit(c.alpha) * F.col("w"))
    a = methods.pushed_state(g2, s, c, push.adaptive(c), push.budget_of(c), slope, "kernel")
    b = methods.pushed_state(g2, s, c, push.adaptive(c), push.budget_of(c), slope, "relational").select("src", "node", F.col("residue").alias("r"), F.col("reserve").alias("p"), F.col("pushed").alias("q"))
    x = a.join(b, ["src", "node"], "full").agg(F.max(F.abs(F.col("residue") - F.col("r"))), F.max(F.abs(F.col("reserve") - F.col("p"))), F.sum(F.abs(F.col("pushed") - F.col("q"))), F.count("r"), F.count("residue")).first()
    assert x[0] < 1e-12 and x[1] < 1e-12 and x[2] == 0 and x[3] == x[4]
    need = spark.createDataFrame([(i, 0, 5) for i in range(20)], "start long, lo long, hi long")
    for rng in ("xxhash", "md5"):
        k = walks.simulate(need, g2, RankConfig(rng=rng), "kernel").collect()
        assert sorted(k) == sorted(walks.simulate(need, g2, RankConfig(rng=rng), "relational").collect())


def test_no_python_or_cartesian_in_relational_plans(spark, g2):
    c = CFG.filled(g2.n)
    plan = push.push_round(push.start(T.random_sources(g2.nodes, 3), g2, push.budget_of(c)), g2, F.col("residue") > 0, c)._jdf.queryExecution().toString()
    assert "Python" not in plan and "Cartesian" not in plan and "InPandas" not in plan


@pytest.mark.parametrize("method", ["monte_carlo_tight", "push_walk", "push_walk_tight", "push_walk_indexed", "pair", "pair_tight", "hub", "hub_tight"])
def test_baselines_keep_their_guarantee(spark, g2, truth2, method):
    a = baselines.as_one_hop(g2, T.random_sources(g2.nodes, 2), CFG, method)
    assert a.count() == estimate.edges_of(g2, T.random_sources(g2.nodes, 2)).count()
    assert largest_error(a, truth2) < 0.5


def test_adaptive_guarantee_and_cost(spark, g2, truth2):
    s = T.random_sources(g2.nodes, 8)
    m7 = methods.adaptive_one_hop(g2, s, CFG)
    assert largest_error(m7.answer, truth2) < 0.5
    tight = baselines.global_push_walk(g2, s, CFG, tight=True)
    own, other = (measures.mean_cost(r.cost, CFG).first() for r in (m7, tight))
    assert own["push_cost"] < other["push_cost"] and own["total"] < other["total"]
    nd = measures.ndcg(m7.answer, truth2).agg(F.avg("ndcg"), F.min("ndcg")).first()
    assert nd[0] > 0.98 and nd[1] > 0.96
    assert measures.ndcg(truth2.withColumnRenamed("pi", "score"), truth2).agg(F.min("ndcg")).first()[0] == pytest.approx(1.0)


def test_floor_holds(spark, g2, truth2):
    x = truth2.join(g2.nodes.select(F.col("id").alias("src"), "deg"), "src")
    assert x.where(F.col("pi") < bounds.neighbor_floor(F.col("deg"), 0.2) - 1e-9).count() == 0


def test_reuse_is_order_free(spark):
    g = graph.build(T.next_user(spark, SF))
    s = T.random_sources(g.nodes, 4)
    lazy = methods.adaptive_one_hop(g, s, CFG)
    eager = methods.adaptive_one_hop(g, s, CFG, reuse="eager")
    key = lambda r: sorted((x["src"], x["dst"], round(x["score"], 12)) for x in r.answer.collect())
    assert key(lazy) == key(eager)
    assert eager.drawn == g.nodes.agg(F.sum(F.greatest(F.ceil(F.col("deg") / 0.2), F.lit(1)))).first()[0]


def test_covers(spark):
    g = graph.build(T.customer_supplier(spark, SF))
    c = cover.matching_cover(g.edges).cache()
    assert cover.uncovered(g.edges, c).count() == 0 and c.count() % 2 == 0
    s = T.random_sources(g.nodes, 5)
    t = baselines.power_iteration(g, s, CFG)
    got = methods.cover_one_hop(g, s, CFG, cover=cover.side_cover(g, T.OFFSET)).answer
    assert got.count() == t.count() and largest_error(got, t) < 0.5
    safe = methods.cover_one_hop(g, s, CFG, cover=cover.side_cover(g, T.OFFSET), delta=0.5, scope="needed").answer
    assert safe.count() == t.count() and largest_error(safe, t) < 0.5  # nothing is mirrorable: all solved directly
    back = estimate.mirror(t.withColumnRenamed("pi", "score"), g).select(F.col("src").alias("dst"), F.col("dst").alias("src"), "score")
    rev = baselines.power_iteration(g, back.select(F.col("dst").alias("src")).distinct(), CFG).select(F.col("src").alias("dst"), F.col("dst").alias("src"), "pi")
    assert back.join(rev, ["src", "dst"]).agg(F.max(F.abs(F.col("score") - F.col("pi")))).first()[0] < 1e-7
    with pytest.raises(ValueError):
        methods.cover_one_hop(graph.build(edges(spark, [(0, 1), (1, 2)])), s, CFG)


def test_edge_cases(spark):
    g = graph.build(graph.clean_edges(edges(spark, [(0, 1), (0, 1), (1, 1), (2, 0), (None, 3)])))
    assert g.m == 2
    assert methods.adaptive_one_hop(g, src(spark, []), CFG).answer.count() == 0
    assert methods.adaptive_one_hop(g, src(spark, [99]), CFG).answer.count() == 0
    assert methods.adaptive_one_hop(g, src(spark, [1]), CFG).answer.count() == 0  # no out-neighbour
    assert [r["score"] for r in methods.adaptive_one_hop(g, src(spark, [0]), CFG).answer.collect()] == pytest.approx([0.8])
    for bad in ({"alpha": 0}, {"eps": 1.0}, {"p_f": 2}, {"rounding": "up"}, {"dangling": "x"}, {"rng": "r"}):
        with pytest.raises(ValueError):
            RankConfig(**bad)
    with pytest.raises(ValueError):
        RankConfig.from_map({"nope": 1})
    assert RankConfig.from_map({"alpha": "0.3", "use_delta": "true", "seed": "9"}) == RankConfig(alpha=0.3, use_delta=True, seed=9)


def test_rounding_modes(spark, g2):
    s = T.random_sources(g2.nodes, 2)
    n = [methods.adaptive_one_hop(g2, s, RankConfig(rounding=r)).cost.agg(F.sum("walk_cost"), F.sum("walk_mass")).first() for r in ("floor", "stochastic", "ceil")]
    assert n[0][0] <= n[1][0] <= n[2][0] and n[0][0] <= n[0][1] <= n[2][0]


def test_queue_gap_and_order():
    rng = random.Random(1)
    for _ in range(200):
        d = [rng.random() * 10 for _ in range(rng.randint(1, 40))]
        gap, last = dispatch.imbalance(dispatch.simulate_queue(d, rng.randint(1, 6), rng.choice(["lpt", "given", "random"])))
        assert gap <= last + 1e-9
    assert max(t for t, _ in dispatch.simulate_queue([7, 5, 4, 3, 3, 2], 2)) <= max(t for t, _ in dispatch.simulate_queue([2, 3, 3, 4, 5, 7], 2, "given"))


def test_ndcg_tiny(spark):
    t = spark.createDataFrame([(0, 1, 0.5), (0, 2, 0.3), (0, 3, 0.2)], "src long, dst long, pi double")
    a = spark.createDataFrame([(0, 2, 3.0), (0, 1, 2.0), (0, 3, 1.0)], "src long, dst long, score double")
    import math

    want = (0.3 + 0.5 / math.log2(3) + 0.2 / 2) / (0.5 + 0.3 / math.log2(3) + 0.2 / 2)
    assert measures.ndcg(a, t).first()["ndcg"] == pytest.approx(want)


def test_published_arithmetic():
    assert ab.extra_returns_of(180e6, 0.3994, 0.0391, 0.3788, 0.0327) == pytest.approx(581_360, rel=1e-3)
    assert round(166220 / 1064) == 156 and 89 * 1e6 / 86400 / 365 == pytest.approx(2.8, abs=0.05)
    assert measures.least_ratio(RankConfig(c_r=1.0)) == pytest.approx(0.2)


def test_graph_tools(spark):
    e = edges(spark, [(10, 20), (20, 10), (10, 30), (30, 10), (20, 30), (30, 20), (40, 50), (50, 40)])
    assert {(r["id"], r["component"]) for r in graph.components(e).collect()} == {(10, 10), (20, 10), (30, 10), (40, 40), (50, 40)}
    assert graph.giant(e).count() == 6 and graph.k_core(e, 2).count() == 6
    new, ids = graph.dense_ids(e)
    assert {(r["id"], r["new_id"]) for r in ids.collect()} == {(10, 0), (20, 1), (30, 2), (40, 3), (50, 4)} and new.count() == 8


def test_edge_files(spark, tmp_path):
    e = edges(spark, [(1, 2), (2, 3), (2, 2)])
    for fmt in ("parquet", "orc", "json"):
        e.write.format(fmt).save(str(tmp_path / fmt))
        assert sorted(map(tuple, T.read_edges(spark, str(tmp_path / fmt), fmt).collect())) == [(1, 2), (2, 3)]
    e.write.option("sep", "\t").csv(str(tmp_path / "csv"))
    assert T.read_edges(spark, str(tmp_path / "csv"), "csv").count() == 2
    (tmp_path / "x.txt").write_text("# a graph\n1 2\n\n2\t3\nbad line\n2 2\n")
    assert sorted(map(tuple, T.read_edges(spark, str(tmp_path / "x.txt"), "text").collect())) == [(1, 2), (2, 3)]
    T.write_answer(spark.createDataFrame([(1, 2, 0.5)], "src long, dst long, score double"), str(tmp_path / "out"))
    assert spark.read.parquet(str(tmp_path / "out")).count() == 1


def test_arms(spark):
    g = graph.build(T.next_user(spark, SF))
    a = importance.affinity(g, g.edges.withColumn("weight", F.lit(1.0)), 3)
    assert a.count() == g.m and a.where("score < 0 or score > 1").count() == 0
    assert abs(importance.global_pagerank(g, CFG).agg(F.sum("score")).first()[0] - 1) < 1e-8
    picks = importance.pick_senders(a, spark.createDataFrame([(0,), (1,)], "id long"), 1)
    assert set(r["sender"] for r in picks.collect()) <= {0, 1}


def test_sql_view(spark):
    from nbr_rank.functions.sql import one_hop_view

    T.next_user(spark, SF).createOrReplaceTempView("my_edges")
    src(spark, [0, 1]).createOrReplaceTempView("my_sources")
    spark.conf.set("nbr_rank.eps", "0.4")
    one_hop_view(spark, "my_edges", "my_sources")
    assert spark.sql("SELECT count(*) FROM one_hop_scores").first()[0] > 0
    spark.conf.unset("nbr_rank.eps")
