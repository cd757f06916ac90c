"""Whole batches: every source of a graph against brute force."""

from nbr_rank import catalog

SF = "/root/testdata/sf0.001"


def rows(spark, name):
    return catalog.queries()[name](spark, SF)


def test_batch_scores_every_edge(spark):
    g = catalog.graph_of(spark, SF, "customer_part")
    got = {(r["src"], r["dst"]): r["score"] for r in rows(spark, "one_hop_adaptive_all").collect()}
    truth = {(r["src"], r["dst"]): r["pi"] for r in rows(spark, "power_iteration_one_hop_all").collect()}
    edges = {(r["src"], r["dst"]) for r in g.edges.collect()}
    assert set(got) == set(truth) == edges
    assert all(abs(got[e] - truth[e]) <= catalog.CFG.eps * truth[e] + 1e-6 for e in edges)


def test_queries_without_sql_cover_all_sources(spark):
    for name in ("hub_indexed_tight", "push_walk_indexed"):
        assert {(r["src"], r["dst"]) for r in rows(spark, name).collect()} == {(r["src"], r["dst"]) for r in catalog.graph_of(spark, SF, "next_user").edges.collect()}
    n = catalog.graph_of(spark, SF, "customer_part").nodes.where("deg > 0").count()
    assert rows(spark, "measure_ndcg_adaptive").count() == n == rows(spark, "adaptive_push_cost_customer_part_all").count()


def test_side_cover_answers_every_edge(spark):
    from nbr_rank.plans import baselines

    g = catalog.graph_of(spark, SF, "customer_supplier")
    got = {(r["src"], r["dst"]): r["score"] for r in rows(spark, "one_hop_cover_side_all").collect()}
    truth = {(r["src"], r["dst"]): r["pi"] for r in baselines.power_iteration(g, catalog.T.all_sources(g.nodes), catalog.CFG).collect()}
    assert set(got) == set(truth) == {(r["src"], r["dst"]) for r in g.edges.collect()}
    assert all(abs(got[e] - pi) <= catalog.CFG.eps * pi + 1e-6 for e, pi in truth.items())


def test_arms_pick_active_friends_of_all_inactive_customers(spark):
    g = catalog.graph_of(spark, SF, "customer_customer")
    inactive = {r["src"] for r in catalog.T.inactive_customers(spark, SF).collect()}
    friends = {}
    for r in g.edges.collect():
        if r["dst"] not in inactive:
            friends.setdefault(r["src"], set()).add(r["dst"])
    picks = {}
    for r in rows(spark, "ab_senders_by_arm").collect():
        picks.setdefault((r["arm"], r["src"]), set()).add(r["sender"])
    want = {s for s in inactive if friends.get(s)}
    assert want and set(picks) == {(a, s) for a in ("ppr", "affinity", "pagerank", "degree", "proximity") for s in want}
    assert all(p <= friends[s] and len(p) == min(2, len(friends[s])) for (_, s), p in picks.items())
    deg = {r["id"]: r["deg"] for r in g.nodes.collect()}
    best = {(s, d) for s in want for d in sorted(friends[s], key=lambda d: (-deg[d], d))[:2]}
    assert {(r["src"], r["sender"]) for r in rows(spark, "pick_senders_degree_all").collect()} == best


def test_queue_takes_every_job(spark, monkeypatch):
    ids = spark.range(3000).withColumnRenamed("id", "src")
    g = catalog.G.build(ids.selectExpr("src", "(src + 1) % 3000 as dst").unionByName(ids.where("src < 500").selectExpr("2999 as src", "src + 1 as dst")))
    monkeypatch.setattr(catalog, "graph_of", lambda *a: g)
    got = {(r["job_order"], r["workers"]): r["longest_last"] for r in rows(spark, "dispatch_queue_imbalance").collect()}
    assert len(got) == 12 and got["given", 2] == 501.0  # the hub has the highest id
