"""Graphs that fit as packed arrays only, and states that are summed or given back without being written."""

import hashlib
import os
from urllib.parse import urlparse

import numpy as np
import pytest
from pyspark.sql import functions as F

from nbr_rank import catalog
from nbr_rank.config import RankConfig
from nbr_rank.operators import graph as G
from nbr_rank.operators import importance
from nbr_rank.operators.walks import Csr, Packed, pieces, runs, units
from nbr_rank.plans import baselines, kernel

SF = "/root/testdata/sf0.001"


def written(spark, name):
    folder = urlparse(spark.conf.get("spark.checkpoint.dir")).path
    return {f for f in os.listdir(folder) if f.startswith(name + "_")}


@pytest.fixture
def tight(spark):
    """A bound that the packed arrays of the customer graphs keep and sixteen bytes an arc don't."""
    spark.conf.set("nbr_rank.broadcastMaxBytes", str(40_000))
    yield
    spark.conf.unset("nbr_rank.broadcastMaxBytes")


def relational(monkeypatch, f):
    with monkeypatch.context() as m:
        m.setattr(catalog.G.Graph, "packed", property(lambda g: False))
        return f()


def equal(a, b):
    return set(a) == set(b) and all(abs(x - y) < 2e-9 for k in a for x, y in zip(a[k], b[k], strict=True))


def test_packed_arrays_hold_every_arc(spark):
    g = catalog.graph_of(spark, SF, "customer_part")
    csr = Csr.of(g)
    got = set(zip(csr.ids[np.repeat(np.arange(len(csr.ids)), csr.deg)].tolist(), csr.ids[csr.nbr].tolist(), strict=True))
    assert got == {tuple(r) for r in g.edges.collect()} and len(csr.nbr) == g.m
    wide = Packed.empty(3, 1 << 20)
    wide.put(np.array([0]), np.array([3]), *Packed.bytes_of(np.array([5, 70_000, -1])))
    assert wide.at(np.arange(3)).tolist() == [5, 70_000, wide.none]
    assert runs(np.array([4, 0]), np.array([2, 3])).tolist() == [4, 5, 0, 1, 2]


@pytest.mark.parametrize("graph", ["customer_supplier", "next_part", "customer_part"])
def test_costs_write_no_state(spark, tight, monkeypatch, graph):
    g = catalog.graph_of(spark, SF, graph)
    run = lambda: {r["src"]: (r["push_cost"], r["r_sum"], r["within_budget"]) for r in catalog.queries()[f"adaptive_push_cost_{graph}_all"](spark, SF).collect()}
    before = written(spark, "state")
    assert g.packed and not g.small
    got = run()
    assert written(spark, "state") == before
    assert len(got) == g.nodes.where("deg > 0").count() and equal(got, relational(monkeypatch, run))


@pytest.mark.parametrize("name", ["adaptive_push_state_customer_supplier_all", "push_mass_check_all", "adaptive_frontier_all"])
def test_states_are_given_back_unwritten(spark, tight, monkeypatch, name):
    run = lambda: {tuple(r)[: len(r) - 2 if len(r) == 4 else len(r) - 1]: tuple(r)[-2 if len(r) == 4 else -1 :] for r in catalog.queries()[name](spark, SF).collect()}
    before = written(spark, "state")
    got = run()
    assert got and written(spark, "state") == before and equal(got, relational(monkeypatch, run))


@pytest.mark.parametrize("name", ["one_hop_adaptive_customer_supplier_all", "one_hop_reuse_eager_all", "one_hop_restart", "push_walk_indexed"])
def test_answers_write_neither_states_nor_walks(spark, monkeypatch, name):
    run = lambda: {(r["src"], r["dst"]): (r["score"],) for r in catalog.queries()[name](spark, SF).collect()}
    before = [written(spark, x) for x in ("state", "store")]
    got = run()
    assert got and [written(spark, x) for x in ("state", "store")] == before
    with monkeypatch.context() as m:
        m.setattr(catalog.methods, "_in_tasks", lambda *a: None)
        assert set(got) == set(want := run()) and all(abs(got[k][0] - want[k][0]) < 2e-6 for k in want)


def test_md5_draws_are_those_of_the_library():
    rng = np.random.default_rng(3)
    for top, numbers in ((10, 3), (10**9, 300), (1 << 62, 1 << 62)):  # the last ones take more than one block
        start, idx = rng.integers(-9, top, 400), rng.integers(0, numbers, 400)
        for seed, draw in ((7, 0), (-(1 << 40), 101)):
            want = [int(hashlib.md5(f"{seed}|{s}|{i}|{draw}".encode()).hexdigest()[:8], 16) / 4294967296.0 for s, i in zip(start, idx, strict=True)]
            assert units("md5", seed, start, idx, draw).tolist() == want


def test_walks_are_numbered_and_counted_in_tasks(spark):
    g, need = catalog._need100(spark, SF, "customer_part")
    ends, counts = catalog.walks.simulate(need, g, catalog.CFG), catalog.walks.lengths(need, g, catalog.CFG)
    for df in (ends, counts):  # no row a walk goes into a task
        assert "Generate" not in df._jdf.queryExecution().optimizedPlan().toString()
    n = {}
    for r in catalog.walks.simulate(need, g, catalog.CFG, "relational").collect():
        n[r["steps"]] = n.get(r["steps"], 0) + 1
    assert {r["steps"]: r["n_walks"] for r in counts.collect()} == n and sum(n.values()) == 2000
    lo, hi = np.array([0, 5, 2, 0]), np.array([3, 5, 3, 9])
    cut = [(i, x) for at, a, b in pieces(lo, hi, 4) for i, u, v in zip(at, a, b, strict=True) for x in range(u, v)]
    assert cut == [(i, x) for i in range(4) for x in range(lo[i], hi[i])]
    assert all((b - a).sum() <= 4 for _, a, b in pieces(lo, hi, 4))


@pytest.mark.parametrize("graph, tight, dangling", [("next_user", False, "absorb"), ("next_part", True, "absorb"), ("page_links", True, "absorb"), ("page_links", True, "restart")])
def test_pairs_write_neither_residues_nor_walks(spark, graph, tight, dangling):
    g = catalog.graph_of(spark, SF, graph)
    pairs = g.edges.where("src % 3 = 0").withColumnRenamed("dst", "target")
    run = lambda plan: {(r["src"], r["dst"]): (r["score"],) for r in baselines.bidirectional(g, pairs, RankConfig(dangling=dangling), tight, plan=plan).collect()}
    before = [written(spark, x) for x in ("reverse", "pair_ends")]
    got = run(None)
    assert [written(spark, x) for x in ("reverse", "pair_ends")] == before
    assert len(got) == pairs.count() and equal(got, run("relational"))


def test_affinity_in_tasks_equals_the_joins(spark, monkeypatch):
    """Ties, zero weights, a source with one edge and one with zero weights only; lots of a few arcs; messages not written."""
    pairs = {(a, b) for a in range(12) for b in range(0, 12, 1 + a % 3) if a != b} | {(20, 3), (21, 3), (21, 4), (3, 20), (4, 21)}
    g = G.build(spark.createDataFrame(sorted(pairs), "src long, dst long"))
    w = g.edges.select("src", "dst", F.when(F.col("src") == 21, 0.0).otherwise((F.col("src") * F.col("dst") % 4).cast("double")).alias("weight")).where("dst <> 5")
    s = spark.createDataFrame([(1,), (2,), (20,), (21,)], "src long")
    written = []
    monkeypatch.setattr(importance, "LOT", 7)
    monkeypatch.setattr(importance, "stored", lambda df, name, put=importance.stored: written.append(name) or put(df, name))
    for rounds in (0, 1, 5):
        found = {plan: {(r["src"], r["dst"]): r["score"] for r in importance.affinity(g, w, rounds, sources=s, plan=plan).collect()} for plan in ("kernel", "relational")}
        assert found["kernel"].keys() == found["relational"].keys() == {x for x in pairs if x[0] in (1, 2, 20, 21)}
        for x, score in found["relational"].items():
            assert (found["kernel"][x] is None) == (score is None) and found["kernel"][x] == pytest.approx(score)
    written.clear()
    importance.affinity(g, w, 5, sources=s).count()
    assert written == ["affinity_lots"]


def test_truth_is_worked_out_in_several_tasks_over_what_a_source_reaches(spark):
    """A ring of 700, one of 800 with chords, and dangling nodes: exact against the relational plan, no task for all."""
    pairs = [(i, (i + 1) % 700) for i in range(700)] + [(1000 + i, 1000 + (i * k + 1) % 800) for i in range(800) for k in (1, 3) if i % 50]
    g = G.build(spark.createDataFrame(sorted({(a, b) for a, b in pairs if a != b}), "src long, dst long"))
    s = spark.createDataFrame([(i,) for i in (0, 1, 2, 350, 1000, 1001, 1400, 1050, 1799)], "src long")
    csr = Csr.of(g)
    assert len(kernel.reached(csr, 0)) == 700 == len(kernel.Turned(csr, kernel.reached(csr, 0)).owner)
    for dangling in ("absorb", "restart"):
        cfg = RankConfig(dangling=dangling).filled(g.n)
        found = kernel.truth(s, g, cfg, 1e-6).withColumn("task", F.spark_partition_id()).collect()
        assert len({r["task"] for r in found}) > 1
        want = {(r["src"], r["dst"]): r["pi"] for r in baselines.power_iteration(g, s, cfg, 1e-6, restrict=False, plan="relational").collect()}
        own = {(r["src"], r["dst"]): r["pi"] for r in found}
        assert own.keys() >= want.keys() and all(own[k] == pytest.approx(want.get(k, 0.0), abs=1e-5) for k in own)


@pytest.mark.parametrize("dangling", ["absorb", "restart"])
@pytest.mark.parametrize("plan", ["residues", "store", "neither"])
def test_pairs_over_the_bound_stay_in_tasks(spark, monkeypatch, plan, dangling):
    """Residues, walks or both over the broadcast bound, walks kept for few sources at a time: equal scores, and neither
    residues of pairs nor walks are joined."""
    g, cfg = catalog.graph_of(spark, SF, "page_links" if dangling == "restart" else "next_user"), RankConfig(dangling=dangling)
    pairs = g.edges.withColumnRenamed("dst", "target")
    run = lambda plan=None: {(r["src"], r["dst"]): (r["score"],) for r in baselines.bidirectional(g, pairs, cfg, True, plan=plan).collect()}
    want = run("relational")
    if plan != "residues":
        monkeypatch.setattr(kernel, "_residues", lambda *a: None)
    if plan != "store":
        monkeypatch.setattr(kernel, "draw", lambda *a: (None, 0))
    monkeypatch.setattr(kernel, "LOCAL", 1 << 14)
    before = [written(spark, x) for x in ("reverse", "pair_ends")]
    got = run()
    assert [written(spark, x) for x in ("reverse", "pair_ends")] == before
    assert len(got) == g.m and equal(got, want)


@pytest.mark.parametrize("dangling", ["absorb", "restart"])
def test_iteration_over_packed_arrays_only(spark, tight, dangling):
    """Graphs over sixteen bytes an arc: no joins for power iteration and pagerank, and the values of the joins."""
    g, cfg = G.build(catalog.T.customer_part(spark, SF).where("src % 7 <> 0")), RankConfig(dangling=dangling)
    assert g.packed and not g.small and g.nodes.where("deg = 0").count()
    s = catalog.T.random_sources(g.nodes, 3)
    before = [written(spark, x) for x in ("state", "pagerank")]
    truth = {(r["src"], r["dst"]): (r["pi"],) for r in baselines.power_iteration(g, s, cfg, 1e-2, restrict=False).collect()}
    rank = {r["id"]: (r["score"],) for r in importance.global_pagerank(g, cfg, 1e-2).collect()}
    assert [written(spark, x) for x in ("state", "pagerank")] == before
    if dangling == "absorb":  # under restart the joins stop after a fixed number of rounds, so they differ by the tolerance
        assert equal(truth, {(r["src"], r["dst"]): (r["pi"],) for r in baselines.power_iteration(g, s, cfg, 1e-2, restrict=False, plan="relational").collect()})
    assert equal(rank, {r["id"]: (r["score"],) for r in importance.global_pagerank(g, cfg, 1e-2, plan="relational").collect()})
    spark.conf.unset("nbr_rank.broadcastMaxBytes")  # the arcs that a source reaches, turned round
    assert equal(truth, {(r["src"], r["dst"]): (r["pi"],) for r in baselines.power_iteration(g, s, cfg, 1e-2, restrict=False).collect()})


def test_meetings_are_worked_out_once(spark, monkeypatch):
    put = []
    for module in (catalog, G):
        monkeypatch.setattr(module, "stored", lambda df, name, put_=module.stored: put.append(name) or put_(df, name))
    for kept in (catalog._GRAPHS, catalog._MEETINGS):
        for key in [k for k in kept if k[1] == SF and (len(k) == 2 or k[2] == "customer_customer")]:
            monkeypatch.delitem(kept, key)
    g = catalog.graph_of(spark, SF, "customer_customer")
    assert catalog.meetings_of(spark, SF).count() == g.m and put == ["meetings", "nodes"]
    assert set(map(tuple, g.edges.collect())) == set(map(tuple, catalog.T.customer_customer(spark, SF).collect()))


def test_an_index_that_has_every_walk_needs_no_push_to_count_them(spark, monkeypatch):
    g, cfg = catalog.graph_of(spark, SF, "next_user"), RankConfig()
    s = catalog.T.random_sources(g.nodes, 10)
    scores = lambda r: {(x["src"], x["dst"]): (x["score"],) for x in r.answer.collect()}
    want = baselines.global_push_walk_indexed(g, s, cfg, baselines.indexed_push_walk(g, cfg))  # by tables
    counted = []
    monkeypatch.setattr(kernel, "most_needed", lambda *a, f=kernel.most_needed: counted.append(1) or f(*a))
    found = baselines.global_push_walk_indexed(g, s, cfg)
    assert not counted and equal(scores(found), scores(want))
    few = baselines.index_need(g, cfg).withColumn("need", F.lit(1).cast("long"))  # an index that is too small is filled up
    assert equal(scores(baselines.global_push_walk(g, s, cfg, ahead=few)), scores(want)) and counted


@pytest.mark.parametrize("kept", [0, 1 << 22])
def test_wide_and_narrow_pushes_agree(spark, monkeypatch, kept):
    monkeypatch.setattr(kernel, "KEPT", kept)
    csr = Csr.of(catalog.graph_of(spark, SF, "next_user"))
    wide = Csr(np.r_[csr.ids, csr.ids.max() + 1 + np.arange(200_000)], np.r_[csr.offset, np.full(200_000, csr.offset[-1])], csr.to.lo, csr.to.hi)  # never half of the nodes
    got = []
    for c in (csr, wide):
        x = kernel.Space(len(c.ids))
        at, rounds = kernel.push_one(c, 3, 1e-7, 0.2, False, None, x)
        got.append((rounds, sorted(at.tolist()), x.r[: len(csr.ids)], x.p[: len(csr.ids)], x.c[: len(csr.ids)].tolist()))
    (a, b), (u, v) = zip(got[0][:2], got[1][:2], strict=True)
    assert a == b > 5 and u == v and got[0][4] == got[1][4]
    assert np.allclose(got[0][2], got[1][2], atol=1e-14) and np.allclose(got[0][3], got[1][3], atol=1e-14)
