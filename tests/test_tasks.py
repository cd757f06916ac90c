"""Answers, covers and states made in the tasks that solve a source: the same as by tables, and no table is written."""

import os
from urllib.parse import urlparse

import numpy as np
import pytest
from pyspark.sql import functions as F

from nbr_rank import catalog
from nbr_rank.config import RankConfig
from nbr_rank.operators import cover, estimate
from nbr_rank.operators import graph as G
from nbr_rank.plans import kernel, methods
from nbr_rank.sources import tables as T

SF = "/root/testdata/sf0.001"


def written(spark):
    """Kinds of tables in the shared folder, and how many."""
    names = [f.rpartition("_")[0] for f in os.listdir(urlparse(spark.conf.get("spark.checkpoint.dir")).path)]
    return {n: names.count(n) for n in set(names)}


def scores(answer):
    return {(r["src"], r["dst"]): r["score"] for r in answer.collect()}


def same(got, want):
    return got.keys() == want.keys() and all(abs(got[k] - want[k]) < 2e-9 for k in want)


def test_states_are_cut_and_rounded_in_tasks(spark):
    df = catalog.queries()["adaptive_push_state_next_part_all"](spark, SF)
    assert "round(" not in df._jdf.queryExecution().optimizedPlan().toString()
    assert df.columns == ["src", "node", "residue", "reserve"] and df.where("residue > 0 or reserve > 0").count() == df.count() > 0


@pytest.mark.parametrize("dangling", ["absorb", "restart"])
def test_own_walks_are_drawn_where_they_are_read(spark, dangling):
    g, cfg = catalog.graph_of(spark, SF, "page_links" if dangling == "restart" else "next_part"), RankConfig(dangling=dangling)
    s = T.random_sources(g.nodes, 20)
    before = written(spark)
    found = methods.adaptive_one_hop(g, s, cfg, reuse="none")
    got = scores(found.answer)
    now = written(spark)
    assert all(now.get(x, 0) == before.get(x, 0) for x in ("state", "need", "own_ends"))
    want = methods.adaptive_one_hop(g, s, cfg, reuse="none", plan="relational")
    assert same(got, scores(want.answer)) and found.drawn == want.drawn


@pytest.mark.parametrize("dangling", ["absorb", "restart"])
@pytest.mark.parametrize("kept", [1, 5000, 1 << 23])
def test_walks_of_a_store_over_the_bound_are_drawn_in_tasks(spark, monkeypatch, dangling, kept):
    """kept: walks of a task at once; with 1 every source draws as it reads."""
    g, cfg = catalog.graph_of(spark, SF, "page_links" if dangling == "restart" else "customer_part"), RankConfig(dangling=dangling)
    s = T.random_sources(g.nodes, 30)
    want = scores(methods.adaptive_one_hop(g, s, cfg).answer)
    monkeypatch.setattr(kernel, "LOCAL", kept)
    monkeypatch.setattr(kernel, "draw", lambda need, g, cfg, draw=kernel.draw: draw(need, g, cfg, g.limit))  # no room left
    before = written(spark)
    got = scores(methods.adaptive_one_hop(g, s, cfg).answer)
    now = written(spark)
    assert all(now.get(x, 0) == before.get(x, 0) for x in ("state", "store", "drawn")) and same(got, want)


@pytest.mark.parametrize("by", ["matching", "side", "needed", "delta"])
def test_covers_are_mirrored_in_tasks(spark, by):
    g, cfg = catalog.graph_of(spark, SF, "customer_supplier"), RankConfig()
    how = {"matching": {}, "side": {"cover": cover.side_cover(g, T.OFFSET)}, "needed": {"scope": "needed"}, "delta": {"delta": 0.01}}[by]
    s = T.all_sources(g.nodes) if by in ("matching", "side") else T.random_sources(g.nodes, 40)
    before = written(spark)
    got = methods.cover_one_hop(g, s, cfg, **how)
    found, now = got.answer.collect(), written(spark)
    assert now.get("answer", 0) == before.get("answer", 0) and now.get("match", 0) == before.get("match", 0)
    want = scores(methods.cover_one_hop(g, s, cfg, plan="relational", **how).answer)
    assert len(found) == len(want) == estimate.edges_of(g, s).count() and same(scores(got.answer), want)


def test_matching_in_tasks_is_that_of_the_joins(spark, monkeypatch):
    for name in ("customer_supplier", "customer_part", "skewed"):
        g = catalog.graph_of(spark, SF, name)
        want = {r["id"] for r in cover.matching_cover(g.edges, 7).collect()}
        assert {r["id"] for r in kernel.matching_cover(g, 7).collect()} == want
        with monkeypatch.context() as m:  # most hashes equal, so that the whole ones decide
            m.setattr(kernel, "pair_hashes", lambda seed, a, b, f=kernel.pair_hashes: f(seed, a, b) >> np.uint32(30))
            assert {r["id"] for r in kernel.matching_cover(g, 7).collect()} == want


def test_an_arc_without_its_opposite_is_found(spark):
    both = [(a, b) for a in range(30) for b in range(30) if a != b and (a + b) % 3]
    for pairs in (both, both[1:], [*both, (5, 100)], [(100, 5), *both]):
        g = G.build(spark.createDataFrame(pairs, "src long, dst long"))
        assert kernel.asymmetric(g) == (pairs is not both)
