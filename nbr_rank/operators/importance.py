"""Neighbour importance for choosing senders: five arms, and cheap local measures beside them."""

from __future__ import annotations

import math

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from ..config import RankConfig
from ..plans import kernel
from ..session import stored
from .graph import Graph

ARMS = ("ppr", "affinity", "pagerank", "degree", "proximity")


def global_pagerank(g: Graph, cfg: RankConfig, tol: float = 1e-9, rounds_per_job: int = 6, plan: str | None = None) -> DataFrame:
    """id, score: stop distribution of walks from a uniform start; dangling nodes absorb, or send a walk to a new uniform
    start (restart: the chances of the walks that stop, over their share)."""
    g.check(cfg)
    if (plan or ("kernel" if g.packed else "relational")) == "kernel":
        return kernel.pagerank(g, cfg, tol)
    rounds = math.ceil(math.log(tol) / math.log(1 - cfg.alpha))
    adj = g.adjacency
    absorb = F.lit(cfg.dangling != "restart")
    state = g.nodes.select(F.col("id").alias("node"), F.lit(1.0 / g.n).alias("f"), F.lit(0.0).alias("score"))
    for i in range(rounds):
        s = state.join(adj, F.col("node") == F.col("id"), "left")
        stay = F.when(F.col("nbrs").isNull() & absorb, F.col("f")).otherwise(cfg.alpha * F.col("f"))
        first = F.coalesce(F.col("chunk"), F.lit(0)) == 0
        me = F.when(first, F.array(F.struct(F.col("node"), F.lit(0.0).alias("f"), (F.col("score") + stay).alias("score")))).otherwise(F.array().cast("array<struct<node:bigint,f:double,score:double>>"))
        # the degree of a node is the size of its neighbour list, summed over its chunks
        share = (1 - cfg.alpha) * F.col("f") / F.col("node_deg")
        out = F.when(F.col("nbrs").isNotNull(), F.transform("nbrs", lambda x: F.struct(x["dst"].alias("node"), share.alias("f"), F.lit(0.0).alias("score")))).otherwise(F.array().cast("array<struct<node:bigint,f:double,score:double>>"))
        s = s.join(g.nodes.select(F.col("id").alias("d_id"), F.col("deg").alias("node_deg")), F.col("node") == F.col("d_id"), "left")
        state = s.select(F.explode(F.concat(me, out)).alias("x")).groupBy("x.node").agg(F.sum("x.f").alias("f"), F.sum("x.score").alias("score"))
        if i % rounds_per_job == rounds_per_job - 1 or i == rounds - 1:
            state = stored(state, "pagerank")
    if cfg.dangling == "restart":
        state = state.withColumn("score", F.col("score") / F.lit(state.agg(F.sum("score")).first()[0]))
    return state.select(F.col("node").alias("id"), "score")


def degree(g: Graph) -> DataFrame:
    return g.nodes.select("id", F.col("deg").cast("double").alias("score"))


def proximity(interactions: DataFrame, by_kind: bool = False) -> DataFrame:
    """a, b, month, n: interactions of a pair in a month, in all or by kind as columns."""
    x = interactions.select("a", "b", "kind", F.date_trunc("month", "ts").cast("date").alias("month"))
    if by_kind:
        return x.groupBy("a", "b", "month").pivot("kind").count()
    return x.groupBy("a", "b", "month").agg(F.count("*").alias("n"))


def affinity(g: Graph, weights: DataFrame, rounds: int = 8, damping: float = 0.5, sources: DataFrame | None = None, plan: str | None = None) -> DataFrame:
    """src, dst, score by affinity messages on edges, one topic: responsibility r(s,t) = similarity of the edge less the
    best competing availability, availability a(s,t) from the other responsibilities of t; score = logistic(r + a).

    weights(src, dst, weight) >= 0; missing edges weigh 1. Node totals and the two best values per source are
    aggregates, so no group is gathered. sources: those whose edges are given back; messages run over all edges.

    In the kernel plan (the nodes' sums of all rounds may be broadcast) messages are never written: a task works through
    lots of whole sources, and a round repeats the ones before it with their sums, which are known by then.
    """
    w = g.edges.join(weights, ["src", "dst"], "left").select("src", "dst", F.coalesce("weight", F.lit(1.0)).cast("double").alias("w"))
    if (plan or ("kernel" if 8 * (rounds + 3) * g.n <= g.limit else "relational")) == "kernel":
        return _affinity_in_tasks(g, w, rounds, damping, sources)
    total = w.groupBy("src").agg(F.sum("w").alias("t"))
    now = stored(w.join(total, "src").select("src", "dst", F.log(F.try_divide("w", "t")).alias("s"), F.lit(0.0).alias("r"), F.lit(0.0).alias("a")), "affinity")
    for _ in range(rounds):
        v = F.col("a") + F.col("s")
        best = now.groupBy("src").agg(F.max(F.struct(v.alias("v"), "dst")).alias("top"), F.max(v).alias("m1"))
        second = now.join(best, "src").where(F.col("dst") != F.col("top.dst")).groupBy("src").agg(F.max(v).alias("m2"))
        x = now.join(best, "src").join(second, "src", "left")
        rival = F.when(F.col("dst") == F.col("top.dst"), F.coalesce("m2", F.col("m1"))).otherwise(F.col("m1"))
        x = x.select("src", "dst", "s", "a", ((1 - damping) * (F.col("s") - rival) + damping * F.col("r")).alias("r"))
        inward = x.groupBy("dst").agg(F.sum(F.greatest("r", F.lit(0.0))).alias("p"))
        x = x.join(inward, "dst").select("src", "dst", "s", "r", ((1 - damping) * F.least(F.lit(0.0), F.col("p") - F.greatest("r", F.lit(0.0)) - 1.0) + damping * F.col("a")).alias("a"))
        now = stored(x, "affinity")
    found = now if sources is None else now.join(sources.select("src").distinct(), "src", "left_semi")
    return found.select("src", "dst", (1 / (1 + F.exp(-(F.col("r") + F.col("a"))))).alias("score"))


LOT = 1 << 18  # arcs of a lot, or those of one source
_LOT = pa.schema([("src", pa.binary()), ("to", pa.binary()), ("w", pa.binary()), ("own", pa.binary())])


def messages(first: np.ndarray, to: np.ndarray, w: np.ndarray, sums: list[np.ndarray], damping: float) -> tuple[np.ndarray, np.ndarray]:
    """(r, a) of arcs of whole sources, each from `first` on with ascending ends, after len(sums) rounds and the next
    responsibilities; sums: the positive responsibilities of every node by round. NaN where the weight is 0."""
    run = np.repeat(np.arange(len(first)), np.diff(np.r_[first, len(to)]))
    with np.errstate(divide="ignore", invalid="ignore"):
        s = np.log(w / np.add.reduceat(w, first)[run])
    void = ~np.isfinite(s)
    s[void] = 0.0
    r, a = np.zeros(len(to)), np.zeros(len(to))
    place = np.arange(len(to))
    for k in range(len(sums) + 1):
        v = a + s
        v[void] = -np.inf
        m1 = np.maximum.reduceat(v, first)
        top = np.maximum.reduceat(np.where(v == m1[run], place, -1), first)  # ties: the higher end
        v[top] = -np.inf
        m2 = np.maximum.reduceat(v, first)
        rival = m1[run]
        rival[top] = np.where(np.isneginf(m2), m1, m2)
        rival[void] = 0.0
        r = (1 - damping) * (s - rival) + damping * r
        r[void] = 0.0
        if k < len(sums):
            a = (1 - damping) * np.minimum(0.0, sums[k][to] - np.maximum(r, 0.0) - 1.0) + damping * a
    r[void] = np.nan
    return r, a


def _affinity_in_tasks(g: Graph, w: DataFrame, rounds: int, damping: float, sources: DataFrame | None) -> DataFrame:
    spark = g.edges.sparkSession
    ids = np.sort(g.nodes.select("id").toArrow().column("id").to_numpy())
    known = spark.sparkContext.broadcast(ids)
    own = F.lit(True) if sources is None else F.col("asked").isNotNull()
    if sources is not None:
        w = w.join(sources.select("src").distinct().withColumn("asked", F.lit(True)), "src", "left")

    def lots(batches):
        def lot(src, dst, w, own):
            to = np.searchsorted(known.value, dst).astype(np.int32)
            return pa.RecordBatch.from_pylist([{"src": src.tobytes(), "to": to.tobytes(), "w": w.tobytes(), "own": own.tobytes()}], _LOT)

        held, size = [], 0
        for b in batches:
            if not b.num_rows:
                continue
            held.append([b.column(0).to_numpy(), b.column(1).to_numpy(), b.column(2).to_numpy(), b.column(3).to_numpy(zero_copy_only=False)])
            size += b.num_rows
            if size >= LOT:
                whole = [np.concatenate(c) for c in zip(*held, strict=True)]
                cut = int(np.searchsorted(whole[0], whole[0][-1]))
                if cut:
                    yield lot(*(c[:cut] for c in whole))
                held = [[c[cut:] for c in whole]]
                size -= cut
        if size:
            yield lot(*(np.concatenate(c) for c in zip(*held, strict=True)))

    parts = max(2 * spark.sparkContext.defaultParallelism, g.m >> 22)
    dealt = w.select("src", "dst", "w", own.alias("own")).repartition(parts, "src").sortWithinPartitions("src", "dst")
    packed = stored(dealt.mapInArrow(lots, "src binary, to binary, w binary, own binary"), "affinity_lots")

    def arcs(batches, sums):
        for b in batches:
            for x in b.to_pylist():
                src, to = np.frombuffer(x["src"], np.int64), np.frombuffer(x["to"], np.int32)
                first = np.flatnonzero(np.r_[True, src[1:] != src[:-1]])
                yield src, to, np.frombuffer(x["own"], bool), *messages(first, to, np.frombuffer(x["w"]), sums, damping)

    sums: list[np.ndarray] = []
    for _ in range(rounds):
        before = spark.sparkContext.broadcast(sums)

        def inward(batches, before=before):
            p = np.zeros(len(known.value))
            for _, to, _, r, _ in arcs(batches, before.value):
                p += np.bincount(to, np.fmax(r, 0.0), len(p))
            at = np.flatnonzero(p)
            yield pa.RecordBatch.from_arrays([pa.array(at), pa.array(p[at])], names=["at", "p"])

        got = packed.mapInArrow(inward, "at long, p double").groupBy("at").agg(F.sum("p").alias("p")).toArrow()  # one row a node
        p = np.zeros(g.n)
        p[got.column("at").to_numpy()] = got.column("p").to_numpy()
        sums = [*sums, p]
        before.destroy()
    last = spark.sparkContext.broadcast(sums)

    def scores(batches):
        sums = last.value
        for src, to, own, r, a in arcs(batches, sums[:-1]):
            if sums:
                a = (1 - damping) * np.minimum(0.0, sums[-1][to] - np.fmax(r, 0.0) - 1.0) + damping * a
            else:
                r = np.zeros(len(to))
            score = 1 / (1 + np.exp(-(r[own] + a[own])))
            yield pa.RecordBatch.from_arrays([pa.array(src[own]), pa.array(known.value[to[own]]), pa.array(score, mask=np.isnan(score))], names=["src", "dst", "score"])

    return packed.mapInArrow(scores, "src long, dst long, score double")


def node_arm(g: Graph, score: DataFrame, sources: DataFrame) -> DataFrame:
    """A node score as a pair score: that of the neighbour."""
    return g.edges.join(sources, "src", "left_semi").join(score.withColumnRenamed("id", "dst"), "dst").select("src", "dst", "score")


def pick_senders(scores: DataFrame, active: DataFrame, k: int = 1) -> DataFrame:
    """src, sender, rank: the k best active neighbours of each source."""
    s = scores.join(active.select(F.col("id").alias("dst")), "dst", "left_semi")
    w = W.partitionBy("src").orderBy(F.desc("score"), "dst")
    return s.withColumn("rank", F.row_number().over(w)).where(F.col("rank") <= k).select("src", F.col("dst").alias("sender"), F.col("rank").cast("int").alias("rank"))


def local_similarity(g: Graph, sources: DataFrame) -> DataFrame:
    """src, dst, common, jaccard, adamic_adar for the edges of the sources, by joins through shared neighbours."""
    mine = g.edges.join(sources.select("src").distinct(), "src", "left_semi")
    mid = g.nodes.select(F.col("id").alias("mid"), F.col("deg").alias("mid_deg"))
    two = mine.withColumnRenamed("dst", "mid").join(g.edges.select(F.col("src").alias("dst"), F.col("dst").alias("mid")), "mid").join(mine, ["src", "dst"], "left_semi").join(mid, "mid")
    got = two.groupBy("src", "dst").agg(F.count("*").alias("common"), F.sum(F.when(F.col("mid_deg") > 1, 1 / F.log("mid_deg")).otherwise(0.0)).alias("adamic_adar"))
    d = g.nodes.select("id", "deg")
    x = mine.join(got, ["src", "dst"], "left").join(d.select(F.col("id").alias("src"), F.col("deg").alias("a")), "src").join(d.select(F.col("id").alias("dst"), F.col("deg").alias("b")), "dst")
    c = F.coalesce("common", F.lit(0))
    return x.select("src", "dst", c.alias("common"), (c / (F.col("a") + F.col("b") - c)).alias("jaccard"), F.coalesce("adamic_adar", F.lit(0.0)).alias("adamic_adar"))
