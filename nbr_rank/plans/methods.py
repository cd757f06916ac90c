"""Batch one-hop methods: adaptive push-then-walk, its generic form and variants, and the cover-based form."""

from __future__ import annotations

from dataclasses import dataclass
from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..config import RankConfig
from ..functions import bounds
from ..operators import cover as covers
from ..operators import dispatch, estimate, push
from ..operators import walk_store as store
from ..operators.graph import Graph
from ..operators.walks import simulate
from ..session import stored
from . import kernel


@dataclass
class RankResult:
    """answer(src, dst, score); cost(src, budget, push_cost, walk_cost, walk_mass, r_sum); walks drawn in all."""

    answer: DataFrame
    cost: DataFrame
    state: DataFrame
    drawn: int


def choose(g: Graph, plan: str | None) -> str:
    """'kernel' if the graph's packed arrays may be broadcast, else 'relational'."""
    return plan or ("kernel" if g.packed else "relational")


def cost_of(state: DataFrame, need: DataFrame) -> DataFrame:
    a = state.groupBy("src").agg(F.max("w").alias("budget"), F.sum("pushed").alias("push_cost"), F.sum("residue").alias("r_sum"))
    b = need.groupBy("src").agg(F.sum("cnt").alias("walk_cost"))
    return a.join(b, "src", "left").select("src", "budget", "push_cost", F.coalesce("walk_cost", F.lit(0)).cast("long").alias("walk_cost"), (F.col("r_sum") * F.col("budget")).alias("walk_mass"), "r_sum")


def in_kernel(g: Graph, rule: push.Rule, slope=None, plan: str | None = None) -> bool:
    """Whether pushes and walks run over the packed arrays: rules of the form residue > degree * slope on graphs whose
    arrays may be broadcast."""
    return (plan or ("kernel" if g.packed else "relational")) == "kernel" and (slope is not None or rule.name == "never")


def pushed_state(g: Graph, sources: DataFrame, cfg: RankConfig, rule: push.Rule, budget, slope=None, plan: str | None = None, keep: bool = True) -> DataFrame:
    """State after the push phase. Without keep the kernel's state is not written: for one that is read once."""
    if in_kernel(g, rule, slope, plan):
        state = kernel.solve(sources, g, F.lit(0.0) if slope is None else slope, budget, cfg, rule.limit)
        return stored(state, "state") if keep else state
    return push.run(push.start(sources, g, budget), g, rule, cfg)[0]


def pushed_totals(g: Graph, sources: DataFrame, cfg: RankConfig, rule: push.Rule, budget, slope=None, plan: str | None = None) -> DataFrame:
    """src, w, residue, reserve, pushed, n_left: the state's sums for each source, and the nodes over the adaptive price."""
    if in_kernel(g, rule, slope, plan):
        return kernel.totals(sources, g, F.lit(0.0) if slope is None else slope, budget, cfg, rule.limit).drop("walks")
    state = push.run(push.start(sources, g, budget), g, rule, cfg)[0]
    return state.groupBy("src").agg(F.max("w").alias("w"), *[F.sum(c).alias(c) for c in ("residue", "reserve", "pushed")], F.count_if(F.col("residue") > F.col("deg") / (F.lit(cfg.alpha) * F.col("w"))).alias("n_left"))


def generic_one_hop(
    g: Graph, sources: DataFrame, cfg: RankConfig, rule: push.Rule, budget=None, slope=None, reuse: str = "lazy", walk_store: store.WalkStore | None = None, output: str = "one_hop", plan: str | None = None,
    ahead: DataFrame | None = None, roles=None,
) -> RankResult:
    """Push by any rule, then walk from what is left. reuse: 'lazy' or 'eager' shared walks, 'none' walks per source.
    ahead: start, need of walks drawn before any source asks (eager: those of every node's degree).

    'plan' stops before the walks: cost is that of the whole method, for walks are counted when they are planned, and
    the answer holds the pushed reserves alone, without the guarantee.
    """
    cfg = cfg if cfg.p_f is not None and cfg.p_f_scope == "pair" else cfg.filled(g.n, estimate.edges_of(g, sources).count() if cfg.p_f_scope == "batch" else None)
    cfg = cfg if cfg.delta is not None else cfg.filled(g.n)
    g.check(cfg)
    budget = bounds.walk_budget(F.col("deg"), cfg) if budget is None else budget
    if reuse == "eager":
        ahead = store.eager_need(g, cfg) if ahead is None else ahead
    if in_kernel(g, rule, slope, plan) and reuse in ("lazy", "eager", "none") and walk_store is None and output == "one_hop" and cfg.rounding != "stochastic":
        whole = _in_tasks(g, sources, cfg, rule, budget, F.lit(0.0) if slope is None else slope, ahead, reuse == "none", roles)
        if whole is not None:
            return whole
    counted = reuse == "plan" and in_kernel(g, rule, slope, plan) and cfg.rounding != "stochastic"
    state = pushed_state(g, sources, cfg, rule, budget, slope, plan, keep=not counted)
    need = None if counted else stored(store.plan(state, cfg), "need")
    pairs = estimate.edges_of(g, sources) if output == "one_hop" else None
    if reuse == "plan":
        cost = _cost_in_tasks(g, sources, cfg, rule, budget, F.lit(0.0) if slope is None else slope) if counted else cost_of(state, need)
        hit = state.limit(0).select("src", F.col("node").alias("dst"), F.lit(0.0).alias("hit"))
        return RankResult(estimate.one_hop(state, hit, pairs) if output == "one_hop" else estimate.single_source(state, hit), cost, state, 0)
    if reuse == "none":
        ends = _own_walks(g, need, cfg)
        drawn = ends.count()
    else:
        keep = walk_store or store.WalkStore(g, cfg)
        drawn = 0
        if ahead is not None and keep.ends is None:
            drawn += keep.extend(ahead)
        drawn += keep.extend(store.most_needed(need))
        ends = keep.ends
    hit = store.hits(need, ends, pairs)
    answer = estimate.one_hop(state, hit, pairs) if output == "one_hop" else estimate.single_source(state, hit)
    if cfg.dangling == "restart":
        answer = estimate.normalised(answer, store.landed(state, need, ends))
    return RankResult(answer, cost_of(state, need), state, drawn)


def _cost_in_tasks(g: Graph, sources: DataFrame, cfg: RankConfig, rule: push.Rule, budget, slope) -> DataFrame:
    """The cost of every source, summed where it is pushed."""
    totals = kernel.totals(sources, g, slope, budget, cfg, rule.limit)
    return totals.select("src", F.col("w").alias("budget"), F.col("pushed").alias("push_cost"), F.col("walks").alias("walk_cost"), (F.col("residue") * F.col("w")).alias("walk_mass"), F.col("residue").alias("r_sum"))


def _in_tasks(g: Graph, sources: DataFrame, cfg: RankConfig, rule: push.Rule, budget, slope, ahead: DataFrame | None, own: bool, roles) -> RankResult:
    """The whole method over broadcast arrays: a source is pushed once to count the walks and once more to read them, so
    that states and walk ends of a batch are never written. Walks are read from a broadcast store, or, where that is too
    large, drawn by the tasks; own: every source draws its own ones."""
    how = (sources, g, slope, budget, cfg)
    cost = _cost_in_tasks(g, sources, cfg, rule, budget, slope)
    state = kernel.solve(*how, rule.limit)
    if own:
        cost = stored(cost, "cost")
        return RankResult(kernel.answers(*how, None, rule.limit, own=True, roles=roles), cost, state, cost.agg(F.coalesce(F.sum("walk_cost"), F.lit(0))).first()[0])
    whole = ahead is not None and rule.limit is None and kernel.covered(ahead, sources, g, slope, budget)
    need = ahead.select("start", "need") if whole else kernel.most_needed(*how, rule.limit)
    if ahead is not None and not whole:
        need = need.unionByName(ahead.select("start", "need")).groupBy("start").agg(F.max("need").alias("need"))
    walked, drawn = kernel.draw(stored(need, "need"), g, cfg)
    return RankResult(kernel.answers(*how, walked, rule.limit, roles=roles), cost, state, drawn)


def _own_walks(g: Graph, need: DataFrame, cfg: RankConfig) -> DataFrame:
    """Independent walks for every (source, node): the source's hash shifts the walk numbers into a range of its own."""
    base = F.shiftrightunsigned(F.xxhash64("src"), 34) * F.lit(1 << 30)
    own = need.select("src", "start", base.alias("lo"), (base + F.col("cnt")).alias("hi"))
    return stored(simulate(own, g, cfg), "own_ends")


def adaptive_one_hop(g: Graph, sources: DataFrame, cfg: RankConfig, **how) -> RankResult:
    """The proposed method: push u while residue > degree / (alpha * budget of the source), then walk."""
    cfg = cfg.filled(g.n, estimate.edges_of(g, sources).count() if cfg.p_f_scope == "batch" else None)
    return generic_one_hop(g, sources, cfg, push.adaptive(cfg), slope=1 / (F.lit(cfg.alpha) * F.col("w")), **how)


def in_waves(g: Graph, sources: DataFrame, cfg: RankConfig, per_wave: float, method=None, **how) -> RankResult:
    """A batch in waves of about `per_wave` budget, the heaviest sources first: the state held at once is that of a wave.

    Waves share one walk store, and a source reads a prefix of it, so answers don't depend on the waves. The answer and
    the cost of each wave are written before the next one starts.
    """
    filled = cfg.filled(g.n, estimate.edges_of(g, sources).count() if cfg.p_f_scope == "batch" else None)
    s = sources.select("src").distinct().join(g.nodes.select(F.col("id").alias("src"), "deg"), "src")
    dealt = stored(dispatch.waves(s, bounds.walk_budget(F.col("deg"), filled), per_wave).select("src", "wave"), "waves")
    keep = store.WalkStore(g, filled)
    out: list[RankResult] = []
    for w in sorted(r["wave"] for r in dealt.select("wave").distinct().collect()):  # one number a wave
        r = (method or adaptive_one_hop)(g, dealt.where(F.col("wave") == w).select("src"), filled, walk_store=keep, **how)
        out.append(RankResult(stored(r.answer, "wave_answer"), stored(r.cost, "wave_cost"), r.state, r.drawn))
    if not out:
        return (method or adaptive_one_hop)(g, sources, filled, **how)
    whole = lambda part: reduce(DataFrame.unionByName, [getattr(r, part) for r in out])
    return RankResult(whole("answer"), whole("cost"), whole("state"), sum(r.drawn for r in out))


def delta_pruned_one_hop(g: Graph, sources: DataFrame, cfg: RankConfig, **how) -> RankResult:
    """The same with the floor raised to delta where that is larger: smaller budgets for large degrees."""
    from dataclasses import replace

    return adaptive_one_hop(g, sources, replace(cfg, use_delta=True), **how)


def cover_one_hop(g: Graph, sources: DataFrame, cfg: RankConfig, cover: DataFrame | None = None, scope: str = "all", delta: float | None = None, **how) -> RankResult:
    """Undirected graphs: solve a vertex cover's nodes only and mirror their answers to the others.

    scope 'all' solves the whole cover, 'needed' only cover nodes that are sources or next to an uncovered source.
    With delta, an uncovered source is mirrored only if every neighbour's floor reaches it, else solved itself.
    """
    if push_asymmetric(g):
        raise ValueError("the graph is not undirected")
    if cover is None:
        cover = kernel.matching_cover(g, cfg.seed) if g.packed else covers.matching_cover(g.edges, cfg.seed)
    c = stored(cover.select("id").distinct(), "cover")
    s = sources.select("src").distinct()
    outside = s.join(c.withColumnRenamed("id", "src"), "src", "left_anti")
    direct = None
    if delta is not None:
        split = covers.split_mirrorable(g, outside, cfg, delta)
        direct, outside = split.where("not mirrorable").select("src"), split.where("mirrorable").select("src")
    solve = c.withColumnRenamed("id", "src")
    if scope == "needed":
        near = g.edges.join(outside, "src", "left_semi").select(F.col("dst").alias("src"))
        solve = solve.join(s.unionByName(near).distinct(), "src", "left_semi")
    if direct is not None:
        solve = solve.unionByName(direct).distinct()
    solve = stored(solve, "solve")
    if in_kernel(g, push.adaptive(cfg), F.lit(0.0), how.get("plan")) and cfg.rounding != "stochastic" and how.keys() <= {"plan", "reuse"} and how.get("reuse") != "plan":
        return adaptive_one_hop(g, solve, cfg, roles=kernel.roles(g, s, outside), **how)
    solved = adaptive_one_hop(g, solve, cfg, **how)
    answer = stored(solved.answer, "answer")
    own = answer.join(s, "src", "left_semi")
    mirrored = estimate.mirror(answer.join(outside.withColumnRenamed("src", "dst"), "dst", "left_semi").select("src", "dst", "score"), g)
    return RankResult(own.unionByName(mirrored), solved.cost, solved.state, solved.drawn)


def push_asymmetric(g: Graph) -> bool:
    from ..operators.graph import asymmetric

    if g.packed:
        return kernel.asymmetric(g)
    return bool(asymmetric(g.edges).limit(1).count())


def top_k(answer: DataFrame, k: int) -> DataFrame:
    """The k best neighbours of each source (ties: lower id) with their rank."""
    from pyspark.sql import Window as W

    w = W.partitionBy("src").orderBy(F.desc("score"), "dst")
    return answer.withColumn("rank", F.row_number().over(w).cast("int")).where(F.col("rank") <= k)
