"""Forward and reverse pushing in synchronous rounds over state tables.

state: src, node, deg, w (walk budget of the source), residue, reserve, pushed (degree units of pushes done there).
A round is one join with the adjacency and one sum: every state row is read once, sends itself on and, if it is
pushed, a share to each neighbour. Rounds without a frontier change nothing, so several go into one job.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..config import RankConfig
from ..functions import bounds
from ..session import stored
from .graph import Graph

ROUNDS_PER_JOB = 4


@dataclass(frozen=True)
class Rule:
    """When a node is pushed: a boolean column over residue, deg, w, src_deg; limit: rounds at most (None: no limit)."""

    name: str
    when: Callable[[], Column]
    limit: int | None = None
    extra: int = 0


def adaptive(cfg: RankConfig) -> Rule:
    """Push while its price, deg, is below the walks it saves, alpha * residue * budget."""
    return Rule("adaptive", lambda: F.col("residue") > F.col("deg") / (F.lit(cfg.alpha) * F.col("w")))


def global_rule(r_max: float | Column) -> Rule:
    return Rule("global", lambda: F.col("residue") > F.col("deg") * (F.lit(r_max) if isinstance(r_max, float) else r_max))


def custom(fn: Callable[[], Column], limit: int | None = None) -> Rule:
    return Rule("custom", fn, limit)


def never() -> Rule:
    return Rule("never", lambda: F.lit(False), 0)


def fixed_rounds(k: int) -> Rule:
    """Every residue is pushed, k times."""
    return Rule(f"rounds_{k}", lambda: F.col("residue") > 0, k)


def extended(base: Rule, k: int) -> Rule:
    """The base rule to its end, then k rounds of pushing everything."""
    return Rule(f"{base.name}_plus_{k}", base.when, base.limit, k)


def start(sources: DataFrame, g: Graph, budget: Column) -> DataFrame:
    """One row per source that is in the graph, all mass at the source."""
    s = sources.select("src").distinct().join(g.nodes.select(F.col("id").alias("src"), "deg"), "src")
    return s.select("src", F.col("src").alias("node"), "deg", F.col("deg").alias("src_deg"), budget.cast("double").alias("w"), F.lit(1.0).alias("residue"), F.lit(0.0).alias("reserve"), F.lit(0).cast("long").alias("pushed"))


KEEP = ("src_deg", "w")


def push_round(state: DataFrame, g: Graph, when: Column, cfg: RankConfig) -> DataFrame:
    """One synchronous round. A dangling node keeps all its mass (absorb), or only the share that stops there (restart:
    what is lost is made good by normalising the scores)."""
    adj = F.broadcast(g.adjacency) if g.small else g.adjacency
    hit = when & (F.col("residue") > 0)
    s = state.withColumn("hit", hit).join(adj, F.col("node") == F.col("id"), "left")
    dangling = F.col("deg") == 0
    a = F.lit(cfg.alpha)
    restart = cfg.dangling == "restart"
    own_reserve = F.col("reserve") + F.when(F.col("hit"), F.when(dangling & F.lit(not restart), F.col("residue")).otherwise(a * F.col("residue"))).otherwise(0.0)
    me = F.struct(F.col("node"), F.col("deg"), F.when(F.col("hit"), 0.0).otherwise(F.col("residue")).alias("residue"), own_reserve.alias("reserve"), (F.col("pushed") + F.when(F.col("hit"), F.col("deg")).otherwise(0)).cast("long").alias("pushed"))
    share = (1 - a) * F.col("residue") / F.col("deg")
    sent = F.transform("nbrs", lambda x: F.struct(x["dst"].alias("node"), x["deg"].alias("deg"), share.alias("residue"), F.lit(0.0).alias("reserve"), F.lit(0).cast("long").alias("pushed")))
    none = F.array().cast(sent_type())
    rows = F.concat(
        F.when(F.coalesce(F.col("chunk"), F.lit(0)) == 0, F.array(me)).otherwise(none),
        F.when(F.col("hit") & F.col("nbrs").isNotNull(), sent).otherwise(none),
    )
    moved = s.select("src", *KEEP, F.explode(rows).alias("x")).select("src", *KEEP, "x.*")
    return moved.groupBy("src", "node").agg(*[F.max(c).alias(c) for c in ("deg", *KEEP)], F.sum("residue").alias("residue"), F.sum("reserve").alias("reserve"), F.sum("pushed").alias("pushed")).select("src", "node", "deg", *KEEP, "residue", "reserve", "pushed")


def sent_type() -> str:
    return "array<struct<node:bigint,deg:int,residue:double,reserve:double,pushed:bigint>>"


def run(state: DataFrame, g: Graph, rule: Rule, cfg: RankConfig, most: int = 10_000) -> tuple[DataFrame, int]:
    """(state without a frontier, rounds done in jobs of several). Mass is kept in every round (under restart: less what
    leaves at dangling nodes)."""
    g.check(cfg)
    rounds = 0
    limit = most if rule.limit is None else rule.limit
    while rounds < limit:
        k = min(ROUNDS_PER_JOB, limit - rounds)
        for _ in range(k):
            state = push_round(state, g, rule.when(), cfg)
        state = stored(state, "state")
        rounds += k
        if not state.where(rule.when() & (F.col("residue") > 0)).limit(1).count():
            break
    for _ in range(rule.extra):
        state = push_round(state, g, F.col("residue") > 0, cfg)
        rounds += 1
    return (stored(state, "state") if rule.extra else state), rounds


def forward_push(g: Graph, sources: DataFrame, r_max: float, cfg: RankConfig) -> DataFrame:
    """State after pushing with one threshold; exact as r_max goes to 0."""
    return run(start(sources, g, F.lit(1.0)), g, global_rule(r_max), cfg)[0]


def reverse_push(g: Graph, targets: DataFrame, cfg: RankConfig, r_max: Column | None = None) -> DataFrame:
    """target, node, residue, reserve: backward pushing from targets(target, r_max) along in-edges.

    reserve(v) + sum over u of residue(u) * chance(v stops at u)... is the score of target from v. A dangling v that
    absorbs keeps its whole residue, and its in-neighbours gain it over alpha. Under restart these are chances to stop
    at target without having been at a dangling node that sent the walk back.
    """
    g.check(cfg)
    d = g.nodes.select(F.col("id"), "deg")
    inward = g.edges.select(F.col("dst").alias("node"), F.col("src").alias("up")).join(d.select(F.col("id").alias("up"), F.col("deg").alias("up_deg")), "up")
    inward = stored(inward, "inward")
    state = targets.select("target", "r_max", F.col("target").alias("node"), F.lit(1.0).alias("residue"), F.lit(0.0).alias("reserve"))
    a = F.lit(cfg.alpha)
    while True:
        for _ in range(2):
            s = state.join(d.withColumnRenamed("id", "node"), "node").withColumn("hit", F.col("residue") > F.col("r_max"))
            absorb = (F.col("deg") == 0) & F.lit(cfg.dangling != "restart")
            own = s.select("target", "r_max", "node", F.when(F.col("hit"), 0.0).otherwise(F.col("residue")).alias("residue"), (F.col("reserve") + F.when(F.col("hit"), F.when(absorb, F.col("residue")).otherwise(a * F.col("residue"))).otherwise(0.0)).alias("reserve"))
            gain = (1 - a) * F.col("residue") / F.when(absorb, a).otherwise(1.0) / F.col("up_deg")
            up = s.where("hit").join(inward, "node").select("target", "r_max", F.col("up").alias("node"), gain.alias("residue"), F.lit(0.0).alias("reserve"))
            state = own.unionByName(up).groupBy("target", "r_max", "node").agg(F.sum("residue").alias("residue"), F.sum("reserve").alias("reserve"))
        state = stored(state, "reverse")
        if not state.where("residue > r_max").limit(1).count():
            return state


def budget_of(cfg: RankConfig) -> Column:
    return bounds.walk_budget(F.col("deg"), cfg)
