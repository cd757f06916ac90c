"""Every query of the engine by name, with its oracle SQL. Scores are rounded to 6 digits, counts are longs.

Queries over a few random sources are replays for their SQL; `<name>_all` is the same query over all sources.
"""

from __future__ import annotations

from array import array
from collections.abc import Callable
from contextvars import ContextVar

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import oracle as O
from .config import RankConfig
from .functions import bounds
from .operators import cover, dispatch, estimate, importance, measures, push, walk_store, walks
from .operators import graph as G
from .plans import baselines, kernel, methods
from .session import stored
from .sources import tables as T

CFG = RankConfig(rng="md5")
K = 5
_GRAPHS: dict[tuple, G.Graph] = {}
_QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
_SQL: dict[str, str] = {}


def graph_of(spark: SparkSession, sf_dir: str, name: str) -> G.Graph:
    """The built graph, kept for the session."""
    key = (spark.sparkContext.applicationId, sf_dir, name)
    if key not in _GRAPHS and name == "customer_customer":
        _GRAPHS[key] = G.build(meetings_of(spark, sf_dir), written=True)
    if key not in _GRAPHS:
        _GRAPHS[key] = G.build((T.GRAPHS.get(name) or getattr(T, name))(spark, sf_dir))
    return _GRAPHS[key]


_MEETINGS: dict[tuple, DataFrame] = {}


def meetings_of(spark: SparkSession, sf_dir: str) -> DataFrame:
    """src, dst, score: how often two customers follow each other as buyers of a part, kept for the session. Its pairs are
    the edges of customer_customer, so the meetings are worked out once for both."""
    key = (spark.sparkContext.applicationId, sf_dir)
    if key not in _MEETINGS:
        _MEETINGS[key] = stored(T.buyer_meetings(spark, sf_dir).groupBy(F.col("a").alias("src"), F.col("b").alias("dst")).agg(F.count("*").cast("double").alias("score")), "meetings")
    return _MEETINGS[key]


def query(name: str, sql: str | None = None):
    def put(f):
        _QUERIES[name] = f
        if sql:
            _SQL[name] = sql
        return f

    return put


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    from . import catalog_tables, experiments  # noqa: F401 - catalog_tables adds the relational, arm and streaming queries

    return _QUERIES | experiments.QUERIES


def oracle_sql() -> dict[str, str]:
    from . import catalog_tables  # noqa: F401

    return dict(_SQL)


_ALL = ContextVar("all_sources", default=False)


def sources(g: G.Graph, k: int | None) -> DataFrame:
    """k random sources; every node with an out-neighbour if k is None or an `_all` query is being built."""
    return T.all_sources(g.nodes) if k is None or _ALL.get() else T.random_sources(g.nodes, k)


def over_all(f: Callable[[SparkSession, str], DataFrame]) -> Callable[[SparkSession, str], DataFrame]:
    """The same query with every `sources` uncapped."""

    def run(spark, sf):
        mark = _ALL.set(True)
        try:
            return f(spark, sf)
        finally:
            _ALL.reset(mark)

    return run


def r6(c) -> F.Column:
    return F.round(c, 6)


def _state(spark, sf, name, k=K, rule=None, slope=None, cfg=CFG):
    g = graph_of(spark, sf, name)
    c = cfg.filled(g.n)
    s = sources(g, k)
    return g, c, s, methods.pushed_state(g, s, c, rule or push.adaptive(c), push.budget_of(c), slope if rule is not None else 1 / (F.lit(c.alpha) * F.col("w")), keep=False)


def _shown_state(spark, sf, name, k=K, rule=None, slope=None):
    """_shown(_state(...)), shown where a source is solved."""
    g = graph_of(spark, sf, name)
    c = CFG.filled(g.n)
    slope = slope if rule is not None else 1 / (F.lit(c.alpha) * F.col("w"))
    rule = rule or push.adaptive(c)
    if methods.in_kernel(g, rule, slope):
        return kernel.shown(sources(g, k), g, slope, push.budget_of(c), c, rule.limit)
    return _shown(_state(spark, sf, name, k, rule, slope)[3])


def _totals(spark, sf, name, k=K, rule=None, slope=None):
    g = graph_of(spark, sf, name)
    c = CFG.filled(g.n)
    return methods.pushed_totals(g, sources(g, k), c, rule or push.adaptive(c), push.budget_of(c), slope if rule is not None else 1 / (F.lit(c.alpha) * F.col("w")))


# graphs
for _name in T.GRAPHS:
    query(f"graph_{_name}", f"WITH {O.EDGES[_name]} SELECT src, dst FROM edges")(lambda spark, sf, n=_name: T.GRAPHS[n](spark, sf))
    query(
        f"graph_stats_{_name}",
        f"WITH {O.EDGES[_name]}, {O.NODES} SELECT count(*) AS n, CAST(sum(deg) AS BIGINT) AS m, CAST(max(deg) AS BIGINT) AS max_deg, round(avg(deg), 6) AS mean_deg, count(CASE WHEN deg = 0 THEN 1 END) AS n_dangling FROM nodes",
    )(lambda spark, sf, n=_name: G.stats(T.GRAPHS[n](spark, sf)).withColumn("max_deg", F.col("max_deg").cast("long")))


@query(
    "graph_embedding_knn",
    """WITH v AS (SELECT vec_id, CAST(embedding AS DOUBLE[]) AS x FROM embeddings),
c AS (SELECT a.vec_id AS src, b.vec_id AS dst, list_dot_product(a.x, b.x) / (sqrt(list_dot_product(a.x, a.x)) * sqrt(list_dot_product(b.x, b.x))) AS cos FROM v a JOIN v b ON a.vec_id <> b.vec_id)
SELECT src, dst FROM (SELECT src, dst, row_number() OVER (PARTITION BY src ORDER BY cos DESC, dst) AS r FROM c) WHERE r <= 10""",
)
def graph_embedding_knn(spark, sf):
    return T.embedding_knn(spark, sf)


@query("graph_nation_tree", "SELECT CAST(n_nationkey AS BIGINT) AS src, CAST(n_regionkey AS BIGINT) + 1000000000 AS dst FROM nation")
def graph_nation_tree(spark, sf):
    return T.nation_tree(spark, sf)


@query("graph_symmetrise", f"WITH {O.EDGES['next_user']} SELECT src, dst FROM edges UNION SELECT dst, src FROM edges")
def graph_symmetrise(spark, sf):
    return G.symmetrise(T.next_user(spark, sf))


@query("graph_reverse", f"WITH {O.EDGES['next_part']} SELECT dst AS src, src AS dst FROM edges")
def graph_reverse(spark, sf):
    return G.reverse(T.next_part(spark, sf))


@query("graph_dangling", f"WITH {O.EDGES['page_links']}, {O.NODES} SELECT id FROM nodes WHERE deg = 0")
def graph_dangling(spark, sf):
    return G.degrees(T.page_links(spark, sf)).where("deg = 0").select("id")


@query("graph_asymmetric_edges", f"WITH {O.EDGES['next_part']} SELECT e.src, e.dst FROM edges e ANTI JOIN edges r ON e.src = r.dst AND e.dst = r.src")
def graph_asymmetric_edges(spark, sf):
    return G.asymmetric(T.next_part(spark, sf))


@query("graph_degree_histogram", f"WITH {O.EDGES['customer_part']}, {O.NODES} SELECT deg, count(*) AS n_nodes FROM nodes GROUP BY deg")
def graph_degree_histogram(spark, sf):
    return G.degree_histogram(T.customer_part(spark, sf)).withColumn("deg", F.col("deg").cast("long"))


@query("graph_dense_ids", f"WITH {O.EDGES['next_user']}, {O.NODES}, r AS (SELECT id, row_number() OVER (ORDER BY id) - 1 AS new_id FROM nodes) SELECT a.new_id AS src, b.new_id AS dst FROM edges JOIN r a ON a.id = src JOIN r b ON b.id = dst")
def graph_dense_ids(spark, sf):
    return G.dense_ids(T.next_user(spark, sf))[0]


@query("graph_k_core")
def graph_k_core(spark, sf):
    return G.k_core(T.customer_supplier(spark, sf), 8)


@query("graph_giant_component")
def graph_giant_component(spark, sf):
    return G.giant(T.customer_part(spark, sf))


@query("sources_random", f"WITH {O.graph('customer_part', 20)} SELECT src FROM s")
def sources_random(spark, sf):
    return sources(graph_of(spark, sf, "customer_part"), 20)


@query("sources_inactive_customers", "SELECT o_custkey AS src FROM orders GROUP BY o_custkey HAVING max(o_orderdate) < TIMESTAMP '2001-01-01'")
def sources_inactive_customers(spark, sf):
    return T.inactive_customers(spark, sf)


@query("sources_inactive_users", "SELECT user_id AS src FROM events GROUP BY user_id HAVING max(ts) < TIMESTAMP '2024-01-30'")
def sources_inactive_users(spark, sf):
    return T.inactive_users(spark, sf)


# bounds
def _bound(name: str, sql: str, expr, label: str, graph: str = "customer_part"):
    @query(name, f"WITH {O.graph(graph)} SELECT id, round({sql}, 9) AS {label} FROM nodes, params WHERE deg > 0")
    def run(spark, sf):
        g = graph_of(spark, sf, graph)
        c = CFG.filled(g.n)
        return g.nodes.where("deg > 0").select("id", F.round(expr(c, g), 9).alias(label))


_bound("neighbor_floor", "alpha * (1 - alpha) / deg", lambda c, g: bounds.neighbor_floor(F.col("deg"), c.alpha), "floor")
_bound("walk_budget", "a * lf * deg / (eps * eps * alpha * (1 - alpha))", lambda c, g: bounds.walk_budget(F.col("deg"), c), "budget")
_bound("walk_budget_loose", "a * lf / (eps * eps * delta)", lambda c, g: F.lit(bounds.walk_budget_loose(c)), "budget")
_bound("global_threshold", "eps / sqrt(m) * sqrt(delta / (a * lf))", lambda c, g: F.lit(bounds.global_threshold(c, g.m)), "r_max")
_bound("global_threshold_tight", "eps / sqrt(m) * sqrt(alpha * (1 - alpha) / deg / (a * lf))", lambda c, g: bounds.global_threshold_tight(F.col("deg"), c, g.m), "r_max")
_bound("pair_threshold", "eps * sqrt(m * delta / (n * ln(n)))", lambda c, g: F.lit(bounds.pair_threshold(c, g.n, g.m)), "r_max")
_bound("pair_threshold_tight", "eps * sqrt(m * alpha * (1 - alpha) / (deg * n * ln(n)))", lambda c, g: bounds.pair_threshold_tight(F.col("deg"), c, g.n, g.m), "r_max")


@query("walk_budget_pruned", f"WITH {O.graph('part_copurchase')} SELECT id, round(a * lf / (eps * eps * greatest(delta, alpha * (1 - alpha) / deg)), 6) AS budget FROM nodes, params WHERE deg > 0")
def walk_budget_pruned(spark, sf):
    from dataclasses import replace

    g = graph_of(spark, sf, "part_copurchase")
    return g.nodes.where("deg > 0").select("id", r6(bounds.walk_budget(F.col("deg"), replace(CFG.filled(g.n), use_delta=True))).alias("budget"))


@query("budget_loss_sources", f"WITH {O.graph('part_copurchase')} SELECT id, deg FROM nodes, params WHERE alpha * (1 - alpha) / deg < delta AND deg > 0")
def budget_loss_sources(spark, sf):
    """Sources whose floor is below delta, so that the tight budget is the larger one."""
    g = graph_of(spark, sf, "part_copurchase")
    c = CFG.filled(g.n)
    return g.nodes.where(F.col("deg") > 0).where(bounds.neighbor_floor(F.col("deg"), c.alpha) < c.delta).select("id", F.col("deg").cast("long").alias("deg"))


_PREDICT = {
    "monte_carlo": "sum(ln(n) / (eps * eps * delta))",
    "monte_carlo_tight": "sum(ln(n) / (eps * eps) / (alpha * (1 - alpha) / deg))",
    "pair": "sum(deg * sqrt(m * ln(n) / (n * eps * eps * delta)))",
    "pair_tight": "sum(deg * sqrt(m * ln(n) / (n * eps * eps * alpha * (1 - alpha)) * deg))",
    "push_walk": "sum(sqrt(a * m * lf / (eps * eps * delta)))",
    "push_walk_tight": "sum(sqrt(m * lf) / eps * sqrt(deg))",
    "adaptive": "sum(deg * ln(n) / (eps * eps))",
}


@query("predicted_cost_by_method", f"WITH {O.graph('customer_part')} " + " UNION ALL ".join(f"SELECT '{k}' AS method, round({v}, 2) AS cost FROM nodes, params WHERE deg > 0" for k, v in _PREDICT.items()))
def predicted_cost_by_method(spark, sf):
    g = graph_of(spark, sf, "customer_part")
    c = CFG.filled(g.n)
    x = g.nodes.where("deg > 0").agg(*[F.round(F.sum(bounds.predicted_cost(k, F.col("deg"), g.n, g.m, c)), 2).alias(k) for k in _PREDICT])
    return x.select(F.explode(F.array(*[F.struct(F.lit(k).alias("method"), F.col(k).alias("cost")) for k in _PREDICT])).alias("x")).select("x.*")


# pushing
_P = lambda g, k, rule, rounds: f"WITH RECURSIVE {O.graph(g, k)}, {O.push(rule, rounds)}"
_STATE = "SELECT src, node, round(residue, 9) AS residue, round(reserve, 9) AS reserve FROM state WHERE residue > 0 OR reserve > 0"


def _shown(state):
    return state.where("residue > 0 or reserve > 0").select("src", "node", F.round("residue", 9).alias("residue"), F.round("reserve", 9).alias("reserve"))


@query("push_one_round", f"{_P('customer_part', K, 'residue > 0', 1)} {_STATE}")
def push_one_round(spark, sf):
    g = graph_of(spark, sf, "customer_part")
    c = CFG.filled(g.n)
    return _shown(push.push_round(push.start(sources(g, K), g, push.budget_of(c)), g, F.col("residue") > 0, c))


for _g in ("customer_supplier", "customer_part", "next_part", "next_user", "page_links", "skewed"):
    query(f"adaptive_push_state_{_g}", f"{_P(_g, K, O.ADAPTIVE, 12)} {_STATE}")(lambda spark, sf, n=_g: _shown_state(spark, sf, n))
    query(
        f"adaptive_push_cost_{_g}",
        f"{_P(_g, K, O.ADAPTIVE, 12)} SELECT src, CAST(sum(pushed) AS BIGINT) AS push_cost, round(sum(residue), 9) AS r_sum, sum(pushed) <= max(w) AS within_budget FROM state GROUP BY src",
    )(lambda spark, sf, n=_g: _totals(spark, sf, n).select("src", F.col("pushed").alias("push_cost"), F.round("residue", 9).alias("r_sum"), (F.col("pushed") <= F.col("w")).alias("within_budget")))


@query("adaptive_push_relational", f"{_P('customer_part', K, O.ADAPTIVE, 12)} {_STATE}")
def adaptive_push_relational(spark, sf):
    """The same state by joins instead of the broadcast kernel."""
    g = graph_of(spark, sf, "customer_part")
    c = CFG.filled(g.n)
    return _shown(push.run(push.start(sources(g, K), g, push.budget_of(c)), g, push.adaptive(c), c)[0])


@query("adaptive_frontier", f"{_P('customer_part', K, O.ADAPTIVE, 12)} SELECT count(*) AS n_left FROM state WHERE residue > deg / (0.2 * w)")
def adaptive_frontier(spark, sf):
    return _totals(spark, sf, "customer_part").agg(F.coalesce(F.sum("n_left"), F.lit(0)).alias("n_left"))


_R = "(SELECT eps / sqrt(m) * sqrt(delta / (a * lf)) FROM params)"


@query("global_push_state", f"{_P('customer_part', 3, f'residue > deg * {_R}', 24)} {_STATE}")
def global_push_state(spark, sf):
    g = graph_of(spark, sf, "customer_part")
    c = CFG.filled(g.n)
    r = bounds.global_threshold(c, g.m)
    return _shown_state(spark, sf, "customer_part", 3, push.global_rule(r), F.lit(r))


@query("global_push_cost", f"{_P('customer_part', 3, f'residue > deg * {_R}', 24)} SELECT src, CAST(sum(pushed) AS BIGINT) AS push_cost, round(sum(residue), 9) AS r_sum FROM state GROUP BY src")
def global_push_cost(spark, sf):
    g = graph_of(spark, sf, "customer_part")
    r = bounds.global_threshold(CFG.filled(g.n), g.m)
    return _totals(spark, sf, "customer_part", 3, push.global_rule(r), F.lit(r)).select("src", F.col("pushed").alias("push_cost"), F.round("residue", 9).alias("r_sum"))


@query("forward_push_only", f"{_P('next_part', K, 'residue > deg * 0.0001', 40)} SELECT e.src, e.dst, round(coalesce(reserve, 0), 6) AS score FROM edges e JOIN s USING (src) LEFT JOIN state t ON t.src = e.src AND t.node = e.dst")
def forward_push_only(spark, sf):
    g = graph_of(spark, sf, "next_part")
    return baselines.forward_push_only(g, sources(g, K), 0.0001, CFG.filled(g.n)).select("src", "dst", r6("score").alias("score"))


@query("push_mass_check", f"{_P('customer_part', K, O.ADAPTIVE, 12)} SELECT src, round(sum(residue) + sum(reserve), 9) AS mass FROM state GROUP BY src")
def push_mass_check(spark, sf):
    return _totals(spark, sf, "customer_part").select("src", F.round(F.col("residue") + F.col("reserve"), 9).alias("mass"))


_ABL = {"never": ("false", 0), "rounds_1": ("residue > 0", 1), "rounds_2": ("residue > 0", 2), "adaptive": (O.ADAPTIVE, 12)}


def _ablation_sql() -> str:
    parts = []
    for name, (rule, k) in _ABL.items():
        parts.append(f"SELECT '{name}' AS rule, src, push_cost, walk_mass FROM (WITH RECURSIVE {O.graph('customer_part', K)}, {O.push(rule, k)} SELECT src, CAST(sum(pushed) AS BIGINT) AS push_cost, round(sum(residue) * max(w), 4) AS walk_mass FROM state GROUP BY src)")
    return " UNION ALL ".join(parts)


@query("rule_ablation_cost", _ablation_sql())
def rule_ablation_cost(spark, sf):
    """Push cost and walks left under four push rules, on the same sources."""
    g = graph_of(spark, sf, "customer_part")
    c = CFG.filled(g.n)
    s = sources(g, K)
    out = None
    for name, rule in (("never", push.never()), ("rounds_1", push.fixed_rounds(1)), ("rounds_2", push.fixed_rounds(2)), ("adaptive", push.adaptive(c))):
        st = methods.pushed_state(g, s, c, rule, push.budget_of(c), 1 / (F.lit(c.alpha) * F.col("w")) if name == "adaptive" else None)
        x = st.groupBy("src").agg(F.sum("pushed").alias("push_cost"), F.round(F.sum("residue") * F.max("w"), 4).alias("walk_mass")).select(F.lit(name).alias("rule"), "src", "push_cost", "walk_mass")
        out = x if out is None else out.unionByName(x)
    return out


@query(
    "reverse_push_state",
    f"""WITH RECURSIVE {O.graph('customer_part', 3)},
inw AS (SELECT e.dst AS node, e.src AS up, d.deg AS up_deg FROM edges e JOIN nodes d ON d.id = e.src UNION ALL SELECT id, NULL, NULL FROM nodes),
st AS (SELECT 0 AS k, src AS target, src AS node, CAST(1 AS DOUBLE) AS residue, CAST(0 AS DOUBLE) AS reserve FROM s
  UNION ALL SELECT k + 1, target, coalesce(up, node), sum(CASE WHEN up IS NOT NULL THEN 0.8 * residue / up_deg WHEN hit THEN 0 ELSE residue END), sum(CASE WHEN up IS NOT NULL THEN 0 WHEN hit THEN reserve + 0.2 * residue ELSE reserve END)
  FROM (SELECT *, residue > 0.01 AS hit FROM st WHERE k < 30) AS x JOIN inw USING (node) WHERE up IS NULL OR hit GROUP BY k, target, coalesce(up, node))
SELECT target, node, round(residue, 9) AS residue, round(reserve, 9) AS reserve FROM st WHERE k = 30""",
)
def reverse_push_state(spark, sf):
    g = graph_of(spark, sf, "customer_part")
    t = sources(g, 3).select(F.col("src").alias("target"), F.lit(0.01).alias("r_max"))
    return push.reverse_push(g, t, CFG.filled(g.n)).select("target", "node", F.round("residue", 9).alias("residue"), F.round("reserve", 9).alias("reserve"))


# walks
_NEED100 = "SELECT src, src AS start, 200 AS cnt, 1.0 / 200 AS credit FROM s"


def _need100(spark, sf, name):
    g = graph_of(spark, sf, name)
    return g, sources(g, 10).select(F.col("src").alias("start"), F.lit(0).cast("long").alias("lo"), F.lit(200).cast("long").alias("hi"))


@query("walk_lengths", f"WITH RECURSIVE {O.graph('customer_part', 10)}, {O.replay(_NEED100)} SELECT CAST(steps AS BIGINT) AS steps, count(*) AS n_walks FROM ends GROUP BY steps")
def walk_lengths(spark, sf):
    g, need = _need100(spark, sf, "customer_part")
    return walks.lengths(need, g, CFG)


for _g in ("customer_part", "page_links", "next_user"):
    query(f"walk_ends_{_g}", f"WITH RECURSIVE {O.graph(_g, 10)}, {O.replay(_NEED100)} SELECT start, CAST(idx AS BIGINT) AS idx, stop, CAST(steps AS BIGINT) AS steps FROM ends")(lambda spark, sf, n=_g: walks.simulate(_need100(spark, sf, n)[1], graph_of(spark, sf, n), CFG))


@query("walk_ends_relational", f"WITH RECURSIVE {O.graph('customer_part', 10)}, {O.replay(_NEED100)} SELECT start, CAST(idx AS BIGINT) AS idx, stop, CAST(steps AS BIGINT) AS steps FROM ends")
def walk_ends_relational(spark, sf):
    g, need = _need100(spark, sf, "customer_part")
    return walks.simulate(need, g, CFG, "relational")


_M7 = lambda g, k, tail="": f"WITH RECURSIVE {O.graph(g, k)}, {O.push(O.ADAPTIVE, 12)}, {O.replay(O.NEED)}, {O.ANSWER} {tail}"


@query("walk_store_need", f"{_P('customer_part', K, O.ADAPTIVE, 12)}, need AS ({O.NEED}) SELECT start, max(cnt) AS need FROM need GROUP BY start")
def walk_store_need(spark, sf):
    _, c, _, st = _state(spark, sf, "customer_part")
    return walk_store.most_needed(walk_store.plan(st, c))


@query("walk_store_prefix_hits", _M7("customer_part", 3, "SELECT src, dst, round(hit, 6) AS hit FROM hit"))
def walk_store_prefix_hits(spark, sf):
    g, c, s, st = _state(spark, sf, "customer_part", 3)
    need = stored(walk_store.plan(st, c), "need")
    keep = walk_store.WalkStore(g, c)
    keep.extend(walk_store.most_needed(need))
    return walk_store.hits(need, keep.ends, None).select("src", "dst", r6("hit").alias("hit"))


@query("walk_store_bound_check", f"{_P('customer_part', K, O.ADAPTIVE, 12)}, need AS ({O.NEED}), mx AS (SELECT start, max(cnt) AS have FROM need GROUP BY start) SELECT count(*) AS n_starts, CAST(sum(have) AS BIGINT) AS n_walks, count(CASE WHEN have > ceil(deg / 0.2) THEN 1 END) AS n_over FROM mx JOIN nodes ON id = start")
def walk_store_bound_check(spark, sf):
    g, c, s, st = _state(spark, sf, "customer_part")
    keep = walk_store.WalkStore(g, c)
    keep.extend(walk_store.most_needed(walk_store.plan(st, c)))
    return keep.stats().agg(F.count("*").alias("n_starts"), F.sum("have").alias("n_walks"), F.count(F.when(F.col("have") > F.col("bound"), 1)).alias("n_over"))


# methods
_SCORES = "SELECT src, dst, round(score, 6) AS score FROM answer"


def _answer(result):
    return result.answer.select("src", "dst", r6("score").alias("score"))


def _m7(spark, sf, name, k=K, **how):
    g = graph_of(spark, sf, name)
    return g, methods.adaptive_one_hop(g, sources(g, k), CFG, **how)


query("one_hop_adaptive", _M7("customer_part", K, _SCORES))(lambda spark, sf: _answer(_m7(spark, sf, "customer_part")[1]))
for _g in ("customer_supplier", "next_part", "next_user", "page_links", "skewed"):
    query(f"one_hop_adaptive_{_g}", _M7(_g, 3, _SCORES))(lambda spark, sf, n=_g: _answer(_m7(spark, sf, n, 3)[1]))


@query("one_hop_cost", _M7("customer_part", K, "SELECT src, round(max(w), 4) AS budget, CAST(sum(pushed) AS BIGINT) AS push_cost, CAST(sum(CASE WHEN residue > 0 THEN ceil(residue * w - 1e-9) ELSE 0 END) AS BIGINT) AS walk_cost FROM state GROUP BY src"))
def one_hop_cost(spark, sf):
    return _m7(spark, sf, "customer_part")[1].cost.select("src", F.round("budget", 4).alias("budget"), "push_cost", "walk_cost")


def _s_with(budget: str, g: str, k: int) -> str:
    return O.graph(g, k).replace("a * lf * deg / (eps * eps * alpha * (1 - alpha)) AS w", f"{budget} AS w")


_DELTA_W = "a * lf / (eps * eps * greatest(delta, alpha * (1 - alpha) / deg))"


@query("one_hop_delta_pruned", f"WITH RECURSIVE {_s_with(_DELTA_W, 'part_copurchase', 3)}, {O.push(O.ADAPTIVE, 12)}, {O.replay(O.NEED)}, {O.ANSWER} {_SCORES}")
def one_hop_delta_pruned(spark, sf):
    g = graph_of(spark, sf, "part_copurchase")
    return _answer(methods.delta_pruned_one_hop(g, sources(g, 3), CFG))


@query("one_hop_generic_never", f"WITH RECURSIVE {O.graph('customer_part', 2)}, {O.push('false', 0)}, {O.replay(O.NEED)}, {O.ANSWER} {_SCORES}")
def one_hop_generic_never(spark, sf):
    g = graph_of(spark, sf, "customer_part")
    return _answer(baselines.monte_carlo(g, sources(g, 2), CFG, tight=True))


@query("one_hop_single_source", _M7("customer_part", 2, "SELECT src, dst, round(sum(score), 6) AS score FROM (SELECT src, node AS dst, reserve AS score FROM state WHERE reserve > 0 UNION ALL SELECT src, dst, hit FROM hit) GROUP BY src, dst"))
def one_hop_single_source(spark, sf):
    return _answer(_m7(spark, sf, "customer_part", 2, output="single_source")[1])


@query("top_senders", _M7("customer_part", K, "SELECT src, dst, round(score, 6) AS score, CAST(r AS INTEGER) AS rank FROM (SELECT *, row_number() OVER (PARTITION BY src ORDER BY round(score, 9) DESC, dst) AS r FROM answer) WHERE r <= 3"))
def top_senders(spark, sf):
    a = _m7(spark, sf, "customer_part")[1].answer.withColumn("score", F.round("score", 9))
    return methods.top_k(a, 3).withColumn("score", r6("score"))


@query("one_hop_reuse_none")
def one_hop_reuse_none(spark, sf):
    return _answer(_m7(spark, sf, "customer_part", None, reuse="none")[1])


@query("one_hop_reuse_eager", _M7("next_user", 3, _SCORES))
def one_hop_reuse_eager(spark, sf):
    return _answer(_m7(spark, sf, "next_user", 3, reuse="eager")[1])


# cover: the supplier side of the customer-supplier graph, and a matching
_SIDE = "cover AS (SELECT id FROM nodes WHERE (id >= 1000000000) = (SELECT 2 * count(CASE WHEN id < 1000000000 THEN 1 END) > count(*) FROM nodes))"


@query("cover_side", f"WITH {O.graph('customer_supplier')}, {_SIDE} SELECT id FROM cover")
def cover_side(spark, sf):
    return cover.side_cover(graph_of(spark, sf, "customer_supplier"), T.OFFSET)


@query("cover_side_stats", f"WITH {O.graph('customer_supplier')}, {_SIDE} SELECT count(c.id) AS cover_size, count(*) AS n, round(count(c.id) / count(*), 6) AS node_share, round(sum(CASE WHEN c.id IS NULL THEN 0 ELSE deg END) / sum(deg), 6) AS degree_share FROM nodes LEFT JOIN cover c USING (id)")
def cover_side_stats(spark, sf):
    g = graph_of(spark, sf, "customer_supplier")
    return cover.stats(g, cover.side_cover(g, T.OFFSET))


@query("cover_uncovered_by_suppliers", f"WITH {O.graph('customer_part')}, c AS (SELECT id FROM nodes WHERE id % 3 <> 0) SELECT src, dst FROM edges e WHERE NOT EXISTS (SELECT 1 FROM c WHERE c.id = e.src) AND NOT EXISTS (SELECT 1 FROM c WHERE c.id = e.dst)")
def cover_uncovered_by_suppliers(spark, sf):
    """Edges that a set which is no cover leaves untouched."""
    g = graph_of(spark, sf, "customer_part")
    return cover.uncovered(g.edges, g.nodes.where("id % 3 <> 0").select("id"))


@query("cover_is_valid")
def cover_is_valid(spark, sf):
    """Edges without an end in the matching cover (none), and its size; tests replay the matching edge by edge."""
    g = graph_of(spark, sf, "customer_part")
    c = stored(cover.matching_cover(g.edges), "cover")
    return cover.uncovered(g.edges, c).agg(F.count("*").alias("n_uncovered")).crossJoin(c.agg(F.count("*").alias("cover_size")))  # one row each


@query("cover_matching")
def cover_matching(spark, sf):
    return cover.matching_cover(graph_of(spark, sf, "next_user").edges.unionByName(G.reverse(graph_of(spark, sf, "next_user").edges)).distinct())


@query("cover_split_delta", f"WITH {O.graph('customer_supplier', 50)} SELECT e.src, bool_and(alpha * (1 - alpha) / d.deg >= 0.001) AS mirrorable FROM edges e JOIN s USING (src) JOIN nodes d ON d.id = e.dst, params GROUP BY e.src")
def cover_split_delta(spark, sf):
    g = graph_of(spark, sf, "customer_supplier")
    return cover.split_mirrorable(g, sources(g, 50), CFG.filled(g.n), 0.001)


@query(
    "one_hop_cover_side",
    f"""WITH RECURSIVE {O.EDGES['customer_supplier']}, {O.NODES}, {O.params()},
q AS (SELECT id AS src FROM nodes WHERE id < 1000000000 ORDER BY md5(concat_ws('|', '7', id)) LIMIT 3),
s AS (SELECT DISTINCT e.dst AS src, d.deg, a * lf * d.deg / (eps * eps * alpha * (1 - alpha)) AS w FROM edges e JOIN q USING (src) JOIN nodes d ON d.id = e.dst, params WHERE e.dst % 10 = 3),
{O.push(O.ADAPTIVE, 12)}, {O.replay(O.NEED)}, {O.ANSWER}
SELECT x.dst AS src, x.src AS dst, round(score * ds.deg / dt.deg, 6) AS score FROM answer x JOIN q ON q.src = x.dst JOIN nodes ds ON ds.id = x.src JOIN nodes dt ON dt.id = x.dst""",
)
def one_hop_cover_side(spark, sf):
    """A replay of mirroring: every tenth supplier solved, three customers mirrored; the whole is one_hop_cover_side_all."""
    g = graph_of(spark, sf, "customer_supplier")
    q = stored(T.random_sources(g.nodes.where(F.col("id") < T.OFFSET), 3), "q")
    s = g.edges.join(q, "src", "left_semi").where("dst % 10 = 3").select(F.col("dst").alias("src")).distinct()
    solved = methods.adaptive_one_hop(g, stored(s, "side"), CFG).answer
    back = solved.join(q.withColumnRenamed("src", "dst"), "dst", "left_semi").select("src", "dst", "score")
    return estimate.mirror(back, g).select("src", "dst", r6("score").alias("score"))


@query("one_hop_cover_side_all")
def one_hop_cover_side_all(spark, sf):
    """The whole side cover solved, and every edge of every uncovered source mirrored."""
    g = graph_of(spark, sf, "customer_supplier")
    return _answer(methods.cover_one_hop(g, T.all_sources(g.nodes), CFG.from_map({"rng": "xxhash"}), cover=cover.side_cover(g, T.OFFSET)))


@query("one_hop_cover_matching")
def one_hop_cover_matching(spark, sf):
    g = graph_of(spark, sf, "customer_supplier")
    return _answer(methods.cover_one_hop(g, T.all_sources(g.nodes), CFG.from_map({"rng": "xxhash"})))


@query("mirror_identity", f"WITH RECURSIVE {O.graph('customer_supplier', 2)}, {O.truth()} SELECT t.src, t.dst, round(t.pi * s.deg / d.deg, 6) AS mirrored FROM truth t JOIN s USING (src) JOIN nodes d ON d.id = t.dst JOIN edges e ON e.src = t.src AND e.dst = t.dst")
def mirror_identity(spark, sf):
    g = graph_of(spark, sf, "customer_supplier")
    t = baselines.power_iteration(g, sources(g, 2), CFG).withColumnRenamed("pi", "score")
    return estimate.mirror(t, g).select(F.col("dst").alias("src"), F.col("src").alias("dst"), r6("score").alias("mirrored"))


# baselines
@query("power_iteration_one_hop", f"WITH RECURSIVE {O.graph('customer_part', 3)}, {O.truth()} SELECT t.src, t.dst, round(pi, 6) AS pi FROM truth t JOIN edges e ON e.src = t.src AND e.dst = t.dst")
def power_iteration_one_hop(spark, sf):
    g = graph_of(spark, sf, "customer_part")
    return baselines.power_iteration(g, sources(g, 3), CFG).select("src", "dst", r6("pi").alias("pi"))


@query("power_iteration_all_dangling", f"WITH RECURSIVE {O.graph('page_links', 5)}, {O.truth()} SELECT src, dst, round(pi, 6) AS pi FROM truth")
def power_iteration_all_dangling(spark, sf):
    g = graph_of(spark, sf, "page_links")
    return baselines.power_iteration(g, sources(g, 5), CFG, restrict=False).select("src", "dst", r6("pi").alias("pi"))


_LOOSE_W = "a * lf / (eps * eps * delta)"


@query("monte_carlo", f"WITH RECURSIVE {_s_with(_LOOSE_W, 'next_user', 3)}, {O.push('false', 0)}, {O.replay(O.NEED)}, {O.ANSWER} {_SCORES}")
def monte_carlo(spark, sf):
    g = graph_of(spark, sf, "next_user")
    return _answer(baselines.monte_carlo(g, sources(g, 3), CFG))


query("monte_carlo_tight", f"WITH RECURSIVE {O.graph('next_part', 3)}, {O.push('false', 0)}, {O.replay(O.NEED)}, {O.ANSWER} {_SCORES}")(lambda spark, sf: _answer(baselines.monte_carlo(graph_of(spark, sf, "next_part"), sources(graph_of(spark, sf, "next_part"), 3), CFG, tight=True)))
query("push_walk_global", f"WITH RECURSIVE {_s_with(_LOOSE_W, 'next_user', 3)}, {O.push(f'residue > deg * {_R}', 30)}, {O.replay(O.NEED)}, {O.ANSWER} {_SCORES}")(lambda spark, sf: _answer(baselines.global_push_walk(graph_of(spark, sf, "next_user"), sources(graph_of(spark, sf, "next_user"), 3), CFG)))
_RT = "(SELECT eps / sqrt(m) FROM params) * sqrt(0.16 / src_deg / (SELECT a * lf FROM params))"
query("push_walk_global_tight", f"WITH RECURSIVE {O.graph('customer_part', 3)}, {O.push(f'residue > deg * {_RT}', 48)}, {O.replay(O.NEED)}, {O.ANSWER} {_SCORES}")(lambda spark, sf: _answer(baselines.global_push_walk(graph_of(spark, sf, "customer_part"), sources(graph_of(spark, sf, "customer_part"), 3), CFG, tight=True)))


def _base(name: str, graph: str, run):
    query(name)(lambda spark, sf: run(graph_of(spark, sf, graph), T.all_sources(graph_of(spark, sf, graph).nodes)).select("src", "dst", r6("score").alias("score")))


_X = RankConfig()
_base("push_walk_indexed", "next_user", lambda g, s: baselines.as_one_hop(g, s, _X, "push_walk_indexed"))
_base("bidirectional_pairs", "next_user", lambda g, s: baselines.as_one_hop(g, s, _X, "pair"))
_base("bidirectional_pairs_tight", "next_user", lambda g, s: baselines.as_one_hop(g, s, _X, "pair_tight"))
_base("hub_indexed_pairs", "next_user", lambda g, s: baselines.as_one_hop(g, s, _X, "hub"))
_base("hub_indexed_tight", "next_user", lambda g, s: baselines.as_one_hop(g, s, _X, "hub_tight"))


# measures
@query("measure_floor_violations", f"WITH RECURSIVE {O.graph('customer_part', 3)}, {O.truth()} SELECT count(*) AS n_pairs, count(CASE WHEN pi < 0.16 / s.deg - 1e-9 THEN 1 END) AS n_below FROM truth t JOIN edges e ON e.src = t.src AND e.dst = t.dst JOIN s ON s.src = t.src")
def measure_floor_violations(spark, sf):
    g = graph_of(spark, sf, "customer_part")
    t = baselines.power_iteration(g, sources(g, 3), CFG).join(g.nodes.select(F.col("id").alias("src"), "deg"), "src")
    return t.agg(F.count("*").alias("n_pairs"), F.count(F.when(F.col("pi") < 0.16 / F.col("deg") - 1e-9, 1)).alias("n_below"))


_NDCG = f"""WITH RECURSIVE {O.graph('next_part', 4)}, {O.truth()},
ok AS (SELECT t.src, t.dst, round(pi, 9) AS pi, CASE WHEN t.dst % 2 = 0 THEN round(pi, 9) ELSE 0 END AS score FROM truth t JOIN edges e ON e.src = t.src AND e.dst = t.dst),
r AS (SELECT *, row_number() OVER (PARTITION BY src ORDER BY score DESC, dst) AS r, row_number() OVER (PARTITION BY src ORDER BY pi DESC, dst) AS b FROM ok)
SELECT src, round(sum(pi / log2(r + 1)) / sum(pi / log2(b + 1)), 6) AS ndcg FROM r GROUP BY src"""


@query("measure_ndcg", _NDCG)
def measure_ndcg(spark, sf):
    """NDCG of an order that knows the even neighbours only."""
    g = graph_of(spark, sf, "next_part")
    t = stored(baselines.power_iteration(g, sources(g, 4), CFG).withColumn("pi", F.round("pi", 9)), "truth")
    half = t.where("dst % 2 = 0").select("src", "dst", F.col("pi").alias("score"))
    return measures.ndcg(half, t).select("src", r6("ndcg").alias("ndcg"))


@query("measure_ndcg_adaptive")
def measure_ndcg_adaptive(spark, sf):
    g, res = _m7(spark, sf, "customer_part", None)
    t = baselines.power_iteration(g, T.all_sources(g.nodes), CFG)
    return measures.ndcg(res.answer, t).select("src", r6("ndcg").alias("ndcg"))


_ERRORS = f"""WITH x AS (SELECT a.src, a.dst, abs(score - pi) AS d, abs(score - pi) / pi AS e FROM ({_M7('next_user', 3, 'SELECT src, dst, score FROM answer')}) a
JOIN (WITH RECURSIVE {O.graph('next_user', 3)}, {O.truth()} SELECT src, dst, pi FROM truth) t ON t.src = a.src AND t.dst = a.dst)"""


@query("measure_relative_error", f"{_ERRORS} SELECT count(*) AS n_pairs, round(max(e), 6) AS max_error, round(avg(e), 6) AS mean_error, round(avg(CASE WHEN e > 0.05 THEN 1.0 ELSE 0.0 END), 6) AS share_outside FROM x")
def measure_relative_error(spark, sf):
    """Errors of all pairs of the answer, and the share over a tenth of eps."""
    g, res = _m7(spark, sf, "next_user", 3)
    t = baselines.power_iteration(g, sources(g, 3), CFG)
    return measures.relative_error(res.answer, t, 0.0, 0.05).select("n_pairs", *[r6(c).alias(c) for c in ("max_error", "mean_error", "share_outside")])


@query("measure_absolute_error", f"{_ERRORS} SELECT round(max(d), 6) AS max_abs_error FROM x")
def measure_absolute_error(spark, sf):
    g, res = _m7(spark, sf, "next_user", 3)
    return measures.abs_error(res.answer, baselines.power_iteration(g, sources(g, 3), CFG)).select(r6("max_abs_error").alias("max_abs_error"))


@query("measure_mean_cost", _M7("customer_part", K, "SELECT count(*) AS n_sources, round(avg(p), 4) AS push_cost, round(avg(k), 4) AS walk_cost, round(avg(p + k), 4) AS total, round(avg(p + 0.3 * r), 4) AS weighted FROM (SELECT src, sum(pushed) AS p, sum(CASE WHEN residue > 0 THEN ceil(residue * w - 1e-9) ELSE 0 END) AS k, sum(residue) * max(w) AS r FROM state GROUP BY src)"))
def measure_mean_cost(spark, sf):
    """Mean push cost, walk cost, total and weighted total (c_p 1, c_r 0.3) of a source."""
    return measures.mean_cost(_m7(spark, sf, "customer_part")[1].cost, CFG).select("n_sources", *[F.round(c, 4).alias(c) for c in ("push_cost", "walk_cost", "total", "weighted")])


@query("push_custom_rule", f"{_P('customer_part', K, 'residue > 3 * deg / (0.2 * w)', 12)} {_STATE}")
def push_custom_rule(spark, sf):
    """Pushing by a rule of one's own: three times the adaptive price."""
    return _shown(_state(spark, sf, "customer_part", K, push.custom(lambda: F.col("residue") > 3 * F.col("deg") / (F.lit(0.2) * F.col("w"))))[3])


@query("power_iteration_all_pairs", f"WITH RECURSIVE {O.EDGES['next_user']}, {O.NODES}, {O.params()}, s AS (SELECT id AS src, deg, 1.0 AS w FROM nodes WHERE deg > 0), {O.truth()} SELECT src, dst, round(pi, 6) AS pi FROM truth")
def power_iteration_all_pairs(spark, sf):
    """Every node from every node with an out-neighbour: the quadratic form, for small graphs."""
    g = graph_of(spark, sf, "next_user")
    return baselines.power_iteration(g, T.all_sources(g.nodes), CFG, restrict=False).select("src", "dst", r6("pi").alias("pi"))


@query("power_iteration_restart", f"WITH RECURSIVE {O.graph('page_links', 5)}, {O.push('residue > 0', 93).replace('WHEN hit AND deg = 0 THEN reserve + residue ', '')} SELECT src, node AS dst, round(reserve / sum(reserve) OVER (PARTITION BY src), 6) AS pi FROM state WHERE reserve > 0")
def power_iteration_restart(spark, sf):
    """Walks go back to their source at nodes without out-neighbours; the SQL normalises the walks that stop instead."""
    from dataclasses import replace

    g = graph_of(spark, sf, "page_links")
    return baselines.power_iteration(g, sources(g, 5), replace(CFG, dangling="restart"), restrict=False).select("src", "dst", r6("pi").alias("pi"))


@query("one_hop_adaptive_waves")
def one_hop_adaptive_waves(spark, sf):
    """All sources in waves that share a walk store: the answers are those of one_hop_adaptive_all."""
    g = graph_of(spark, sf, "customer_part")
    c = CFG.filled(g.n)
    whole = g.nodes.where("deg > 0").agg(F.sum(bounds.walk_budget(F.col("deg"), c))).first()[0] or 1.0
    return _answer(methods.in_waves(g, T.all_sources(g.nodes), CFG, whole / 4))


@query("one_hop_thousand_sources")
def one_hop_thousand_sources(spark, sf):
    """A thousand random sources with the fast draws: the batch size of the published time per source."""
    g = graph_of(spark, sf, "customer_part")
    return _answer(methods.adaptive_one_hop(g, T.random_sources(g.nodes, 1000), RankConfig()))


@query("one_hop_restart")
def one_hop_restart(spark, sf):
    """The page graph, whose paths all lead nowhere, with restarts; tests compare it with power iteration."""
    g = graph_of(spark, sf, "page_links")
    return _answer(methods.adaptive_one_hop(g, T.all_sources(g.nodes), RankConfig(dangling="restart")))


@query("dispatch_bins", f"WITH {O.graph('customer_part')}, r AS (SELECT id AS src, deg, row_number() OVER (ORDER BY deg DESC, id) - 1 AS r FROM nodes) SELECT src, CAST(deg AS DOUBLE) AS weight, CAST(CASE WHEN (r // 8) % 2 = 0 THEN r % 8 ELSE 7 - r % 8 END AS INTEGER) AS bin FROM r")
def dispatch_bins(spark, sf):
    return dispatch.snake_bins(graph_of(spark, sf, "customer_part").nodes.select(F.col("id").alias("src"), "deg"), F.col("deg"), 8)


@query("dispatch_waves", f"WITH {O.graph('customer_part')}, r AS (SELECT id AS src, deg, sum(deg) OVER (ORDER BY deg DESC, id ROWS UNBOUNDED PRECEDING) AS run FROM nodes) SELECT src, CAST(deg AS DOUBLE) AS weight, CAST(floor((run - deg) / 10000.0) AS INTEGER) AS wave FROM r")
def dispatch_waves(spark, sf):
    return dispatch.waves(graph_of(spark, sf, "customer_part").nodes.select(F.col("id").alias("src"), "deg"), F.col("deg"), 10000.0)


@query("dispatch_queue_imbalance")
def dispatch_queue_imbalance(spark, sf):
    """Gap between workers against the longest last task, for three orders of the same jobs."""
    d = array("d", (r["deg"] for r in graph_of(spark, sf, "next_user").nodes.select("id", "deg").orderBy("id").toLocalIterator()))  # 8 bytes a job
    rows = [(o, q, *dispatch.imbalance(dispatch.simulate_queue(d, q, o))) for o in ("lpt", "given", "random") for q in (2, 5, 10, 15)]
    return spark.createDataFrame(rows, "job_order string, workers int, gap double, longest_last double")


@query("arm_degree", f"WITH {O.graph('customer_part', K)} SELECT e.src, e.dst, CAST(d.deg AS DOUBLE) AS score FROM edges e JOIN s USING (src) JOIN nodes d ON d.id = e.dst")
def arm_degree(spark, sf):
    g = graph_of(spark, sf, "customer_part")
    return importance.node_arm(g, importance.degree(g), sources(g, K))


@query("arm_global_pagerank", f"WITH RECURSIVE {O.graph('next_user')}, s AS (SELECT -1 AS src, 0 AS deg, 1.0 AS w), adj AS (SELECT e.src AS node, e.dst AS dst FROM edges e UNION ALL SELECT id, NULL FROM nodes), pr AS (SELECT 0 AS k, id AS node, 1.0 / n AS f, CAST(0 AS DOUBLE) AS score FROM nodes, params UNION ALL SELECT k + 1, coalesce(dst, node), sum(CASE WHEN dst IS NULL THEN 0 ELSE 0.8 * f / d.deg END), sum(CASE WHEN dst IS NOT NULL THEN 0 WHEN d.deg = 0 THEN score + f ELSE score + 0.2 * f END) FROM pr JOIN adj USING (node) JOIN nodes d ON d.id = node WHERE k < 93 GROUP BY k, coalesce(dst, node)) SELECT node AS id, round(score, 6) AS score FROM pr WHERE k = 93")
def arm_global_pagerank(spark, sf):
    g = graph_of(spark, sf, "next_user")
    return importance.global_pagerank(g, CFG).select("id", r6("score").alias("score"))


@query("arm_affinity")
def arm_affinity(spark, sf):
    g = graph_of(spark, sf, "next_user")
    w = g.edges.select("src", "dst", ((F.col("src") + F.col("dst")) % 5 + 1).cast("double").alias("weight"))
    return importance.affinity(g, w, 4).select("src", "dst", r6("score").alias("score"))


@query("local_similarity", f"WITH {O.graph('next_user', K)}, two AS (SELECT a.src, b.src AS dst, count(*) AS common, sum(CASE WHEN m.deg > 1 THEN 1 / ln(m.deg) ELSE 0 END) AS aa FROM edges a JOIN s USING (src) JOIN edges b ON a.dst = b.dst JOIN nodes m ON m.id = a.dst GROUP BY 1, 2) SELECT e.src, e.dst, coalesce(common, 0) AS common, round(coalesce(common, 0) / (x.deg + y.deg - coalesce(common, 0)), 6) AS jaccard, round(coalesce(aa, 0), 6) AS adamic_adar FROM edges e JOIN s USING (src) LEFT JOIN two t ON t.src = e.src AND t.dst = e.dst JOIN nodes x ON x.id = e.src JOIN nodes y ON y.id = e.dst")
def local_similarity(spark, sf):
    g = graph_of(spark, sf, "next_user")
    return importance.local_similarity(g, sources(g, K)).select("src", "dst", F.col("common").cast("long").alias("common"), r6("jaccard").alias("jaccard"), r6("adamic_adar").alias("adamic_adar"))


# the batch: every node with an out-neighbour as a source. A replay of all of them is too slow, so these have no SQL.
_SIX = ("customer_supplier", "customer_part", "next_part", "next_user", "page_links", "skewed")
REPLAYED = (
    *[f"adaptive_push_{x}_{g}" for x in ("state", "cost") for g in _SIX], *[f"one_hop_adaptive_{g}" for g in _SIX if g != "customer_part"], *[f"walk_ends_{g}" for g in ("customer_part", "page_links", "next_user")],
    "push_one_round", "adaptive_push_relational", "adaptive_frontier", "global_push_state", "global_push_cost", "forward_push_only", "push_mass_check", "rule_ablation_cost", "reverse_push_state",
    "walk_lengths", "walk_ends_relational", "walk_store_need", "walk_store_prefix_hits", "walk_store_bound_check", "one_hop_adaptive", "one_hop_cost", "one_hop_delta_pruned", "one_hop_generic_never",
    "one_hop_single_source", "one_hop_reuse_eager", "top_senders", "cover_split_delta", "mirror_identity", "power_iteration_one_hop", "power_iteration_all_dangling", "monte_carlo", "monte_carlo_tight",
    "push_walk_global", "push_walk_global_tight", "measure_floor_violations", "measure_ndcg", "measure_relative_error", "arm_degree", "local_similarity",
)
for _name in REPLAYED:
    query(f"{_name}_all")(over_all(_QUERIES[_name]))
