"""Relational, A/B and streaming queries."""

from __future__ import annotations

from pyspark.sql import Window as W
from pyspark.sql import functions as F

from . import oracle as O
from .catalog import CFG, K, graph_of, meetings_of, over_all, query, r6, sources
from .config import RankConfig
from .operators import ab, importance
from .plans import methods
from .sources import tables as T
from .sources.tables import table
from .streaming import events as st

_LOG = "log AS (SELECT ['ppr', 'affinity', 'pagerank', 'degree', 'proximity'][CAST(user_id % 5 AS INTEGER) + 1] AS arm, user_id, CASE WHEN event_type = 'signup' THEN 'return' ELSE event_type END AS step, ts FROM events WHERE event_type IN ('view', 'click', 'signup'))"
_U = "u AS (SELECT arm, user_id, max(CAST(step = 'view' AS INT)) AS v, max(CAST(step = 'click' AS INT)) AS c, max(CAST(step = 'return' AS INT)) AS r FROM log GROUP BY arm, user_id)"
_RATES = "rates AS (SELECT arm, CAST(sum(v) AS BIGINT) AS viewers, CAST(sum(v * c) AS BIGINT) AS clickers, CAST(sum(v * c * r) AS BIGINT) AS returners FROM u GROUP BY arm)"


def _log(spark, sf):
    return ab.log_of(table(spark, sf, "events"))


# A/B
@query("ab_rates", f"WITH {_LOG}, {_U}, {_RATES} SELECT arm, viewers, clickers, returners, round(clickers / nullif(viewers, 0), 6) AS click_rate, round(returners / nullif(clickers, 0), 6) AS through_rate FROM rates")
def ab_rates(spark, sf):
    return ab.rates(_log(spark, sf)).withColumns({c: r6(c) for c in ("click_rate", "through_rate")})


@query(
    "ab_funnel_18_days",
    f"""WITH {_LOG}, f AS (SELECT arm, user_id, min(ts) AS seen FROM log WHERE step = 'view' GROUP BY arm, user_id),
x AS (SELECT f.arm, f.user_id, min(CASE WHEN step = 'click' THEN ts END) AS clicked, max(CASE WHEN step = 'return' THEN ts END) AS returned FROM f JOIN log l USING (arm, user_id) WHERE ts >= seen AND ts <= seen + INTERVAL 18 DAYS GROUP BY f.arm, f.user_id)
SELECT arm, count(*) AS viewers, count(clicked) AS clickers, count(CASE WHEN clicked IS NOT NULL AND returned >= clicked THEN 1 END) AS returners FROM x GROUP BY arm""",
)
def ab_funnel_18_days(spark, sf):
    return ab.funnel(_log(spark, sf))


@query("ab_extra_returns", f"WITH {_LOG}, {_U}, {_RATES}, t AS (SELECT arm, clickers / viewers * (returners / clickers) AS x FROM rates) SELECT a.arm, round(1000000 * (a.x - b.x), 4) AS extra FROM t a, t b WHERE b.arm = 'affinity'")
def ab_extra_returns(spark, sf):
    return ab.extra_returns(ab.rates(_log(spark, sf)), "affinity", 1_000_000).withColumn("extra", F.round("extra", 4))


_INTER = "inter AS (SELECT o_custkey AS a, l_suppkey + 1000000000 AS b, CASE CAST(l_linenumber % 3 AS INT) WHEN 0 THEN 'battle' WHEN 1 THEN 'chat' ELSE 'gift' END AS kind, CAST(date_trunc('month', o_orderdate) AS DATE) AS month FROM orders JOIN lineitem ON o_orderkey = l_orderkey)"


def _inter(spark, sf):
    o, li = table(spark, sf, "orders"), table(spark, sf, "lineitem")
    kind = F.when(F.col("l_linenumber") % 3 == 0, "battle").when(F.col("l_linenumber") % 3 == 1, "chat").otherwise("gift")
    return o.join(li, o.o_orderkey == li.l_orderkey).select(F.col("o_custkey").alias("a"), (F.col("l_suppkey") + T.OFFSET).alias("b"), kind.alias("kind"), F.col("o_orderdate").alias("ts"))


@query("arm_proximity_monthly", f"WITH {_INTER} SELECT a, b, month, count(*) AS n FROM inter GROUP BY a, b, month")
def arm_proximity_monthly(spark, sf):
    return importance.proximity(_inter(spark, sf))


@query("arm_proximity_by_kind", f"WITH {_INTER} SELECT a, b, month, nullif(count(CASE WHEN kind = 'battle' THEN 1 END), 0) AS battle, nullif(count(CASE WHEN kind = 'chat' THEN 1 END), 0) AS chat, nullif(count(CASE WHEN kind = 'gift' THEN 1 END), 0) AS gift FROM inter GROUP BY a, b, month")
def arm_proximity_by_kind(spark, sf):
    return importance.proximity(_inter(spark, sf), by_kind=True)


@query("interaction_coverage", f"WITH {O.EDGES['customer_supplier']}, {_INTER}, p AS (SELECT DISTINCT a, b FROM inter WHERE month >= DATE '2001-01-01') SELECT count(*) AS n_edges, count(p.a) AS n_met FROM edges e LEFT JOIN p ON p.a = e.src AND p.b = e.dst")
def interaction_coverage(spark, sf):
    recent = _inter(spark, sf).where("date_trunc('month', ts) >= '2001-01-01'")
    return ab.coverage(T.customer_supplier(spark, sf), recent)


_DEG_PICK = "picks AS (SELECT src, dst AS sender FROM (SELECT e.src, e.dst, row_number() OVER (PARTITION BY e.src ORDER BY d.deg DESC, e.dst) AS r FROM edges e JOIN s USING (src) JOIN nodes d ON d.id = e.dst) WHERE r <= 2)"
_PROX_PICK = "prox AS (SELECT src, dst AS sender FROM (SELECT e.src, e.dst, row_number() OVER (PARTITION BY e.src ORDER BY count(i.a) DESC, e.dst) AS r FROM edges e JOIN s USING (src) JOIN inter i ON i.a = e.src AND i.b = e.dst GROUP BY e.src, e.dst) WHERE r <= 2)"


def _customers(spark, sf, k=40):
    g = graph_of(spark, sf, "customer_supplier")
    return g, T.random_sources(g.nodes.where(F.col("id") < T.OFFSET), k)


_S40 = f"{O.EDGES['customer_supplier']}, {O.NODES}, s AS (SELECT id AS src FROM nodes WHERE id < 1000000000 ORDER BY md5(concat_ws('|', '7', id)) LIMIT 40)"


def _arm_picks(spark, sf):
    g, s = _customers(spark, sf)
    active = g.nodes.select("id")
    one = importance.pick_senders(importance.node_arm(g, importance.degree(g), s), active, 2)
    n = _inter(spark, sf).groupBy(F.col("a").alias("src"), F.col("b").alias("dst")).agg(F.count("*").cast("double").alias("score"))
    other = importance.pick_senders(n.join(s, "src", "left_semi"), active, 2)
    return one, other


@query("pick_senders_degree", f"WITH {_S40}, {_DEG_PICK} SELECT src, sender FROM picks")
def pick_senders_degree(spark, sf):
    return _arm_picks(spark, sf)[0].select("src", "sender")


@query("sender_overlap", f"WITH {_S40}, {_INTER}, {_DEG_PICK}, {_PROX_PICK} SELECT (SELECT count(*) FROM picks) AS n_one, (SELECT count(*) FROM prox) AS n_other, (SELECT count(*) FROM picks JOIN prox USING (src, sender)) AS n_common")
def sender_overlap(spark, sf):
    return ab.sender_overlap(*_arm_picks(spark, sf))


@query("sender_lift", f"WITH {_S40}, {_INTER}, {_DEG_PICK}, {_PROX_PICK}, m AS (SELECT a, b, avg(n) AS n FROM (SELECT a, b, month, count(*) AS n FROM inter GROUP BY a, b, month) GROUP BY a, b), x AS (SELECT avg(coalesce(n, 0)) AS mean_one FROM picks LEFT JOIN m ON a = src AND b = sender), y AS (SELECT avg(coalesce(n, 0)) AS mean_other FROM prox LEFT JOIN m ON a = src AND b = sender) SELECT round(mean_one, 6) AS mean_one, round(mean_other, 6) AS mean_other, round(mean_one / mean_other - 1, 6) AS lift FROM x, y")
def sender_lift(spark, sf):
    one, other = _arm_picks(spark, sf)
    x = ab.interaction_lift(one, other, importance.proximity(_inter(spark, sf)))
    return x.select(*[r6(c).alias(c) for c in x.columns])


# relational operators
@query("op_semi_neighbours", f"WITH {O.graph('customer_part', K)} SELECT e.src, e.dst FROM edges e SEMI JOIN s USING (src)")
def op_semi_neighbours(spark, sf):
    from .operators.estimate import edges_of

    g = graph_of(spark, sf, "customer_part")
    return edges_of(g, sources(g, K))


query("op_semi_neighbours_all")(over_all(op_semi_neighbours))


@query("op_anti_uncovered", f"WITH {O.EDGES['customer_part']} SELECT DISTINCT src FROM edges WHERE src < 1000000000 AND src NOT IN (SELECT o_custkey FROM orders WHERE o_orderdate >= TIMESTAMP '2001-01-01')")
def op_anti_uncovered(spark, sf):
    recent = table(spark, sf, "orders").where("o_orderdate >= '2001-01-01'").select(F.col("o_custkey").alias("src"))
    return T.customer_part(spark, sf).where(f"src < {T.OFFSET}").select("src").distinct().join(recent, "src", "left_anti")


@query("op_full_outer_compare", f"WITH a AS (SELECT DISTINCT o_custkey AS id FROM orders WHERE o_orderdate < TIMESTAMP '1996-01-01'), b AS (SELECT DISTINCT o_custkey AS id FROM orders WHERE o_orderdate >= TIMESTAMP '2001-06-01') SELECT coalesce(a.id, b.id) AS id, a.id IS NOT NULL AS early, b.id IS NOT NULL AS late FROM a FULL JOIN b ON a.id = b.id")
def op_full_outer_compare(spark, sf):
    o = table(spark, sf, "orders")
    a = o.where("o_orderdate < '1996-01-01'").select(F.col("o_custkey").alias("id")).distinct().withColumn("early", F.lit(True))
    b = o.where("o_orderdate >= '2001-06-01'").select(F.col("o_custkey").alias("id")).distinct().withColumn("late", F.lit(True))
    return a.join(b, "id", "full").select("id", F.coalesce("early", F.lit(False)).alias("early"), F.coalesce("late", F.lit(False)).alias("late"))


@query("op_interval_join", f"WITH {_LOG} SELECT v.user_id, v.ts AS seen, c.ts AS clicked FROM log v JOIN log c ON v.user_id = c.user_id AND v.step = 'view' AND c.step = 'click' AND c.ts >= v.ts AND c.ts <= v.ts + INTERVAL 6 HOURS")
def op_interval_join(spark, sf):
    """Interval join by day buckets: a click meets the views of its own and the day before."""
    log = _log(spark, sf)
    v = log.where("step = 'view'").select("user_id", F.col("ts").alias("seen"), F.to_date("ts").alias("d"))
    c = log.where("step = 'click'").select("user_id", F.col("ts").alias("clicked"), F.explode(F.array(F.to_date("ts"), F.date_sub(F.to_date("ts"), 1))).alias("d"))
    return v.join(c, ["user_id", "d"]).where("clicked >= seen and clicked <= seen + INTERVAL 6 HOURS").select("user_id", "seen", "clicked")


@query("op_asof_score", "SELECT user_id, event_id, snapshot FROM (SELECT e.user_id, e.event_id, (SELECT max(p.ts) FROM events p WHERE p.user_id = e.user_id AND p.event_type = 'view' AND p.ts <= e.ts) AS snapshot FROM events e WHERE e.event_type = 'purchase')")
def op_asof_score(spark, sf):
    """The latest view at or before each purchase of a user: one ordered pass per user instead of a range join."""
    ev = table(spark, sf, "events").where("event_type in ('view', 'purchase')")
    w = W.partitionBy("user_id").orderBy("ts").rangeBetween(W.unboundedPreceding, W.currentRow)
    x = ev.withColumn("snapshot", F.max(F.when(F.col("event_type") == "view", F.col("ts"))).over(w))
    return x.where("event_type = 'purchase'").select("user_id", "event_id", "snapshot")


@query("op_prefix_range_join", f"WITH {O.graph('customer_part', 3)}, n AS (SELECT src, CAST(deg % 7 + 1 AS BIGINT) AS cnt FROM s) SELECT src, CAST(i AS BIGINT) AS idx FROM n, generate_series(0, 9) AS g(i) WHERE i < cnt")
def op_prefix_range_join(spark, sf):
    """Prefix of stored numbers below a need, by slicing an array instead of a range join."""
    g = graph_of(spark, sf, "customer_part")
    need = T.random_sources(g.nodes, 3).join(g.nodes.select(F.col("id").alias("src"), "deg"), "src").select("src", (F.col("deg") % 7 + 1).alias("cnt"))
    return need.select("src", F.explode(F.slice(F.sequence(F.lit(0).cast("long"), F.lit(9).cast("long")), F.lit(1), F.col("cnt"))).alias("idx"))


_LI = "SELECT l_returnflag, l_linestatus, count(*) AS n, round(sum(l_quantity), 4) AS qty FROM lineitem"
query("op_cube_report", f"{_LI} GROUP BY CUBE (l_returnflag, l_linestatus)")(lambda spark, sf: table(spark, sf, "lineitem").cube("l_returnflag", "l_linestatus").agg(F.count("*").alias("n"), F.round(F.sum("l_quantity"), 4).alias("qty")))
query("op_rollup_report", f"{_LI} GROUP BY ROLLUP (l_returnflag, l_linestatus)")(lambda spark, sf: table(spark, sf, "lineitem").rollup("l_returnflag", "l_linestatus").agg(F.count("*").alias("n"), F.round(F.sum("l_quantity"), 4).alias("qty")))


@query("op_grouping_sets", f"{_LI} GROUP BY GROUPING SETS ((l_returnflag), (l_linestatus), ())")
def op_grouping_sets(spark, sf):
    d = table(spark, sf, "lineitem")
    return d.groupingSets([[F.col("l_returnflag")], [F.col("l_linestatus")], []], "l_returnflag", "l_linestatus").agg(F.count("*").alias("n"), F.round(F.sum("l_quantity"), 4).alias("qty"))


@query("op_pivot_arms", f"WITH {_LOG} SELECT arm, count(CASE WHEN step = 'view' THEN 1 END) AS view, count(CASE WHEN step = 'click' THEN 1 END) AS click FROM log GROUP BY arm")
def op_pivot_arms(spark, sf):
    return _log(spark, sf).groupBy("arm").pivot("step", ["view", "click"]).count().fillna(0)


@query("op_window_ranks", f"WITH {O.graph('customer_part', K)} SELECT e.src, e.dst, CAST(rank() OVER w AS INTEGER) AS rank, CAST(dense_rank() OVER w AS INTEGER) AS dense, CAST(ntile(4) OVER (PARTITION BY e.src ORDER BY d.deg DESC, e.dst) AS INTEGER) AS quarter, round(percent_rank() OVER w, 6) AS pr, round(cume_dist() OVER w, 6) AS cd FROM edges e JOIN s USING (src) JOIN nodes d ON d.id = e.dst WINDOW w AS (PARTITION BY e.src ORDER BY d.deg DESC)")
def op_window_ranks(spark, sf):
    g = graph_of(spark, sf, "customer_part")
    x = importance.node_arm(g, importance.degree(g), T.random_sources(g.nodes, K))
    w = W.partitionBy("src").orderBy(F.desc("score"))
    return x.select("src", "dst", F.rank().over(w).alias("rank"), F.dense_rank().over(w).alias("dense"), F.ntile(4).over(W.partitionBy("src").orderBy(F.desc("score"), "dst")).alias("quarter"), r6(F.percent_rank().over(w)).alias("pr"), r6(F.cume_dist().over(w)).alias("cd"))


@query("op_window_range_activity", "SELECT event_id, count(*) OVER (PARTITION BY user_id ORDER BY ts RANGE BETWEEN INTERVAL 3 DAYS PRECEDING AND CURRENT ROW) AS n FROM events")
def op_window_range_activity(spark, sf):
    w = W.partitionBy("user_id").orderBy(F.unix_micros(F.col("ts").cast("timestamp"))).rangeBetween(-3 * 86_400_000_000, 0)
    return table(spark, sf, "events").select("event_id", F.count("*").over(w).alias("n"))


@query("op_window_lag_gap", "SELECT event_id, ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) > INTERVAL 1 DAY AS gap FROM events")
def op_window_lag_gap(spark, sf):
    w = W.partitionBy("user_id").orderBy("ts", "event_id")
    return table(spark, sf, "events").select("event_id", (F.col("ts") > F.lag("ts").over(w) + F.expr("INTERVAL 1 DAY")).alias("gap"))


@query("op_topk_pairs", f"WITH {_INTER} SELECT a, b, count(*) AS n FROM inter GROUP BY a, b ORDER BY n DESC, a, b LIMIT 25")
def op_topk_pairs(spark, sf):
    return _inter(spark, sf).groupBy("a", "b").agg(F.count("*").alias("n")).orderBy(F.desc("n"), "a", "b").limit(25)


@query("op_offset_page", "SELECT o_orderkey, o_totalprice FROM orders ORDER BY o_totalprice DESC, o_orderkey LIMIT 20 OFFSET 40")
def op_offset_page(spark, sf):
    return table(spark, sf, "orders").select("o_orderkey", "o_totalprice").orderBy(F.desc("o_totalprice"), "o_orderkey").offset(40).limit(20)


@query("op_union_arms", f"WITH {_S40}, {_INTER}, {_DEG_PICK}, {_PROX_PICK} SELECT src, sender FROM picks UNION SELECT src, sender FROM prox")
def op_union_arms(spark, sf):
    one, other = _arm_picks(spark, sf)
    return one.select("src", "sender").unionByName(other.select("src", "sender")).distinct()


@query("op_intersect_senders", f"WITH {_S40}, {_INTER}, {_DEG_PICK}, {_PROX_PICK} SELECT src, sender FROM picks INTERSECT SELECT src, sender FROM prox")
def op_intersect_senders(spark, sf):
    one, other = _arm_picks(spark, sf)
    return one.select("src", "sender").intersect(other.select("src", "sender"))


@query("op_except_sources", f"WITH {_S40}, {_INTER}, {_DEG_PICK}, {_PROX_PICK} SELECT src, sender FROM picks EXCEPT SELECT src, sender FROM prox")
def op_except_sources(spark, sf):
    one, other = _arm_picks(spark, sf)
    return one.select("src", "sender").exceptAll(other.select("src", "sender"))


@query("op_degree_aggregates", f"WITH {O.graph('customer_part')} SELECT count(*) AS n, CAST(sum(deg) AS BIGINT) AS m, CAST(min(deg) AS BIGINT) AS lo, CAST(max(deg) AS BIGINT) AS hi, round(avg(deg), 6) AS mean, round(stddev_samp(deg), 6) AS sd, round(quantile_cont(deg, 0.5), 6) AS median, count_if(deg > 30) AS n_large, bool_and(deg > 0) AS all_positive, max_by(id, deg * 10000000000 - id) AS top_id FROM nodes")
def op_degree_aggregates(spark, sf):
    d = graph_of(spark, sf, "customer_part").nodes
    deg = F.col("deg").cast("long")
    return d.agg(F.count("*").alias("n"), F.sum(deg).alias("m"), F.min(deg).alias("lo"), F.max(deg).alias("hi"), r6(F.avg(deg)).alias("mean"), r6(F.stddev_samp(deg)).alias("sd"), r6(F.percentile("deg", 0.5)).alias("median"), F.count_if(deg > 30).alias("n_large"), F.bool_and(deg > 0).alias("all_positive"), F.max_by("id", deg * 10_000_000_000 - F.col("id")).alias("top_id"))


@query("op_array_common_neighbours", f"WITH {O.graph('next_user', K)}, nb AS (SELECT src, list(dst ORDER BY dst) AS l FROM edges GROUP BY src) SELECT a.src, b.src AS other, CAST(len(list_intersect(a.l, b.l)) AS INTEGER) AS common FROM nb a JOIN s ON s.src = a.src JOIN nb b ON b.src IN (SELECT src FROM s) AND a.src < b.src")
def op_array_common_neighbours(spark, sf):
    g = graph_of(spark, sf, "next_user")
    s = T.random_sources(g.nodes, K)
    nb = g.edges.join(s, "src", "left_semi").groupBy("src").agg(F.array_sort(F.collect_list("dst")).alias("l"))
    return nb.alias("a").join(nb.alias("b"), F.col("a.src") < F.col("b.src")).select("a.src", F.col("b.src").alias("other"), F.size(F.array_intersect("a.l", "b.l")).alias("common"))


@query("op_map_profile", "SELECT user_id, count(CASE WHEN event_type = 'view' THEN 1 END) AS views, count(DISTINCT event_type) AS kinds FROM events GROUP BY user_id")
def op_map_profile(spark, sf):
    n = table(spark, sf, "events").groupBy("user_id", "event_type").agg(F.count("*").alias("n"))
    m = n.groupBy("user_id").agg(F.map_from_entries(F.collect_list(F.struct("event_type", "n"))).alias("profile"))
    return m.select("user_id", F.coalesce(F.try_element_at("profile", F.lit("view")), F.lit(0)).cast("long").alias("views"), F.size(F.map_keys("profile")).cast("long").alias("kinds"))


@query("op_json_props", "SELECT event_id, CAST(json_extract(props, '$.k') AS INTEGER) AS k FROM events")
def op_json_props(spark, sf):
    return table(spark, sf, "events").select("event_id", F.from_json("props", "k int")["k"].alias("k"))


@query("op_string_hosts", "SELECT regexp_extract(url, '^https?://([^/?#]+)', 1) AS host, count(*) AS n FROM pages GROUP BY 1")
def op_string_hosts(spark, sf):
    return table(spark, sf, "pages").groupBy(F.expr("try_parse_url(url, 'HOST')").alias("host")).agg(F.count("*").alias("n"))


@query("op_date_months", "SELECT CAST(date_trunc('month', o_orderdate) AS DATE) AS month, count(*) AS n, CAST(max(datediff('day', o_orderdate, TIMESTAMP '2001-08-01')) AS INTEGER) AS oldest FROM orders GROUP BY 1")
def op_date_months(spark, sf):
    return table(spark, sf, "orders").groupBy(F.date_trunc("month", "o_orderdate").cast("date").alias("month")).agg(F.count("*").alias("n"), F.max(F.datediff(F.lit("2001-08-01").cast("date"), F.col("o_orderdate"))).alias("oldest"))


@query("op_near_copies", "SELECT a.doc_id AS src, b.doc_id AS dst FROM documents a JOIN documents b ON a.text = b.text AND a.doc_id < b.doc_id")
def op_near_copies(spark, sf):
    """Equal documents, matched by digest before their texts meet."""
    d = table(spark, sf, "documents").select("doc_id", F.xxhash64("text").alias("h"), "text")
    return d.alias("a").join(d.alias("b"), (F.col("a.h") == F.col("b.h")) & (F.col("a.doc_id") < F.col("b.doc_id"))).where(F.col("a.text") == F.col("b.text")).select(F.col("a.doc_id").alias("src"), F.col("b.doc_id").alias("dst"))


@query("op_role_transitions", "SELECT role, nxt, count(*) AS n FROM (SELECT role, lead(role) OVER (PARTITION BY conv_id ORDER BY turn, role, text) AS nxt FROM conversations) WHERE nxt IS NOT NULL GROUP BY role, nxt")
def op_role_transitions(spark, sf):
    w = W.partitionBy("conv_id").orderBy("turn", "role", "text")
    return table(spark, sf, "conversations").withColumn("nxt", F.lead("role").over(w)).where("nxt is not null").groupBy("role", "nxt").agg(F.count("*").alias("n"))


@query("op_distinct_reached", f"WITH RECURSIVE {O.graph('customer_part', K)}, {O.push(O.ADAPTIVE, 12)} SELECT src, count(*) AS n_reached FROM state GROUP BY src")
def op_distinct_reached(spark, sf):
    from .catalog import _state

    return _state(spark, sf, "customer_part")[3].groupBy("src").agg(F.count_distinct("node").alias("n_reached"))


@query("op_approx_reached")
def op_approx_reached(spark, sf):
    """Reached nodes by approximate distinct counts and a HyperLogLog sketch."""
    x = graph_of(spark, sf, "customer_part").edges.groupBy((F.col("src") >= T.OFFSET).alias("part_side"))
    return x.agg(F.approx_count_distinct("dst").alias("approx"), F.hll_sketch_estimate(F.hll_sketch_agg("dst")).alias("hll"), F.count_distinct("dst").alias("exact"))


@query("op_kll_cost")
def op_kll_cost(spark, sf):
    d = graph_of(spark, sf, "customer_part").nodes.select(F.col("deg").cast("double").alias("deg"))
    return d.agg(F.expr("kll_sketch_get_quantile_double(kll_sketch_agg_double(deg), 0.5)").alias("median"), F.percentile_approx("deg", 0.5).alias("approx"))


@query("sql_functions", f"WITH {O.graph('customer_part')} SELECT id, round(alpha * (1 - alpha) / deg, 9) AS floor, round(a * lf * deg / (eps * eps * alpha * (1 - alpha)), 4) AS budget FROM nodes, params WHERE deg > 0")
def sql_functions(spark, sf):
    """Floors and budgets through SQL functions that the analyzer inlines."""
    from .functions.sql import register

    g = graph_of(spark, sf, "customer_part")
    register(spark, CFG.filled(g.n))
    g.nodes.createOrReplaceTempView("nbr_nodes")
    return spark.sql("SELECT id, round(nbr_floor(deg), 9) AS floor, round(nbr_budget(deg), 4) AS budget FROM nbr_nodes WHERE deg > 0")


# streams
def _plain(df, *cols):
    """Times without a zone, as the tables have them."""
    return df.withColumns({c: F.col(c).cast("timestamp_ntz") for c in cols})


@query("st_tumbling_funnel", f"WITH {_LOG} SELECT time_bucket(INTERVAL 1 DAY, ts) AS start, arm, step, count(*) AS n FROM log GROUP BY 1, arm, step")
def st_tumbling_funnel(spark, sf):
    return _plain(st.run(st.tumbling(st.log_stream(spark, sf)), "complete"), "start")


@query("st_sliding_funnel", f"WITH {_LOG}, w AS (SELECT *, unnest([time_bucket(INTERVAL 1 DAY, ts), time_bucket(INTERVAL 1 DAY, ts) - INTERVAL 1 DAY]) AS start FROM log) SELECT start, arm, step, count(*) AS n FROM w GROUP BY start, arm, step")
def st_sliding_funnel(spark, sf):
    return _plain(st.run(st.tumbling(st.log_stream(spark, sf), "2 days", "1 day"), "complete"), "start")


@query("st_session_users", f"WITH {_LOG}, g AS (SELECT *, CASE WHEN ts >= lag(ts) OVER (PARTITION BY user_id ORDER BY ts) + INTERVAL 1 DAY THEN 1 ELSE 0 END AS new FROM log), h AS (SELECT *, sum(new) OVER (PARTITION BY user_id ORDER BY ts) AS k FROM g) SELECT user_id, min(ts) AS start, max(ts) + INTERVAL 1 DAY AS \"end\", count(*) AS n FROM h GROUP BY user_id, k")
def st_session_users(spark, sf):
    return _plain(st.run(st.sessions(st.log_stream(spark, sf)), "complete"), "start", "end")


@query("st_dedup_events", "SELECT DISTINCT event_id, user_id FROM events")
def st_dedup_events(spark, sf):
    return st.run(st.distinct_events(st.source(spark, sf)).select("event_id", "user_id"))


@query("st_interval_join", f"WITH {_LOG} SELECT v.user_id, v.ts AS seen, c.ts AS clicked FROM log v JOIN log c ON v.user_id = c.user_id AND v.step = 'view' AND c.step = 'click' AND c.ts >= v.ts AND c.ts <= v.ts + INTERVAL 1 DAY")
def st_interval_join(spark, sf):
    return _plain(st.run(st.interval_join(st.log_stream(spark, sf))), "seen", "clicked")


@query("st_stateful_funnel")
def st_stateful_funnel(spark, sf):
    return _plain(st.run(st.stateful_funnel(st.log_stream(spark, sf))), "seen", "returned")


def _arm_scores(spark, sf):
    """Per arm, when called: src, dst, score for all edges of all inactive customers to their friends."""
    g = graph_of(spark, sf, "customer_customer")
    s = T.inactive_customers(spark, sf).join(g.nodes.where("deg > 0"), F.col("src") == F.col("id"), "left_semi")
    meetings = lambda: meetings_of(spark, sf)  # noqa: E731 - of all months
    return {
        "ppr": lambda: methods.adaptive_one_hop(g, s, RankConfig()).answer,
        "affinity": lambda: importance.affinity(g, meetings().withColumnRenamed("score", "weight"), 4, sources=s),
        "pagerank": lambda: importance.node_arm(g, importance.global_pagerank(g, RankConfig()), s),
        "degree": lambda: importance.node_arm(g, importance.degree(g), s),
        "proximity": lambda: meetings().join(s, "src", "left_semi"),
    }


def _inactive_picks(spark, sf, arms=importance.ARMS):
    """Per arm: the best two active friends of every inactive customer. Active: customers whose last order is not before the date."""
    g = graph_of(spark, sf, "customer_customer")
    active = g.nodes.select("id").join(T.inactive_customers(spark, sf).withColumnRenamed("src", "id"), "id", "left_anti")
    scores = _arm_scores(spark, sf)
    return {arm: importance.pick_senders(scores[arm](), active, 2) for arm in arms}


@query("ab_senders_by_arm")
def ab_senders_by_arm(spark, sf):
    """Best two active friends of all inactive customers by each of the five arms."""
    out = None
    for arm, picks in _inactive_picks(spark, sf).items():
        x = picks.withColumn("arm", F.lit(arm))
        out = x if out is None else out.unionByName(x)
    return out


# over all inactive customers and their active friends; the queries without _all are replays of 40 customers and all neighbours
@query("pick_senders_degree_all")
def pick_senders_degree_all(spark, sf):
    return _inactive_picks(spark, sf, ("degree",))["degree"].select("src", "sender")


@query("sender_overlap_all")
def sender_overlap_all(spark, sf):
    p = _inactive_picks(spark, sf, ("degree", "proximity"))
    return ab.sender_overlap(p["degree"], p["proximity"])


@query("sender_lift_all")
def sender_lift_all(spark, sf):
    p = _inactive_picks(spark, sf, ("degree", "proximity"))
    x = ab.interaction_lift(p["degree"], p["proximity"], importance.proximity(T.buyer_meetings(spark, sf)))
    return x.select(*[r6(c).alias(c) for c in x.columns])
