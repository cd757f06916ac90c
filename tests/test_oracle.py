"""A part of the catalog against DuckDB on the smallest tables; bench and driver cover the rest."""

import math

import duckdb
import pytest

from nbr_rank import catalog

SF = "/root/testdata/sf0.001"
TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()
NAMES = [
    "graph_customer_part", "graph_next_user", "graph_page_links", "graph_skewed", "walk_budget", "predicted_cost_by_method", "adaptive_push_state_page_links", "adaptive_push_relational",
    "global_push_state", "reverse_push_state", "walk_ends_next_user", "walk_store_prefix_hits", "one_hop_adaptive", "one_hop_delta_pruned", "one_hop_cover_side", "monte_carlo",
    "push_walk_global_tight", "power_iteration_one_hop", "power_iteration_all_pairs", "power_iteration_restart", "measure_ndcg", "measure_relative_error", "measure_absolute_error", "measure_mean_cost", "push_custom_rule", "cover_uncovered_by_suppliers", "arm_global_pagerank", "graph_page_links", "dispatch_bins", "dispatch_waves", "arm_global_pagerank", "ab_rates", "ab_funnel_18_days", "sender_lift",
    "op_interval_join", "op_asof_score", "op_cube_report", "op_window_range_activity", "sql_functions", "st_tumbling_funnel", "st_interval_join",
]


@pytest.fixture(scope="module")
def con():
    c = duckdb.connect()
    for t in TABLES:
        c.sql(f"CREATE VIEW {t} AS SELECT * FROM '{SF}/{t}.parquet'")
    return c


def plain(v):
    if isinstance(v, float):
        return None if math.isnan(v) else round(v, 6) + 0.0
    return round(float(v), 6) if type(v).__name__ == "Decimal" else v


@pytest.mark.parametrize("name", NAMES)
def test_query_equals_oracle(spark, con, name):
    df = catalog.queries()[name](spark, SF)
    rel = con.sql(catalog.oracle_sql()[name])
    cols = sorted(df.columns)
    assert cols == sorted(rel.columns)
    got = sorted((tuple(plain(r[c]) for c in cols) for r in df.collect()), key=str)
    want = sorted((tuple(plain(dict(zip(rel.columns, r, strict=True))[c]) for c in cols) for r in rel.fetchall()), key=str)
    assert got == want


def test_entry_runs(spark):
    import __spark_entry__

    df = __spark_entry__.entry(spark)
    assert df.columns == ["src", "dst", "score"] and df.count() > 0
    assert set(__spark_entry__.oracle_sql()) <= set(__spark_entry__.queries())
