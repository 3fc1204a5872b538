"""Queries against DuckDB on the smallest tables."""

import math

import duckdb
import pytest

import __spark_entry__ as entry

SF = "/root/testdata/sf0.001"
TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()
NAMES = [
    "workload_cost", "clash_pairs_type", "set_gain_per_job", "evaluate_selection", "rank_gain_density", "fill_rules", "flip_probability_norms", "labeler_round_3", "labeler_selected", "labeler_trace", "labeler_periodic", "labeler_shuffled_labels",
    "carry_forward", "skip_matches_full", "measure_summary", "table1_unit", "local_exhaustive", "local_bnb", "local_topdown", "local_adaptive", "local_generic", "exact_gain_small", "brute_force_small", "program_rows", "synth_set_gain", "links_prefix", "links_lines",
    "links_url", "links_events", "local_forest", "cap_sweep", "rewritten_job_equals_original", "refresh_needed", "recurring_jobs", "stats_fallback", "join_asof", "join_range_nesting", "stream_session", "stream_stream_join", "udtf_subsets", "sink_partitioned", "sink_bucketed", "labeler_init_half", "labeler_stop", "cap_sweep_baselines", "convergence_baskets", "fragment_gain_shuffle", "plan_clashes_agree", "plan_rewrites_equal", "plan_recurrence", "agg_approx",
    "stream_sliding_closed", "stream_session_closed", "set_gain_prefix",
]


def shown(v):
    if v is None:
        return "NULL"
    if isinstance(v, float):
        return "nan" if math.isnan(v) else repr(round(v, 9) + 0.0)
    return str(v)


@pytest.fixture(scope="module")
def duck():
    c = duckdb.connect()
    for t in TABLES:
        c.execute(f"CREATE VIEW {t} AS SELECT * FROM '{SF}/{t}.parquet'")
    return c


@pytest.mark.parametrize("name", NAMES)
def test_query_equals_sql(spark, duck, name):
    df = entry.queries()[name](spark, SF)
    cols = sorted(df.columns)
    got = sorted(tuple(shown(r[c]) for c in cols) for r in df.collect())
    r = duck.execute(entry.oracle_sql()[name])
    names = [d[0] for d in r.description]
    assert sorted(names) == cols
    want = sorted(tuple(shown(dict(zip(names, row, strict=True))[c]) for c in cols) for row in r.fetchall())
    assert got == want


def test_every_oracle_has_a_query():
    assert not set(entry.oracle_sql()) - set(entry.queries())


def test_entry(spark):
    assert entry.entry(spark).count() > 0


def test_round_plan_has_no_cartesian_product(spark):
    from planreuse.local.solve import solve_window
    from planreuse.workloads.basket import basket_graph

    g = basket_graph(spark, SF)
    plan = solve_window(g.links)._jdf.queryExecution().executedPlan().toString()
    assert "CartesianProduct" not in plan and "BroadcastNestedLoopJoin" not in plan
