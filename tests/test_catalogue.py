"""The registered queries: every one has a name of its own and runs; the cheap ones are compared with DuckDB."""

import duckdb
import pytest

import __spark_entry__ as entry_module
from gridjoin.plans import catalogue
from gridjoin.sources.tables import NAMES

SQL = ["grid_square_w1", "grid_optimal_w3", "grid_groups_w3", "hash_baseline_w5", "mapping_spectrum_w5", "best_mapping_w1", "fig2_arithmetic", "cell_loads_w5", "migration_plan_8x2", "migration_rows_w5", "expansion_4_to_16", "skew_loads_z", "join_asof_events", "agg_cube", "win_sessionize", "set_except_all", "fn_string", "stream_tumbling", "stream_grid_static", "stream_grid_stateful", "grid_adaptive_w5", "grid_elastic_w1", "grid_sampled_w5", "grid_eager_w5", "grid_padded_stored_w3", "grid_entry_adaptive_w3", "decision_timeline_w5_k4", "ratio_curve_w5_k4", "ratio_curve_w5_k6", "overflow_by_skew", "loads_16_64", "second_phase_w5", "migration_slices_w5", "storage_w1", "amortised_cost_w5", "failover_w5", "latency_w5", "fn_hash_stability", "agg_approx_distinct", "join_theta_lt"]


@pytest.fixture(scope="module")
def duck(sf):
    con = duckdb.connect()
    con.execute("set timezone = 'UTC'")
    for name in NAMES:
        con.execute(f"create view {name} as select * from '{sf}/{name}.parquet'")
    return con


def plain(v):
    return repr(round(v, 6)) if isinstance(v, float) else str(v)


@pytest.mark.parametrize("name", SQL)
def test_same_as_sql(spark, sf, duck, name):
    df = catalogue.QUERIES[name](spark, sf)
    names = sorted(df.columns)
    found = sorted(tuple(plain(r[c]) for c in names) for r in df.collect())
    result = duck.execute(catalogue.ORACLES[name])
    columns = [d[0] for d in result.description]
    assert sorted(columns) == names
    assert found == sorted(tuple(plain(dict(zip(columns, row, strict=True))[c]) for c in names) for row in result.fetchall())


def test_ratio_and_timeline(spark, sf):
    curve = [r["ratio"] for r in catalogue.QUERIES["ratio_curve_w5_k4"](spark, sf).collect()]
    # Counts are rows, so just after the warm-up a decision is late by a row on a grid row of few rows.
    assert max(curve[2:]) <= 1.25 + 1 / 64
    assert all(r["balance"] >= 0 for r in catalogue.QUERIES["amortised_ledger_w5"](spark, sf).collect())


def test_entry_and_names(spark):
    assert entry_module.entry(spark).first()["pairs"] == 601
    assert set(entry_module.oracle_sql()) <= set(entry_module.queries())


@pytest.mark.parametrize("name", ["decompose_20", "forwarding_20", "expansion_4_to_16", "fig2_arithmetic"])
def test_plans_of_joiners_read_their_rows(spark, sf, duck, name):
    df = catalogue.QUERIES[name](spark, sf)
    assert any("lineitem" in f for f in df.inputFiles())
    test_same_as_sql(spark, sf, duck, name)


def test_wide_band_is_counted_in_the_cells(spark, sf, duck):
    plan = catalogue.QUERIES["grid_optimal_w4_wide"](spark, sf)._jdf.queryExecution().optimizedPlan().toString()
    assert plan.index("Join Inner") < plan.index("Aggregate [cell")  # below the join
    test_same_as_sql(spark, sf, duck, "grid_optimal_w4_wide")


@pytest.mark.parametrize("name", ["grid_nonblocking_w5", "seven_part_counts"])
def test_lagged_protocol_is_the_whole_join(spark, sf, duck, name):
    """The registered runs themselves: at sf0.001 the first told 5,854 of 6,000 pairs as long as a place stood for a row."""
    test_same_as_sql(spark, sf, duck, name)
