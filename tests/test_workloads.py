"""Registered queries against their SQL twins on the smallest tables."""

import datetime
import decimal
import os

import duckdb
import pytest

import __spark_entry__ as entry
from rangecube import queries as Q
from rangecube import design_queries, operator_queries, relational_queries, workloads  # noqa: F401

SF = "/root/testdata/sf0.001"
MORE = ["affected_blocked", "update_blocked", "range_xor_prefix", "range_xor_band", "range_var", "rolling_avg", "prefix_sum_band_k3", "range_sum_buffered_band", "range_sum_buffered_rect", "range_sum_buffered_prefix", "buffered_reads", "update_buffered_band", "buffered_update_cost", "min_cell", "cost_rect", "cost_blocked", "grouping_sets_k3", "topk_slices_k4", "setops_touched", "semi_anti_cells", "pivot_grid", "window_rank_cells", "interval_boxes_events", "asof_version", "labels_k10"]
MORE += ["mapped_regions_k0", "children_k1", "members_k1", "prefix_cube_sparse_k10", "overlay_border_fig2", "to_base_rect_k3", "update_off_grid_auto", "cost_base", "cost_rect_tall", "buffer_costs", "compare_writes_k1", "prefix_layers_k7", "pareto_expected_n2_d128", "pareto_worst_n2_d16", "rect_taller_updates", "prefix_is_first_point", "knee_design"]
MORE += ["stored_cube_k1", "encode_dims_pages", "stream_late_k6", "stream_sessions", "stream_once", "stream_running", "stream_followed", "tile_sums_k7", "sql_prefix_at_k3", "distinct_touched", "cell_percentiles_k3", "window_analytic_k3", "cell_sets", "unpivot_grid", "subqueries_k3", "observed_reads_k1"]


def plain(x):
    if isinstance(x, decimal.Decimal):
        return float(x)
    return x.isoformat() if isinstance(x, datetime.datetime) else x


def ordered(rows, names):
    at = sorted(range(len(names)), key=lambda i: names[i])
    return sorted((tuple(plain(r[i]) for i in at) for r in rows), key=repr)


@pytest.fixture(scope="module")
def duck():
    con = duckdb.connect()
    for f in os.listdir(SF):
        con.execute(f"CREATE VIEW {f.removesuffix('.parquet')} AS SELECT * FROM '{SF}/{f}'")
    return con


@pytest.mark.parametrize("name", MORE)
def test_sql_twin(spark, duck, name):
    df = entry.queries()[name](spark, SF)
    want = duck.execute(Q.ORACLES[name])
    names = [c[0] for c in want.description]
    assert sorted(names) == sorted(df.columns)
    assert ordered(df.collect(), df.columns) == ordered(want.fetchall(), names)
