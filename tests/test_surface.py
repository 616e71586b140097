"""A part of the catalogue against DuckDB, plans, streaming and the driver's contract."""

import datetime
import math

import duckdb
import pytest

import __spark_entry__ as entry
from semgraph.plans import catalog, planner
from semgraph.streaming import events

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()
SOME = ["q_scan_arcs", "q_isolated_orders", "q_asof_event", "q_salted_hub_join", "q_quad_sets", "q_ntile_degree", "q_intersect_all", "q_band_price", "q_bucketed_shell", "q_matrix_cosine", "typed_edges_broadcast", "typed_edges_nullsafe", "typed_edges_nullsafe_join", "typed_edges_traverse", "typed_edges_hundred", "cover_serial_hub", "cover_joint_hub", "cover_recursive_hub", "cover_none_hub", "search_either_true", "search_merge_paths", "match_first", "layered_pruned_distributed", "match_exact_star", "match_branch_bound_star", "cc_overrun_page_link", "cc_star_near_vec", "st_visited_counts", "st_one_sided_pairs", "walks_by_join", "layered_pruned", "match_count", "gen_uniform_degrees", "cc_star_sparse", "cc_overrun_geo", "st_distance_pairs", *(n for n in catalog.QUERIES if n.startswith("stream_"))]


def plain(value):
    if isinstance(value, float):
        return None if math.isnan(value) else round(value, 6)
    return value.isoformat() if isinstance(value, datetime.datetime) else value


@pytest.fixture(scope="module")
def con(sf):
    con = duckdb.connect()
    for t in TABLES:
        con.execute(f"create view {t} as select * from '{sf}/{t}.parquet'")
    return con


@pytest.mark.parametrize("name", SOME)
def test_query_equals_its_sql(spark, sf, con, name):
    found = catalog.QUERIES[name](spark, sf)
    names = sorted(found.columns)
    want = con.execute(catalog.SQL[name])
    at = {c[0]: i for i, c in enumerate(want.description)}
    assert sorted(at) == names
    assert sorted((tuple(plain(r[c]) for c in names) for r in found.collect()), key=repr) == sorted((tuple(plain(r[at[c]]) for c in names) for r in want.fetchall()), key=repr)


def test_late_rows_are_dropped_and_counted(spark):
    batches = [[(1, "2024-01-01 10:00:00"), (2, "2024-01-03 10:00:00")], [(4, "2024-01-04 12:00:00")], [(3, "2024-01-01 11:00:00"), (5, "2024-01-06 00:00:00")]]
    found, dropped = events.late_rows(spark, batches)
    assert dropped == 1
    assert {r["start"].day: r["n"] for r in found.collect()} == {1: 1, 3: 1, 4: 1}


def test_plans(spark, sf):
    semi = planner.operators(catalog.QUERIES["typed_edges_broadcast"](spark, sf))
    assert not [x for x in semi if "NestedLoop" in x or "Cartesian" in x]
    scan = catalog.QUERIES["q_between_dates"](spark, sf)._jdf.queryExecution().executedPlan().toString()
    assert "PushedFilters: [IsNotNull(o_orderdate)" in scan and "o_totalprice" not in scan


def test_entry(spark):
    labels = entry.entry(spark)
    assert sorted(labels.columns) == ["component", "vid"] and labels.count() == 1860
    assert set(entry.oracle_sql()) <= set(entry.queries())
