"""What the second review found."""

import random

import duckdb
import numpy as np
import pytest

from semgraph.components import methods
from semgraph.llm import neardup
from semgraph.model import graph_of
from semgraph.operators import layered, stconn, walks
from semgraph.plans import catalog, planner
from semgraph.sources.views import typed_graph
from semgraph.streaming import events
from test_surface import TABLES, plain


@pytest.fixture(scope="module")
def con(sf):
    con = duckdb.connect()
    for t in TABLES:
        con.execute(f"create view {t} as select * from '{sf}/{t}.parquet'")
    return con


def rows_of(found, want):
    names = [c[0] for c in want.description]
    assert sorted(found.columns) == sorted(names)
    return [sorted((tuple(map(plain, r)) for r in rows), key=repr) for rows in (found.select(*names).collect(), want.fetchall())]


def equals_sql(spark, sf, con, name):
    found, want = rows_of(catalog.QUERIES[name](spark, sf), con.execute(catalog.SQL[name]))
    assert found == want and found


def test_typed_project_equals_its_sql(spark, sf, con):
    equals_sql(spark, sf, con, "q_typed_project")


EDGES = [(1, 2), (2, 3), (5, 4), (6, 6), (None, 7), (9, 8), (8, 5), (20, 21)]


@pytest.mark.parametrize("limit", [0, 100])
def test_serial_components_have_no_limit(spark, limit):
    g = graph_of(spark.createDataFrame([e for e in EDGES if e[0]], "a long, b long"))
    labels = methods.connected_components(g, "serial", limit=limit).labels
    assert {r["vid"]: r["component"] for r in labels.collect()} == {1: 1, 2: 1, 3: 1, 4: 4, 5: 4, 8: 4, 9: 4, 6: 6, 20: 20, 21: 20}
    bare = methods.label_serial(spark.createDataFrame(EDGES, "src long, dst long"), limit).labels
    assert {r["component"] for r in bare.filter("vid in (3, 9, 21)").collect()} == {1, 4, 20}


def test_spanning_links_equal_union_find():
    rng = np.random.default_rng(3)
    a, b = rng.integers(0, 300, 180) * 7, rng.integers(0, 300, 180) * 7
    want = {v: r for v, r in methods.union_find(zip(a.tolist(), b.tolist())).items() if v != r}
    assert dict(zip(*(x.tolist() for x in methods.spanning_links(a, b)))) == want


@pytest.mark.parametrize("limit", [0, 20, 1000])
def test_local_search_has_no_limit(spark, limit):
    g = graph_of(spark.createDataFrame([*((i, i + 1) for i in range(1, 30)), (50, 51), (3, 9), (3, 9)], "a long, b long"))
    assert [stconn.st_on_driver(g, s, t, limit).distance for s, t in ((1, 30), (1, 50), (3, 9), (7, 7), (1, 99))] == [24, None, 1, 0, None]


def test_broadcast_join_is_bounded(spark, sf, con):
    equals_sql(spark, sf, con, "q_join_broadcast")
    run = catalog.QUERIES["q_join_broadcast"]
    names = planner.operators(run(spark, sf, small=0))
    assert "ShuffledHashJoin" in " ".join(names) and not [n for n in names if "Broadcast" in n]
    assert len([n for n in planner.operators(run(spark, sf)) if n.startswith("BroadcastHashJoin")]) == 2
    found, want = rows_of(run(spark, sf, small=0), con.execute(catalog.SQL["q_join_broadcast"]))
    assert found == want


def test_a_stage_of_the_layers_is_one_table(spark, sf):
    g = typed_graph(spark, sf)
    walk = walks.random_walk_of(walks.cut_target(g), 6)
    whole = layered.layered_matches(g, walk, small=0, checkpoint_every=2)
    for layers in (whole, layered.prune_backward(whole, 2)):
        assert len(layers.parts) == 6
        for i in range(6):
            assert set(layers.at(i).inputFiles()) < set(layers.arcs.inputFiles())
            assert layers.at(i).count() == layers.arcs.filter(f"stage = {i}").count() > 0
    rows = [[tuple(r) for r in layered.extract_best(layered.layered_matches(g, walk, small=small))[0].orderBy("pos").collect()] for small in (0, layered.SMALL)]
    assert rows[0] == rows[1] and len(rows[0]) == 6


@pytest.mark.parametrize("name", ["q_vector_cosine", "q_udf_cosine"])
def test_vector_searches_ask_for_each_twentieth(spark, sf, con, name):
    equals_sql(spark, sf, con, name)
    assert {r["vec_id"] % 20 for r in catalog.QUERIES[name](spark, sf).collect()} == {0}


@pytest.mark.parametrize("name", ["gen_powerlaw_degrees", "gen_types_reciprocal", "gen_uniform_degrees", "q_generated_source", "q_reach_sql", "q_udtf_tour", "stream_late_rows"])
def test_made_up_data_comes_from_a_table(spark, sf, con, name):
    table = {"stream_late_rows": "events", "gen_powerlaw_degrees": "lineitem", "gen_types_reciprocal": "lineitem"}.get(name, "orders")
    assert table in catalog.SQL[name]
    equals_sql(spark, sf, con, name)


def test_late_rows_are_counted_as_rows(spark):
    first, late = [(1, "2024-01-01 10:00:00"), (2, "2024-01-03 10:00:00")], [(i, "2024-01-01 11:00:00") for i in range(3, 8)]
    assert events.late_rows(spark, [first, [(9, "2024-01-03 11:00:00")], late])[1] == 5


def test_simhash_links_connect_all_close_fingerprints(spark):
    rng = random.Random(5)
    base = [rng.getrandbits(64) for _ in range(12)]
    prints = [b ^ sum(1 << i for i in rng.sample(range(64), n)) for b in base for n in (0, 0, 1, 2, 3)]
    nodes = [(i * 10, p - (1 << 64) if p >> 63 else p) for i, p in enumerate(prints)]
    links = [tuple(r) for r in neardup.simhash_links(spark.createDataFrame(nodes, "node long, _f0 long")).collect()]
    root = methods.union_find([*links, *((n, n) for n, _ in nodes)])
    near = [(i * 10, j * 10) for i in range(len(prints)) for j in range(i) if (prints[i] ^ prints[j]).bit_count() <= neardup.NEAR]
    want = methods.union_find([*near, *((n, n) for n, _ in nodes)])
    assert root == want and len(set(root.values())) < len(nodes)


def test_the_gate_holds_what_simhash_finds(spark):
    fps = "_size long, _f0 long, _f1 long, _f2 long, _f3 long, _least array<long>"
    rows = [(1, 40, 12345, 1, 1, 1, [1, 2]), (2, 40, 12345 ^ 7, 2, 2, 2, [3, 4]), (3, 40, -1, 3, 3, 3, [5, 6])]
    gate = neardup._gate_components(spark.createDataFrame(rows, f"node long, {fps}"), 0.8, 4096)
    assert sorted(map(tuple, gate.collect())) == [(1, 1), (2, 1)]
