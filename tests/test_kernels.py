"""The graph kernels on hand-made graphs, against literals and plain Python."""

import random

import pytest
from pyspark.sql import functions as F

from semgraph.components import methods
from semgraph.components.methods import connected_components, union_find
from semgraph.components.result import verify_labels
from semgraph.model import SemanticGraph, graph_of, quad_code
from semgraph.operators import exact, layered, stconn, sweep, typefilter, walks
from semgraph.operators.traverse import Admission, SearchSpec, classify, traverse
from semgraph.plans import metrics, planner


def undirected(spark, edges, vertices=None):
    e = spark.createDataFrame(edges, "a long, b long")
    v = spark.createDataFrame([(x,) for x in vertices], "vid long") if vertices else None
    return graph_of(e, v)


def typed(spark, edges):
    """edges: (a, b, t_src, t_fwd, t_rev, t_dst)"""
    e = spark.createDataFrame([(i, *x) for i, x in enumerate(edges)], "eid long, a long, b long, t_src int, t_fwd int, t_rev int, t_dst int")
    g = graph_of(e)
    return SemanticGraph(g.vertices, g.arcs.withColumn("quad", quad_code(*map(F.col, ("t_src", "t_fwd", "t_rev", "t_dst")))))


def test_admission_truth_table(spark):
    rows = spark.createDataFrame([(v, t) for v in (False, True) for t in (False, True)], "visited boolean, test boolean")
    got = {a: {(r["visited"], r["test"]): r["c"] for r in rows.withColumn("c", classify(a, F.col("visited"), F.col("test"))).collect()} for a in Admission}
    assert got[Admission.BOTH] == {(False, True): "tree", (True, True): "other", (False, False): None, (True, False): None}
    assert got[Admission.EITHER] == {(False, True): "tree", (False, False): "tree", (True, True): "tree", (True, False): "other"}
    assert got[Admission.TEST_ONLY] == {(False, True): "tree", (True, True): "tree", (False, False): "other", (True, False): "other"}


@pytest.mark.parametrize("direction, want", [("out", {1, 2, 3}), ("in", {1, 2, 3, 4}), ("any", {1, 2, 3, 4})])
def test_directions(spark, direction, want):
    arcs = spark.createDataFrame([(1, 2), (2, 3), (3, 1), (4, 1)], "src long, dst long")
    g = SemanticGraph(arcs.select(F.col("src").alias("vid")), arcs)
    roots = spark.createDataFrame([(1,)], "vid long")
    found = traverse(g, roots, SearchSpec(fork="path"), direction=direction)
    assert {r["vid"] for r in found.state.collect()} == want
    assert all(r["path"][0] == 1 and r["path"][-1] == r["vid"] for r in found.state.collect())


def test_search_from_two_roots_has_one_tree_arc_per_head(spark):
    g = undirected(spark, [(1, 3), (2, 3), (3, 4), (3, 3)])
    found = traverse(g, spark.createDataFrame([(1,), (2,)], "vid long"), SearchSpec())
    assert {(r["src"], r["dst"]) for r in found.tree_arcs.collect()} == {(1, 3), (3, 4)}
    assert found.rounds == 3 and g.validate() == {"null_ends": 0, "unknown_ends": 0, "repeated_vertices": 0}


EDGES = [(1, 2), (2, 3), (4, 5), (5, 5), (7, 8), (7, 8)]


@pytest.mark.parametrize("options", [{"method": "overrun"}, {"method": "overrun", "order": "degree", "hub_mode": "serial", "shortcut_every": 1}, {"method": "overrun", "order": "max", "hub_mode": "none"}, {"method": "three_phase", "cover_rounds": 1}, {"method": "three_phase", "relabel": "search", "layout": "array"}, {"method": "hook"}, {"method": "star"}, {"method": "propagation"}, {"method": "serial"}])
def test_component_methods_agree(spark, options):
    g = undirected(spark, EDGES, [1, 2, 3, 4, 5, 6, 7, 8])
    found = connected_components(g, **options)
    assert {r["vid"]: r["component"] for r in found.labels.collect()} == {1: 1, 2: 1, 3: 1, 4: 4, 5: 4, 6: 6, 7: 7, 8: 7}
    assert verify_labels(g.arcs, found.labels).isEmpty()


def test_components_of_a_random_graph(spark):
    rng = random.Random(5)
    edges = [(rng.randrange(60), rng.randrange(60)) for _ in range(45)]
    want = union_find(edges)
    for method in ("star", "overrun"):
        got = {r["vid"]: r["component"] for r in connected_components(undirected(spark, edges), method=method).labels.collect()}
        assert got == want


def test_joint_hubs_give_pairs_and_serial_ones_do_not(spark):
    two_stars = [(10, v) for v in (1, 2, 3, 4)] + [(20, v) for v in (5, 6, 7, 8)] + [(4, 5)]
    g = undirected(spark, two_stars)
    assert methods.label_three_phase(g, hub_mode="joint", top=2).pairs_count == 1
    assert methods.label_three_phase(g, hub_mode="serial", top=2).pairs_count == 0
    assert {r["vid"] for r in sweep.split_by_degree(g, top=2).collect()} == {10, 20}
    assert stconn.st_connect(g, 1, 8).distance == 5


def test_connectivity(spark):
    path = undirected(spark, [(i, i + 1) for i in range(1, 9)] + [(50, 51)])
    found = stconn.st_connect(path, 1, 9)
    assert (found.distance, found.path) == (8, list(range(1, 10)))
    assert stconn.st_connect(path, 1, 50).distance is None and stconn.st_connect(path, 3, 3).distance == 0
    assert stconn.st_connect(path, 1, 2, balance="alternate").distance == 1
    one = stconn.st_one_sided(path, 1, 9)
    assert one.distance == 8 and stconn.st_local(stconn.adjacency(path.arcs), 1, 9).distance == 8
    pairs = spark.createDataFrame([(1, 9), (1, 50), (4, 4), (2, 5)], "s long, t long")
    assert {(r["s"], r["t"]): r["distance"] for r in stconn.st_connect_many(path, pairs).collect()} == {(1, 9): 8, (1, 50): None, (4, 4): 0, (2, 5): 3}


def test_two_sided_search_visits_fewer(spark):
    tree = [(i, 2 * i) for i in range(1, 128)] + [(i, 2 * i + 1) for i in range(1, 128)]
    g = undirected(spark, tree)
    two, one = stconn.st_connect(g, 1, 129), stconn.st_one_sided(g, 1, 129)
    assert two.distance == one.distance == 7
    assert two.visited_s + two.visited_t < one.visited_s / 3


def test_typed_filter_is_null_safe_and_alike_by_all_methods(spark):
    g = typed(spark, [(1, 2, 5, 7, None, 6), (2, 3, 6, 8, 9, 5), (3, 1, 5, 7, 3, 6)])
    target = g.arcs.filter("src = 1 and dst = 2")
    for method in ("isin", "broadcast", "nested", "traverse"):
        assert {(r["src"], r["dst"]) for r in typefilter.typed_edges(g, target, method=method).collect()} == {(1, 2)}, method
    assert {(r["src"], r["dst"]) for r in typefilter.typed_edges(g, target, undirected=True).collect()} == {(1, 2), (2, 1)}
    assert typefilter.typed_subgraph(g, target, max_edges=0) [1] is None


TRIANGLE = [(1, 2, 0, 1, 1, 0), (2, 3, 0, 1, 1, 0), (3, 1, 0, 1, 1, 0)]


def test_walks():
    arcs = TRIANGLE + [(b, a, *t) for a, b, *t in TRIANGLE]
    tour = walks.euler_tour(arcs)
    assert sorted(tour.arcs) == sorted(arcs) and tour.vertices()[0] == tour.vertices()[-1]
    assert len(walks.concat_tours(arcs, 3).arcs) == 18 and len(walks.random_walk_of(arcs, 50).arcs) == 50
    assert walks.random_walk_of([(1, 2, 0, 0, 0, 0)], 5).truncated
    with pytest.raises(ValueError):
        walks.Walk([arcs[0], arcs[0]])
    with pytest.raises(ValueError):
        walks.euler_tour([(1, 2, 0, 0, 0, 0)])


def test_matching_a_triangle(spark):
    arcs = TRIANGLE + [(b, a, *t) for a, b, *t in TRIANGLE]
    g = typed(spark, TRIANGLE)
    tour = walks.euler_tour(arcs)
    layers = layered.layered_matches(g, tour)
    n = layered.count_matches(layers)
    assert n == exact.walks_by_join(g, tour).count() == 3 * 2**6
    best, _ = layered.extract_best(layers, beam=8)
    assert layered.match_quality(best, arcs).first()["exact"]
    rows = layered.extract_match(layers).orderBy("pos").collect()
    assert len(rows) == 6 and all(a["dst"] == b["src"] for a, b in zip(rows, rows[1:]))
    assert exact.match_exact(g, arcs).count() == 6 and exact.match_branch_bound(g, arcs).count() == 6
    assert planner.operators(g.arcs)


def test_a_hexagon_only_matches_with_conflicts(spark):
    hexagon = typed(spark, [(i, i % 6 + 1, 0, 1, 1, 0) for i in range(1, 7)])
    arcs = TRIANGLE + [(b, a, *t) for a, b, *t in TRIANGLE]
    found = layered.find_subgraph(hexagon, arcs)
    assert found.rows.count() == 6 and not found.quality.first()["exact"]
    assert exact.match_exact(hexagon, arcs).count() == 0


def test_layers_stop_early(spark):
    g = typed(spark, TRIANGLE)
    walk = walks.Walk([(1, 2, 0, 1, 1, 0), (2, 3, 0, 9, 9, 0), (3, 1, 0, 1, 1, 0)])
    layers = layered.layered_matches(g, walk, prune="backward")
    assert layers.arcs.count() == 0 and layered.count_matches(layers) == 0 and layered.extract_match(layers).count() == 0


def test_cut_target_is_a_star_on_a_hub(spark):
    g = typed(spark, [(10, i, 0, 1, 1, 2) for i in range(20)])
    assert {a[0] for a in walks.cut_target(g, 10, edges=5)[::2]} == {10}


def test_measures(spark):
    # whole levels: five a side for 4e9 vertices of degree 10, three and two for 2**15 of degree 8
    assert metrics.predict_visited(4 * 10**9, 10) == 200_000 and metrics.predict_visited(1 << 15, 8) == 8**3 + 8**2
    assert metrics.project_cost(11.0, 1, 1e9, 1e12, 8, 8000) == pytest.approx(11.0)
    skew = metrics.partition_skew(spark.createDataFrame([(1,), (1,), (2,)], "k long"), "k").first()
    assert skew["largest"] == 2 and metrics.round_log(spark, [{"round": 1, "changed": 3}]).count() == 1
    assert {r["decision"]: r["choice"] for r in planner.explain(spark, 20, True, 5, [1, 9, 3]).collect()} == {"filter": "isin", "frontier": "broadcast", "components": "overrun"}


@pytest.mark.parametrize("sided", [1, 2])
def test_pairs_by_broadcast_equal_those_by_rounds(spark, sided):
    rng = random.Random(7)
    edges = {(rng.randrange(60), rng.randrange(60)) for _ in range(75)}
    g = undirected(spark, sorted((a, b) for a, b in edges if a != b))
    ends = [(rng.randrange(64), rng.randrange(64)) for _ in range(25)]
    pairs = spark.createDataFrame([*ends, *ends[:3], (5, 5), (100, 100), (None, 4), (4, None), (100, 3), (3, 101)], "s long, t long")
    held, rounds = (sorted(map(tuple, stconn.st_connect_many(g, pairs, sided=sided, small=n).collect()), key=str) for n in (stconn.SMALL_ARCS, 0))
    assert held == rounds and len(held) == pairs.distinct().count()
    near = {v: [] for v in range(64)}
    for a, b in edges:
        if a != b:
            near[a].append(b)
            near[b].append(a)
    for s, t, distance, *visited in held:
        if s is not None and t is not None and max(s, t) < 64 and sided == 2:
            want = stconn.st_local(near, s, t)
            assert (distance, *visited) == (want.distance, want.visited_s, want.visited_t)
