"""The visitor's hooks, stop criteria, covers by a predicate, arcs without a type, parallel edges, hot components."""

import pytest
from pyspark.sql import functions as F

from semgraph.components import methods
from semgraph.components.methods import connected_components
from semgraph.components.result import canonical_labels
from semgraph.model import SemanticGraph, graph_of, quad_code
from semgraph.operators import exact, layered, stconn, sweep, typefilter, walks
from semgraph.operators.traverse import Admission, SearchSpec, traverse
from semgraph.plans import planner
from semgraph.sources.views import typed_graph
from semgraph.streaming import events


def undirected(spark, edges):
    return graph_of(spark.createDataFrame(edges, "a long, b long"))


def typed(spark, edges):
    e = spark.createDataFrame([(i, *x) for i, x in enumerate(edges)], "eid long, a long, b long, t_src int, t_fwd int, t_rev int, t_dst int")
    g = graph_of(e)
    return SemanticGraph(g.vertices, g.arcs.withColumn("quad", quad_code(*map(F.col, ("t_src", "t_fwd", "t_rev", "t_dst")))))


def test_hooks_and_reducers(spark):
    # two ways to 4, three to 5
    g = undirected(spark, [(1, 2), (1, 3), (2, 4), (3, 4), (2, 5), (3, 5), (3, 5)])
    spec = SearchSpec(
        on_root={"paths": F.lit(1).cast("long"), "low": F.lit(0).cast("long")},
        on_tree={"paths": F.col("paths"), "low": F.col("src"), "from": F.col("src")},
        on_discover={"double": F.col("paths") * 2},
        on_other={"note": F.col("depth") * 10},
        merge={"paths": F.sum, "from": F.collect_set},
        order=lambda: -F.col("src"),
        fork="path",
    )
    found = traverse(g, spark.createDataFrame([(1,)], "vid long"), spec)
    rows = {r["vid"]: r for r in found.state.collect()}
    assert {v: r["paths"] for v, r in rows.items()} == {1: 1, 2: 1, 3: 1, 4: 2, 5: 3}
    assert {v: r["double"] for v, r in rows.items()} == {1: 2, 2: 2, 3: 2, 4: 4, 5: 6}
    assert sorted(rows[4]["from"]) == [2, 3] and rows[4]["low"] == 3 == rows[4]["parent"] and rows[5]["path"] == [1, 3, 5]
    assert found.tree_arcs.count() == 4 and found.other_arcs.count() == 14 - 4
    assert {r["note"] for r in found.other_arcs.collect()} == {0, 10, 20} or {r["note"] for r in found.other_arcs.collect()} == {10, 20}


def test_stop_criteria_and_either_with_a_true_test(spark):
    path = undirected(spark, [(i, i + 1) for i in range(1, 9)])
    root = spark.createDataFrame([(1,)], "vid long")
    found = traverse(path, root, SearchSpec(), stop_when=lambda state: state.count() >= 4)
    assert found.rounds == 3 and found.state.count() == 4
    again = traverse(path, root, SearchSpec(), Admission.EITHER, max_rounds=3)  # the test is always true: visited heads too
    assert {r["vid"]: r["depth"] for r in again.state.collect()} == {1: 2, 2: 3, 3: 2, 4: 3}
    assert again.tree_arcs.count() == 1 + 2 + 2 and again.state.count() == 4


def test_racing_writers_need_no_window_or_sort_by_head(spark):
    g = undirected(spark, [(0, i) for i in range(1, 200)])
    found = traverse(g, g.vertices, SearchSpec())
    names = planner.operators(found.other_arcs)
    assert "Window" not in names and found.other_arcs.count() == 398


def test_cover_by_a_predicate_on_the_degree(spark):
    g = undirected(spark, [(10, v) for v in (1, 2, 3, 4)] + [(20, v) for v in (5, 6, 7)] + [(30, 31)])
    found = sweep.cover(g, SearchSpec(), Admission.BOTH, high=lambda d: d >= 3, hub_mode="joint")
    rows = {r["vid"]: (r["depth"], r["root"]) for r in found.state.collect()}
    assert rows[1] == (1, 10) and rows[7] == (1, 20) and rows[30] == (0, 30) and rows[31] == (0, 31)
    assert found.tree_arcs.count() == 7 and found.other_arcs.count() == 16 - 7


ONE_WAY = [(1, 2, 0, 1, None, 0), (2, 3, 0, 1, None, 0), (3, 1, 0, 1, None, 0), (1, 4, 0, 1, 1, 0)]


def test_arcs_without_a_forward_type_take_part_in_walks(spark):
    g = typed(spark, ONE_WAY)
    back = walks.Walk([(1, 3, 0, None, 1, 0), (3, 2, 0, None, 1, 0), (2, 1, 0, None, 1, 0)])
    assert all(isinstance(q, int) for q in back.quads())
    for small in (0, layered.SMALL):
        assert layered.count_matches(layered.layered_matches(g, back, small=small)) == 3
    assert exact.walks_by_join(g, back).count() == 3
    target = walks.as_frame(spark, back.arcs)
    assert {typefilter.typed_edges(g, target, method=m).count() for m in ("isin", "broadcast", "nested", "traverse", "auto")} == {3}


def test_long_targets_are_joined_not_listed(spark):
    g = typed(spark, [(i, i + 1, i % 50, i % 97, 1, (i + 1) % 50) for i in range(600)])
    target = g.arcs.select("t_src", "t_fwd", "t_rev", "t_dst").distinct()
    assert target.count() > typefilter.LITERALS
    plan = planner.operators(typefilter.typed_edges(g, target))
    assert "BroadcastHashJoin" in plan and typefilter.typed_edges(g, target).count() == g.arcs.count()


def test_equal_parallel_edges_are_edges_of_their_own(spark, sf):
    g = typed(spark, [(1, 2, 0, 1, 1, 0)] * 3)
    walk = walks.Walk([(1, 2, 0, 1, 1, 0), (2, 1, 0, 1, 1, 0)])
    for small in (0, layered.SMALL):
        assert layered.count_matches(layered.layered_matches(g, walk, small=small)) == 2 * 9
    arcs = typed_graph(spark, sf).arcs
    assert arcs.groupBy("eid").count().filter("count <> 2").isEmpty()


def test_layers_of_one_task_equal_the_distributed_ones(spark):
    import random

    rng = random.Random(3)
    g = typed(spark, [(rng.randrange(12), rng.randrange(12), 0, 1, 1, 0) for _ in range(40)])
    triangle = [(1, 2, 0, 1, 1, 0), (2, 3, 0, 1, 1, 0), (3, 1, 0, 1, 1, 0)]
    tour = walks.euler_tour(triangle + [(b, a, *t) for a, b, *t in triangle])
    one, many = (layered.layered_matches(g, tour, small=s) for s in (layered.SMALL, 0))
    rows = lambda df: sorted(map(tuple, df.collect()))
    assert one.small and not many.small and rows(one.arcs.select("stage", "src", "dst", "eid")) == rows(many.arcs.select("stage", "src", "dst", "eid"))
    assert rows(layered.prune_backward(one).arcs.select("stage", "src", "dst", "eid")) == rows(layered.prune_backward(many).arcs.select("stage", "src", "dst", "eid"))
    assert layered.count_matches(one) == layered.count_matches(many) > 0
    for starts in ("first", "all"):
        a, b = (rows(layered.extract_match(x, starts=starts, limit=3).select("match", "pos", "src", "dst", "eid")) for x in (one, many))
        assert a == b and len(a) == 18
    a, b = (layered.extract_best(x, beam=4) for x in (one, many))
    assert a[1] == b[1] and rows(a[0].select("pos", "src", "dst")) == rows(b[0].select("pos", "src", "dst"))
    # a measure of the user's own: the least sum of vertices
    mine, score = layered.extract_best(one, beam=50, metric=lambda stage, names, seen, head: -head)
    assert score == -sum(r["dst"] for r in mine.collect())
    assert one.layered_graph().arcs.count() == one.arcs.count()
    conflicts = layered.match_conflicts(a[0]).collect()
    assert sum(r["distinct"] > 1 for r in conflicts) == layered.match_quality(a[0], tour.arcs).first()["conflicting_vertices"]


def test_walks_from_edges_and_limits(spark):
    rows = [(1, 2, 3, 0, 1, 1, 0), (0, 1, 2, 0, 1, 1, 0)]
    walk = walks.Walk.from_edges(spark.createDataFrame(rows, "pos int, src long, dst long, t_src int, t_fwd int, t_rev int, t_dst int"))
    assert walk.vertices() == [1, 2, 3]
    wide = typed(spark, [(0, i, 0, 1, 1, 0) for i in range(1, 400)] + [(i, 1000 + i, 0, 1, 1, 0) for i in range(1, 400)])
    target = walks.cut_target(wide, 0, edges=420)
    assert len(target) == 840 and sorted(a[0] for a in target[::2])[398] == 0 and {a[0] for a in target[798::2]} == set(range(1, 22))


def test_a_bound_on_hooking_is_never_silent(spark):
    path = spark.createDataFrame([(i, i + 1) for i in range(64)], "src long, dst long")
    with pytest.raises(RuntimeError):
        methods.label_hook_shortcut(path, max_rounds=0)
    assert methods.label_serial(path.union(path.select("dst", "src")), limit=64).labels.count() == 65


def test_one_component_of_most_vertices_is_not_one_task(spark):
    """Labels that may not be broadcast: the giant key is joined apart, and no exchange is by component alone."""
    labels = spark.range(5000).selectExpr("id AS vid", "CASE WHEN id < 4500 THEN 17 ELSE id END AS component")
    got = {r["vid"]: r["component"] for r in canonical_labels(labels, small=0).collect()}
    assert all(got[v] == (0 if v < 4500 else v) for v in got) and len(got) == 5000
    plan = canonical_labels(labels, small=0)._jdf.queryExecution().executedPlan().toString()
    assert "BroadcastHashJoin" in plan and "Union" in plan


@pytest.mark.parametrize("options", [{"method": "overrun", "shortcut_every": 2, "hub_mode": "none"}, {"method": "hook"}, {"method": "three_phase", "cover_rounds": 1}])
def test_chains_with_deltas_and_folds(spark, options):
    g = undirected(spark, [(i, i + 1) for i in range(40)] + [(100, 101)])
    labels = {r["vid"]: r["component"] for r in connected_components(g, **options).labels.collect()}
    assert labels == {**{i: 0 for i in range(41)}, 100: 100, 101: 100}


def test_long_paths_fold_their_shells(spark):
    g = undirected(spark, [(i, i + 1) for i in range(26)])
    assert stconn.st_connect(g, 0, 26).distance == 26
    pairs = spark.createDataFrame([(0, 15), (3, 4), (5, 5)], "s long, t long")
    assert {r["s"]: r["distance"] for r in stconn.st_connect_many(g, pairs).collect()} == {0: 15, 3: 1, 5: 0}
    directed = SemanticGraph(g.vertices, g.arcs.filter("src < dst"))
    assert stconn.st_connect(directed, 0, 9, directed=True, balance="frontier").distance == 9
    assert stconn.st_connect(directed, 26, 0, directed=True).distance is None


def test_streamed_components_go_on_after_a_restart(spark, tmp_path):
    home, path = f"file://{tmp_path}/home", f"file://{tmp_path}/in"
    spark.createDataFrame([(1, 2), (3, 4)], "a long, b long").coalesce(1).write.mode("append").parquet(path)
    stream = lambda: spark.readStream.schema("a long, b long").parquet(path)
    assert {tuple(r) for r in events.run_components(stream(), home).collect()} == {(1, 1), (2, 1), (3, 3), (4, 3)}
    spark.createDataFrame([(2, 3)], "a long, b long").coalesce(1).write.mode("append").parquet(path)
    assert {tuple(r) for r in events.run_components(stream(), home).collect()} == {(1, 1), (2, 1), (3, 1), (4, 1)}
