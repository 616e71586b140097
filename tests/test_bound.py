"""Branch and bound is complete."""

from pyspark.sql import functions as F

from semgraph.model import SemanticGraph, graph_of, quad_code
from semgraph.operators import exact


def test_branch_and_bound_keeps_all_assignments_of_a_hub(spark):
    edges = [(i, 0, i, 5, 7, 7, 6) for i in range(1, 101)] + [(101, 200, 201, 5, 7, 7, 6)]
    e = spark.createDataFrame(edges, "eid long, a long, b long, t_src int, t_fwd int, t_rev int, t_dst int")
    g = graph_of(e)
    g = SemanticGraph(g.vertices, g.arcs.withColumn("quad", quad_code(*map(F.col, ("t_src", "t_fwd", "t_rev", "t_dst")))))
    target = [(1, 2, 5, 7, 7, 6), (2, 1, 6, 7, 7, 5), (1, 3, 5, 7, 7, 6), (3, 1, 6, 7, 7, 5)]
    assert exact.match_branch_bound(g, target).count() == exact.match_exact(g, target).count() == 100 * 99
