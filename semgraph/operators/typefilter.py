"""Compound type filtering: the arcs whose type quadruple occurs in a target graph."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from semgraph.model import SemanticGraph
from semgraph.operators.traverse import Admission, SearchSpec

TYPES = ["t_src", "t_fwd", "t_rev", "t_dst"]
#: Above this number of quadruples a literal list is no longer used.
LITERALS = 200


def both_ways(target: DataFrame) -> DataFrame:
    """The target's quadruples together with those of its reversed arcs."""
    turned = target.select(F.col("t_dst").alias("t_src"), F.col("t_rev").alias("t_fwd"), F.col("t_fwd").alias("t_rev"), F.col("t_src").alias("t_dst"))
    return target.select(*TYPES).unionByName(turned)


def typed_edges(g: SemanticGraph, target: DataFrame, *, method: str = "auto", undirected: bool = False, hub_mode: str = "joint") -> DataFrame:
    """Arcs of g that match a quadruple of the target; a null reverse type matches null only.

    isin: a literal list of quad codes, pushed to the scan. broadcast: a semi join on the four types.
    traverse: a cover from the hubs on looks at every arc once, when its tail is discovered. nested: every pair is compared (baseline).
    A target has at most thousands of arcs, so its quadruples may be sent to every task.
    """
    quads = (both_ways(target) if undirected else target.select(*TYPES)).distinct()
    if method == "auto":
        method = "isin" if "quad" in g.arcs.columns and quads.count() <= LITERALS else "broadcast"
    if method == "isin":
        from semgraph.model import quad_code

        codes = [r[0] for r in quads.select(quad_code(*map(F.col, TYPES))).collect()]
        return g.arcs.filter(F.col("quad").isin(codes)) if codes else g.arcs.limit(0)
    q = quads.select(*(F.col(c).alias(f"q_{c}") for c in TYPES))
    same = [g.arcs[c].eqNullSafe(q[f"q_{c}"]) for c in TYPES]
    if method == "broadcast":
        return g.arcs.join(F.broadcast(q), same, "left_semi")
    if method == "nested":
        match = F.expr(" AND ".join(f"{c} <=> q_{c}" for c in TYPES))
        return g.arcs.crossJoin(F.broadcast(q)).filter(match).select(g.arcs.columns)
    if method == "traverse":
        from semgraph.operators.sweep import cover

        found = cover(g, SearchSpec(), Admission.BOTH, hub_mode=hub_mode)
        seen = found.tree_arcs.unionByName(found.other_arcs).drop("round", "low")
        return seen.join(F.broadcast(q), [seen[c].eqNullSafe(q[f"q_{c}"]) for c in TYPES], "left_semi")
    raise ValueError(method)


def typed_subgraph(g: SemanticGraph, target: DataFrame, *, max_edges: int) -> tuple[int, SemanticGraph | None]:
    """Size of the matching arc set, and its graph only if that is at most max_edges."""
    arcs = typed_edges(g, target)
    n = arcs.count()
    if n > max_edges:
        return n, None
    ends = arcs.select(F.explode(F.array("src", "dst")).alias("vid")).distinct()
    return n, SemanticGraph(ends, arcs)


def quad_counts(g: SemanticGraph, target: DataFrame) -> DataFrame:
    """How many arcs of g each of the target's quadruples has."""
    return typed_edges(g, target, method="broadcast").groupBy(*TYPES).agg(F.count(F.lit(1)).alias("arcs"))
