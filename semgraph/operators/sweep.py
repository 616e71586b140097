"""Covering a graph: from the high-degree vertices first, then from all that are left."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import replace

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from semgraph.model import SemanticGraph
from semgraph.operators.traverse import Admission, SearchSpec, Traversal, traverse


def split_by_degree(g: SemanticGraph, high: Callable[[Column], Column] | None = None, top: int = 8) -> DataFrame:
    """The high-degree set: by a predicate on the degree, or the `top` vertices, ties to the least vid."""
    degrees = g.arcs.groupBy(F.col("src").alias("vid")).agg(F.count(F.lit(1)).alias("degree"))
    if high is not None:
        return degrees.filter(high(F.col("degree")))
    return degrees.orderBy(F.desc("degree"), "vid").limit(top)


def cover(g: SemanticGraph, spec: SearchSpec, admission: Admission = Admission.EITHER, *, high: Callable[[Column], Column] | None = None, top: int = 8, hub_mode: str = "joint", max_rounds: int | None = None) -> Traversal:
    """Search from every vertex. With the default, EITHER, a test that is always true never ends without max_rounds.

    hub_mode: serial (hub after hub), joint (all hubs at once), recursive (joint,
    and in each round heads of hub degree are offered first), none (all vertices at once)."""
    if hub_mode not in ("serial", "joint", "recursive", "none"):
        raise ValueError(hub_mode)
    parts: list[Traversal] = []
    if hub_mode != "none":
        hubs = split_by_degree(g, high, top)
        if hub_mode == "serial":
            queue = [hubs.filter(F.col("vid") == r["vid"]) for r in hubs.orderBy(F.desc("degree"), "vid").collect()]  # the set is the programmer's, and small
        else:
            queue = [hubs]
        if hub_mode == "recursive":
            marks = hubs.select(F.col("vid").alias("src"), F.lit(0).alias("low"))
            arcs = g.arcs.join(marks, "src", "left").na.fill(1, ["low"])
            g = SemanticGraph(g.vertices, arcs)
            inner = spec.order
            spec = replace(spec, order=lambda: F.struct(F.col("low"), inner().alias("inner")))
        for roots in queue:
            parts.append(traverse(g, roots, spec, admission, max_rounds=max_rounds, state=parts[-1].state if parts else None))
    parts.append(traverse(g, g.vertices, spec, admission, max_rounds=max_rounds, state=parts[-1].state if parts else None))
    tree, other = parts[0].tree_arcs, parts[0].other_arcs
    for p in parts[1:]:
        tree, other = tree.unionByName(p.tree_arcs), other.unionByName(p.other_arcs)
    return Traversal(parts[-1].state, tree, other, sum(p.rounds for p in parts), [x for p in parts for x in p.log])
