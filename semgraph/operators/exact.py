"""Exact matching baselines: chained joins over a walk, full enumeration, and branch and bound."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from semgraph.model import SemanticGraph, quad_of
from semgraph.operators.walks import Arc, Walk
from semgraph.session import stage_table


def walks_by_join(g: SemanticGraph, walk: Walk) -> DataFrame:
    """A row v0..vl for each walk type-isomorphic to the given one: l chained joins, exponential output."""
    out = None
    for i, quad in enumerate(walk.quads()):
        step = g.arcs.filter(F.col("quad") == quad).select(F.col("src").alias(f"v{i}"), F.col("dst").alias(f"v{i + 1}"))
        out = step if out is None else out.join(step, f"v{i}")
    return out.select(*(f"v{i}" for i in range(len(walk.arcs) + 1)))


def _ordered(target: list[Arc]) -> list[tuple[Arc, bool]]:
    """One arc of each pair in connected order; True where its head is bound by earlier arcs."""
    rest = [a for i, a in enumerate(target) if not any(b[0] == a[1] and b[1] == a[0] for b in target[:i])] or target
    bound, out = {rest[0][0]}, []
    while rest:
        a = next((a for a in rest if a[0] in bound and a[1] in bound), None) or next((a for a in rest if a[0] in bound), None)
        if a is None:
            turned = next(((d, s, td, tr, tf, ts) for s, d, ts, tf, tr, td in rest if d in bound), None)
            if turned is None:
                raise ValueError("the target is not connected")
            rest.remove(next(b for b in rest if (b[1], b[0]) == turned[:2]))
            a = turned
        else:
            rest.remove(a)
        out.append((a, a[1] in bound))
        bound.add(a[1])
    return out


def _quad(arc: Arc) -> int:
    return quad_of(*arc[2:])


def _able(g: SemanticGraph, target: list[Arc]) -> dict[int, DataFrame]:
    """For each target vertex, the vertices with as many neighbours of each kind of arc as it has in the target."""
    target = [a for a, _ in _ordered(target)]
    arcs = stage_table(g.arcs.filter(F.col("quad").isin(sorted({_quad(a) for a in target}))).select("quad", "src", "dst").distinct(), "typed")
    out = arcs.filter("src <> dst").groupBy("src", "quad").agg(F.count(F.lit(1)).alias("n")).select(F.col("src").alias("vid"), F.lit(True).alias("out"), "quad", "n")
    into = arcs.filter("src <> dst").groupBy("dst", "quad").agg(F.count(F.lit(1)).alias("n")).select(F.col("dst").alias("vid"), F.lit(False).alias("out"), "quad", "n")
    degrees = stage_table(out.union(into), "degrees")
    ends = {v: {} for a in target for v in a[:2]}
    for a in target:
        if a[0] != a[1]:
            ends[a[0]].setdefault((True, _quad(a)), set()).add(a[1])
            ends[a[1]].setdefault((False, _quad(a)), set()).add(a[0])
    able = {}
    for v, kinds in ends.items():
        if kinds:
            enough = reduce(lambda x, y: x | y, [(F.col("out") == o) & (F.col("quad") == q) & (F.col("n") >= len(others)) for (o, q), others in kinds.items()])
            able[v] = degrees.filter(enough).groupBy("vid").agg(F.count(F.lit(1)).alias("met")).filter(F.col("met") == len(kinds)).select(F.col("vid").alias(f"m{v}"))
    return able


def _extend(g: SemanticGraph, target: list[Arc], bound_by: dict[int, DataFrame] | None) -> DataFrame:
    table, bound = None, []

    def bounded(rows: DataFrame, v: int) -> DataFrame:
        return rows.join(bound_by[v], f"m{v}", "left_semi") if bound_by and v in bound_by else rows

    for arc, closed in _ordered(target):
        s, d = arc[:2]
        arcs = g.arcs.filter(F.col("quad") == _quad(arc)).select(F.col("src").alias(f"m{s}"), F.col("dst").alias(f"m{d}")).distinct()
        if table is None:
            table, bound = bounded(bounded(arcs.filter(F.col(f"m{s}") != F.col(f"m{d}")), s), d), [s, d]
            continue
        table = table.join(arcs, [f"m{s}", f"m{d}"] if closed else [f"m{s}"])
        if not closed:
            table = bounded(table.filter(reduce(lambda x, y: x & y, [F.col(f"m{d}") != F.col(f"m{b}") for b in bound])), d)
            bound.append(d)
        if bound_by:
            table = stage_table(table, "branch")
    return table.select(*(f"m{v}" for v in sorted(bound)))


def match_exact(g: SemanticGraph, target: list[Arc], limit: int | None = None) -> DataFrame:
    """All injective type-preserving assignments, a column m<target vertex> for each."""
    found = _extend(g, target, None)
    return found.limit(limit) if limit else found


def match_branch_bound(g: SemanticGraph, target: list[Arc]) -> DataFrame:
    """The same, grown arc by arc in staged rounds; only vertices of enough typed neighbours are bound.

    An assignment is injective, so a vertex with fewer distinct neighbours of a kind than its target vertex
    cannot complete; every other partial assignment is kept: sound and complete.
    """
    return _extend(g, target, _able(g, target))
