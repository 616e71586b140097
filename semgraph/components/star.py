"""Components by alternating star contraction: edges are rewired to local minima until only stars remain.

The neighbourhood minimum is an aggregate joined back, so a hub is never gathered into one row.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from semgraph.components.result import ComponentResult
from semgraph.session import drop_staged, stage_table


def _large_star(edges: DataFrame) -> DataFrame:
    """(v, m) for each neighbour v > u, m the least of u and its neighbours."""
    both = edges.select(F.col("a").alias("u"), F.col("b").alias("v")).union(edges.select(F.col("b").alias("u"), F.col("a").alias("v")))
    least = both.groupBy("u").agg(F.min("v").alias("m")).select("u", F.least("u", "m").alias("m"))
    return both.filter("v > u").join(least, "u").select(F.col("v").alias("a"), F.col("m").alias("b")).distinct()


def _small_star(edges: DataFrame) -> DataFrame:
    """Edges run from larger a to smaller b: the smaller neighbours of a, and a, move to the least of them."""
    least = edges.groupBy("a").agg(F.min("b").alias("m"))
    moved = edges.join(least, "a").select(F.col("b").alias("a"), F.col("m").alias("b")).filter("a <> b")
    return moved.union(least.select("a", F.col("m").alias("b"))).distinct()


def label_star_contraction(edges: DataFrame, max_rounds: int = 60) -> ComponentResult:
    """labels of every vertex that an edge (src, dst) names; loops name a vertex too, null ends are ignored."""
    given = edges.select(F.col("src").cast("long").alias("src"), F.col("dst").cast("long").alias("dst")).filter("src is not null and dst is not null")
    given = stage_table(given, "edges")
    now = stage_table(given.filter("src <> dst").select(F.greatest("src", "dst").alias("a"), F.least("src", "dst").alias("b")).distinct(), "star")
    checksum = F.struct(F.count(F.lit(1)), F.sum(F.xxhash64("a", "b").cast("decimal(38,0)")))
    log, before = [], None
    for round_ in range(1, max_rounds + 1):
        new = stage_table(_small_star(_large_star(now)), "star")
        mark = new.agg(checksum.alias("mark")).first()["mark"]
        log.append({"round": round_, "edges": mark[0]})
        drop_staged(now)
        now = new
        if mark == before or not mark[0]:
            break
        before = mark
    else:
        raise RuntimeError(f"no fixed point after {max_rounds} rounds")
    roots = now.select(F.col("a").alias("vid"), F.col("b").alias("component"))
    heads = now.select(F.col("b").alias("vid"), F.col("b").alias("component")).distinct()
    lone = given.filter("src = dst").select(F.col("src").alias("vid")).distinct().join(now.select(F.col("a").alias("vid")).union(now.select("b")), "vid", "left_anti").select("vid", F.col("vid").alias("component"))
    return ComponentResult(roots.union(heads).union(lone), len(log), log=log)
