"""The data model: a directed multigraph of typed arcs as two DataFrames."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

#: Codes per type slot of a quad code; the forward and reverse slots have one more value, for null.
SLOT = 1 << 14


def quad_code(t_src: Column, t_fwd: Column, t_rev: Column, t_dst: Column) -> Column:
    """One long for (tail type, forward type or null, reverse type or null, head type)."""
    parts = [t_src, F.coalesce(t_fwd + 1, F.lit(0)), F.coalesce(t_rev + 1, F.lit(0)), t_dst]
    code = F.lit(0).cast("long")
    for p in parts:
        code = code * SLOT + p.cast("long")
    return code


def quad_of(t_src: int, t_fwd: int | None, t_rev: int | None, t_dst: int) -> int:
    """The same code of plain values."""
    return ((t_src * SLOT + (0 if t_fwd is None else t_fwd + 1)) * SLOT + (0 if t_rev is None else t_rev + 1)) * SLOT + t_dst


@dataclass
class SemanticGraph:
    """vertices(vid) and arcs(src, dst, ...); an undirected edge is two arcs of one eid."""

    vertices: DataFrame
    arcs: DataFrame

    def validate(self) -> dict[str, int]:
        """Counts of arcs with a null or unknown end, and of vertices named twice; all zero if sound."""
        ends = self.arcs.select(F.explode(F.array("src", "dst")).alias("vid"))
        return {
            "null_ends": self.arcs.filter("src is null or dst is null").count(),
            "unknown_ends": ends.join(self.vertices, "vid", "left_anti").count(),
            "repeated_vertices": self.vertices.groupBy("vid").count().filter("count > 1").count(),
        }

    def degrees(self) -> DataFrame:
        """vid, out_degree, in_degree, degree of every vertex."""
        out = self.arcs.groupBy(F.col("src").alias("vid")).agg(F.count(F.lit(1)).alias("out_degree"))
        into = self.arcs.groupBy(F.col("dst").alias("vid")).agg(F.count(F.lit(1)).alias("in_degree"))
        both = self.vertices.select("vid").join(out, "vid", "left").join(into, "vid", "left").na.fill(0)
        return both.withColumn("degree", F.col("out_degree") + F.col("in_degree"))


def symmetrize(edges: DataFrame) -> DataFrame:
    """Both arcs of each edge (a, b, ...); type columns t_* change places in the second."""
    swap = {"a": "b", "b": "a", "t_src": "t_dst", "t_dst": "t_src", "t_fwd": "t_rev", "t_rev": "t_fwd"}
    names = {"a": "src", "b": "dst"}
    there = edges.select(*(F.col(c).alias(names.get(c, c)) for c in edges.columns))
    back = edges.select(*(F.col(swap.get(c, c)).alias(names.get(c, c)) for c in edges.columns))
    return there.unionByName(back)


def graph_of(edges: DataFrame, vertices: DataFrame | None = None) -> SemanticGraph:
    """The symmetric graph of undirected edges (a, b, ...)."""
    arcs = symmetrize(edges)
    return SemanticGraph(vertices if vertices is not None else arcs.select(F.col("src").alias("vid")).distinct(), arcs)
