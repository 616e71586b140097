"""Reproducible random graphs: every draw is a residue of an md5, the same in any engine and partitioning."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

from semgraph.model import SemanticGraph, graph_of, quad_code

#: (vertices, arcs whose tails fall among them): three tiers of degree 4096, 32 and 5.
POWERLAW_1024 = [(1 << 3, 1 << 15), (1 << 10, 1 << 15), (1 << 15, 5 << 15)]


def draw(i: Column, salt: str, n: int) -> Column:
    """A number below n from the first 12 hex digits of md5(i:salt)."""
    return F.conv(F.substring(F.md5(F.concat(i.cast("string"), F.lit(f":{salt}"))), 1, 12), 16, 10).cast("long") % n


def draw_sql(i: str, salt: str, n: int) -> str:
    """The same draw in DuckDB."""
    return f"(CAST('0x' || substr(md5(concat({i}, ':{salt}')), 1, 12) AS BIGINT) % {n})"


def _typed(edges: DataFrame, seed: int, types: int) -> DataFrame:
    vertex = lambda c: draw(F.col(c), f"v{seed}", types).cast("int")
    fwd = draw(F.col("i"), f"t{seed}", types).cast("int")
    return edges.select("a", "b", vertex("a").alias("t_src"), fwd.alias("t_fwd"), (types - 1 - fwd).alias("t_rev"), vertex("b").alias("t_dst"), F.col("i").alias("eid"))


def powerlaw_edges(spark: SparkSession, levels: list[tuple[int, int]] = POWERLAW_1024, *, seed: int = 42, types: int = 100) -> DataFrame:
    """Tails at random within their level, heads at random over all vertices."""
    n, first, at, out = sum(v for v, _ in levels), 0, 0, None
    for size, arcs in levels:
        i = F.col("id")
        level = spark.range(at, at + arcs).select(i.alias("i"), (draw(i, f"a{seed}", size) + first).alias("a"), draw(i, f"b{seed}", n).alias("b"))
        out = level if out is None else out.union(level)
        first, at = first + size, at + arcs
    return _typed(out, seed, types)


def powerlaw_edges_of(ids: DataFrame, levels: list[tuple[int, int]] = POWERLAW_1024, *, seed: int = 42, types: int = 100) -> DataFrame:
    """An edge for each row of ids(i): its level is drawn by the levels' arcs, its ends as by powerlaw_edges."""
    n, total, i, first, upto, tail = sum(v for v, _ in levels), sum(a for _, a in levels), F.col("i"), 0, 0, None
    for size, arcs in levels:
        upto += arcs
        own, below = draw(i, f"a{seed}", size) + first, draw(i, f"l{seed}", total) < upto
        tail = F.when(below, own) if tail is None else tail.when(below, own)
        first += size
    return _typed(ids.select("i", tail.alias("a"), draw(i, f"b{seed}", n).alias("b")), seed, types)


def powerlaw(spark: SparkSession, levels: list[tuple[int, int]] = POWERLAW_1024, *, types: int = 100, reciprocal: bool = True, seed: int = 42) -> SemanticGraph:
    edges = powerlaw_edges(spark, levels, seed=seed, types=types)
    return _graph(spark, edges, sum(v for v, _ in levels), reciprocal)


def uniform_random(spark: SparkSession, n: int, degree: int = 8, *, types: int = 100, seed: int = 42, ids: DataFrame | None = None) -> SemanticGraph:
    """n * degree / 2 edges, or one for each row of ids(i)."""
    i = F.col("i")
    ids = spark.range(n * degree // 2).toDF("i") if ids is None else ids
    edges = ids.select("i", draw(i, f"a{seed}", n).alias("a"), draw(i, f"b{seed}", n).alias("b"))
    return _graph(spark, _typed(edges, seed, types), n, True)


def _graph(spark: SparkSession, edges: DataFrame, n: int, reciprocal: bool) -> SemanticGraph:
    vertices = spark.range(n).select(F.col("id").alias("vid"))
    arcs = graph_of(edges).arcs if reciprocal else edges.withColumnsRenamed({"a": "src", "b": "dst"})
    return SemanticGraph(vertices, arcs.withColumn("quad", quad_code(*map(F.col, ("t_src", "t_fwd", "t_rev", "t_dst")))))


class GeneratedGraph(DataSource):
    """spark.read.format("generated_graph"): uniform arcs i, src, dst, made where they are read; i counts from `first`."""

    @classmethod
    def name(cls) -> str:
        return "generated_graph"

    def schema(self) -> str:
        return "i long, src long, dst long"

    def reader(self, schema) -> DataSourceReader:
        return _Reader(int(self.options.get("vertices", 1024)), int(self.options.get("arcs", 4096)), self.options.get("seed", "42"), int(self.options.get("first", 0)))


class _Reader(DataSourceReader):
    def __init__(self, vertices: int, arcs: int, seed: str, first: int = 0):
        self.n, self.arcs, self.seed, self.first = vertices, arcs, seed, first

    def partitions(self):
        end = self.first + self.arcs
        return [InputPartition((at, min(at + 100_000, end))) for at in range(self.first, end, 100_000)]

    def read(self, partition):
        from hashlib import md5

        pick = lambda i, s: int(md5(f"{i}:{s}{self.seed}".encode()).hexdigest()[:12], 16) % self.n
        for i in range(*partition.value):
            yield i, pick(i, "a"), pick(i, "b")
