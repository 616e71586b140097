"""Targets and the walks through them. A target is tiny, so walks are made on the driver."""

from __future__ import annotations

import random
from collections import defaultdict
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from semgraph.model import SemanticGraph, quad_of

Arc = tuple[int, int, int, int | None, int | None, int]  # src, dst, t_src, t_fwd, t_rev, t_dst
_COLUMNS = ["src", "dst", "t_src", "t_fwd", "t_rev", "t_dst"]


def target_arcs(target: DataFrame, limit: int = 10_000) -> list[Arc]:
    rows = [tuple(r) for r in target.select(*_COLUMNS).limit(limit + 1).collect()]
    if len(rows) > limit:
        raise ValueError(f"a target of over {limit} arcs")
    return sorted(rows, key=lambda r: tuple(-1 if x is None else x for x in r))


@dataclass
class Walk:
    """A chain of typed arcs."""

    arcs: list[Arc]
    truncated: bool = False

    def __post_init__(self):
        for a, b in zip(self.arcs, self.arcs[1:]):
            if a[1] != b[0]:
                raise ValueError("the arcs do not chain")

    @classmethod
    def from_edges(cls, df: DataFrame) -> Walk:
        """From rows with pos and the arc columns; an error if they do not chain."""
        return cls([tuple(r) for r in df.orderBy("pos").select(*_COLUMNS).collect()])

    def quads(self) -> list[int]:
        return [quad_of(*types) for _, _, *types in self.arcs]

    def vertices(self) -> list[int]:
        return [a[0] for a in self.arcs] + [self.arcs[-1][1]] if self.arcs else []


def _leaving(arcs: list[Arc]) -> dict[int, list[Arc]]:
    out: dict[int, list[Arc]] = defaultdict(list)
    for a in arcs:
        out[a[0]].append(a)
    return out


def euler_tour(target: list[Arc], start: int | None = None) -> Walk:
    """A closed walk with each arc once (Hierholzer); exists where each vertex has as many arcs in as out."""
    if not target:
        return Walk([])
    left = {v: sorted(a, key=str) for v, a in _leaving(target).items()}
    stack: list[tuple[int, Arc | None]] = [(start if start is not None else target[0][0], None)]
    out: list[Arc] = []
    while stack:
        v, by = stack[-1]
        if left.get(v):
            a = left[v].pop()
            stack.append((a[1], a))
        else:
            stack.pop()
            if by:
                out.append(by)
    out.reverse()
    if len(out) != len(target) or out[0][0] != out[-1][1]:
        raise ValueError("no closed tour: the target is not connected or not balanced")
    return Walk(out)


def random_walk_of(target: list[Arc], length: int = 120, seed: int = 42) -> Walk:
    """A random walk; shorter, and marked so, if it meets a sink."""
    rng, out = random.Random(seed), _leaving(target)
    at, walk = rng.choice(sorted(out)), []
    while len(walk) < length and out.get(at):
        walk.append(rng.choice(out[at]))
        at = walk[-1][1]
    return Walk(walk, len(walk) < length)


def concat_tours(target: list[Arc], repeats: int, seed: int = 42) -> Walk:
    """Several tours from one start, each through the arcs in another order."""
    rng, start, out = random.Random(seed), target[0][0], []
    for _ in range(repeats):
        shuffled = target[:]
        rng.shuffle(shuffled)
        names = {a: i for i, a in enumerate(shuffled)}
        left = {v: sorted(a, key=names.__getitem__) for v, a in _leaving(shuffled).items()}
        stack, tour = [(start, None)], []
        while stack:
            v, by = stack[-1]
            if left.get(v):
                a = left[v].pop()
                stack.append((a[1], a))
            else:
                stack.pop()
                if by:
                    tour.append(by)
        out += reversed(tour)
    return Walk(out)


def type_isomorphic(a: Column, b: Column) -> Column:
    """Whether two walks, as arrays of quad codes, agree position by position."""
    return (F.size(a) == F.size(b)) & F.forall(F.zip_with(a, b, lambda x, y: x.eqNullSafe(y)), lambda same: same)


def cut_target(g: SemanticGraph, root: int | None = None, edges: int = 20, shape: str = "search") -> list[Arc]:
    """The first `edges` undirected edges of one search from the root, as arc pairs.

    search: level by level in order of id (on a hub this is a star); star: the root's own edges; path: one
    neighbour at a time, never turning back. A level has at most `edges` vertices; its arcs are ordered where
    they are, and only as many as can be taken reach the driver.
    """
    cols = [*_COLUMNS, "eid"]
    if root is None:
        root = g.arcs.agg(F.min("src")).first()[0]
    chosen: dict[int, tuple] = {}
    level, seen = [root], {root}
    while level and len(chosen) < edges:
        # an edge is taken from its first end, so a level gives at most 2 * edges + 1 of them to look at
        place = {v: i for i, v in enumerate(level)}
        tails = g.arcs.sparkSession.createDataFrame(list(place.items()), "src long, place int")
        fresh = g.arcs.join(F.broadcast(tails), "src").filter(~F.col("eid").isin(list(chosen))) if chosen else g.arcs.join(F.broadcast(tails), "src")
        rows = [tuple(r)[1:] for r in fresh.select("place", *cols).orderBy("place", "dst", "eid").limit(2 * edges + 1 if shape != "path" else 10**5).collect()]
        heads = []
        for r in rows:
            if r[-1] not in chosen and len(chosen) < edges and (shape != "path" or (not heads and r[1] not in seen)):
                chosen[r[-1]] = r
                if r[1] not in seen:
                    heads.append(r[1])
                    seen.add(r[1])
        level = [] if shape == "star" else heads
    out = []
    for s, d, ts, tf, tr, td, _ in chosen.values():
        out += [(s, d, ts, tf, tr, td), (d, s, td, tr, tf, ts)]
    return out


def as_frame(spark, arcs: list[Arc]) -> DataFrame:
    return spark.createDataFrame(arcs, "src long, dst long, t_src int, t_fwd int, t_rev int, t_dst int")
