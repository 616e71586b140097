"""Shortest paths between two vertices, from both ends."""

from __future__ import annotations

from collections import defaultdict
from collections.abc import Callable
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from semgraph.model import SemanticGraph
from semgraph.operators.traverse import expand_shell
from semgraph.session import drop_staged, stage_table

SMALL = 100_000


@dataclass
class STResult:
    distance: int | None
    path: list[int] | None
    visited_s: int
    visited_t: int
    rounds: int


class _Side:
    """One end's shells. What is seen is their union; nothing is rewritten, but now and then shells are folded."""

    FOLD = 12

    def __init__(self, vid: int, arcs: DataFrame):
        spark = arcs.sparkSession
        self.arcs = arcs
        self.shells = [spark.createDataFrame([(vid, None)], "vid long, parent long")]
        self.sizes = [1]
        self.folded, self.since = None, self.shells[:]

    @property
    def visited(self) -> int:
        return sum(self.sizes)

    def seen(self) -> DataFrame:
        out = self.since[0] if self.folded is None else self.folded
        for shell in self.since[self.folded is None :]:
            out = out.union(shell)
        return out

    def grow(self, goal: DataFrame) -> int | None:
        """Take a level; the least of its vertices that is in goal(vid)."""
        top = self.shells[-1]
        shell = stage_table(expand_shell(self.arcs, F.broadcast(top) if self.sizes[-1] <= SMALL else top, self.seen()), "shell")
        hits = shell.join(goal.select("vid", F.col("vid").alias("hit")), "vid", "left")
        size, met = hits.agg(F.count(F.lit(1)), F.min("hit")).first()
        self.shells.append(shell)
        self.sizes.append(size)
        self.since.append(shell)
        if len(self.since) >= self.FOLD:
            old, self.folded = self.folded, stage_table(self.seen(), "seen")
            self.since = []
            if old is not None:
                drop_staged(old)
        return met

    def chain(self, vid: int) -> list[int]:
        """From vid back to this side's end, a row a shell."""
        out = [vid]
        for shell in reversed(self.shells[1:]):
            out.append(shell.filter(F.col("vid") == out[-1]).first()["parent"])
        return out

    def drop(self) -> None:
        for staged in [*self.shells[1:], *([self.folded] if self.folded is not None else [])]:
            drop_staged(staged)


def st_connect(g: SemanticGraph, s: int, t: int, *, balance: str = "visited", directed: bool = False, max_rounds: int | None = None, want_path: bool = True) -> STResult:
    """Whole levels, from the side that balance names (fewer visited, smaller frontier, or in turn; ties to t).

    A level that touches the other side proves the distance. Disconnected or unknown ends give no distance.
    """
    if s == t:
        return STResult(0, [s], 1, 1, 0)
    arcs = stage_table(g.arcs.select("src", "dst").distinct(), "arcs")
    back = arcs.select(F.col("dst").alias("src"), F.col("src").alias("dst")) if directed else arcs
    a, b, rounds, distance, path = _Side(s, arcs), _Side(t, back), 0, None, None
    while max_rounds is None or rounds < max_rounds:
        pick = {"visited": lambda: a.visited < b.visited, "frontier": lambda: a.sizes[-1] < b.sizes[-1], "alternate": lambda: rounds % 2 == 1}[balance]()
        one, other = (a, b) if pick else (b, a)
        rounds += 1
        meet = one.grow(other.shells[-1])
        if meet is not None:
            distance = len(a.shells) + len(b.shells) - 2
            path = a.chain(meet)[::-1] + b.chain(meet)[1:] if want_path else None
            break
        if not one.sizes[-1]:
            break
    for side in (a, b):
        side.drop()
    drop_staged(arcs)
    return STResult(distance, path, a.visited, b.visited, rounds)


def st_one_sided(g: SemanticGraph, s: int, t: int, max_rounds: int | None = None) -> STResult:
    """Baseline: levels from s until t is met."""
    if s == t:
        return STResult(0, None, 1, 0, 0)
    a = _Side(s, stage_table(g.arcs.select("src", "dst").distinct(), "arcs"))
    rounds, goal = 0, g.arcs.sparkSession.createDataFrame([(t,)], "vid long")
    while (max_rounds is None or rounds < max_rounds) and a.sizes[-1]:
        rounds += 1
        if a.grow(goal) is not None:
            return STResult(rounds, None, a.visited, 0, rounds)
    return STResult(None, None, a.visited, 0, rounds)


def st_local(neighbours: dict[int, list[int]] | Callable[[list[int]], dict[int, list[int]]], s: int, t: int) -> STResult:
    """Baseline on one node: the same two-ended search in plain Python.

    neighbours is the collected adjacency, or a function that gives that of a level's vertices.
    """
    if s == t:
        return STResult(0, None, 1, 1, 0)
    depth, shells, rounds = [{s: 0}, {t: 0}], [[s], [t]], 0
    while all(shells):
        i = 0 if len(depth[0]) < len(depth[1]) else 1
        rounds += 1
        new, met = [], False
        near = neighbours(shells[i]) if callable(neighbours) else neighbours
        for v in shells[i]:
            for w in near.get(v, ()):
                if w not in depth[i]:
                    depth[i][w] = depth[i][v] + 1
                    new.append(w)
                    met = met or w in depth[1 - i]
        if met:
            d = min(depth[0][w] + depth[1][w] for w in new if w in depth[1 - i])
            return STResult(d, None, len(depth[0]), len(depth[1]), rounds)
        shells[i] = new
    return STResult(None, None, len(depth[0]), len(depth[1]), rounds)


def adjacency(arcs: DataFrame, limit: int = 5_000_000) -> dict[int, list[int]]:
    """Collected adjacency for st_local; refuses graphs over the limit."""
    if arcs.count() > limit:
        raise ValueError("too many arcs for one node")
    out: dict[int, list[int]] = defaultdict(list)
    for s, d in arcs.select("src", "dst").distinct().toLocalIterator():
        out[s].append(d)
    return out


class _TooWide(Exception):
    """A search that one node does not hold."""


def _looked_up(arcs: DataFrame, limit: int) -> Callable[[list[int]], dict[int, list[int]]]:
    """Neighbours of a level, read from different arcs(src, dst) at each call; raises _TooWide past `limit` arcs in all."""
    spark, left = arcs.sparkSession, limit

    def near(level: list[int]) -> dict[int, list[int]]:
        nonlocal left
        tails = spark.createDataFrame(pa.table({"src": pa.array(level, pa.int64())}))
        found = arcs.join(F.broadcast(tails) if len(level) <= SMALL else tails, "src").select("src", "dst").limit(left + 1).toArrow()
        if found.num_rows > left:
            raise _TooWide
        left -= found.num_rows
        out: dict[int, list[int]] = defaultdict(list)
        for batch in found.to_batches():
            for v, w in zip(batch.column("src").to_pylist(), batch.column("dst").to_pylist()):
                out[v].append(w)
        return out

    return near


def st_on_driver(g: SemanticGraph, s: int, t: int, limit: int = 5_000_000) -> STResult:
    """st_local whatever the size of the graph: adjacency is collected up to `limit` arcs, beyond that the levels'
    neighbours alone are; a search that meets more than `limit` arcs goes to st_connect."""
    arcs = stage_table(g.arcs.select("src", "dst").distinct(), "arcs")
    try:
        return st_local(adjacency(arcs, limit) if arcs.count() <= limit else _looked_up(arcs, limit), s, t)
    except _TooWide:
        return st_connect(g, s, t, want_path=False)
    finally:
        drop_staged(arcs)


#: Up to this many arcs (64 MB as two columns of longs) pairs are searched over a broadcast adjacency.
SMALL_ARCS = 4_000_000


def _all(parts: list[DataFrame]) -> DataFrame:
    out = parts[0]
    for more in parts[1:]:
        out = out.union(more)
    return out


def _held_adjacency(arcs: DataFrame) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Sorted vertex ids, row starts and neighbour positions of arcs whose number the caller has checked.

    Two positions more than ids have no neighbours: they are for ends that no arc meets.
    """
    table = arcs.toArrow()
    src, dst = (table.column(c).to_numpy() for c in ("src", "dst"))
    ids = np.unique(np.concatenate([src, dst]))
    tail = np.searchsorted(ids, src)
    order = np.argsort(tail, kind="stable")
    return ids, np.searchsorted(tail[order], np.arange(len(ids) + 3)), np.searchsorted(ids, dst)[order].astype(np.int32)


def _search_pair(starts: np.ndarray, heads: np.ndarray, ends: tuple[int, int], depth: np.ndarray, sided: int) -> tuple[int | None, int, int]:
    """Distance and visited counts of one pair of positions; depth (2 x vertices) is -1 and is left so."""
    tops, levels, sizes, touched, distance = [np.array([e], np.int64) for e in ends], [0, 0], [1, 1], [[], []], None
    for side, top in enumerate(tops):
        depth[side, top] = 0
        touched[side].append(top)
    while True:
        side = 0 if sided == 1 or sizes[0] < sizes[1] else 1
        lo = starts[tops[side]]
        width = starts[tops[side] + 1] - lo
        at = np.arange(width.sum()) + np.repeat(lo - (np.cumsum(width) - width), width)
        new = np.unique(heads[at])
        new = new[depth[side, new] < 0]
        if len(new):
            levels[side] += 1
            sizes[side] += len(new)
            depth[side, new] = levels[side]
            touched[side].append(new)
            far = depth[1 - side, new]
            if (far >= 0).any():
                distance = levels[side] + int(far[far >= 0].min())
        if distance is not None or not len(new):
            break
        tops[side] = new
    for side in (0, 1):
        depth[side, np.concatenate(touched[side])] = -1
    return distance, sizes[0], sizes[1] if sided == 2 else 0


def _many_held(arcs: DataFrame, pairs: DataFrame, sided: int) -> DataFrame:
    spread = arcs.sparkSession.sparkContext.broadcast(_held_adjacency(arcs))
    drop_staged(arcs)

    def run(batches):
        ids, starts, heads = spread.value
        depth = np.full((2, len(ids) + 2), -1, np.int32)

        def place(v, spare):
            i = int(np.searchsorted(ids, v))
            return i if i < len(ids) and ids[i] == v else len(ids) + spare

        for batch in batches:
            out = []
            for s, t in zip(batch.column("s").to_pylist(), batch.column("t").to_pylist()):
                if s is None or t is None or s == t:
                    out.append((0 if s is not None and s == t else None, 1, sided - 1))
                    continue
                out.append(_search_pair(starts, heads, (place(s, 0), place(t, 1)), depth, sided))
            columns = list(zip(*out)) or [(), (), ()]
            yield pa.RecordBatch.from_arrays([batch.column("s"), batch.column("t"), pa.array(columns[0], pa.int32()), pa.array(columns[1], pa.int64()), pa.array(columns[2], pa.int64())], ["s", "t", "distance", "visited_s", "visited_t"])

    return pairs.mapInArrow(run, "s long, t long, distance int, visited_s long, visited_t long")


def st_connect_many(g: SemanticGraph, pairs: DataFrame, max_rounds: int | None = None, *, sided: int = 2, small: int = SMALL_ARCS) -> DataFrame:
    """s, t, distance, visited_s, visited_t of many pairs; distance null if unconnected.

    In each round every open pair expands its side of fewer vertices (ties to t), or with sided=1 the side of s
    alone. Rounds go on until no pair is open; if max_rounds is reached before, a RuntimeError says so. Equal pairs are
    one; a pair with a null end, or an end that no arc meets, is unconnected.

    Up to `small` arcs are broadcast and each task searches its pairs alone. Beyond that, or with max_rounds, all
    pairs share distributed rounds, keyed by pair and side: a round writes what it finds and the pairs' states; what is seen
    is rewritten every dozen rounds only. Both give the same.
    """
    arcs = stage_table(g.arcs.select("src", "dst").distinct(), "arcs")
    pairs = stage_table(pairs.select("s", "t").distinct().withColumn("pair", F.monotonically_increasing_id()), "pairs")
    if max_rounds is None and arcs.count() <= small:
        return _many_held(arcs, pairs.repartition("pair").select("s", "t"), sided)
    ends = F.explode(F.array(F.struct(F.lit(0).alias("side"), F.col("s").alias("vid")), F.struct(F.lit(1).alias("side"), F.col("t").alias("vid"))))
    seen = [stage_table(pairs.select("pair", ends.alias("end")).select("pair", "end.side", "end.vid", F.lit(0).alias("depth")), "seen")]
    zero, one = F.lit(0), F.lit(1).cast("long")
    same = F.coalesce(F.col("s") == F.col("t"), F.lit(False))
    state = pairs.select("pair", "s", "t", one.alias("ns"), F.lit(sided - 1).cast("long").alias("nt"), zero.alias("ds"), zero.alias("dt"), F.when(same, 0).alias("distance"), (F.col("s") != F.col("t")).alias("open"))
    state, rounds = stage_table(state, "state"), 0
    s_turn = (F.col("ns") < F.col("nt")) | F.lit(sided == 1)
    while not state.filter("open").isEmpty():
        if max_rounds is not None and rounds >= max_rounds:
            raise RuntimeError(f"pairs are open after {max_rounds} rounds")
        rounds += 1
        turn = state.filter("open").select("pair", F.when(s_turn, 0).otherwise(1).alias("side"), F.when(s_turn, F.col("ds")).otherwise(F.col("dt")).alias("depth"))
        whole = _all(seen)
        tails = whole.join(turn, ["pair", "side", "depth"]).withColumnRenamed("vid", "src")
        heads = arcs.join(tails, "src").select("pair", "side", F.col("dst").alias("vid"), (F.col("depth") + 1).alias("depth")).distinct()
        held = whole.select("pair", "vid", F.col("side").alias("of"), F.col("depth").alias("at"))
        own, far = F.col("of") == F.col("side"), F.min(F.when(F.col("of") != F.col("side"), F.col("at")))
        met = heads.join(held, ["pair", "vid"], "left").groupBy("pair", "vid", "side", "depth").agg(F.max(own).alias("known"), far.alias("far"))
        new = stage_table(met.filter("known is null or not known").select("pair", "side", "vid", "depth", "far"), "new")
        seen.append(new.drop("far"))
        grown = new.groupBy("pair").agg(F.count(one).alias("n"), F.min(F.col("depth") + F.col("far")).alias("met"))
        n = F.coalesce("n", F.lit(0))
        step = (n > 0).cast("int")
        after = state.join(grown, "pair", "left").select(
            "pair", "s", "t",
            F.when(s_turn, F.col("ns") + n).otherwise(F.col("ns")).alias("ns"), F.when(s_turn, F.col("nt")).otherwise(F.col("nt") + n).alias("nt"),
            F.when(s_turn, F.col("ds") + step).otherwise(F.col("ds")).alias("ds"), F.when(s_turn, F.col("dt")).otherwise(F.col("dt") + step).alias("dt"),
            F.coalesce("distance", "met").alias("distance"), (F.coalesce("open", F.lit(False)) & (n > 0) & F.col("met").isNull()).alias("open"),
        )
        state, before = stage_table(after, "state"), state
        drop_staged(before)
        if len(seen) > 12:
            folded = stage_table(_all(seen), "seen")
            for old in seen:
                drop_staged(old)
            seen = [folded]
    for old in [*seen, arcs, pairs]:
        drop_staged(old)
    return state.select("s", "t", "distance", F.col("ns").alias("visited_s"), F.col("nt").alias("visited_t"))
